"""Finding good statements: the tightest range with a wanted support, the best
supported range of a wanted width, a grid-search baseline, and the explanation of a claim.

Ranges are closed unless said otherwise. Work is by buckets of the difference; a
bucket gets a halo of what its windows need, so no window sees all differences.
"""

from __future__ import annotations

import math
from bisect import bisect_left
from collections.abc import Sequence
from decimal import Decimal
from functools import reduce

from pyspark.sql import Column, DataFrame, Row, Window
from pyspark.sql import functions as F

from ..model import Statement
from . import ranges
from .diffs import pair_differences
from .exact import ratio, support_batch, support_cumulative, with_weight
from .ranking import asof, bucket_of, cuts, query_cumulative, value_histogram
from .sampling import pair_draws

__all__ = ["pair_differences", "tightest_range", "best_range", "best_range_grid", "tightest_of_points", "best_of_points", "refine_tightest", "refine_best", "approximate_tightest", "explain_claim"]


#: Longest list of differences that explain_claim makes; beyond it the refinements give the same rows.
LIST_ROWS = 1_000_000_000


def _cumulative(diffs: DataFrame, by: list[str], edges: list) -> DataFrame:
    """Differences with c, the count up to and including each, and m, the number of pairs."""
    rows = diffs.withColumn("bucket", bucket_of(F.col("diff"), edges))
    inner = Window.partitionBy(*by, "bucket").orderBy("diff").rowsBetween(Window.unboundedPreceding, 0)
    sums = rows.groupBy(*by, "bucket").agg(F.sum("cnt").alias("n"))
    before = Window.partitionBy(*by or [F.lit(0)]).orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.partitionBy(*by or [F.lit(0)])
    offsets = sums.select(*by, "bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("o"), F.sum("n").over(whole).alias("m"))
    return rows.withColumn("local", F.sum("cnt").over(inner)).join(offsets, [*by, "bucket"]).withColumn("c", F.col("local") + F.col("o")).drop("local", "o", "bucket")


def tightest_range(diffs: DataFrame, s: float | str | Decimal, by: Sequence[str] = (), variant: str = "count", k: int = 1) -> DataFrame:
    """(by, lo, hi, width, hits, pairs, support): the narrowest closed range that holds at least s of the pairs.

    Windows of ceil(s * m) sorted differences; ties go to the smaller lower end.
    variant 'offset' reproduces the published indexing: differences i and i + floor(s * m). k > 1 gives the k tightest.
    """
    by = list(by)
    s = Decimal(str(s))
    c = _cumulative(diffs, by, cuts(diffs, "diff"))
    share = F.lit(s).cast("decimal(12,6)") * F.col("m").cast("decimal(24,0)")
    need = F.ceil(share).cast("long") if variant == "count" else F.floor(share).cast("long") + 1
    # a window may start at any copy of a difference; with equal values the last copy reaches farthest, the first is enough for 'count'
    starts = c.withColumn("goal", F.col("c") - F.col("cnt") + need) if variant == "count" else c.withColumn("goal", F.col("c") - 1 + need)
    starts = starts.where(F.col("goal") <= F.col("m"))
    if variant == "offset":  # all copies of a difference are starts; the earliest copy has the nearest goal
        first = c.withColumn("goal", F.col("c") - F.col("cnt") + need).where(F.col("goal") <= F.col("m"))
        starts = starts.unionByName(first)
    ends = c.select(*by, F.col("c").alias("at"), F.col("diff").alias("hi"), F.col("c").alias("c_hi"))
    found = _next_at(starts.select(*by, F.col("goal").alias("at"), F.col("diff").alias("lo"), (F.col("c") - F.col("cnt")).alias("below"), "m"), ends, by)
    ranges = found.select(*by, "lo", "hi", (F.col("hi") - F.col("lo")).alias("width"), (F.col("c_hi") - F.col("below")).alias("hits"), F.col("m").alias("pairs"))
    if k > 1:
        w = Window.partitionBy(*by or [F.lit(0)]).orderBy("width", "lo")
        return ranges.distinct().withColumn("place", F.row_number().over(w)).where(F.col("place") <= k)
    pick = ranges.groupBy(*by).agg(F.min(F.struct("width", "lo", "hi", "hits", "pairs")).alias("r"))
    return pick.where("r is not null").select(*by, "r.lo", "r.hi", "r.width", F.col("r.hits").cast("long").alias("hits"), F.col("r.pairs").cast("long").alias("pairs"), ratio("r.hits", "r.pairs").alias("support"))


def _next_at(asks: DataFrame, ends: DataFrame, by: list[str]) -> DataFrame:
    """For each ask the first end whose `at` (count space) is at or after its own; merged sweep with one carried row a bucket."""
    edges = cuts(ends, "at")
    null = lambda t: F.lit(None).cast(t)
    a = asks.select(*by, "at", F.lit(0).alias("o"), "lo", "below", "m", null("struct<hi:bigint,c_hi:bigint>").alias("e"))
    d = ends.select(*by, "at", F.lit(1).alias("o"), null("long").alias("lo"), null("long").alias("below"), null("long").alias("m"), F.struct(F.col("hi").cast("long").alias("hi"), F.col("c_hi").cast("long").alias("c_hi")).alias("e"))
    rows = a.unionByName(d).withColumn("bucket", bucket_of(F.col("at"), edges))
    # downwards, since a frame up to the last row costs the square of the bucket
    inner = Window.partitionBy(*by, "bucket").orderBy(F.desc("at"), F.desc("o")).rowsBetween(Window.unboundedPreceding, 0)
    edge = rows.groupBy(*by, "bucket").agg(F.min_by("e", F.when(F.col("e").isNotNull(), F.col("at"))).alias("e1"))
    after = Window.partitionBy(*by or [F.lit(0)]).orderBy("bucket").rowsBetween(1, Window.unboundedFollowing)
    carried = edge.select(*by, "bucket", F.first("e1", ignorenulls=True).over(after).alias("e2"))
    out = rows.withColumn("e0", F.last("e", ignorenulls=True).over(inner)).where("o = 0").join(carried, [*by, "bucket"])
    return out.withColumn("x", F.coalesce("e0", "e2")).where("x is not null").select(*by, "lo", "below", "m", F.col("x.hi").alias("hi"), F.col("x.c_hi").alias("c_hi"))


def best_range(diffs: DataFrame, d: int, by: Sequence[str] = (), bounds: str = "closed", variant: str = "count") -> DataFrame:
    """(by, lo, hi, hull_hi, width, hits, pairs, support): the range of width d with the most pairs.

    The lower end is one of the differences; ties go to the smaller one; hull_hi is the largest
    difference inside. bounds 'closed_open' counts [lo, lo + d). variant 'offset' leaves out windows that reach the end of
    the list and counts one pair less, as published.
    """
    by = list(by)
    reach = d if bounds == "closed" else d - 1
    # two query rows a difference, whatever d: pairs below it, and pairs up to diff + reach
    ends = F.array(F.struct(F.lit(0).cast("long").alias("c"), F.lit(0).alias("ord"), F.lit(-1).alias("sign")), F.struct(F.lit(reach).cast("long").alias("c"), F.lit(2).alias("ord"), F.lit(1).alias("sign")))
    asks = diffs.select(*by, "diff", F.explode(ends).alias("q")).select(*by, "diff", (F.col("diff") + F.col("q.c")).alias("v"), F.col("q.ord").alias("ord"), F.col("q.sign").alias("sign"), F.lit(1).cast("long").alias("qw"))
    counted = query_cumulative(diffs.select(*by, F.col("diff").alias("v"), F.col("cnt").alias("dw")), asks, by)
    scored = counted.groupBy(*by, "diff").agg(F.sum(F.col("sign") * F.col("f")).alias("hits"))
    total = diffs.groupBy(*by).agg(F.sum("cnt").alias("m"), F.max("diff").alias("last"))
    scored = scored.join(total, by) if by else scored.crossJoin(F.broadcast(total))
    if variant == "offset":
        scored = scored.where(F.col("diff") + d < F.col("last")).withColumn("hits", F.col("hits") - 1)
    best = scored.groupBy(*by).agg(F.max(F.struct(F.col("hits"), (-F.col("diff")).alias("neg"), F.col("m"))).alias("r")).where("r is not null")
    chosen = best.select(*by, (-F.col("r.neg")).alias("lo"), F.col("r.hits").alias("h"), F.col("r.m").alias("m"))  # a row a key
    inside = chosen.join(diffs, by) if by else diffs.crossJoin(F.broadcast(chosen))
    hull = inside.where(F.col("diff").between(F.col("lo"), F.col("lo") + reach)).groupBy(*by, "lo", "h", "m").agg(F.max("diff").alias("hull_hi"))
    return hull.select(*by, "lo", (F.col("lo") + d).alias("hi"), "hull_hi", F.lit(d).cast("long").alias("width"), F.col("h").cast("long").alias("hits"), F.col("m").cast("long").alias("pairs"), ratio("h", "m").alias("support"))


def tightest_of_points(points: DataFrame, shares: Sequence[str], by: Sequence[str] = (), variant: str = "count") -> DataFrame:
    """(s, by, lo, ..): the rows of tightest_range for each of several shares, without the list of differences.

    A key whose distinct targets fit one task is searched there; where a key is larger, the DataFrame methods serve all keys.
    """
    by, shares = list(by), [str(s) for s in shares]
    rows = ranges.targets(points, by)
    if ranges.fits_one_task(rows, by):
        got = ranges.tightest_ranges(rows, shares, by, variant)
    elif by or variant != "count":
        d = pair_differences(points, by)
        got = reduce(DataFrame.unionAll, [tightest_range(d, s, by, variant).select(F.lit(s).alias("s"), "*") for s in shares])
    else:
        got = reduce(DataFrame.unionAll, [refine_tightest(points, s).select(F.lit(s).alias("s"), "*") for s in shares])
    return got.select("s", *by, "lo", "hi", "width", "hits", "pairs", "support")


def best_of_points(points: DataFrame, widths: Sequence[int], by: Sequence[str] = (), bounds: str = "closed") -> DataFrame:
    """(by, lo, hi, hull_hi, width, hits, pairs, support): the rows of best_range for each of several widths, without the list of differences."""
    by = list(by)
    rows = ranges.targets(points, by)
    if ranges.fits_one_task(rows, by):
        got = ranges.best_ranges(rows, list(widths), by, bounds == "closed")
    elif by or bounds != "closed":
        d = pair_differences(points, by)
        got = reduce(DataFrame.unionAll, [best_range(d, w, by, bounds) for w in widths])
    else:
        got = reduce(DataFrame.unionAll, [refine_best(points, w) for w in widths])
    return got.select(*by, "lo", "hi", "hull_hi", "width", "hits", "pairs", "support")


def best_range_grid(points: DataFrame, d: int, eps: int) -> DataFrame:
    """Grid-search baseline: supports of [lo, lo + d] for lo in steps of eps between the extreme differences, all in one sweep."""
    ends = points.groupBy().agg(*[F.expr(f"{f}(y) filter (where side = '{s}')").alias(f"{f}_{s}") for f in ("min", "max") for s in "be"]).first()
    if None in ends:
        lo, hi = 0, -1
    else:
        lo, hi = ends["min_e"] - ends["max_b"], ends["max_e"] - ends["min_b"] - d
    steps = max(0, (hi - lo) // eps + 1)
    stmts = points.sparkSession.range(steps).select(F.col("id").alias("sid"), (F.lit(lo) + F.col("id") * eps).alias("lo"), (F.lit(lo + d) + F.col("id") * eps).alias("hi"), F.lit("closed").alias("bounds"))
    got = support_batch(points, stmts).join(F.broadcast(stmts), "sid")
    best = got.agg(F.max(F.struct("hits", (-F.col("lo")).alias("neg"), "hi", "pairs")).alias("r")).where("r is not null")
    return best.select((-F.col("r.neg")).alias("lo"), "r.hi", F.lit(d).cast("long").alias("width"), "r.hits", "r.pairs", ratio("r.hits", "r.pairs").alias("support"))


def count_at_most(points: DataFrame, at: list[int]) -> list[int]:
    """Exact number of pair differences <= each of the given values: one batched sweep."""
    stmts = points.sparkSession.createDataFrame([(i, None, v, "open_closed") for i, v in enumerate(at)], "sid int, lo long, hi long, bounds string")
    return [r["hits"] for r in support_batch(points, stmts).orderBy("sid").collect()]


def _extremes(points: DataFrame) -> tuple[Row, int]:
    """Smallest and largest target of each side, and the weight of all pairs."""
    p = with_weight(points).where("y is not null")
    ends = p.groupBy().agg(*[F.expr(f"{f}(y) filter (where side = '{x}')").alias(f"{f}_{x}") for f in ("min", "max") for x in "be"], *[F.expr(f"sum(w) filter (where side = '{x}')").alias(f"n_{x}") for x in "be"]).first()
    return ends, (ends["n_b"] or 0) * (ends["n_e"] or 0)


def refine_tightest(points: DataFrame, s: float | str, cuts_per_round: int = 64, rounds: int = 5, budget: int = 1_000_000) -> DataFrame:
    """The exact tightest range without the whole list of differences.

    H(t), the exact number of differences up to t, is known at a few cuts (one batched
    sweep a round). A range that starts in a cell between two cuts ends past the last cut that
    can't hold enough, which bounds its width from below; the best range between cuts bounds the answer
    from above. Cells that can't win are left out, the others are cut again, until at
    most `budget` differences are left in cells of possible starts and ends (or rounds are over); only those are enumerated.
    The driver holds the cuts, some hundreds of numbers.
    """
    ends, m = _extremes(points)
    if not m:
        return tightest_range(pair_differences(points), s)
    need = int((Decimal(str(s)) * m).to_integral_value("ROUND_CEILING"))
    low, high = ends["min_e"] - ends["max_b"] - 1, ends["max_e"] - ends["min_b"]
    at = {low: 0, high: m}
    wanted = {low + (high - low) * i // cuts_per_round for i in range(1, cuts_per_round)}
    cells: set[tuple[int, int]] = set()
    starts: set[tuple[int, int]] = set()
    for _ in range(rounds):
        new = sorted(v for v in wanted if low < v < high and v not in at)
        if not new and cells:
            break
        if new:
            at.update(zip(new, count_at_most(points, new), strict=True))
        grid = sorted(at)
        counts = [at[g] for g in grid]
        best = high - low
        spans = []
        for i, a in enumerate(grid[:-1]):
            j = bisect_left(counts, at[a] + need)  # first cut with enough pairs after a
            if j < len(grid):
                best = min(best, grid[j] - a - 1)
                k = min(len(grid) - 1, bisect_left(counts, min(m, counts[i + 1] - 1 + need)))
                if counts[i + 1] > counts[i]:
                    spans.append((i, j - 1, k))  # starts in cell i, ends in cells j - 1 .. k - 1
        keep = [(i, j, k) for i, j, k in spans if grid[j] + 1 - grid[i + 1] <= best]
        starts = {(grid[i], grid[i + 1]) for i, _, _ in keep}
        cells = starts | {(grid[x], grid[x + 1]) for _, j, k in keep for x in range(j, max(k, j + 1))}
        if sum(at[h] - at[g] for g, h in cells) <= budget:
            break
        wanted = {g + (h - g) * x // 8 for g, h in cells for x in range(1, 8)}
    return _tightest_in_cells(points, sorted(cells), starts, at, m, need)


def _tightest_in_cells(points: DataFrame, cells: list[tuple[int, int]], starts: set[tuple[int, int]], at: dict[int, int], m: int, need: int) -> DataFrame:
    c = _differences_inside(points, _merged(cells), at)
    asks = c.where(_opens(starts)).select((F.col("c") - F.col("cnt") + need).alias("at"), F.col("diff").alias("lo"), (F.col("c") - F.col("cnt")).alias("below"), F.lit(m).cast("long").alias("m")).where(F.col("at") <= m)
    found = _next_at(asks, c.select(F.col("c").alias("at"), F.col("diff").alias("hi"), F.col("c").alias("c_hi")), [])
    ranges = found.select("lo", "hi", (F.col("hi") - F.col("lo")).alias("width"), (F.col("c_hi") - F.col("below")).alias("hits"), F.col("m").alias("pairs"))
    pick = ranges.agg(F.min(F.struct("width", "lo", "hi", "hits", "pairs")).alias("r")).where("r is not null")
    return pick.select("r.lo", "r.hi", "r.width", "r.hits", "r.pairs", ratio("r.hits", "r.pairs").alias("support"))


def _merged(parts) -> list[tuple[int, int]]:
    """Cells (g, h], which may overlap, as separate stretches in order."""
    out: list[tuple[int, int]] = []
    for g, h in sorted(parts):
        if out and out[-1][1] >= g:
            out[-1] = (out[-1][0], max(h, out[-1][1]))
        else:
            out.append((g, h))
    return out


def _opens(starts) -> Column:
    opens = F.lit(False)
    for g, h in _merged(starts):
        opens = opens | ((F.col("diff") > g) & (F.col("diff") <= h))
    return opens


def _differences_inside(points: DataFrame, spans: list[tuple[int, int]], at: dict[int, int]) -> DataFrame:
    """(cell_lo, base, diff, cnt, c) of the differences inside some stretches (g, h]; c counts all pairs up to the difference."""
    table = F.broadcast(points.sparkSession.createDataFrame([(g, h, at[g]) for g, h in spans], "cell_lo long, cell_hi long, base long"))  # some stretches of adjacent cells
    width = max(1, max(h - g for g, h in spans) // 16)
    hist = value_histogram(with_weight(points), [])
    b = hist.where("side = 'b'").select(F.col("y").alias("yb"), F.col("w").alias("wb")).crossJoin(table)
    b = b.withColumn("bin", F.explode(F.sequence(F.floor((F.col("yb") + F.col("cell_lo") + 1) / width), F.floor((F.col("yb") + F.col("cell_hi")) / width))))
    e = hist.where("side = 'e'").select(F.col("y").alias("ye"), F.col("w").alias("we"), F.floor(F.col("y") / width).alias("bin"))
    diff = F.col("ye") - F.col("yb")
    pairs = b.join(e, "bin").where((diff > F.col("cell_lo")) & (diff <= F.col("cell_hi")))
    rows = pairs.groupBy("cell_lo", "base", diff.alias("diff")).agg(F.sum(F.col("wb") * F.col("we")).alias("cnt"))
    inside = Window.partitionBy("cell_lo").orderBy("diff").rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn("c", F.col("base") + F.sum("cnt").over(inside))


def refine_best(points: DataFrame, d: int, cuts_per_round: int = 64, rounds: int = 5, budget: int = 1_000_000) -> DataFrame:
    """The rows of best_range (closed ranges) without the whole list of differences.

    A range of width d that starts in a cell (g, h] holds at most the pairs above g and up to h + d; the one that starts
    right after a cut holds a number known exactly, which bounds the answer from below. Cells that can't reach it are left
    out, the others are cut again, until at most `budget` differences are left in cells of starts and their ends
    (or rounds are over); only those are enumerated. The driver holds the cuts.
    """
    ends, m = _extremes(points)
    if not m:
        return best_range(pair_differences(points), d)
    low, high = ends["min_e"] - ends["max_b"] - 1, ends["max_e"] - ends["min_b"]
    at: dict[int, int] = {}
    cells = [(low, high)]
    pieces = cuts_per_round
    for _ in range(rounds):
        cells = sorted({(g + (h - g) * i // pieces, g + (h - g) * (i + 1) // pieces) for g, h in cells for i in range(pieces)})
        cells = [(g, h) for g, h in cells if g < h]
        new = sorted({v for g, h in cells for v in (g, h, g + 1 + d, g + d, h + d)} - at.keys())
        at.update(zip(new, count_at_most(points, new), strict=True))
        reached = max(at[g + 1 + d] - at[g] for g, _ in cells)
        cells = [(g, h) for g, h in cells if at[h] > at[g] and at[h + d] - at[g] >= reached]
        both = _merged([*cells, *[(g + d, h + d) for g, h in cells]])
        if sum(at[h] - at[g] for g, h in both) <= budget or all(h - g == 1 for g, h in cells) or len(cells) > 1024:
            break
        pieces = 8
    c = _differences_inside(points, both, at)
    spark = points.sparkSession
    known = c.select("diff", "c").unionAll(spark.createDataFrame([(g, at[g]) for g, _ in both], "diff long, c long"))
    asks = c.where(_opens(cells)).select((F.col("diff") + d).alias("diff"), F.col("diff").alias("lo"), (F.col("c") - F.col("cnt")).alias("below"))
    scored = asof(asks, known, [], "diff", "c").select("lo", (F.col("found") - F.col("below")).alias("hits"))
    chosen = scored.agg(F.max(F.struct(F.col("hits"), (-F.col("lo")).alias("neg"))).alias("r")).where("r is not null").select((-F.col("r.neg")).alias("lo"), F.col("r.hits").alias("hits"))
    hist = value_histogram(with_weight(points), [])
    reach = hist.where("side = 'b'").crossJoin(F.broadcast(chosen)).select((F.col("y") + F.col("lo") + d).alias("y"), F.col("y").alias("yb"), "lo", "hits")
    last = asof(reach, hist.where("side = 'e'").select("y", F.col("y").alias("ye")), [], "y", "ye").groupBy("lo", "hits").agg(F.max(F.col("found") - F.col("yb")).alias("hull_hi"))
    return last.select("lo", (F.col("lo") + d).alias("hi"), "hull_hi", F.lit(d).cast("long").alias("width"), F.col("hits").cast("long").alias("hits"), F.lit(m).cast("long").alias("pairs"), ratio(F.col("hits"), F.lit(m)).alias("support"))


def approximate_tightest(points: DataFrame, s: float | str, n: int = 10_000, seed: int = 42, alpha: float = 0.05) -> DataFrame:
    """The tightest range of n drawn differences, with a distribution-free bound on how far its true support may be off
    (Dvoretzky-Kiefer-Wolfowitz, both ends of the range)."""
    got = pair_draws(points, n, seed)
    d = got.groupBy((F.col("ye") - F.col("yb")).alias("diff")).agg(F.count("*").alias("cnt"))
    slack = 2 * math.sqrt(math.log(2 / alpha) / (2 * n))
    return tightest_range(d, s).withColumn("slack", F.lit(slack))


def list_rows(points: DataFrame) -> int:
    """Rows that the list of differences would have before equal ones are merged: distinct targets of both sides, multiplied."""
    sizes = {r["side"]: r["count"] for r in value_histogram(with_weight(points), []).groupBy("side").count().collect()}
    return sizes.get("b", 0) * sizes.get("e", 0)


def explain_claim(points: DataFrame, stmt: Statement, s: float | str = "0.8", d: int | None = None) -> DataFrame:
    """Three rows: the stated range, the best range of the same width (or d), the tightest range with support s.

    The list of differences is made where it has at most LIST_ROWS rows before they are merged; beyond that both ranges are refined.
    """
    stated = support_cumulative(points, stmt).select(F.lit("stated").alias("kind"), F.lit(stmt.lo).cast("long").alias("lo"), F.lit(stmt.hi).cast("long").alias("hi"), "hits", "pairs", "support")
    width = d if d is not None else (stmt.hi - stmt.lo)
    if list_rows(points) <= LIST_ROWS:
        diffs = pair_differences(points)
        best, tight = best_range(diffs, width), tightest_range(diffs, s)
    else:
        best, tight = refine_best(points, width), refine_tightest(points, s)
    best = best.select(F.lit("best").alias("kind"), "lo", "hi", "hits", "pairs", "support")
    tight = tight.select(F.lit("tightest").alias("kind"), "lo", "hi", "hits", "pairs", "support")
    return stated.unionAll(best).unionAll(tight)
