"""Exact support under validity rules.

Points are rows (by..., side, t, id, y, w); t is an integer position (days,
microseconds, ranks). A window of a begin at t are the ends with t + lo <= t' <= t + hi.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import Lag, Near, Statement
from .exact import _combine, _end_queries, ratio, support_row, with_weight
from .ranking import BIG, global_rank, query_cumulative, sweep


def _hits_pairs(pairs: DataFrame, stmt: Statement, by: Sequence[str]) -> DataFrame:
    w = F.col("w").cast(BIG) * F.col("e_w")
    hit = stmt.holds(F.col("e_y") - F.col("y"))
    return support_row(pairs.groupBy(*by).agg(F.coalesce(F.sum(F.when(hit, w)), F.lit(0)).alias("hits"), F.coalesce(F.sum(w), F.lit(0)).alias("pairs")), by)


def _sides(points: DataFrame) -> tuple[DataFrame, DataFrame]:
    points = with_weight(points).where("y is not null")
    return points.where("side = 'b'"), points.where("side = 'e'")


def support_single_point(points: DataFrame, stmt: Statement, end_of: Column, by: Sequence[str] = ()) -> DataFrame:
    """Each begin has one end: the one whose t equals end_of (an expression over the begin's columns). One equi-join."""
    b, e = _sides(points)
    ends = e.select(*by, F.col("t").alias("_t"), F.col("y").alias("e_y"), F.col("w").alias("e_w"))
    return _hits_pairs(b.withColumn("_t", end_of).join(ends, [*by, "_t"]), stmt, by)


def support_vs_point(points: DataFrame, stmt: Statement, value) -> DataFrame:
    """Statement about one fixed point: value minus y of each begin."""
    p = with_weight(points).where("y is not null")
    hit = stmt.holds(F.lit(value) - F.col("y"))
    return support_row(p.agg(F.coalesce(F.sum(F.when(hit, F.col("w"))), F.lit(0)).cast(BIG).alias("hits"), F.coalesce(F.sum("w"), F.lit(0)).cast(BIG).alias("pairs")))


def lag_pairs(points: DataFrame, lag: Lag, by: Sequence[str] = ()) -> DataFrame:
    """Valid pairs of a lag rule: ends are binned by the window's width, a begin meets two bins at most."""
    b, e = _sides(points)
    width = max(1, lag.hi - lag.lo + 1)
    ends = e.select(*by, F.col("t").alias("e_t"), F.col("y").alias("e_y"), F.col("w").alias("e_w"), F.floor(F.col("t") / width).alias("_bin"))
    first, last = F.floor((F.col("t") + lag.lo) / width), F.floor((F.col("t") + lag.hi) / width)
    begins = b.withColumn("_bin", F.explode(F.sequence(first, last)))
    return begins.join(ends, [*by, "_bin"]).where(F.col("e_t").between(F.col("t") + lag.lo, F.col("t") + lag.hi))


def support_small_window(points: DataFrame, stmt: Statement, lag: Lag, by: Sequence[str] = ()) -> DataFrame:
    """Enumerate the valid pairs; right when windows are small."""
    return _hits_pairs(lag_pairs(points, lag, by), stmt, by)


def support_halo(points: DataFrame, stmt: Statement, lag: Lag, by: Sequence[str] = (), chunk: int | None = None) -> DataFrame:
    """Sliding windows by halo chunks: a task owns the begins of one stretch of time and
    a copy of every end in their windows; it counts with a local order-statistic index.

    Rows shuffled: begins once, ends 1 + ceil(width / chunk) times. Integer targets and weights.
    """
    b, e = _sides(points)
    width = lag.hi - lag.lo + 1
    chunk = chunk or max(1, width)
    cols = [*by, "side", "t", "y", F.col("w").cast("long").alias("w")]
    begins = b.select(*cols).withColumn("_chunk", F.floor(F.col("t") / chunk))
    ends = e.select(*cols).withColumn("_chunk", F.explode(F.sequence(F.floor((F.col("t") - lag.hi) / chunk), F.floor((F.col("t") - lag.lo) / chunk))))
    types = dict(begins.dtypes)
    names = [*by, "hits", "pairs"]
    lo = -(1 << 62) if stmt.lo is None else stmt.lo + (0 if stmt.lower_closed else 1)
    hi = (1 << 62) if stmt.hi is None else stmt.hi + (1 if stmt.upper_closed else 0)

    def count(key, table):
        import pyarrow as pa

        from .rank_index import count_in_windows

        side = np.array(table["side"].to_pylist()) == "b"
        t, y, w = (table[c].to_numpy() for c in ("t", "y", "w"))
        et, ey, ew, wb = t[~side], y[~side], w[~side], w[side]
        order = np.argsort(et, kind="stable")
        et, ey, ew = et[order], ey[order], ew[order]
        left, right = np.searchsorted(et, t[side] + lag.lo, "left"), np.searchsorted(et, t[side] + lag.hi, "right")
        yb = y[side]
        low = np.full(len(yb), -(1 << 62)) if stmt.lo is None else yb + lo
        high = np.full(len(yb), 1 << 62) if stmt.hi is None else yb + hi
        plain = bool((ew == 1).all())
        hits = int((wb * count_in_windows(ey, low, high, left, right, None if plain else ew)).sum())
        running = np.concatenate([[0], np.cumsum(ew)])
        pairs = int((wb * (running[np.maximum(right, left)] - running[left])).sum())
        return pa.table([*[pa.array([k.as_py()]) for k in key[: len(by)]], pa.array([hits]), pa.array([pairs])], names=names)

    schema = ", ".join([*(f"`{k}` {types[k]}" for k in by), "hits long, pairs long"])
    got = begins.unionByName(ends).groupBy(*by, "_chunk").applyInArrow(count, schema)
    out = got.groupBy(*by).agg(F.coalesce(F.sum("hits"), F.lit(0)).alias("hits"), F.coalesce(F.sum("pairs"), F.lit(0)).alias("pairs"))
    return support_row(out.where("pairs > 0") if by else out, by)


def window_counts(points: DataFrame, stmt: Statement, lag: Lag, by: Sequence[str] = ()) -> DataFrame:
    """(by, id, h, n): of each begin the ends in its window that support it and all of them, by halo chunks as in support_halo; weights don't count."""
    b, e = _sides(points)
    width = max(1, lag.hi - lag.lo + 1)
    cols = [*by, "side", "t", "id", "y"]
    begins = b.select(*cols).withColumn("_chunk", F.floor(F.col("t") / width))
    ends = e.select(*cols).withColumn("_chunk", F.explode(F.sequence(F.floor((F.col("t") - lag.hi) / width), F.floor((F.col("t") - lag.lo) / width))))
    types = dict(begins.dtypes)

    def count(key, table):
        import pyarrow as pa

        from .rank_index import count_in_windows

        side = np.array(table["side"].to_pylist()) == "b"
        t, y = table["t"].to_numpy(), table["y"].to_numpy()
        order = np.argsort(t[~side], kind="stable")
        et, ey, yb = t[~side][order], y[~side][order], y[side]
        left, right = np.searchsorted(et, t[side] + lag.lo, "left"), np.searchsorted(et, t[side] + lag.hi, "right")
        low = np.full(len(yb), -(1 << 62)) if stmt.lo is None else yb + stmt.lo + (0 if stmt.lower_closed else 1)
        high = np.full(len(yb), 1 << 62) if stmt.hi is None else yb + stmt.hi + (1 if stmt.upper_closed else 0)
        hits, n = count_in_windows(ey, low, high, left, right), np.maximum(right - left, 0)
        ids = table["id"].filter(pa.array(side))
        return pa.table([*[pa.array([k.as_py()] * len(n), k.type) for k in key[: len(by)]], ids, pa.array(hits), pa.array(n)], names=[*by, "id", "h", "n"])

    schema = ", ".join([*(f"`{k}` {types[k]}" for k in by), f"id {types['id']}", "h long, n long"])
    return begins.unionByName(ends).groupBy(*by, "_chunk").applyInArrow(count, schema)


def window_ranks(points: DataFrame, lag: Lag, by: Sequence[str] = ()) -> tuple[DataFrame, DataFrame]:
    """(begins with the rank range [l, r) of their window, ends with ranks by (t, id))."""
    b, e = _sides(points)
    by = list(by)
    ends = global_rank(e.select(*by, "t", "id", "y", "w"), by, "t", "id")
    data = e.groupBy(*by, "t").agg(F.count("*").alias("dw")).withColumnRenamed("t", "v")
    sides = F.array(F.struct(F.lit(lag.lo).alias("c"), F.lit(0).alias("ord"), F.lit(-1).alias("sign")), F.struct(F.lit(lag.hi).alias("c"), F.lit(2).alias("ord"), F.lit(1).alias("sign")))
    asks = b.select(*by, "id", "t", "y", "w", F.explode(sides).alias("q")).select(*by, "id", "t", "y", "w", (F.col("t") + F.col("q.c")).alias("v"), F.col("q.ord").alias("ord"), F.col("q.sign").alias("sign"), F.lit(1).alias("qw"))
    f = query_cumulative(data, asks, by)
    both = f.groupBy(*by, "id", "t", "y", "w").agg(F.max(F.when(F.col("sign") == -1, F.col("f"))).alias("l"), F.max(F.when(F.col("sign") == 1, F.col("f"))).alias("r"))
    return both, ends


def cover_blocks(l: Column, r: Column, levels: int) -> Column:
    """Aligned blocks (level, block) that cover ranks [l, r) exactly, two a level at most."""

    def one(level: Column) -> Column:
        size = F.call_function("shiftleft", F.lit(1).cast("long"), level)
        # bottom-up cover: at each level the ends shrink to even blocks
        a = F.ceil(l / size).cast("long")
        b = F.floor(r / size).cast("long")
        left = F.when((a < b) & (a % 2 == 1), a)
        right = F.when((a < b) & (b % 2 == 1) & ~((a % 2 == 1) & (a == b - 1)), b - 1)
        return F.filter(F.array(F.struct(level.alias("level"), left.alias("block")), F.struct(level.alias("level"), right.alias("block"))), lambda s: s["block"].isNotNull())

    return F.flatten(F.transform(F.sequence(F.lit(0), F.lit(levels)), one))


def support_dyadic(points: DataFrame, stmt: Statement, lag: Lag, by: Sequence[str] = ()) -> DataFrame:
    """Sliding windows of any size by dyadic rank blocks, in DataFrame operations only.

    A window is at most 2 log2(n) aligned blocks of end ranks; within (level, block) the
    count is the unconstrained merged sweep. Windows larger than one task are no problem.
    """
    by = list(by)
    begins, ends = window_ranks(points, lag, by)
    top = begins.agg(F.max(F.col("r") - F.col("l")).alias("m")).first()["m"] or 0
    levels = max(0, int(top).bit_length())
    blocks = begins.select(*by, "y", "w", F.explode(cover_blocks(F.col("l"), F.col("r"), levels)).alias("c")).select(*by, F.col("c.level").alias("level"), F.col("c.block").alias("block"), F.col("y").alias("_y"), F.col("w").alias("_w"))
    key = [*by, "level", "block"]
    copies = ends.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(levels)))).withColumn("block", F.floor(F.col("rank") / F.pow(F.lit(2.0), F.col("level"))).cast("long"))
    data = copies.groupBy(*key, "y").agg(F.sum("w").alias("dw")).withColumnRenamed("y", "v")
    compact = blocks.groupBy(*key, "_y").agg(F.sum("_w").alias("_w"))
    asks = _end_queries(compact, stmt, key)
    swept = sweep(data, asks, key, edges=[]).groupBy(*by).agg(F.sum("total").alias("total"))
    sizes = data.groupBy(*key).agg(F.sum(F.col("dw").cast(BIG)).alias("n"))
    inside = compact.join(sizes, key).groupBy(*by).agg(F.sum(F.col("_w").cast(BIG) * F.col("n")).alias("pairs"))
    if not by:
        inside = inside.select(F.coalesce("pairs", F.lit(0)).cast(BIG).alias("pairs"))
        swept = swept.select(F.coalesce("total", F.lit(0)).alias("total"))
    return _combine(swept, inside, stmt, by)


def support_predicate(points: DataFrame, stmt: Statement, condition: Column, by: Sequence[str] = ()) -> DataFrame:
    """Any validity rule over b_* and e_* columns: a theta join, quadratic."""
    from .exact import support_all_pairs

    return support_all_pairs(points, stmt, by, condition)


def support_near(points: DataFrame, stmt: Statement, near: Near, by: Sequence[str] = ()) -> DataFrame:
    """Begin and end places at most r apart: a grid of cells of side r, a begin meets its neighbour cells."""
    b, e = _sides(points)
    cell = lambda c: F.floor(F.col(c) / near.r)
    begins = b
    for c in near.keys:
        begins = begins.withColumn(f"_c_{c}", F.explode(F.sequence(cell(c) - 1, cell(c) + 1)))
    ends = e.select(*by, *[F.col(c).alias(f"e_{c}") for c in near.keys], *[cell(c).alias(f"_c_{c}") for c in near.keys], F.col("y").alias("e_y"), F.col("w").alias("e_w"))
    apart = sum([(F.col(f"e_{c}") - F.col(c)) * (F.col(f"e_{c}") - F.col(c)) for c in near.keys], F.lit(0))
    pairs = begins.join(ends, [*by, *[f"_c_{c}" for c in near.keys]]).where(apart <= near.r * near.r)
    return _hits_pairs(pairs, stmt, by)


def mean_of_ratios(points: DataFrame, stmt: Statement, lag: Lag, by: Sequence[str] = ()) -> DataFrame:
    """Mean over begins with a window of their own support: what two-stage draws estimate, not the support itself."""
    counts = window_counts(points, stmt, lag, by)
    each = counts.groupBy(*by, "id").agg(F.sum("h").alias("h"), F.sum("n").alias("n")).where("n > 0")
    return each.groupBy(*by).agg(F.count("*").alias("begins"), F.round(F.avg(ratio("h", "n")), 6).alias("mean_ratio"))


def support_sliding(points: DataFrame, stmt: Statement, lag: Lag, by: Sequence[str] = (), strategy: str = "auto", task_rows: int = 2_000_000, c: float = 10) -> DataFrame:
    """Support under a lag; 'auto' enumerates pairs while a window holds c log2(n) ends at most on average, else takes
    halo chunks if a chunk's rows fit one task, dyadic blocks otherwise. All give the same counts, with weights as well."""
    if strategy == "auto":
        from ..plans.planner import choose_constrained, profile_windows

        stats = profile_windows(points, lag, by)
        strategy = choose_constrained(stats["avg_window"], stats["n_b"] + stats["n_e"], c)
        if strategy == "sliding":
            strategy = "halo" if stats["max_chunk_rows"] <= task_rows else "dyadic"
    return {"halo": support_halo, "dyadic": support_dyadic, "enumerate": support_small_window}[strategy](points, stmt, lag, by)


def in_ranks(points: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """points with t replaced by their place in the series (by t, then id), so that a lag counts points instead of time."""
    return global_rank(points, list(by), "t", "id", "_rank").drop("t").withColumnRenamed("_rank", "t")


def support_rank_lag(points: DataFrame, stmt: Statement, lag: Lag, by: Sequence[str] = (), strategy: str = "auto") -> DataFrame:
    """Sliding windows of a number of points: ends that stand lag.lo to lag.hi places after their begin."""
    return support_sliding(in_ranks(points, by), stmt, lag, by, strategy)
