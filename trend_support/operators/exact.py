"""Exact support without constraints between begin and end (but for matching keys).

Points are rows (by..., side, y, w): side 'b' or 'e', y the target (BIGINT for
exact arithmetic), w a weight (1 for counts). Every method returns
(by..., hits, pairs, support); support is null where there is no valid pair.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import Statement
from .ranking import BIG, query_cumulative, sweep, value_histogram

#: Distinct end values up to which a sorted array is broadcast (16 bytes each).
BROADCAST_VALUES = 1_000_000


def ratio(hits: str | Column = "hits", pairs: str | Column = "pairs") -> Column:
    col = lambda c: F.col(c) if isinstance(c, str) else c
    return F.try_divide(col(hits).cast("double"), col(pairs).cast("double"))


def support_row(df: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """(by, hits, pairs, support) with counts as BIGINT."""
    return df.select(*by, F.col("hits").cast("long").alias("hits"), F.col("pairs").cast("long").alias("pairs"), ratio().alias("support"))


def with_weight(points: DataFrame) -> DataFrame:
    return points if "w" in points.columns else points.withColumn("w", F.lit(1).cast("long"))


def totals(points: DataFrame, by: Sequence[str]) -> DataFrame:
    """Weight of both sides and their product; keys without a valid pair have no row."""
    side = lambda s: F.coalesce(F.sum(F.when(F.col("side") == s, F.col("w"))), F.lit(0)).cast(BIG)
    sums = points.where("y is not null").groupBy(*by).agg(side("b").alias("wb"), side("e").alias("we"))
    out = sums.withColumn("pairs", (F.col("wb") * F.col("we")).cast(BIG))
    return out.where("pairs > 0") if by else out


def support_all_pairs(points: DataFrame, stmt: Statement, by: Sequence[str] = (), condition: Column | None = None) -> DataFrame:
    """Baseline: every pair is made and tested. Quadratic; for comparison only.

    condition: a validity rule over columns b_* and e_*. Without one, and without keys, pairs are tested block against block, points of one
    side and target together with their weight.
    """
    from . import ranges

    points = with_weight(points)
    if condition is None and not by and dict(points.dtypes)["y"] in ranges.WHOLE:
        return support_row(ranges.block_counts(value_histogram(points, []), stmt))
    cols = [c for c in points.columns if c != "side"]
    b = points.where("side = 'b' and y is not null").select(*[F.col(c).alias(f"b_{c}") for c in cols])
    e = points.where("side = 'e' and y is not null").select(*[F.col(c).alias(f"e_{c}") for c in cols])
    on = [F.col(f"b_{k}") == F.col(f"e_{k}") for k in by]
    if condition is not None:
        on.append(condition)
    pairs = b.join(e, on) if on else b.crossJoin(e)
    w = F.col("b_w").cast(BIG) * F.col("e_w")
    hit = stmt.holds(F.col("e_y") - F.col("b_y"))
    agg = pairs.groupBy(*[F.col(f"b_{k}").alias(k) for k in by]).agg(F.coalesce(F.sum(F.when(hit, w)), F.lit(0)).alias("hits"), F.coalesce(F.sum(w), F.lit(0)).alias("pairs"))
    return support_row(agg, by)


def support_sorted_pairs(points: DataFrame, stmt: Statement, by: Sequence[str] = ()) -> DataFrame:
    """Stand-in for a prior claim-perturbation framework of which only the cost
    n^2 log n is known: every difference is made, all are ranked, and the
    statement's ends are looked up in the ranked list."""
    from . import ranges
    from .best import pair_differences

    points = with_weight(points).where("y is not null")
    rows = points.select(*by, "side", F.col("y").cast("long").alias("y"), F.col("w").cast("long").alias("w"))
    if dict(points.dtypes)["y"] in ranges.WHOLE and ranges.fits_one_task(rows, by):
        return support_row(ranges.ranked_counts(rows, by, stmt), by)
    diffs = pair_differences(points, by, compress=False)
    data = diffs.select(*by, F.col("diff").alias("v"), F.col("cnt").alias("dw"))
    return _from_range(data, diffs.groupBy(*by).agg(F.sum("cnt").alias("pairs")), stmt, by)


def _from_range(data: DataFrame, pairs: DataFrame, stmt: Statement, by: Sequence[str]) -> DataFrame:
    keys = pairs.select(*by).distinct() if by else pairs.limit(1).select(F.lit(1).alias("_one"))
    asks = _end_queries(keys.withColumn("_y", F.lit(0).cast("long")).withColumn("_w", F.lit(1).cast("long")), stmt, by)
    return _combine(sweep(data, asks, by), pairs, stmt, by)


def _end_queries(begins: DataFrame, stmt: Statement, by: Sequence[str]) -> DataFrame:
    """Two query rows a begin at most; an infinite end has none."""
    ends = []
    if stmt.lo is not None:
        ends.append(F.struct(F.lit(stmt.lo).alias("c"), F.lit(0 if stmt.lower_closed else 2).alias("ord"), F.lit(-1).alias("sign")))
    if stmt.hi is not None:
        ends.append(F.struct(F.lit(stmt.hi).alias("c"), F.lit(2 if stmt.upper_closed else 0).alias("ord"), F.lit(1).alias("sign")))
    if not ends:
        ends, begins = [F.struct(F.lit(0).alias("c"), F.lit(0).alias("ord"), F.lit(0).alias("sign"))], begins.where("false")
    rest = [c for c in begins.columns if c not in [*by, "_y", "_w"] and not c.startswith("_")]
    return begins.select(*by, *rest, "_y", "_w", F.explode(F.array(*ends)).alias("q")).select(*by, *rest, (F.col("_y") + F.col("q.c")).alias("v"), F.col("q.ord").alias("ord"), F.col("q.sign").alias("sign"), F.col("_w").alias("qw"))


def _combine(swept: DataFrame, pairs: DataFrame, stmt: Statement, by: Sequence[str]) -> DataFrame:
    joined = pairs.join(swept, list(by), "left") if by else pairs.crossJoin(swept)
    base = F.col("pairs") if stmt.hi is None else F.lit(0).cast(BIG)
    hits = F.lit(0).cast(BIG) if stmt.empty else F.greatest(base + F.coalesce("total", F.lit(0)), F.lit(0).cast(BIG))
    return support_row(joined.withColumn("hits", hits), by)


def support_cumulative(points: DataFrame, stmt: Statement, by: Sequence[str] = (), strategy: str = "histogram") -> DataFrame:
    """Cumulative-count exact support: for each begin the ends below its two query values.

    strategy 'histogram' compresses equal targets before the sweep, 'sweep' goes
    without (targets that hardly repeat), 'broadcast' sends the sorted ends to
    every task if there are at most BROADCAST_VALUES distinct ones (else
    'histogram'), 'scan_filter' counts ends per begin value by a range join (ablation).
    """
    points = with_weight(points)
    by = list(by)
    if strategy == "broadcast":
        return _broadcast(points, stmt, by)
    if strategy == "scan_filter":
        return _scan_filter(points, stmt, by)
    rows = value_histogram(points, by) if strategy == "histogram" else points.where("y is not null")
    data = rows.where("side = 'e'").select(*by, F.col("y").alias("v"), F.col("w").alias("dw"))
    begins = rows.where("side = 'b'").select(*by, F.col("y").alias("_y"), F.col("w").alias("_w"))
    return _combine(sweep(data, _end_queries(begins, stmt, by), by), totals(points, by), stmt, by)


def _scan_filter(points: DataFrame, stmt: Statement, by: Sequence[str]) -> DataFrame:
    from . import ranges

    h = value_histogram(points, by)
    if not by and dict(h.dtypes)["y"] in ranges.WHOLE:
        return support_row(ranges.block_counts(h, stmt))
    b = h.where("side = 'b'").select(*[F.col(k).alias(f"b_{k}") for k in by], F.col("y").alias("yb"), F.col("w").alias("wb"))
    e = h.where("side = 'e'").select(*by, F.col("y").alias("ye"), F.col("w").alias("we"))
    on = [F.col(f"b_{k}") == F.col(k) for k in by] + [stmt.holds(F.col("ye") - F.col("yb"))]
    hits = b.join(e, on).groupBy(*by).agg(F.sum(F.col("wb").cast(BIG) * F.col("we")).alias("total"))
    one = totals(points, by)
    joined = one.join(hits, list(by), "left") if by else one.crossJoin(hits)
    return support_row(joined.withColumn("hits", F.coalesce("total", F.lit(0))), by)


def _broadcast(points: DataFrame, stmt: Statement, by: Sequence[str]) -> DataFrame:
    """Sorted end values and running weights as a broadcast; binary search in Arrow batches."""
    h = value_histogram(points, by)
    ends = h.where("side = 'e'")
    if ends.limit(BROADCAST_VALUES + 1).count() > BROADCAST_VALUES or by:
        return support_cumulative(points, stmt, by, "histogram")
    table = ends.select("y", "w").orderBy("y").toArrow()
    values = table["y"].to_numpy()
    running = np.concatenate([[0], np.cumsum(table["w"].to_numpy())])
    shared = points.sparkSession.sparkContext.broadcast((values, running))
    lo, hi, low_side, high_side = stmt.lo, stmt.hi, "left" if stmt.lower_closed else "right", "right" if stmt.upper_closed else "left"

    def count(batches):
        import pyarrow as pa

        v, f = shared.value
        for batch in batches:
            y = batch["_y"].to_numpy()
            top = f[-1] if hi is None else f[np.searchsorted(v, y + hi, side=high_side)]
            low = 0 if lo is None else f[np.searchsorted(v, y + lo, side=low_side)]
            yield pa.record_batch([batch["_w"], pa.array(np.broadcast_to(np.maximum(top - low, 0), len(y)).astype(np.int64))], names=["_w", "n"])

    begins = h.where("side = 'b'").select(F.col("y").alias("_y"), F.col("w").alias("_w"))
    hits = begins.mapInArrow(count, "_w long, n long").agg(F.sum(F.col("_w").cast(BIG) * F.col("n")).alias("total"))
    return support_row(totals(points, by).crossJoin(hits).withColumn("hits", F.lit(0) if stmt.empty else F.coalesce("total", F.lit(0))), by)


def begin_weights(points: DataFrame, stmt: Statement, by: Sequence[str] = (), point_id: str = "id") -> DataFrame:
    """(by, point_id, y, supporting, valid): how many ends support each begin."""
    points = with_weight(points)
    by = list(by)
    data = value_histogram(points.where("side = 'e'"), by).select(*by, F.col("y").alias("v"), F.col("w").alias("dw"))
    begins = points.where("side = 'b' and y is not null")
    asks = _end_queries(begins.select(*by, point_id, F.col("y").alias("_y"), F.lit(1).cast("long").alias("_w")), stmt, by)
    got = query_cumulative(data, asks, by).groupBy(*by, point_id).agg(F.sum(F.col("sign") * F.col("f")).alias("_n"))
    all_ends = totals(points, by).select(*by, F.col("we").cast("long").alias("valid"))
    out = begins.select(*by, point_id, "y").join(got, [*by, point_id], "left")
    out = out.join(all_ends, by, "left") if by else out.crossJoin(F.broadcast(all_ends))
    n = (F.col("valid") if stmt.hi is None else F.lit(0)) + F.coalesce("_n", F.lit(0))
    return out.select(*by, point_id, "y", (F.lit(0) if stmt.empty else F.greatest(n, F.lit(0))).cast("long").alias("supporting"), "valid")


def support_batch(points: DataFrame, statements: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """Support of many statements (sid, lo, hi, bounds; null ends are infinite) in one sweep.

    The begins' histogram is combined with the statements (a parameter table),
    the ends are shared by all of them.
    """
    points = with_weight(points)
    by = list(by)
    h = value_histogram(points, by)
    data = h.where("side = 'e'").select(*by, F.col("y").alias("v"), F.col("w").alias("dw"))
    begins = h.where("side = 'b'").select(*by, F.col("y").alias("_y"), F.col("w").alias("_w"))
    s = F.broadcast(statements.select("sid", "lo", "hi", "bounds"))
    low = F.struct(F.col("lo").alias("c"), F.when(F.col("bounds").isin("closed", "closed_open"), 0).otherwise(2).alias("ord"), F.lit(-1).alias("sign"))
    high = F.struct(F.col("hi").alias("c"), F.when(F.col("bounds").isin("closed", "open_closed"), 2).otherwise(0).alias("ord"), F.lit(1).alias("sign"))
    asks = begins.crossJoin(s).select(*by, "sid", "_y", "_w", F.explode(F.array(low, high)).alias("q")).where("q.c is not null")
    asks = asks.select(*by, "sid", (F.col("_y") + F.col("q.c")).alias("v"), F.col("q.ord").alias("ord"), F.col("q.sign").alias("sign"), F.col("_w").alias("qw"))
    got = query_cumulative(data, asks, by).groupBy(*by, "sid").agg(F.sum(F.col("sign").cast(BIG) * F.col("qw") * F.col("f")).alias("total"))
    base = totals(points, by).crossJoin(s).join(got, [*by, "sid"], "left")
    void = (F.col("lo") == F.col("hi")) & (F.col("bounds") != "closed")
    hits = F.when(F.coalesce(void, F.lit(False)), F.lit(0).cast(BIG)).otherwise(F.when(F.col("hi").isNull(), F.col("pairs")).otherwise(F.lit(0).cast(BIG)) + F.coalesce("total", F.lit(0)))
    return support_row(base.withColumn("hits", hits), [*by, "sid"])


def support_report(by_key: DataFrame, key: str) -> DataFrame:
    """Supports by key and, from the summed counts, overall (null key)."""
    r = by_key.rollup(key).agg(F.sum("hits").alias("hits"), F.sum("pairs").alias("pairs"))
    return support_row(r, [key])


def gaussian_weight(column: Column, center: float, sigma: float) -> Column:
    """Importance that decays with the distance from the original point."""
    z = (column - F.lit(float(center))) / F.lit(float(sigma))
    return F.exp(F.lit(-0.5) * z * z)


def support_weighted_real(points: DataFrame, stmt: Statement, by: Sequence[str] = (), scale: int = 1_000_000) -> DataFrame:
    """Support with real weights, held as integers of 1/scale so that sums don't depend on their order.

    hits and pairs are in units of scale^2.
    """
    return support_cumulative(points.withColumn("w", F.round(F.col("w") * scale).cast("long")), stmt, by)
