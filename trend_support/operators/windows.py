"""Window targets: aggregates of a series over a forward window of given length.

For a long series the time axis is cut into chunks; a chunk also receives the rows of
the window length after it (a halo), so no window function sees more than one chunk.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

AGGREGATES = {"sum": F.sum, "mean": F.avg, "avg": F.avg, "count": F.count, "min": F.min, "max": F.max}


def window_target(series: DataFrame, order: str, value: str, length: int | None = None, agg: str = "sum", lengths: Sequence[int] | None = None, complete_only: bool = True, chunk: int | None = None) -> DataFrame:
    """(order, length, y): the aggregate over [t, t + length - 1] for every t of the series.

    order is an integer position (a day number, a year). agg may also be 'median'
    (a holistic aggregate, over the chunk's rows). lengths gives several windows, the
    length then being one more trend attribute; sums of many lengths come from differences of
    running sums. complete_only drops windows that run past the last position.
    """
    if lengths is not None:
        return _many(series, order, value, list(lengths), complete_only, chunk)
    chunk = chunk or max(1024, 8 * length)
    home = F.floor(F.col(order) / chunk)
    copies = F.array_distinct(F.array(home, F.floor((F.col(order) - (length - 1)) / chunk)))
    spread = series.select(order, value).withColumn("_chunk", F.explode(F.sequence(F.array_min(copies), F.array_max(copies))))
    w = Window.partitionBy("_chunk").orderBy(order).rangeBetween(0, length - 1)
    y = F.percentile(value, F.lit(0.5)).over(w) if agg == "median" else AGGREGATES[agg](value).over(w)
    out = spread.withColumn("y", y).where(F.col("_chunk") == home)
    if complete_only:
        last = series.agg(F.max(order).alias("_last"))
        out = out.crossJoin(F.broadcast(last)).where(F.col(order) + length - 1 <= F.col("_last"))
    return out.select(order, F.lit(length).alias("length"), "y")


def _many(series, order, value, lengths, complete_only, chunk):
    parts = [window_target(series, order, value, n, "sum", None, complete_only, chunk or max(1024, 8 * max(lengths))) for n in lengths]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionAll(p)
    return out


def split_halves(df: DataFrame, order: str, tie: str) -> DataFrame:
    """df with side 'b' for the first half of the rows by (order, tie) and 'e' for the rest; bucketed ranks, no global window."""
    from .ranking import global_rank

    ranked = global_rank(df, [], order, tie, "_rank")
    n = df.agg(F.count("*").alias("_n"))
    return ranked.crossJoin(F.broadcast(n)).withColumn("side", F.when(F.col("_rank") * 2 < F.col("_n"), "b").otherwise("e")).drop("_rank", "_n")
