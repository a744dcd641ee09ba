"""The distribution of valid pair differences, compressed to (diff, cnt)."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .exact import with_weight
from .ranking import value_histogram


def pair_differences(points: DataFrame, by: Sequence[str] = (), compress: bool = True, condition: Column | None = None) -> DataFrame:
    """(by, diff, cnt) of y(end) - y(begin) over valid pairs.

    compress first counts equal targets a side, so V_b * V_e rows are joined
    instead of n_b * n_e. This is quadratic by nature; for more data use the
    refinement in best.refine_tightest, which never makes this list.
    """
    points = with_weight(points).where("y is not null")
    by = list(by)
    rows = value_histogram(points, by) if compress and condition is None else points
    cols = [c for c in rows.columns if c not in ("side",)]
    b = rows.where("side = 'b'").select(*[F.col(c).alias(f"b_{c}") for c in cols])
    e = rows.where("side = 'e'").select(*[F.col(c).alias(f"e_{c}") for c in cols])
    on = [F.col(f"b_{k}") == F.col(f"e_{k}") for k in by] + ([condition] if condition is not None else [])
    if not on:  # histograms are small, so their stages shrink to a task or two, which would then make all pairs
        b = b.repartition(int(b.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    pairs = b.join(e, on) if on else b.crossJoin(e)
    out = pairs.select(*[F.col(f"b_{k}").alias(k) for k in by], (F.col("e_y") - F.col("b_y")).alias("diff"), (F.col("b_w") * F.col("e_w")).alias("cnt"))
    return out.groupBy(*by, "diff").agg(F.sum("cnt").alias("cnt")) if compress else out


def difference_list(points: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """The rows of pair_differences; where each key's targets fit one task, made slice by slice of the differences, so that no pair is shuffled."""
    from . import ranges

    rows = ranges.targets(points, by)
    if dict(points.dtypes)["y"] in ranges.WHOLE and ranges.fits_one_task(rows, by):
        return ranges.difference_list(rows, by)
    return pair_differences(points, by)
