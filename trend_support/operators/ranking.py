"""Cumulative counts without a sequential list: value histograms, bucketed
merged sweeps, and global ranks. No window here runs over all rows in one task.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Buckets of a sweep. Their totals (BUCKETS rows a key) are the only rows that meet in one task.
BUCKETS = 256
BIG = "decimal(38,0)"


def value_histogram(points: DataFrame, by: Sequence[str], weight: str = "w") -> DataFrame:
    """Total weight of each (by, side, y): combined before the shuffle, so it moves distinct values only."""
    return points.where("y is not null").groupBy(*by, "side", "y").agg(F.sum(weight).alias("w"))


def cuts(df: DataFrame, value: str, buckets: int | None = None) -> list:
    """Quantiles of a column, at most `buckets` - 1 numbers, for use as literals."""
    n = buckets or min(BUCKETS, max(8, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))))
    q = [i / n for i in range(1, n)]
    got = df.agg(F.percentile_approx(value, q, 2000).alias("q")).first()["q"]
    return sorted(set(got or []))


def bucket_of(value: Column, edges: list) -> Column:
    """Number of edges at or below the value, as a balanced tree of comparisons; equal values share a bucket."""

    def tree(lo: int, hi: int) -> Column:
        if lo == hi:
            return F.lit(lo)
        mid = (lo + hi) // 2
        return F.when(value < F.lit(edges[mid]), tree(lo, mid)).otherwise(tree(mid + 1, hi))

    return tree(0, len(edges))


def sweep(data: DataFrame, queries: DataFrame, by: Sequence[str], edges: list | None = None) -> DataFrame:
    """Per key the sum over queries of sign * qw * F(v).

    data: by, v, dw. queries: by, v, ord (0: F counts values below v, 2: also
    those equal to v), sign, qw. Data rows sort between the two kinds of query at
    equal v, so one running sum gives both cumulative functions. Shuffles: rows once by
    (key, bucket), then one row a bucket.
    """
    by = list(by)
    local = prefix_rows(data, queries, by, edges)
    parts = local.groupBy(*by, "bucket").agg(
        F.sum(F.col("sign").cast(BIG) * F.col("qw") * F.col("below")).alias("s1"), F.sum(F.col("sign").cast(BIG) * F.col("qw")).alias("s2"), F.sum(F.col("dw").cast(BIG)).alias("d")
    )
    before = Window.partitionBy(*by or [F.lit(0)]).orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offset = F.coalesce(F.sum("d").over(before), F.lit(0).cast(BIG))
    return parts.withColumn("h", F.coalesce("s1", F.lit(0)) + F.coalesce(offset * F.col("s2"), F.lit(0))).groupBy(*by).agg(F.sum("h").cast(BIG).alias("total"))


def prefix_rows(data: DataFrame, queries: DataFrame, by: Sequence[str], edges: list | None = None) -> DataFrame:
    """Data and query rows with `bucket` and `below`, the data weight before the row inside its bucket."""
    by = list(by)
    edges = cuts(data, "v") if edges is None else edges
    null = lambda t: F.lit(None).cast(t)
    extra = [c for c in queries.columns if c not in [*by, "v", "ord", "sign", "qw"]]
    rows = data.select(*by, "v", F.lit(1).alias("ord"), F.col("dw").cast("long").alias("dw"), null("int").alias("sign"), null("long").alias("qw"), *[null(dict(queries.dtypes)[c]).alias(c) for c in extra])
    asks = queries.select(*by, "v", "ord", F.lit(0).cast("long").alias("dw"), F.col("sign").cast("int").alias("sign"), F.col("qw").cast("long").alias("qw"), *extra)
    both = rows.unionByName(asks).withColumn("bucket", bucket_of(F.col("v"), edges))
    w = Window.partitionBy(*by, "bucket").orderBy("v", "ord").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("below", F.sum("dw").over(w))


def query_cumulative(data: DataFrame, queries: DataFrame, by: Sequence[str], edges: list | None = None) -> DataFrame:
    """Each query row with F(v) in `f`: bucket totals are joined back (BUCKETS rows a key)."""
    by = list(by)
    local = prefix_rows(data, queries, by, edges)
    totals = local.groupBy(*by, "bucket").agg(F.sum("dw").alias("d"))
    before = Window.partitionBy(*by or [F.lit(0)]).orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = totals.select(*by, "bucket", F.coalesce(F.sum("d").over(before), F.lit(0)).alias("offset"))
    return local.where("sign is not null").join(offsets, [*by, "bucket"]).withColumn("f", F.col("below") + F.col("offset"))


def global_rank(df: DataFrame, by: Sequence[str], order: str, tie: str, rank: str = "rank", edges: list | None = None) -> DataFrame:
    """df with 0-based ranks within `by` by (order, tie): row numbers inside buckets plus bucket offsets."""
    by = list(by)
    edges = cuts(df, order) if edges is None else edges
    b = df.withColumn("_bucket", bucket_of(F.col(order), edges))
    inner = Window.partitionBy(*by, "_bucket").orderBy(order, tie)
    counts = b.groupBy(*by, "_bucket").agg(F.count("*").alias("_n"))
    before = Window.partitionBy(*by or [F.lit(0)]).orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select(*by, "_bucket", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    return b.withColumn("_row", F.row_number().over(inner)).join(offsets, [*by, "_bucket"]).withColumn(rank, F.col("_before") + F.col("_row") - 1).drop("_bucket", "_row", "_before")


def asof(left: DataFrame, right: DataFrame, by: Sequence[str], on: str, value: str, direction: str = "back", out: str = "found") -> DataFrame:
    """left with the last (back) or next (forward) right value at or before / after `on`, by a bucketed merged sweep.

    Bucket borders carry one value a bucket from the neighbours.
    """
    by = list(by)
    edges = cuts(right, on)
    sign = 1 if direction == "back" else -1
    ord_data = 0 if direction == "back" else 2
    lcols = [c for c in left.columns if c not in [*by, on]]
    rows = right.select(*by, F.col(on).alias("_at"), F.lit(ord_data).alias("_ord"), F.col(value).alias("_value"), *[F.lit(None).cast(dict(left.dtypes)[c]).alias(c) for c in lcols], F.lit(False).alias("_ask"))
    asks = left.select(*by, F.col(on).alias("_at"), F.lit(1).alias("_ord"), F.lit(None).cast(dict(right.dtypes)[value]).alias("_value"), *lcols, F.lit(True).alias("_ask"))
    both = rows.unionByName(asks).withColumn("_bucket", bucket_of(F.col("_at"), edges))
    order = [F.col("_at"), F.col("_ord"), F.col("_value")]
    key = [c.asc() if sign == 1 else c.desc() for c in order]
    if sign == -1:
        key[1] = F.col("_ord").desc()
        key[2] = F.col("_value").desc()
    inner = Window.partitionBy(*by, "_bucket").orderBy(*key).rowsBetween(Window.unboundedPreceding, 0)
    edge = rows.withColumn("_bucket", bucket_of(F.col("_at"), edges)).groupBy(*by, "_bucket").agg((F.max if sign == 1 else F.min)(F.struct("_at", "_value")).alias("_edge"))
    every = both.groupBy(*by, "_bucket").agg(F.lit(1).alias("_one")).join(edge, [*by, "_bucket"], "left")
    carry = Window.partitionBy(*by or [F.lit(0)]).orderBy(F.col("_bucket") * sign).rowsBetween(Window.unboundedPreceding, -1)
    carried = every.select(*by, "_bucket", F.last("_edge._value", ignorenulls=True).over(carry).alias("_carry"))
    found = both.withColumn("_in", F.last("_value", ignorenulls=True).over(inner)).where("_ask").join(carried, [*by, "_bucket"], "left")
    return found.select(*by, F.col("_at").alias(on), *lcols, F.coalesce("_in", "_carry").alias(out))
