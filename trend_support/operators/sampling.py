"""Randomised support: independent pair draws and crossed point draws.

Draws use a portable uniform number (MD5 of seed, replicate and draw number), so an
estimate doesn't depend on partitioning and SQL engines can repeat it. Only the N drawn
rows travel: up to BROADCAST_DRAWS of them are broadcast and joined to ranks; more are joined
without a hint.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Sequence
from statistics import NormalDist

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import Lag, Statement
from .constrained import window_ranks
from .exact import support_cumulative
from .ranking import bucket_of, cuts, global_rank


#: Draws (a few longs each) that may be broadcast; their number is known before anything runs.
BROADCAST_DRAWS = 1_000_000


def portable_uniform(*parts: Column | str | int) -> Column:
    """First 13 hex digits of the MD5 of the parts joined by ':', over 2^52."""
    cols = [p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts]
    return F.conv(F.substring(F.md5(F.concat_ws(":", *cols)), 1, 13), 16, 10).cast("double") / F.lit(float(1 << 52))


def z_value(alpha: float) -> float:
    return NormalDist().inv_cdf(1 - alpha / 2)


def normal_error(m: Column, n: Column | int, alpha: float = 0.05) -> Column:
    """Half width of the interval that covers the support with probability 1 - alpha."""
    n = n if isinstance(n, Column) else F.lit(n)
    return F.lit(z_value(alpha)) * F.sqrt(m * (F.lit(1.0) - m) / n)


def budget_for(err: float, alpha: float = 0.05, p: float = 0.5) -> int:
    """Draws that give a half width of err."""
    return math.ceil((z_value(alpha) / err) ** 2 * p * (1 - p))


def _ranked(points: DataFrame, side: str) -> DataFrame:
    return global_rank(points.where(F.col("side") == side), [], "t", "id")


def draws(df: DataFrame, n: int, replicates: int = 1) -> DataFrame:
    """(r, i): draw numbers of each replicate."""
    return df.sparkSession.range(n * replicates).select((F.col("id") / n).cast("int").alias("r"), (F.col("id") % n).alias("i"))


def _few(d: DataFrame, rows: int) -> DataFrame:
    """A broadcast hint for at most BROADCAST_DRAWS rows."""
    return F.broadcast(d) if rows <= BROADCAST_DRAWS else d


def _fetch(d: DataFrame, rows: int, ranked: DataFrame, rank: str, out: str, value: str = "y") -> DataFrame:
    """The drawn rows of the ranked points; few draws travel instead of the points."""
    return ranked.select(F.col("rank").alias(rank), F.col(value).alias(out)).join(_few(d, rows), rank)


def pair_draws(points: DataFrame, n: int, seed: int = 42, replicates: int = 1, value: str = "y") -> DataFrame:
    """(r, i, yb, ye): independent uniform pairs, with replacement."""
    b, e = _ranked(points, "b"), _ranked(points, "e")
    size = points.groupBy().agg(F.expr("count_if(side = 'b')").alias("nb"), F.expr("count_if(side = 'e')").alias("ne"))
    d = draws(points, n, replicates).crossJoin(F.broadcast(size))
    d = d.withColumn("rb", F.floor(portable_uniform(seed, F.col("r"), F.col("i"), "b") * F.col("nb"))).withColumn("re", F.floor(portable_uniform(seed, F.col("r"), F.col("i"), "e") * F.col("ne"))).drop("nb", "ne")
    m = n * replicates
    return _fetch(_fetch(d, m, b, "rb", "yb", value), m, e, "re", "ye", value).select("r", "i", "yb", "ye")


def support_pair_sample(points: DataFrame, stmt: Statement, n: int, alpha: float = 0.05, seed: int = 42, lag: Lag | None = None, by: Sequence[str] = (), design: str = "pair_uniform", target: Callable[[Column], Column] | None = None, value: str = "y") -> DataFrame:
    """One row (support, err, n, oracle_calls). With a lag only valid pairs are drawn: uniformly over pairs, or (design 'two_stage')
    a begin first and then an end of its window. target is applied to the drawn points' value only."""
    if lag is None:
        got = pair_draws(points, n, seed, value=value)
    else:
        got = lag_draws(points, lag, n, seed, by, design)
    if target is not None:
        got = got.select("r", "i", target(F.col("yb")).alias("yb"), target(F.col("ye")).alias("ye"))
    hit = F.avg(stmt.holds(F.col("ye") - F.col("yb")).cast("double"))
    return got.agg(hit.alias("support"), F.count("*").alias("n")).select("support", normal_error(F.col("support"), F.col("n"), alpha).alias("err"), "n", (F.col("n") * 2).alias("oracle_calls"))


def running_total(df: DataFrame, order: str, tie: str, size: str, out: str) -> DataFrame:
    """Adds the sum of `size` over all rows before, by buckets."""
    from pyspark.sql import Window

    edges = cuts(df, order)
    b = df.withColumn("_b", bucket_of(F.col(order), edges))
    inner = Window.partitionBy("_b").orderBy(order, tie).rowsBetween(Window.unboundedPreceding, -1)
    sums = b.groupBy("_b").agg(F.sum(size).alias("_s"))
    before = Window.partitionBy(F.lit(0)).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select("_b", F.coalesce(F.sum("_s").over(before), F.lit(0)).alias("_o"))
    return b.withColumn("_p", F.coalesce(F.sum(size).over(inner), F.lit(0))).join(F.broadcast(offsets), "_b").withColumn(out, F.col("_p") + F.col("_o")).drop("_b", "_p", "_o")


def lag_draws(points: DataFrame, lag: Lag, n: int, seed: int = 42, by: Sequence[str] = (), design: str = "pair_uniform") -> DataFrame:
    """(r, i, yb, ye) among valid pairs. pair_uniform inverts the running sum of window sizes; two_stage is uniform over begins with a window."""
    begins, ends = window_ranks(points, lag, by)
    begins = begins.withColumn("size", F.greatest(F.col("r") - F.col("l"), F.lit(0))).where("size > 0").withColumnRenamed("r", "r_end")
    unit = F.col("size") if design == "pair_uniform" else F.lit(1)
    placed = running_total(begins.withColumn("unit", unit.cast("long")), "t", "id", "unit", "before")
    total = placed.agg(F.sum("unit").alias("total"))
    d = draws(points, n).crossJoin(F.broadcast(total)).withColumn("k", F.floor(portable_uniform(seed, F.col("r"), F.col("i"), "b") * F.col("total")))
    bins = F.greatest(F.ceil(F.col("total") / 4096), F.lit(1))
    spans = placed.crossJoin(F.broadcast(total)).withColumn("bin", F.explode(F.sequence(F.floor(F.col("before") / bins), F.floor((F.col("before") + F.col("unit") - 1) / bins)))).drop("total")
    at = _few(d.withColumn("bin", F.floor(F.col("k") / bins)).drop("total"), n)
    hit = spans.join(at, "bin").where((F.col("k") >= F.col("before")) & (F.col("k") < F.col("before") + F.col("unit")))
    offset = F.col("k") - F.col("before") if design == "pair_uniform" else F.floor(portable_uniform(seed, F.col("r"), F.col("i"), "e") * F.col("size"))
    chosen = hit.select(*by, "r", "i", F.col("y").alias("yb"), (F.col("l") + offset).alias("rank"))
    return ends.select(*by, "rank", F.col("y").alias("ye")).join(_few(chosen, n), [*by, "rank"]).select("r", "i", "yb", "ye")


def point_draws(points: DataFrame, n: int, seed: int = 42, replicates: int = 1, value: str = "y") -> DataFrame:
    """(r, side, i, y): n begins and n ends of each replicate, uniform with replacement."""
    out = None
    for side in ("b", "e"):
        size = points.where(F.col("side") == side).agg(F.count("*").alias("_m"))
        d = draws(points, n, replicates).crossJoin(F.broadcast(size)).withColumn("at", F.floor(portable_uniform(seed, F.col("r"), F.col("i"), side) * F.col("_m"))).drop("_m")
        got = _fetch(d, n * replicates, _ranked(points, side), "at", "y", value).select("r", F.lit(side).alias("side"), "i", "y")
        out = got if out is None else out.unionAll(got)
    return out


def support_point_sample(points: DataFrame, stmt: Statement, n: int, seed: int = 42, target: Callable[[Column], Column] | None = None, value: str = "y") -> DataFrame:
    """One row (hits, pairs, support): all n^2 combinations of two point samples, counted by the cumulative method; 2n target calls."""
    got = point_draws(points, n, seed, value=value)
    if target is not None:
        got = got.withColumn("y", target(F.col("y")))
    return support_cumulative(got.select("side", "y"), stmt)


def support_poisson_pairs(points: DataFrame, stmt: Statement, n: int, alpha: float = 0.05, seed: int = 42) -> DataFrame:
    """Pair draws without a rank index: one scan, Poisson sampling with replacement on each side, trimmed to n at random.

    Given their number, Poisson draws are independent and uniform; sampling without replacement would not be.
    Only the drawn rows (about 1.2 n a side) meet in one task.
    """
    from pyspark.sql import Window

    sizes = {r["side"]: r["count"] for r in points.groupBy("side").count().collect()}
    if not sizes.get("b") or not sizes.get("e"):
        return points.sparkSession.range(1).select(F.lit(None).cast("double").alias("support"), F.lit(None).cast("double").alias("err"), F.lit(0).cast("long").alias("n"), F.lit(0).cast("long").alias("oracle_calls"))
    parts = {}
    for i, side in enumerate("be"):
        fraction = 1.2 * n / sizes[side] + 10 / sizes[side]
        drawn = points.where(F.col("side") == side).select("y").sample(True, fraction, seed + i)
        order = Window.partitionBy(F.lit(0)).orderBy(F.rand(seed + 10 + i))
        parts[side] = drawn.withColumn("k", F.row_number().over(order)).where(F.col("k") <= n).select("k", F.col("y").alias(f"y{side}"))
    pairs = parts["b"].join(parts["e"], "k")
    got = pairs.agg(F.avg(stmt.holds(F.col("ye") - F.col("yb")).cast("double")).alias("support"), F.count("*").alias("n"))
    return got.select("support", normal_error(F.col("support"), F.col("n"), alpha).alias("err"), "n", (F.col("n") * 2).alias("oracle_calls"))
