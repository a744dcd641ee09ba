"""Variance of the sampled supports: theory, its inputs, and an empirical study."""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import Statement
from .exact import begin_weights, support_cumulative
from .sampling import pair_draws, point_draws


def mirrored(points: DataFrame) -> DataFrame:
    """Begins and ends swapped, targets negated: y(end) - y(begin) stays the same."""
    return points.withColumn("side", F.when(F.col("side") == "b", "e").otherwise("b")).withColumn("y", -F.col("y"))


def gamma(points: DataFrame, stmt: Statement, shared: str = "b") -> DataFrame:
    """One row: probability that two pairs which share one begin (or end) both support."""
    p = points if shared == "b" else mirrored(points)
    w = begin_weights(p, stmt)
    return w.agg(F.avg(F.pow(F.col("supporting") / F.col("valid"), F.lit(2.0))).alias("gamma"))


def pair_sample_variance(omega: Column, n: int) -> Column:
    return omega * (1 - omega) / n


def point_sample_variance(omega: Column, gamma_b: Column, gamma_e: Column, n: int, formula: str = "two_sided") -> Column:
    """Variance of crossed draws. 'two_sided' counts ordered pairs that share a begin and that share an end;
    'single' is the published form, which counts one kind only."""
    common = omega * (1 - omega)
    if formula == "single":
        return (common + (n - 1) * (gamma_b - omega * omega)) / (n * n)
    return (common + (n - 1) * (gamma_b - omega * omega) + (n - 1) * (gamma_e - omega * omega)) / (n * n)


def theory(points: DataFrame, stmt: Statement, n: int) -> DataFrame:
    """One row: omega, gamma_b, gamma_e, phi and the variances of both samplers."""
    w = support_cumulative(points, stmt).select(F.col("support").alias("omega"))
    g = w.crossJoin(gamma(points, stmt, "b").toDF("gamma_b")).crossJoin(gamma(points, stmt, "e").toDF("gamma_e"))
    o, b, e = F.col("omega"), F.col("gamma_b"), F.col("gamma_e")
    return g.select(
        "omega", "gamma_b", "gamma_e", phi(o, b).alias("phi"), pair_sample_variance(o, n).alias("var_pair"),
        point_sample_variance(o, b, e, n).alias("var_point"), point_sample_variance(o, b, e, n, "single").alias("var_point_single"), pair_sample_variance(o, round(n * math.log2(n))).alias("var_pair_nlogn"),
    )


def phi(omega: Column, gamma_b: Column) -> Column:
    return F.try_divide(omega * (1 - omega), gamma_b - omega * omega)


def prefer_point_sampling(n: int, phi_value: float, formula: str = "two_sided") -> bool:
    """Whether crossed draws of n points beat n log2 n pair draws at equal compute.

    Crossed: about ω(1-ω)(1 + c (n-1)/φ)/n^2 with c = 2 (or 1 for the published form); pairs: ω(1-ω)/(n log2 n).
    """
    c = 1 if formula == "single" else 2
    return (1 + c * (n - 1) / phi_value) / (n * n) < 1 / (n * math.log2(n))


def variance_study(points: DataFrame, stmt: Statement, ns: Sequence[int], batches: int = 30, runs: int = 30, seed: int = 42) -> DataFrame:
    """(method, n, variance): mean over batches of the variance of the runs' estimates, all runs in one plan.

    Methods: 'pair' with n draws, 'pair_nlogn' with round(n log2 n), 'point' with n begins crossed with n ends.
    """
    out = None
    total = batches * runs
    for n in ns:
        each = []
        for method, m in (("pair", n), ("pair_nlogn", round(n * math.log2(n)))):
            got = pair_draws(points, m, seed, total)
            each.append(got.groupBy("r").agg(F.avg(stmt.holds(F.col("ye") - F.col("yb")).cast("double")).alias("support")).select(F.lit(method).alias("method"), "r", "support"))
        crossed = support_cumulative(point_draws(points, n, seed, total).select("r", "side", "y"), stmt, ["r"])
        each.append(crossed.select(F.lit("point").alias("method"), "r", "support"))
        rows = each[0].unionAll(each[1]).unionAll(each[2]).withColumn("batch", F.floor(F.col("r") / runs))
        var = rows.groupBy("method", "batch").agg(F.var_samp("support").alias("v")).groupBy("method").agg(F.avg("v").alias("variance"))
        one = var.select("method", F.lit(n).alias("n"), "variance")
        out = one if out is None else out.unionAll(one)
    return out
