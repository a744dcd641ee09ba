"""Ranges, lists and counts of pairs made from a key's points, without rows of pairs."""

import re

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from trend_support import registry
from trend_support.model import Lag, Statement
from trend_support.operators import best, constrained, diffs, exact, ranges


def points(spark, n=160, spread=900, heavy=True, seed=1):
    rng = np.random.default_rng(seed)
    rows = [(f"k{i % 3}", "be"[int(s)], i, i, int(y), int(w) if heavy else 1) for i, (s, y, w) in enumerate(zip(rng.integers(0, 2, n), rng.integers(-spread, spread, n), rng.integers(1, 4, n), strict=True))]
    return spark.createDataFrame([*rows, ("lone", "b", n, n, 5, 1), ("k0", "e", n + 1, n + 1, None, 1)], "k string, side string, t long, id long, y long, w long")


def refuse(*a, **k):
    raise AssertionError("rows of pairs")


def same(a, b):
    return sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect()))


def against_sql(spark, name, sf="/root/testdata/sf0.001"):
    con = duckdb.connect()
    for t in ("orders", "customer", "nation", "events"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    sql = registry.ORACLE_SQL[name]
    got = registry.QUERIES[name](spark, sf)
    columns = [c.lower() for c in got.columns]
    want = con.execute(f"SELECT {', '.join(columns)} FROM ({sql})").fetchall()
    key = lambda r: tuple(str(round(float(v), 9)) if not isinstance(v, str) and v is not None else str(v) for v in r)
    assert sorted(map(key, map(tuple, got.collect()))) == sorted(map(key, want))


@pytest.mark.parametrize("chunk", [7, 2_000_000])
def test_best_of_points_equals_the_list(spark, monkeypatch, chunk):
    monkeypatch.setattr(ranges, "CHUNK", chunk)
    rng = np.random.default_rng(0)
    for spread in (3, 40, 1000):
        b, e = (np.unique(rng.integers(-spread, spread, 30)) for _ in "be")
        wb, we = (rng.integers(1, 4, len(x)) for x in (b, e))
        v = np.sort(np.concatenate([np.repeat(y - x, p * q) for x, p in zip(b, wb, strict=True) for y, q in zip(e, we, strict=True)]))
        for reach in (0, 1, spread // 2, 5 * spread):
            hits, neg = max((int(((v >= x) & (v <= x + reach)).sum()), -int(x)) for x in v)
            assert ranges.Differences(b, wb, e, we).best(reach) == (-neg, int(v[v <= reach - neg].max()), hits)
    p = points(spark)
    want = best.best_range(diffs.pair_differences(p, ["k"]), 300, ["k"])
    assert same(best.best_of_points(p, [300], ["k"]), want)
    monkeypatch.setattr(ranges, "KEY_ROWS", 5)
    assert same(best.best_of_points(p, [300], ["k"]), want)


def test_best_vs_width_makes_no_list(spark, monkeypatch):
    monkeypatch.setattr(diffs, "pair_differences", refuse)
    monkeypatch.setattr(best, "pair_differences", refuse)
    against_sql(spark, "best_vs_width")


def test_all_pairs_by_blocks(spark, monkeypatch):
    monkeypatch.setattr(ranges, "BLOCK", 20)
    p = points(spark).drop("k")
    for stmt in (Statement(0, None), Statement(None, 0), Statement(-200, 300, "closed"), Statement(-200, 300), Statement(None, None), Statement(3, 3)):
        want = exact.support_cumulative(p, stmt)
        assert same(exact.support_all_pairs(p, stmt), want)
    monkeypatch.setattr("pyspark.sql.classic.dataframe.DataFrame.crossJoin", lambda a, b, f=type(p).crossJoin: f(a, b) if "b_points" in a.columns else refuse())
    against_sql(spark, "join_nested_loop")


def test_list_of_differences_by_slices(spark, monkeypatch):
    p = points(spark)
    want = diffs.pair_differences(p, ["k"])
    assert same(diffs.difference_list(p, ["k"]), want)
    assert same(ranges.in_slices(ranges.targets(p, ["k"]), ["k"], lambda d, low, high: d.inside(low, high), "diff long, cnt long", ["diff", "cnt"], most=50), want)
    monkeypatch.setattr(diffs, "pair_differences", refuse)
    against_sql(spark, "pair_diffs")


def test_best_range_by_nation_makes_no_list(spark, monkeypatch):
    monkeypatch.setattr(diffs, "pair_differences", refuse)
    monkeypatch.setattr(best, "pair_differences", refuse)
    against_sql(spark, "best_range_by_nation")


def test_mean_of_ratios_counts_in_windows(spark, monkeypatch):
    p, lag = points(spark), Lag(5, 40)
    pairs = constrained.lag_pairs(p, lag, ["k"]).groupBy("k", "id").agg(F.count_if(F.col("e_y") > F.col("y")).alias("h"), F.count("*").alias("n"))
    want = pairs.groupBy("k").agg(F.count("*").alias("begins"), F.round(F.avg(F.col("h") / F.col("n")), 6).alias("mean_ratio"))
    assert same(constrained.mean_of_ratios(p, Statement(0, None), lag, ["k"]), want)
    monkeypatch.setattr(constrained, "lag_pairs", refuse)
    against_sql(spark, "mean_of_ratios", "/root/testdata/sf0.01")


def test_sup_allpairs_makes_no_rows_of_pairs(spark, monkeypatch):
    monkeypatch.setattr("pyspark.sql.classic.dataframe.DataFrame.crossJoin", lambda a, b, f=type(spark.range(1)).crossJoin: f(a, b) if "b_points" in a.columns else refuse())
    against_sql(spark, "sup_allpairs")


def test_pairs_that_hold_in_any_type(monkeypatch):
    monkeypatch.setattr(ranges, "TILE", 40)
    monkeypatch.setattr(ranges, "TILE_ENDS", 16)
    rng = np.random.default_rng(3)
    far = 2**62
    for spread, shift in ((5, 0), (16_382, -9), (40_000, far), (2**31, 0), (2**40, -far), (1, -(2**63) + 1)):
        b, e = (rng.integers(-spread, spread, n) + shift for n in (37, 53))
        b[:2], (wb, we) = rng.integers(-far, far, 2), (rng.integers(1, 99, len(x)) for x in (b, e))
        for tests in ([], [(np.greater, 0)], [(np.less_equal, 3)], [(np.greater_equal, -spread // 2), (np.less, spread)], [(np.greater, 0.5)]):
            ok = np.ones((len(b), len(e)), bool)
            for test, bound in tests:
                ok &= test(e[None, :], b[:, None] + bound)
            assert ranges.pairs_that_hold(b, e, tests) == ok.sum()
            assert ranges.pairs_that_hold(b, e, tests, (wb, we)) == (ok * wb[:, None] * we[None, :]).sum()


def test_all_pairs_takes_copies_together_and_deals_blocks_out(spark, monkeypatch):
    monkeypatch.setattr(ranges, "BLOCK", 20)
    p = points(spark).drop("k")
    copies = p.crossJoin(spark.range(5).select(F.col("id").alias("copy"))).withColumn("id", F.col("id") * 5 + F.col("copy")).drop("copy")
    held = []
    monkeypatch.setattr(ranges, "block_counts", lambda rows, stmt, f=ranges.block_counts: (held.append(rows.count()), f(rows, stmt))[1])
    for stmt, splits in ((Statement(0, None), 64), (Statement(-200, 300, "closed"), 0), (Statement(3, 3), 0)):
        monkeypatch.setattr(ranges, "SPLITS", splits)
        got = exact.support_all_pairs(copies, stmt)
        assert same(got, exact.support_cumulative(copies, stmt))
        assert held[-1] == p.where("y is not null").select("side", "y").distinct().count()
    parts = re.search(r"hashpartitioning\(b_block#\w+, e_block#\w+, (\d+)\)", got._jdf.queryExecution().executedPlan().toString())
    assert int(parts[1]) > int(spark.conf.get("spark.sql.shuffle.partitions"))


def test_sup_lag_makes_no_pairs_of_large_windows(spark, monkeypatch):
    monkeypatch.setattr(constrained, "lag_pairs", refuse)
    against_sql(spark, "sup_lag", "/root/testdata/sf0.01")


def test_sorted_pairs_of_points_by_slices(spark, monkeypatch):
    p = points(spark)
    for stmt in (Statement(0, None), Statement(None, 0), Statement(-200, 300, "closed")):
        assert same(exact.support_sorted_pairs(p, stmt, ["k"]), exact.support_all_pairs(p, stmt, ["k"]))
    monkeypatch.setattr(best, "pair_differences", refuse)
    against_sql(spark, "sup_sorted_pairs_points")


def test_scan_filter_makes_no_rows_of_pairs(spark, monkeypatch):
    p = points(spark).drop("k")
    for stmt in (Statement(0, None), Statement(-200, 300, "closed"), Statement(3, 3)):
        assert same(exact.support_cumulative(p, stmt, strategy="scan_filter"), exact.support_cumulative(p, stmt))
    monkeypatch.setattr(ranges, "block_counts", lambda *a, f=ranges.block_counts: f(*a).withColumn("hits", F.col("hits") + 0))
    against_sql(spark, "sup_scan_filter")
    plan = registry.QUERIES["sup_scan_filter"](spark, "/root/testdata/sf0.001")._jdf.queryExecution().optimizedPlan().toString()
    assert "FlatMapGroupsInArrow" in plan


def test_tightest_vs_s_makes_no_list(spark, monkeypatch):
    monkeypatch.setattr(diffs, "pair_differences", refuse)
    monkeypatch.setattr(best, "pair_differences", refuse)
    against_sql(spark, "tightest_vs_s")


def test_tightest_by_nation_makes_no_list(spark, monkeypatch):
    monkeypatch.setattr(diffs, "pair_differences", refuse)
    monkeypatch.setattr(best, "pair_differences", refuse)
    against_sql(spark, "tightest_by_nation")


def test_tightest_makes_no_list(spark, monkeypatch):
    monkeypatch.setattr(diffs, "pair_differences", refuse)
    monkeypatch.setattr(best, "pair_differences", refuse)
    against_sql(spark, "tightest")


def test_tightest_offset_makes_no_list(spark, monkeypatch):
    monkeypatch.setattr(diffs, "pair_differences", refuse)
    monkeypatch.setattr(best, "pair_differences", refuse)
    against_sql(spark, "tightest_offset")


def test_scan_datasource_reads_a_given_table(spark):
    against_sql(spark, "scan_datasource")
    against_sql(spark, "scan_datasource", "/root/testdata/sf0.01")
    sf = "/root/testdata/sf0.001"
    parts = registry.QUERIES["scan_datasource"](spark, f"file:{sf}")
    assert parts.collect() == registry.QUERIES["scan_datasource"](spark, sf).collect()
