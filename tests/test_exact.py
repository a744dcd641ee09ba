"""Definitions, edge fixtures and properties of exact support."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from trend_support.model import BOUNDS, Ball, Lag, PointSchema, Rect, Statement, SupportRegion, Where, parse_statement
from trend_support.operators import constrained, exact
from trend_support.operators.rank_index import RankIndex, count_in_windows


def points(spark, b, e, w=None):
    rows = [("b", i, y, i) for i, y in enumerate(b)] + [("e", i, y, i) for i, y in enumerate(e)]
    return spark.createDataFrame(rows, "side string, id long, y long, t long")


def brute(b, e, stmt):
    n = 0
    for x in b:
        for y in e:
            if x is None or y is None:
                continue
            d = y - x
            lo = stmt.lo is None or (d >= stmt.lo if stmt.lower_closed else d > stmt.lo)
            hi = stmt.hi is None or (d <= stmt.hi if stmt.upper_closed else d < stmt.hi)
            n += lo and hi
    return n


EDGES = [
    ([0], [1, 2, 2, 3], (1, 3), [2, 4, 3, 3]),
    ([0, 0], [0, 0, 0], (0, None), [0, 6, 6, 0]),
    ([-5, 5], [-5, 5], (None, 0), [1, 3, 1, 3]),
]


@pytest.mark.parametrize("b,e,ends,expected", EDGES)
def test_edges_of_bounds(spark, b, e, ends, expected):
    for bounds, hits in zip(BOUNDS, expected, strict=True):
        row = exact.support_cumulative(points(spark, b, e), Statement(*ends, bounds)).first()
        assert (row.hits, row.pairs) == (hits, len(b) * len(e)), bounds


def test_methods_agree_on_ties_and_infinite_ends(spark):
    rng = np.random.default_rng(3)
    b, e = rng.integers(-4, 5, 40).tolist(), rng.integers(-4, 5, 30).tolist()
    p = points(spark, b, e)
    for ends in ((-1, 2), (None, 0), (0, None), (None, None), (2, 2)):
        for bounds in ("open", "closed"):
            s = Statement(*ends, bounds)
            want = (brute(b, e, s), 1200)
            got = [exact.support_all_pairs(p, s), *[exact.support_cumulative(p, s, strategy=k) for k in ("sweep", "histogram", "broadcast", "scan_filter")]]
            assert [tuple(g.select("hits", "pairs").first()) for g in got] == [want] * 5
    s = Statement(-1, 2)
    assert exact.support_sorted_pairs(p, s).first().hits == brute(b, e, s)
    w = exact.begin_weights(p, s).agg(F.sum("supporting")).first()[0]
    assert w == brute(b, e, s)


def test_empty_sides_and_nulls(spark):
    assert exact.support_cumulative(points(spark, [1], []), Statement(0, None)).first().support is None
    row = exact.support_cumulative(points(spark, [0], [1, None]), Statement(0, None)).first()
    assert (row.hits, row.pairs) == (1, 1)


def test_weights_and_measure_properties(spark):
    rng = np.random.default_rng(5)
    b, e = rng.integers(0, 50, 25).tolist(), rng.integers(0, 50, 25).tolist()
    p = points(spark, b, e)
    whole = exact.support_cumulative(p, Statement(3, None)).first().hits + exact.support_cumulative(p, Statement(None, 3, "closed")).first().hits
    assert whole == 625  # complement
    unit = exact.support_cumulative(p.withColumn("w", F.lit(1).cast("long")), Statement(3, 9)).first()
    triple = exact.support_cumulative(p.withColumn("w", F.lit(3).cast("long")), Statement(3, 9)).first()
    assert unit.support == triple.support and triple.pairs == 9 * unit.pairs
    shifted = p.withColumn("y", F.when(F.col("side") == "e", F.col("y") + 7).otherwise(F.col("y")))
    assert exact.support_cumulative(shifted, Statement(10, 16)).first().hits == unit.hits


def test_batch_equals_single_statements(spark):
    p = points(spark, [0, 3, 3, 9], [1, 4, 4, 8, 12])
    rows = [("a", 0, None, "open"), ("b", 1, 1, "closed"), ("c", None, None, "open"), ("d", -3, 5, "open_closed"), ("e", 1, 1, "open")]
    got = {r.sid: r.hits for r in exact.support_batch(p, spark.createDataFrame(rows, "sid string, lo long, hi long, bounds string")).collect()}
    assert got == {s: exact.support_cumulative(p, Statement(lo, hi, k)).first().hits for s, lo, hi, k in rows}


def test_constrained_methods_agree(spark):
    rng = np.random.default_rng(8)
    rows = [(("b" if i % 2 else "e"), i, int(rng.integers(0, 20)), int(rng.integers(0, 300)), "xy"[i % 3 == 0]) for i in range(240)]
    p = spark.createDataFrame(rows, "side string, id long, y long, t long, k string")
    for lag in (Lag(5, 60), Lag(-30, 30), Lag(0, 1000)):
        s = Statement(0, None)
        rule = (F.col("e_t") - F.col("b_t")).between(lag.lo, lag.hi)
        for by in ([], ["k"]):
            q = p if by else p.drop("k")
            want = sorted(map(tuple, exact.support_all_pairs(q, s, by, rule).collect()))
            for method in (constrained.support_small_window, constrained.support_halo, constrained.support_dyadic):
                assert sorted(map(tuple, method(q, s, lag, by).collect())) == want, (method.__name__, lag, by)


def test_single_point_is_a_lag_of_one_value(spark):
    p = spark.createDataFrame([("b", i, i * 3 % 7, i) for i in range(20)] + [("e", i, i * 5 % 11, i + 4) for i in range(20)], "side string, id long, y long, t long")
    a = constrained.support_single_point(p, Statement(0, None), F.col("t") + 4).first()
    assert tuple(a) == tuple(constrained.support_halo(p, Statement(0, None), Lag(4, 4)).first())


def test_rank_index_worked_example():
    for kind in ("tree", "array"):
        index = RankIndex([2, 4, 5, 6, 7, 8.1, 10], kind)
        for v in (2, 4, 5, 6, 7, 8.1, 10):
            index.add(v)
        assert index.count_less(8) == 5
        index.remove(7)
        assert index.count_less(8) == 4 and index.count_less(6, inclusive=True) == 4


def test_count_in_windows_against_brute_force():
    rng = np.random.default_rng(1)
    y = rng.integers(0, 9, 57)
    left = rng.integers(0, 57, 80)
    right = np.minimum(57, left + rng.integers(0, 57, 80))
    lo, hi = rng.integers(0, 9, 80), rng.integers(0, 12, 80)
    want = [int(((y[a:b] >= x) & (y[a:b] < z)).sum()) for a, b, x, z in zip(left, right, lo, hi, strict=True)]
    assert count_in_windows(y, lo, hi, left, right).tolist() == want


def test_regions(spark):
    df = spark.createDataFrame([(i, float(i)) for i in range(20)], "t long, y double")
    r = Rect({"t": (3, 9), "y": (4.0, 12.0)})
    assert df.where(r.predicate()).count() == df.where(Ball.from_rect(r).predicate()).count() == 6
    SupportRegion(Where(F.col("t") < 5), Where(F.col("t") >= 5)).validate(df)
    with pytest.raises(ValueError):
        SupportRegion(Where(F.col("t") < 6), Where(F.col("t") >= 5)).validate(df)


def test_statement_text_and_schema(spark):
    assert parse_statement("(0, inf)") == Statement(0.0, None) and parse_statement("[-3, 5)") == Statement(-3.0, 5.0, "closed_open")
    df = spark.createDataFrame([(1, "a")], "y long, k string")
    PointSchema("y", ["k"]).check(df)
    for bad in (PointSchema("k", ["y"]), PointSchema("z", [])):
        with pytest.raises(ValueError):
            bad.check(df)
    with pytest.raises(ValueError):
        Statement(2, 1)


def test_plans_have_no_quadratic_join_and_push_filters(spark, sf):
    from trend_support import workloads as W

    p = W.orders(spark, sf)
    plan = exact.support_cumulative(p, Statement(0, None))._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan
    scan = p._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [Or(" in scan and "o_custkey" not in scan
