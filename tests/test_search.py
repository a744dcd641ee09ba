"""Sampling, variance, tightest and best ranges, windows, planner."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from trend_support import workloads as W
from trend_support.model import All, Lag, NoConstraint, Predicate, SinglePoint, Statement
from trend_support.operators import best, constrained, diffs, exact, sampling, variance, windows
from trend_support.plans import planner

UP = Statement(0, None)


def as_diffs(spark, values):
    counts = {}
    for v in values:
        counts[v] = counts.get(v, 0) + 1
    return spark.createDataFrame(sorted(counts.items()), "diff long, cnt long")


def test_tightest_edges(spark):
    d = as_diffs(spark, [1, 2, 2, 9])
    for s, want in (("0.5", (2, 2)), ("0.75", (1, 2)), ("1", (1, 9))):
        r = best.tightest_range(d, s).first()
        assert (r.lo, r.hi) == want


def test_best_edges(spark):
    d = as_diffs(spark, [1, 2, 8, 9, 9])
    r = best.best_range(d, 1).first()
    assert (r.lo, r.hits, r.pairs) == (8, 3, 5)
    r = best.best_range(d, 100).first()
    assert (r.lo, r.hits) == (1, 5)


def test_ranges_against_brute_force(spark):
    rng = np.random.default_rng(2)
    for trial in range(3):
        v = np.sort(rng.integers(0, 400, 300))
        d = as_diffs(spark, v.tolist())
        for s in (0.3, 0.8):
            k = int(np.ceil(round(s * len(v), 9)))
            width, lo = min((int(v[i + k - 1] - v[i]), int(v[i])) for i in range(len(v) - k + 1))
            r = best.tightest_range(d, str(s)).first()
            assert (r.width, r.lo) == (width, lo)
            hits = int(((v >= r.lo) & (v <= r.hi)).sum())
            assert r.hits == hits
        hits, lo = max(((int(((v >= x) & (v <= x + 40)).sum()), -int(x)) for x in v))
        r = best.best_range(d, 40).first()
        assert (r.hits, r.lo) == (hits, -lo)


def test_refined_best_range_equals_the_list(spark):
    rng = np.random.default_rng(5)
    for trial, (spread, d) in enumerate(((40, 0), (3000, 25), (100_000, 900), (100_000, 500_000))):
        rows = [("be"[i % 2], i, i, int(y), int(w)) for i, (y, w) in enumerate(zip(rng.integers(-spread, spread, 120), rng.integers(1, 4, 120), strict=True))]
        p = spark.createDataFrame(rows, "side string, t long, id long, y long, w long")
        want = best.best_range(diffs.pair_differences(p), d).collect()
        assert best.refine_best(p, d, cuts_per_round=8, rounds=4, budget=50 * (trial + 1)).collect() == want
    assert best.refine_best(p.where("side = 'b'"), 5).collect() == []


def test_explanation_is_the_same_by_refinement(spark, sf, monkeypatch):
    p = W.items(spark, sf, "l_quantity").drop("ticker")
    want = best.explain_claim(p, Statement(200, 500)).collect()
    monkeypatch.setattr(best, "LIST_ROWS", 0)
    assert best.explain_claim(p, Statement(200, 500)).collect() == want


def test_duality_and_grid(spark, sf):
    p = W.orders(spark, sf)
    d = diffs.pair_differences(p)
    t = best.tightest_range(d, "0.5").first()
    b = best.best_range(d, t.width).first()
    assert b.support >= 0.5
    again = exact.support_cumulative(p, Statement(b.lo, b.hi, "closed")).first()
    assert again.hits == b.hits
    assert best.best_range_grid(p, t.width, t.width // 5).first().hits <= b.hits


def test_refined_tightest_equals_exact(spark, sf):
    p = W.orders(spark, sf)
    want = best.tightest_range(diffs.pair_differences(p), "0.7").first()
    got = best.refine_tightest(p, "0.7").first()
    assert (got.lo, got.hi, got.hits) == (want.lo, want.hi, want.hits)


def test_pair_uniform_is_unbiased_and_two_stage_is_not(spark):
    # one begin with a window of one supporting end, one with three that don't support: 0.25 against 0.5
    p = spark.createDataFrame([("b", 1, 0, 0), ("b", 2, 0, 100), ("e", 3, 1, 5), ("e", 4, -1, 105), ("e", 5, -1, 106), ("e", 6, -1, 107)], "side string, id long, y long, t long").withColumn("w", F.lit(1).cast("long"))
    lag = Lag(1, 10)
    assert constrained.support_halo(p, UP, lag).first().support == 0.25
    a = sampling.support_pair_sample(p, UP, 4000, lag=lag).first().support
    b = sampling.support_pair_sample(p, UP, 4000, lag=lag, design="two_stage").first().support
    assert abs(a - 0.25) < 0.03 and abs(b - 0.5) < 0.03


def test_interval_covers_and_variance_follows_the_theory(spark, sf):
    p = W.events(spark, sf, kind="view").drop("event_type", "user_id").union(W.events(spark, sf, kind="click").drop("event_type", "user_id"))
    exactly = exact.support_cumulative(p, UP).first().support
    n = 60
    t = variance.theory(p, UP, n).first()
    study = {r.method: r.variance for r in variance.variance_study(p, UP, [n]).collect()}
    assert abs(study["pair"] - t.var_pair) / t.var_pair < 0.15
    assert abs(study["point"] - t.var_point) / t.var_point < 0.25
    assert study["point"] < study["pair"] and study["pair_nlogn"] < study["point"]
    draws = sampling.pair_draws(p, n, replicates=300).groupBy("r").agg(F.avg((F.col("ye") > F.col("yb")).cast("double")).alias("m"))
    inside = draws.where(F.abs(F.col("m") - exactly) <= sampling.normal_error(F.col("m"), n)).count()
    assert inside >= 0.91 * 300
    assert sampling.budget_for(0.01) == 9604


def test_crossed_draws_equal_their_quadratic_form(spark, sf):
    p = W.orders(spark, sf)
    a = sampling.support_point_sample(p, UP, 80).first()
    b = exact.support_all_pairs(sampling.point_draws(p, 80).select("side", "y"), UP).first()
    assert tuple(a) == tuple(b)


def test_window_sums_worked_example(spark):
    s = spark.createDataFrame(list(zip(range(1996, 2003), [3600, 4000, 3800, 3750, 3100, 2700, 2650], strict=True)), "t long, y long")
    got = {(r.t, r.length): r.y for r in windows.window_target(s, "t", "y", lengths=[5, 6]).collect()}
    assert got[1996, 6] == 20950 and got[1998, 5] == 16000 and (1998, 6) not in got


def test_windows_cross_chunks(spark):
    s = spark.createDataFrame([(i, i * i % 17) for i in range(0, 100, 3)], "t long, y long")
    a = sorted(map(tuple, windows.window_target(s, "t", "y", 10, "sum", chunk=16).collect()))
    b = sorted(map(tuple, windows.window_target(s, "t", "y", 10, "sum", chunk=100000).collect()))
    assert a == b


def test_planner():
    stats = {"n_b": 1000, "n_e": 1000, "avg_window": 5, "v_b": 10, "v_e": 10}
    assert planner.choose(NoConstraint(), stats).method == "histogram"
    assert planner.choose(SinglePoint(365), stats).method == "single_point"
    assert planner.choose(All([Lag(1, 2)]), stats).method == "small_window"
    assert planner.choose(Lag(1, 2), stats | {"avg_window": 900}).method == "halo"
    assert planner.choose(Lag(1, 2), stats | {"avg_window": 900, "max_chunk_rows": 1 << 30}).method == "dyadic"
    assert planner.choose(Predicate("x"), stats).method == "all_pairs"
    assert planner.choose(NoConstraint(), stats, error=0.01).method == "pair_draws"
    assert planner.cost_model("all_pairs", stats)["row_operations"] == 10**6 > planner.cost_model("sweep", stats)["row_operations"]


@pytest.mark.parametrize("name", ["sup_sweep", "sup_by_nation", "tightest_by_nation", "str_stateful_support", "join_asof_back", "sup_match_lag_dyadic"])
def test_query_equals_its_sql(spark, sf, name):
    import duckdb

    from trend_support import registry

    c = duckdb.connect()
    for t in ("orders", "customer", "nation", "lineitem", "events"):
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    df = registry.QUERIES[name](spark, sf)
    cols = sorted(df.columns)
    got = sorted(repr(tuple(r[k] if not hasattr(r[k], "as_tuple") else float(r[k]) for k in cols)) for r in df.collect())
    cur = c.execute(registry.ORACLE_SQL[name])
    names = [x[0] for x in cur.description]
    want = sorted(repr(tuple(r[names.index(k)] if not hasattr(r[names.index(k)], "as_tuple") else float(r[names.index(k)]) for k in cols)) for r in cur.fetchall())
    assert got == want


def _series(spark, seed=5, n=120):
    rng = np.random.default_rng(seed)
    rows = [("b" if t < 60 else "e", int(t), i, int(y), int(w)) for i, (t, y, w) in enumerate(zip(rng.integers(0, 120, n), rng.integers(-5, 6, n), rng.integers(1, 9, n), strict=True))]
    return spark.createDataFrame(rows, "side string, t long, id long, y long, w long"), rows


def test_weights_count_the_same_by_every_strategy(spark):
    p, rows = _series(spark)
    for stmt, ok in ((Statement(0, None), lambda d: d > 0), (Statement(-2, 3, "closed"), lambda d: -2 <= d <= 3)):
        pairs = [(b[4] * e[4], ok(e[3] - b[3])) for b in rows for e in rows if b[0] == "b" and e[0] == "e" and 20 <= e[1] - b[1] <= 55]
        want = (sum(w for w, h in pairs if h), sum(w for w, _ in pairs))
        for how in ("halo", "dyadic", "enumerate", "auto"):
            assert tuple(constrained.support_sliding(p, stmt, Lag(20, 55), strategy=how).select("hits", "pairs").first()) == want, how
        assert tuple(constrained.support_sliding(p, stmt, Lag(20, 55), c=0).select("hits", "pairs").first()) == want


def test_claims_choose_their_method_and_all_methods_agree(spark):
    from trend_support import facade
    from trend_support.model import All, BeginOn, Claim, Match, NoConstraint, PointSchema, Predicate, RankLag, Rect, SinglePoint, SupportRegion

    p, rows = _series(spark)
    df = p.drop("side").withColumn("k", F.col("id") % 3)
    region = SupportRegion(Rect({"t": (0, 59)}), Rect({"t": (60, 200)}))
    claim = lambda v, **kw: Claim(PointSchema("y", ["t"], **kw), Statement(0, None), region, v)
    value = lambda c, **kw: tuple(facade.support(df, c, point_id="id", **kw).select("hits", "pairs", "method").first())
    assert value(claim(Lag(20, 25)))[2] == "small_window"
    assert len({value(claim(Lag(20, 55), weight="w"), method=m)[:2] for m in ("halo", "dyadic", "small_window", "all_pairs")}) == 1
    free = {value(claim(NoConstraint()), method=m)[:2] for m in ("auto", "sweep", "histogram", "all_pairs", "sorted_pairs")}
    assert len(free) == 1
    assert value(claim(SinglePoint(60)))[:2] == value(claim(Predicate("e_t = b_t + 60")))[:2]
    by = facade.support(df, claim(Match(["k"])), by=["k"])
    assert by.count() == 3 and by.agg(F.sum("pairs")).first()[0] == value(claim(Match(["k"])))[1]
    assert value(claim(RankLag(30, 90)))[1] == value(claim(RankLag(30, 90)), method="dyadic")[1] > 0
    with pytest.raises(ValueError):
        value(claim(Lag(1, 2)), method="sweep")
    with pytest.raises(ValueError):
        value(claim(All([Lag(1, 2), SinglePoint(3)])))
    est = facade.estimate(df, claim(NoConstraint()), n=4000, point_id="id").first()
    hits, pairs, _ = value(claim(NoConstraint()))
    assert abs(est.support - hits / pairs) < 0.04
    assert BeginOn("d", [0]) and facade.estimate(df, claim(Lag(20, 55)), err=0.05, point_id="id").first().n == 385


def test_best_range_needs_two_rows_a_difference_at_any_width(spark):
    d = spark.createDataFrame([(v, 1 + v % 3) for v in range(0, 400, 3)], "diff long, cnt long")
    for width in (0, 5, 100, 10_000):
        rows = [(v, 1 + v % 3) for v in range(0, 400, 3)]
        scores = [(sum(c for x, c in rows if lo <= x <= lo + width), -lo) for lo, _ in rows]
        r = best.best_range(d, width).first()
        assert (r.hits, -r.lo) == max(scores) and r.hull_hi == max(x for x, _ in rows if r.lo <= x <= r.lo + width)
