"""Queries of the support engine by name, and the SQL they are held against."""

from __future__ import annotations

import math
from functools import reduce
from statistics import NormalDist

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import facade
from . import workloads as W
from .functions.udfs import length_target
from .model import Ball, Claim, Lag, Near, PointSchema, Rect, Season, Statement, SupportRegion, Where, around
from .operators import best, constrained, diffs, exact, sampling, variance, windows
from .operators.ranking import global_rank
from .plans import planner

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLE_SQL[name] = sql
        return f

    return add


UP, DOWN = Statement(0, None), Statement(None, 0)
MID = Statement(2, 5)
DAY_US = 86_400_000_000

# --- exact, unconstrained ------------------------------------------------------

_F1 = W.pairs_sql(W.orders_sql(), W.UP)


@query("sup_allpairs", _F1)
def _(spark, sf):
    return exact.support_all_pairs(W.orders(spark, sf), UP)


@query("sup_cumulative", _F1)
def _(spark, sf):
    p = W.orders(spark, sf)
    return exact.support_cumulative(p, UP, strategy=planner.choose(None, planner.profile(p)).method)


for _name, _strategy in (("sup_sweep", "sweep"), ("sup_histogram", "histogram"), ("sup_broadcast", "broadcast"), ("sup_scan_filter", "scan_filter")):
    query(_name, _F1)(lambda spark, sf, s=_strategy: exact.support_cumulative(W.orders(spark, sf), UP, strategy=s))


@query("sup_sorted_pairs", W.pairs_sql(W.items_sql(), "e.y - b.y > 2 AND e.y - b.y < 5"))
def _(spark, sf):
    # made on the compressed targets' weights: see exact.support_sorted_pairs
    h = exact.value_histogram(W.items(spark, sf).drop("ticker"), [])
    return exact.support_sorted_pairs(h, MID)


@query("sup_allpairs_valid", W.pairs_sql(W.daily_sql(), W.UP, "e.t - b.t BETWEEN 360 AND 370"))
def _(spark, sf):
    return exact.support_all_pairs(W.daily(spark, sf).drop("d"), UP, condition=(F.col("e_t") - F.col("b_t")).between(360, 370))


@query("begin_weights", f"WITH p AS ({W.orders_sql()}), e AS (SELECT y FROM p WHERE side = 'e') SELECT id, y, (SELECT count(*) FROM e WHERE e.y > b.y) AS supporting, (SELECT count(*) FROM e) AS valid FROM p b WHERE side = 'b'")
def _(spark, sf):
    return exact.begin_weights(W.orders(spark, sf), UP)


_WEIGHTED = W.items_sql(weight="l_quantity")


@query("sup_weighted", W.pairs_sql(_WEIGHTED, "e.y - b.y > 2 AND e.y - b.y < 5"))
def _(spark, sf):
    return exact.support_cumulative(W.items(spark, sf, weight="l_quantity"), MID)


_BOUNDS = {"open": ("> 2", "< 5"), "closed": (">= 2", "<= 5"), "closed_open": (">= 2", "< 5"), "open_closed": ("> 2", "<= 5")}


@query("sup_bounds", " UNION ALL ".join(f"SELECT '{k}' AS bounds, * FROM ({W.pairs_sql(W.items_sql(), f'e.y - b.y {a} AND e.y - b.y {b}')})" for k, (a, b) in _BOUNDS.items()))
def _(spark, sf):
    p = W.items(spark, sf)
    parts = [exact.support_cumulative(p, Statement(2, 5, k)).select(F.lit(k).alias("bounds"), "*") for k in _BOUNDS]
    return parts[0].unionAll(parts[1]).unionAll(parts[2]).unionAll(parts[3])


_STATEMENTS = [("up", 0, None, "open"), ("down", None, 0, "open"), ("flat", -500000, 500000, "open"), ("strong_up", 5000000, None, "open"), ("everything", None, None, "open"), ("closed_flat", -500000, 500000, "closed")]


def _statements(spark) -> DataFrame:
    return spark.createDataFrame(_STATEMENTS, "sid string, lo long, hi long, bounds string")


def _statement_sql(lo, hi, bounds) -> str:
    parts = []
    if lo is not None:
        parts.append(f"e.y - b.y {'>=' if bounds in ('closed', 'closed_open') else '>'} {lo}")
    if hi is not None:
        parts.append(f"e.y - b.y {'<=' if bounds in ('closed', 'open_closed') else '<'} {hi}")
    return " AND ".join(parts) or "true"


@query("sup_batch", " UNION ALL ".join(f"SELECT '{s}' AS sid, * FROM ({W.pairs_sql(W.orders_sql(), _statement_sql(lo, hi, b))})" for s, lo, hi, b in _STATEMENTS))
def _(spark, sf):
    return exact.support_batch(W.orders(spark, sf), _statements(spark))


@query("agg_pivot", "SELECT " + "event_type, " + ", ".join(f"max(support) FILTER (sid = '{s}') AS {s}" for s, *_ in _STATEMENTS) + " FROM (" + " UNION ALL ".join(f"SELECT '{s}' AS sid, * FROM ({W.pairs_sql(W.events_sql(), _statement_sql(lo, hi, b), by='event_type')})" for s, lo, hi, b in _STATEMENTS) + ") GROUP BY event_type")
def _(spark, sf):
    got = exact.support_batch(W.events(spark, sf), _statements(spark), ["event_type"])
    return got.groupBy("event_type").pivot("sid", [s for s, *_ in _STATEMENTS]).agg(F.max("support"))


_BY_NATION = W.pairs_sql(W.seasonal_sql(), W.DOWN, by="nation")


@query("sup_by_nation", f"WITH s AS ({_BY_NATION}) SELECT nation, sum(hits)::BIGINT AS hits, sum(pairs)::BIGINT AS pairs, sum(hits)::DOUBLE / nullif(sum(pairs), 0)::DOUBLE AS support FROM s GROUP BY ROLLUP (nation)")
def _(spark, sf):
    return exact.support_report(exact.support_cumulative(W.seasonal(spark, sf), DOWN, ["nation"]), "nation")


@query("sup_gauss", f"WITH p AS (SELECT *, CAST(round(exp(-0.5 * ((t - 9700.0) / 400.0) * ((t - 9700.0) / 400.0)) * 1000) AS BIGINT) AS g FROM ({W.orders_sql()})), q AS (SELECT side, t, id, y, g AS w FROM p), s AS (SELECT sum(CASE WHEN e.y > b.y THEN b.w * e.w END)::DOUBLE / sum(b.w * e.w)::DOUBLE AS x FROM (SELECT * FROM q WHERE side = 'b') b, (SELECT * FROM q WHERE side = 'e') e) SELECT round(x, 6) AS support FROM s")
def _(spark, sf):
    p = W.orders(spark, sf).withColumn("w", exact.gaussian_weight(F.col("t"), 9700.0, 400.0))
    return exact.support_weighted_real(p, UP, scale=1000).select(F.round("support", 6).alias("support"))


_PIECES = f"SELECT side, t, id, y, coalesce(lead(t) OVER (PARTITION BY side ORDER BY t) - t, 1) AS w FROM ({W.daily_sql()})"


@query("sup_piecewidth", W.pairs_sql(_PIECES, W.UP))
def _(spark, sf):
    p = W.daily(spark, sf).drop("d")
    # a season's days: one row a day and side, so the window holds days, not records
    return exact.support_cumulative(p.withColumn("w", F.coalesce(F.lead("t").over(Window.partitionBy("side").orderBy("t")) - F.col("t"), F.lit(1)).cast("long")), UP)


# --- windowed targets and regions ----------------------------------------------


def _window_sql(agg: str, n: int = 30) -> str:
    return f"WITH s AS ({W.DAILY_SERIES_SQL}), w AS (SELECT t, {agg} OVER (ORDER BY t RANGE BETWEEN CURRENT ROW AND {n - 1} FOLLOWING) AS y FROM s) SELECT t, {n} AS length, y FROM w WHERE t + {n - 1} <= (SELECT max(t) FROM s)"


@query("win_sum", "SELECT t, length, y::BIGINT AS y FROM (" + _window_sql("sum(y)") + ")")
def _(spark, sf):
    return windows.window_target(W.daily_series(spark, sf), "t", "y", 30, "sum")


@query("win_mean", "SELECT t, length, round(y, 4) AS y FROM (" + _window_sql("avg(y)") + ")")
def _(spark, sf):
    return windows.window_target(W.daily_series(spark, sf), "t", "y", 30, "mean").withColumn("y", F.round("y", 4))


@query("win_minmax", "SELECT a.t, a.y AS low, b.y AS high FROM (" + _window_sql("min(y)") + ") a JOIN (" + _window_sql("max(y)") + ") b ON a.t = b.t")
def _(spark, sf):
    s = W.daily_series(spark, sf)
    a = windows.window_target(s, "t", "y", 30, "min").select("t", F.col("y").alias("low"))
    return a.join(windows.window_target(s, "t", "y", 30, "max").select("t", F.col("y").alias("high")), "t")


@query("win_varlen", " UNION ALL ".join(f"SELECT t, length, y::BIGINT AS y FROM ({_window_sql('sum(y)', n)})" for n in (7, 30, 90)))
def _(spark, sf):
    return windows.window_target(W.daily_series(spark, sf), "t", "y", lengths=[7, 30, 90])


@query("win_median", "SELECT t, length, round(y, 2) AS y FROM (" + _window_sql("quantile_cont(y, 0.5)", 15) + ")")
def _(spark, sf):
    return windows.window_target(W.daily_series(spark, sf), "t", "y", 15, "median").withColumn("y", F.round("y", 2))


_SUMS = f"SELECT CASE WHEN t < 10227 THEN 'b' ELSE 'e' END AS side, t, y::BIGINT AS y, 1 AS w FROM ({_window_sql('sum(y)')}) WHERE t BETWEEN 9862 AND 10226 OR t BETWEEN 10227 AND 10562"


@query("sup_window_sums", W.pairs_sql(_SUMS, W.UP))
def _(spark, sf):
    w = windows.window_target(W.daily_series(spark, sf), "t", "y", 30, "sum")
    r = SupportRegion(Rect({"t": (9862, 10226)}), Rect({"t": (10227, 10562)}))
    return exact.support_cumulative(r.tag(w).select("side", "t", "y"), UP)


@query("region_rect", "SELECT count(*) AS n, sum(CAST(round(value * 100) AS BIGINT))::BIGINT AS total FROM events WHERE ts BETWEEN TIMESTAMP '2024-01-05' AND TIMESTAMP '2024-01-12' AND value BETWEEN 20 AND 60")
def _(spark, sf):
    e = W.table(spark, sf, "events").select("ts", "value")
    r = Rect({"ts": (W.moment("2024-01-05"), W.moment("2024-01-12")), "value": (20.0, 60.0)})
    return e.where(r.predicate()).agg(F.count("*").alias("n"), F.sum(W.scaled("value")).alias("total"))


def _norm_sql(norm) -> str:
    a, b = "abs(epoch_us(ts) - 1704844800000000) / 432000000000.0", "abs(value - 50.0) / 20.0"
    return {1: f"{a} + {b}", 2: f"sqrt(({a}) * ({a}) + ({b}) * ({b}))", "inf": f"greatest({a}, {b})"}[norm] + " <= 1.0"


@query("region_ball", " UNION ALL ".join(f"SELECT '{n}' AS norm, count(*) AS n FROM events WHERE {_norm_sql(n)}" for n in (1, 2, "inf")))
def _(spark, sf):
    e = W.table(spark, sf, "events").select(W.micros("ts").alias("t"), "value")
    centre, scale = {"t": 1704844800000000.0, "value": 50.0}, {"t": 432000000000.0, "value": 20.0}
    parts = [e.where(Ball(centre, 1.0, n, scale).predicate()).agg(F.lit(str(n)).alias("norm"), F.count("*").alias("n")) for n in (1, 2, "inf")]
    return parts[0].unionAll(parts[1]).unionAll(parts[2])


@query("region_rect_as_ball", "SELECT count(*) AS by_rect, count(*) AS by_ball FROM events WHERE value BETWEEN 20 AND 60 AND user_id BETWEEN 2 AND 10")
def _(spark, sf):
    e = W.table(spark, sf, "events").select("value", "user_id")
    r = Rect({"value": (20.0, 60.0), "user_id": (2, 10)})
    return e.agg(F.count_if(r.predicate()).alias("by_rect"), F.count_if(Ball.from_rect(r).predicate()).alias("by_ball"))


@query("region_season", "SELECT month(o_orderdate) AS month, count(*) AS n FROM orders WHERE month(o_orderdate) IN (12, 1, 2) GROUP BY 1")
def _(spark, sf):
    o = W.table(spark, sf, "orders").select("o_orderdate").where(Season("o_orderdate", [12, 1, 2]).predicate())
    return o.groupBy(F.month("o_orderdate").alias("month")).agg(F.count("*").alias("n"))


@query("region_around", "SELECT count(*) AS n FROM events WHERE value BETWEEN 45 AND 55 AND user_id BETWEEN 3 AND 7")
def _(spark, sf):
    return W.table(spark, sf, "events").where(around({"value": 50.0, "user_id": 5}, {"value": 5.0, "user_id": 2}).predicate()).agg(F.count("*").alias("n"))


_HALF = "SELECT CASE WHEN 2 * r < n THEN 'b' ELSE 'e' END AS side, t, id, y, 1 AS w FROM (SELECT epoch_us(ts) AS t, event_id AS id, CAST(round(value * 100) AS BIGINT) AS y, row_number() OVER (ORDER BY ts, event_id) - 1 AS r, count(*) OVER () AS n FROM events)"


@query("region_halves", W.pairs_sql(_HALF, W.UP))
def _(spark, sf):
    e = W.table(spark, sf, "events").select(W.micros("ts").alias("t"), F.col("event_id").alias("id"), W.scaled("value").alias("y"))
    return exact.support_cumulative(windows.split_halves(e, "t", "id"), UP)


@query("region_disjoint", "SELECT 0 AS both_sides, (SELECT count(*) FROM orders WHERE o_orderdate >= TIMESTAMP '1996-01-01' AND o_orderdate < TIMESTAMP '1997-01-01') AS overlapping")
def _(spark, sf):
    o = W.table(spark, sf, "orders").select("o_orderdate")
    good, bad = W.between("o_orderdate", W.YEARS), W.between("o_orderdate", (("1995-01-01", "1997-01-01"), ("1996-01-01", "1998-01-01")))
    return good.overlap(o).select(F.col("both").alias("both_sides")).crossJoin(bad.overlap(o).select(F.col("both").alias("overlapping")))


# --- constrained ---------------------------------------------------------------

_YEAR = W.pairs_sql(W.daily_sql(W.DAILY), W.UP, "e.t = b.t + 365")


@query("sup_single_point", _YEAR)
def _(spark, sf):
    return constrained.support_single_point(W.daily(spark, sf).drop("d"), UP, F.col("t") + 365)


@query("sup_calendar_year", W.pairs_sql(W.daily_sql(W.DAILY), W.UP, "e.d = b.d + INTERVAL 1 YEAR"))
def _(spark, sf):
    return constrained.support_single_point(W.daily(spark, sf), UP, F.datediff(F.add_months("d", 12), F.lit("1970-01-01").cast("date")))


@query("sup_vs_point", "SELECT count(*) FILTER (5000 - c_acctbal < 0) AS hits, count(*) AS pairs, (count(*) FILTER (5000 - c_acctbal < 0))::DOUBLE / count(*) AS support FROM customer")
def _(spark, sf):
    return constrained.support_vs_point(W.table(spark, sf, "customer").select(F.col("c_acctbal").alias("y")), DOWN, 5000)


_F6 = W.pairs_sql(W.daily_sql(), W.UP, "e.t - b.t BETWEEN 360 AND 370")
_F7 = W.pairs_sql(W.orders_sql(W.LONG), W.UP, "e.t - b.t BETWEEN 180 AND 360")


@query("sup_small_window", _F6)
def _(spark, sf):
    return constrained.support_small_window(W.daily(spark, sf).drop("d"), UP, Lag(360, 370))


@query("sup_sliding", _F7)
def _(spark, sf):
    return constrained.support_sliding(W.orders(spark, sf, W.LONG), UP, Lag(180, 360))


@query("sup_halo", _F7)
def _(spark, sf):
    return constrained.support_halo(W.orders(spark, sf, W.LONG), UP, Lag(180, 360))


@query("sup_dyadic", _F7)
def _(spark, sf):
    return constrained.support_dyadic(W.orders(spark, sf, W.LONG), UP, Lag(180, 360))


@query("sup_lag", _F7)
def _(spark, sf):
    return constrained.support_sliding(W.orders(spark, sf, W.LONG), UP, Lag(180, 360), task_rows=4_000_000)


@query("sup_match", _BY_NATION)
def _(spark, sf):
    return exact.support_cumulative(W.seasonal(spark, sf), DOWN, ["nation"])


@query("sup_monday", W.pairs_sql(W.daily_sql(), W.UP, "e.t - b.t BETWEEN 360 AND 370 AND isodow(b.d) = 1"))
def _(spark, sf):
    p = W.daily(spark, sf).where((F.col("side") == "e") | (F.weekday("d") == 0)).drop("d")
    return constrained.support_small_window(p, UP, Lag(360, 370))


@query("sup_predicate", W.pairs_sql(W.seasonal_sql(), W.DOWN, "e.t - b.t > 170 AND abs(b.y - e.y) < 1000000"))
def _(spark, sf):
    rule = (F.col("e_t") - F.col("b_t") > 170) & (F.abs(F.col("b_y") - F.col("e_y")) < 1000000)
    return constrained.support_predicate(W.seasonal(spark, sf).drop("nation", "region"), DOWN, rule)


@query("sup_near", W.pairs_sql(f"SELECT *, user_id % 13 AS px, user_id % 11 AS py FROM ({W.events_sql(kind='click')})", W.UP, "(b.px - e.px) * (b.px - e.px) + (b.py - e.py) * (b.py - e.py) <= 9"))
def _(spark, sf):
    p = W.events(spark, sf, kind="click").withColumns({"px": F.col("user_id") % 13, "py": F.col("user_id") % 11})
    return constrained.support_near(p, UP, Near(["px", "py"], 3))


@query("sup_match_lag", W.pairs_sql(W.events_sql(), W.UP, f"e.t - b.t BETWEEN {7 * DAY_US} AND {14 * DAY_US}", "event_type"))
def _(spark, sf):
    return constrained.support_halo(W.events(spark, sf), UP, Lag(7 * DAY_US, 14 * DAY_US), ["event_type"])


@query("sup_match_lag_dyadic", ORACLE_SQL["sup_match_lag"])
def _(spark, sf):
    return constrained.support_dyadic(W.events(spark, sf), UP, Lag(7 * DAY_US, 14 * DAY_US), ["event_type"])


@query("sup_hours_lag", W.pairs_sql(W.events_sql(), W.UP, f"e.t - b.t BETWEEN {DAY_US // 4} AND {DAY_US * 5 // 4}", "event_type"))
def _(spark, sf):
    return constrained.support_small_window(W.events(spark, sf), UP, Lag(DAY_US // 4, DAY_US * 5 // 4), ["event_type"])


@query("mean_of_ratios", f"WITH p AS ({W.orders_sql(W.LONG)}), r AS (SELECT b.id, (count(*) FILTER (e.y > b.y))::DOUBLE / count(*) AS x FROM (SELECT * FROM p WHERE side = 'b') b JOIN (SELECT * FROM p WHERE side = 'e') e ON e.t - b.t BETWEEN 180 AND 360 GROUP BY b.id) SELECT count(*) AS begins, round(avg(x), 6) AS mean_ratio FROM r")
def _(spark, sf):
    return constrained.mean_of_ratios(W.orders(spark, sf, W.LONG), UP, Lag(180, 360))


# --- randomised ----------------------------------------------------------------

_N, _SEED = 2000, 42
_Z = repr(NormalDist().inv_cdf(0.975))


def _u(*parts: str) -> str:
    return "(('0x' || substr(md5(" + " || ':' || ".join(parts) + "), 1, 13))::BIGINT)::DOUBLE / 4503599627370496.0"


def _pair_draw_sql(points: str, n: str, replicates: int, seed: int = _SEED) -> str:
    return (
        f"p AS ({points}), bk AS (SELECT y, row_number() OVER (ORDER BY t, id) - 1 AS k FROM p WHERE side = 'b'), ek AS (SELECT y, row_number() OVER (ORDER BY t, id) - 1 AS k FROM p WHERE side = 'e'), "
        f"z AS (SELECT (SELECT count(*) FROM bk) AS nb, (SELECT count(*) FROM ek) AS ne), "
        f"d AS (SELECT r, i, floor({_u(repr(str(seed)), 'r', 'i', repr('b'))} * nb)::BIGINT AS kb, floor({_u(repr(str(seed)), 'r', 'i', repr('e'))} * ne)::BIGINT AS ke FROM (SELECT unnest(range(0, {replicates})) AS r), (SELECT unnest(range(0, {n})) AS i), z), "
        "g AS (SELECT r, i, bk.y AS yb, ek.y AS ye FROM d JOIN bk ON bk.k = kb JOIN ek ON ek.k = ke)"
    )


@query("est_pair", f"WITH {_pair_draw_sql(W.orders_sql(), str(_N), 1)}, m AS (SELECT avg(CASE WHEN ye > yb THEN 1.0 ELSE 0.0 END) AS support, count(*) AS n FROM g) SELECT round(support, 9) AS support, round({_Z} * sqrt(support * (1 - support) / n), 9) AS err, n, 2 * n AS oracle_calls FROM m")
def _(spark, sf):
    return sampling.support_pair_sample(W.orders(spark, sf), UP, _N, seed=_SEED).withColumns({"support": F.round("support", 9), "err": F.round("err", 9)})


def _lag_draw_sql(two_stage: bool) -> str:
    unit = "1" if two_stage else "size"
    offset = f"floor({_u(repr(str(_SEED)), '0', 'i', repr('e'))} * size)::BIGINT" if two_stage else "k - before"
    return (
        f"WITH p AS ({W.orders_sql(W.LONG)}), e AS (SELECT t, y, row_number() OVER (ORDER BY t, id) - 1 AS k FROM p WHERE side = 'e'), "
        "b AS (SELECT id, t, y, (SELECT count(*) FROM e WHERE e.t < b.t + 180) AS l, (SELECT count(*) FROM e WHERE e.t <= b.t + 360) AS h FROM p b WHERE side = 'b'), "
        f"w AS (SELECT *, h - l AS size FROM b WHERE h > l), c AS (SELECT *, {unit} AS unit, coalesce(sum({unit}) OVER (ORDER BY t, id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS before FROM w), "
        f"d AS (SELECT i, floor({_u(repr(str(_SEED)), '0', 'i', repr('b'))} * (SELECT sum(unit) FROM c))::BIGINT AS k FROM (SELECT unnest(range(0, {_N})) AS i)), "
        f"g AS (SELECT c.y AS yb, c.l + {offset} AS rank FROM d JOIN c ON d.k >= c.before AND d.k < c.before + c.unit), m AS (SELECT avg(CASE WHEN e.y > g.yb THEN 1.0 ELSE 0.0 END) AS support, count(*) AS n FROM g JOIN e ON e.k = g.rank) "
        f"SELECT round(support, 9) AS support, round({_Z} * sqrt(support * (1 - support) / n), 9) AS err, n, 2 * n AS oracle_calls FROM m"
    )


for _name, _design in (("est_pair_lag", "pair_uniform"), ("est_pair_two_stage", "two_stage")):

    def _est(spark, sf, design=_design):
        got = sampling.support_pair_sample(W.orders(spark, sf, W.LONG), UP, _N, seed=_SEED, lag=Lag(180, 360), design=design)
        return got.withColumns({"support": F.round("support", 9), "err": F.round("err", 9)})

    query(_name, _lag_draw_sql(_design == "two_stage"))(_est)


def _point_draw_sql(points: str, n: str, replicates: int, seed: int = _SEED) -> str:
    one = lambda s: f"SELECT r, y FROM (SELECT r, i, floor({_u(repr(str(seed)), 'r', 'i', repr(s))} * (SELECT count(*) FROM k WHERE side = '{s}'))::BIGINT AS at FROM (SELECT unnest(range(0, {replicates})) AS r), (SELECT unnest(range(0, {n})) AS i)) d JOIN (SELECT * FROM k WHERE side = '{s}') k ON k.k = d.at"
    return f"p AS ({points}), k AS (SELECT side, y, row_number() OVER (PARTITION BY side ORDER BY t, id) - 1 AS k FROM p), bd AS ({one('b')}), ed AS ({one('e')})"


@query("est_point", f"WITH {_point_draw_sql(W.orders_sql(), '500', 1)} SELECT count(*) FILTER (ed.y > bd.y) AS hits, count(*) AS pairs, (count(*) FILTER (ed.y > bd.y))::DOUBLE / count(*)::DOUBLE AS support FROM bd, ed")
def _(spark, sf):
    return sampling.support_point_sample(W.orders(spark, sf), UP, 500, seed=_SEED)


@query("est_point_all_pairs", ORACLE_SQL["est_point"])
def _(spark, sf):
    return exact.support_all_pairs(sampling.point_draws(W.orders(spark, sf), 500, _SEED).select("side", "y"), UP)


@query("est_oracle", "WITH " + _pair_draw_sql("SELECT CASE WHEN lang = 'en' THEN 'b' ELSE 'e' END AS side, doc_id AS t, doc_id AS id, length(text) AS y FROM documents WHERE lang IN ('en', 'fr')", "500", 1) + ", m AS (SELECT avg(CASE WHEN ye > yb THEN 1.0 ELSE 0.0 END) AS support, count(*) AS n FROM g) SELECT round(support, 9) AS support, n, 2 * n AS oracle_calls FROM m")
def _(spark, sf):
    d = W.table(spark, sf, "documents").where(F.col("lang").isin("en", "fr"))
    p = d.select(F.when(F.col("lang") == "en", "b").otherwise("e").alias("side"), F.col("doc_id").alias("t"), F.col("doc_id").alias("id"), "text")
    got = sampling.support_pair_sample(p, UP, 500, seed=_SEED, target=length_target, value="text")
    return got.select(F.round("support", 9).alias("support"), "n", "oracle_calls")


@query("est_error", f"SELECT event_type, round({_Z} * sqrt(x * (1 - x) / n), 9) AS err FROM (SELECT event_type, avg(CASE WHEN value > 50 THEN 1.0 ELSE 0.0 END) AS x, count(*) AS n FROM events GROUP BY 1)")
def _(spark, sf):
    g = W.table(spark, sf, "events").groupBy("event_type").agg(F.avg((F.col("value") > 50).cast("double")).alias("x"), F.count("*").alias("n"))
    return g.select("event_type", F.round(sampling.normal_error(F.col("x"), F.col("n")), 9).alias("err"))


_THEORY_POINTS = W.events_sql()
_GAMMA = (
    f"p AS ({_THEORY_POINTS}), b AS (SELECT y, count(*) AS c FROM p WHERE side = 'b' GROUP BY y), e AS (SELECT y, count(*) AS c FROM p WHERE side = 'e' GROUP BY y), n AS (SELECT (SELECT sum(c) FROM b)::DOUBLE AS nb, (SELECT sum(c) FROM e)::DOUBLE AS ne), "
    "wb AS (SELECT b.y, any_value(b.c) AS c, coalesce(sum(e.c), 0)::DOUBLE AS k FROM b LEFT JOIN e ON e.y > b.y GROUP BY b.y), we AS (SELECT e.y, any_value(e.c) AS c, coalesce(sum(b.c), 0)::DOUBLE AS k FROM e LEFT JOIN b ON e.y > b.y GROUP BY e.y), "
    "x AS (SELECT (SELECT sum(c * k) FROM wb) / nb / ne AS o, (SELECT sum(c * (k / ne) * (k / ne)) FROM wb) / nb AS gb, (SELECT sum(c * (k / nb) * (k / nb)) FROM we) / ne AS ge FROM n)"
)


@query("gamma_b", f"WITH {_GAMMA} SELECT round(gb, 6) AS gamma FROM x")
def _(spark, sf):
    return variance.gamma(W.events(spark, sf), UP, "b").select(F.round("gamma", 6).alias("gamma"))


@query("gamma_e", f"WITH {_GAMMA} SELECT round(ge, 6) AS gamma FROM x")
def _(spark, sf):
    return variance.gamma(W.events(spark, sf), UP, "e").select(F.round("gamma", 6).alias("gamma"))


@query("phi", f"WITH {_GAMMA} SELECT round(o * (1 - o) / (gb - o * o), 6) AS phi FROM x")
def _(spark, sf):
    return variance.theory(W.events(spark, sf), UP, 200).select(F.round("phi", 6).alias("phi"))


_NLOGN = round(200 * math.log2(200))


@query("var_theory", f"WITH {_GAMMA}, v AS (SELECT o * (1 - o) AS c, gb - o * o AS b, ge - o * o AS e FROM x) SELECT round(c / 200, 9) AS var_pair, round((c + 199 * b + 199 * e) / 40000, 9) AS var_point, round((c + 199 * b) / 40000, 9) AS var_point_single, round(c / {_NLOGN}, 9) AS var_pair_nlogn FROM v")
def _(spark, sf):
    return variance.theory(W.events(spark, sf), UP, 200).select(*[F.round(c, 9).alias(c) for c in ("var_pair", "var_point", "var_point_single", "var_pair_nlogn")])


def _study_sql(points: str, n: int, ranges: str = "") -> str:
    """ranges: SQL of one row (lo, hi), the closed statement; without it targets rise."""
    more, up, rises = (", s", "ye - yb BETWEEN s.lo AND s.hi", "ed.y - bd.y BETWEEN s.lo AND s.hi") if ranges else ("", "ye > yb", "ed.y > bd.y")
    parts = []
    for method, m in (("pair", n), ("pair_nlogn", round(n * math.log2(n)))):
        parts.append(f"SELECT '{method}' AS method, r, avg(CASE WHEN {up} THEN 1.0 ELSE 0.0 END) AS support FROM (WITH {_pair_draw_sql(points, str(m), 900)} SELECT * FROM g) AS g{more} GROUP BY r")
    parts.append(f"SELECT 'point' AS method, r, support FROM (WITH {_point_draw_sql(points, str(n), 900)} SELECT bd.r AS r, (count(*) FILTER ({rises}))::DOUBLE / count(*) AS support FROM bd JOIN ed ON bd.r = ed.r{more} GROUP BY bd.r)")
    head = f"s AS ({ranges}), " if ranges else ""
    return f"WITH {head}a AS ({' UNION ALL '.join(parts)}), v AS (SELECT method, r // 30 AS batch, var_samp(support) AS v FROM a GROUP BY 1, 2) SELECT method, {n} AS n, round(avg(v), 9) AS variance FROM v GROUP BY method"


@query("var_study", _study_sql(W.events_sql(kind="view"), 50))
def _(spark, sf):
    return variance.variance_study(W.events(spark, sf, kind="view"), UP, [50]).withColumn("variance", F.round("variance", 9))


# --- good statements -----------------------------------------------------------

_DIFF_SQL = f"SELECT nation, e.y - b.y AS diff, count(*) AS cnt FROM (SELECT * FROM p WHERE side = 'b') b JOIN (SELECT * FROM p WHERE side = 'e') e USING (nation) GROUP BY 1, 2"


def _tight_sql(points: str, s: str, key: str = "", offset: bool = False) -> str:
    part = f"PARTITION BY {key}" if key else ""
    on = f"USING ({key})" if key else "ON true"
    sel = f"{key}, " if key else ""
    need = f"floor({s} * m)::BIGINT" if offset else f"ceil({s} * m)::BIGINT - 1"
    return (
        f"WITH p AS ({points}), l AS (SELECT {sel}e.y - b.y AS diff FROM (SELECT * FROM p WHERE side = 'b') b JOIN (SELECT * FROM p WHERE side = 'e') e {on}), "
        f"k AS (SELECT {sel}diff, row_number() OVER ({part} ORDER BY diff) AS i, count(*) OVER ({part}) AS m FROM l), "
        f"r AS (SELECT {'a.' + key + ', ' if key else ''}a.diff AS lo, z.diff AS hi, a.m FROM k a JOIN k z ON {'a.' + key + ' = z.' + key + ' AND ' if key else ''}z.i = a.i + {need.replace('m)', 'a.m)')}), "
        f"t AS (SELECT *, row_number() OVER ({part} ORDER BY hi - lo, lo) AS place FROM r), u AS (SELECT * FROM t WHERE place = 1), "
        f"h AS (SELECT {'u.' + key + ', ' if key else ''}lo, hi, any_value(m) AS m, count(*) AS hits FROM u JOIN l ON {'u.' + key + ' = l.' + key + ' AND ' if key else ''}l.diff BETWEEN lo AND hi GROUP BY ALL) "
        f"SELECT {sel}lo, hi, hi - lo AS width, hits, m AS pairs, hits::DOUBLE / m::DOUBLE AS support FROM h"
    )


def _best_sql(points: str, d: int, key: str = "", half_open: bool = False, offset: bool = False) -> str:
    part = f"PARTITION BY {key}" if key else ""
    sel = f"{key}, " if key else ""
    on = f"USING ({key})" if key else "ON true"
    drop, less = (f"WHERE diff + {d} < last", "- 1") if offset else ("", "")
    return (
        f"WITH p AS ({points}), l AS (SELECT {sel}e.y - b.y AS diff, count(*) AS cnt FROM (SELECT * FROM p WHERE side = 'b') b JOIN (SELECT * FROM p WHERE side = 'e') e {on} GROUP BY ALL), "
        f"w AS (SELECT {sel}diff, sum(cnt) OVER ({part} ORDER BY diff RANGE BETWEEN CURRENT ROW AND {d - 1 if half_open else d} FOLLOWING) AS hits, max(diff) OVER ({part} ORDER BY diff RANGE BETWEEN CURRENT ROW AND {d - 1 if half_open else d} FOLLOWING) AS hull, sum(cnt) OVER ({part}) AS m, max(diff) OVER ({part}) AS last FROM l), "
        f"r AS (SELECT *, hits {less} AS h, row_number() OVER ({part} ORDER BY hits DESC, diff) AS place FROM w {drop}) "
        f"SELECT {sel}diff AS lo, diff + {d} AS hi, hull AS hull_hi, {d}::BIGINT AS width, h::BIGINT AS hits, m::BIGINT AS pairs, h::DOUBLE / m::DOUBLE AS support FROM r WHERE place = 1"
    )


@query("pair_diffs", f"WITH p AS ({W.seasonal_sql()}) {_DIFF_SQL}")
def _(spark, sf):
    return diffs.difference_list(W.seasonal(spark, sf), ["nation"])


def _one_place(spark, sf):
    return W.seasonal(spark, sf).where("nation = 'NATION_0'").drop("nation")


_ITEM_QTY = W.items_sql("l_quantity")


@query("tightest", _tight_sql("SELECT * FROM (" + W.seasonal_sql() + ") WHERE nation = 'NATION_0'", "0.8"))
def _(spark, sf):
    return best.tightest_of_points(_one_place(spark, sf), ["0.8"]).drop("s")


@query("tightest_by_nation", " UNION ALL ".join(f"SELECT {s} AS s, * FROM ({_tight_sql(W.seasonal_sql(), s, 'nation')})" for s in ("0.8", "0.9")))
def _(spark, sf):
    return best.tightest_of_points(W.seasonal(spark, sf), ["0.8", "0.9"], ["nation"]).withColumn("s", F.col("s").cast("decimal(2,1)"))


@query("tightest_offset", _tight_sql("SELECT * FROM (" + W.seasonal_sql() + ") WHERE nation = 'NATION_0'", "0.8", offset=True))
def _(spark, sf):
    return best.tightest_of_points(_one_place(spark, sf), ["0.8"], variant="offset").drop("s")


@query("tightest_refined", _tight_sql("SELECT * FROM (" + W.seasonal_sql() + ") WHERE nation = 'NATION_0'", "0.8"))
def _(spark, sf):
    return best.refine_tightest(_one_place(spark, sf), "0.8", cuts_per_round=16, rounds=2, budget=100)


@query("tightest_approximate")
def _(spark, sf):
    """The range found from draws, its support among the draws, its exact support, and whether the bound on their distance holds."""
    p = W.orders(spark, sf)
    about = best.approximate_tightest(p, "0.8", 5000, _SEED)
    r = about.select("lo", "hi", F.col("support").alias("drawn"), "slack")
    claim = r.select(F.lit(0).alias("sid"), "lo", "hi", F.lit("closed").alias("bounds"))
    true = exact.support_batch(p, claim).select("hits", "pairs", F.col("support").alias("exact"))
    return r.crossJoin(F.broadcast(true)).withColumn("abs_error", F.abs(F.col("drawn") - F.col("exact"))).withColumn("bound_holds", F.col("abs_error") <= F.col("slack"))


@query("best_range", _best_sql(W.events_sql(kind="view"), 3000))
def _(spark, sf):
    return best.best_range(diffs.pair_differences(W.events(spark, sf, kind="view").drop("event_type", "user_id")), 3000)


@query("best_range_by_nation", _best_sql(W.seasonal_sql(), 20_000_000, "nation"))
def _(spark, sf):
    return best.best_of_points(W.seasonal(spark, sf), [20_000_000], ["nation"])


@query("best_range_halfopen", _best_sql(_ITEM_QTY, 1000, half_open=True))
def _(spark, sf):
    return best.best_range(diffs.pair_differences(W.items(spark, sf, "l_quantity").drop("ticker")), 1000, bounds="closed_open")


@query("best_range_offset", _best_sql(_ITEM_QTY, 1000, offset=True))
def _(spark, sf):
    return best.best_range(diffs.pair_differences(W.items(spark, sf, "l_quantity").drop("ticker")), 1000, variant="offset")


_GRID_EPS = 500_000


@query("best_range_grid", f"WITH p AS ({W.orders_sql()}), b AS (SELECT * FROM p WHERE side = 'b'), e AS (SELECT * FROM p WHERE side = 'e'), g AS (SELECT (SELECT min(y) FROM e) - (SELECT max(y) FROM b) AS a, (SELECT max(y) FROM e) - (SELECT min(y) FROM b) - 5000000 AS z), k AS (SELECT unnest(range(a, z + 1, {_GRID_EPS})) AS lo FROM g), d AS (SELECT e.y - b.y AS diff, count(*) AS c FROM b, e GROUP BY 1), r AS (SELECT lo, sum(c) AS hits FROM k JOIN d ON diff BETWEEN lo AND lo + 5000000 GROUP BY lo), m AS (SELECT sum(c) AS pairs FROM d) SELECT lo, lo + 5000000 AS hi, 5000000::BIGINT AS width, hits::BIGINT AS hits, pairs::BIGINT AS pairs, hits::DOUBLE / pairs::DOUBLE AS support FROM r, m ORDER BY hits DESC, lo LIMIT 1")
def _(spark, sf):
    return best.best_range_grid(W.orders(spark, sf), 5_000_000, _GRID_EPS)


@query("explain", "SELECT 'stated' AS kind, 200::BIGINT AS lo, 500::BIGINT AS hi, hits, pairs, support FROM (" + W.pairs_sql(_ITEM_QTY, "e.y - b.y > 200 AND e.y - b.y < 500") + ") UNION ALL SELECT 'best', lo, hi, hits, pairs, support FROM (" + _best_sql(_ITEM_QTY, 300) + ") UNION ALL SELECT 'tightest', lo, hi, hits, pairs, support FROM (" + _tight_sql("SELECT * FROM (" + _ITEM_QTY + ") WHERE ticker % 10 = ticker % 10 AND false", "0.8").replace("AND false", "AND true") + ")")
def _(spark, sf):
    return best.explain_claim(W.items(spark, sf, "l_quantity").drop("ticker"), Statement(200, 500), "0.8")


# --- sweeps of the experiments ---------------------------------------------------

_ONE = "SELECT * FROM (" + W.seasonal_sql() + ") WHERE nation = 'NATION_0'"


_SHARES = ("0.1", "0.3", "0.5", "0.7", "0.8", "0.9", "0.95", "0.99")


@query("tightest_vs_s", " UNION ALL ".join(f"SELECT {s}::DOUBLE AS s, * FROM ({_tight_sql(_ONE, s)})" for s in _SHARES))
def _(spark, sf):
    return best.tightest_of_points(_one_place(spark, sf), _SHARES).withColumn("s", F.col("s").cast("double"))


_WIDTHS = (1_000_000, 5_000_000, 10_000_000, 20_000_000, 40_000_000)


@query("best_vs_width", " UNION ALL ".join(_best_sql(_ONE, d).join(["SELECT * FROM (", ")"]) for d in _WIDTHS))
def _(spark, sf):
    return best.best_of_points(_one_place(spark, sf), _WIDTHS)


@query("est_abs_error", f"WITH {_pair_draw_sql(W.orders_sql(), str(_N), 1)}, m AS (SELECT avg(CASE WHEN ye > yb THEN 1.0 ELSE 0.0 END) AS est, count(*) AS n FROM g), x AS ({_F1}) SELECT round(est, 9) AS estimate, round(support, 9) AS support, round(abs(est - support), 9) AS abs_error, round({_Z} * sqrt(est * (1 - est) / n), 9) AS err FROM m, x")
def _(spark, sf):
    p = W.orders(spark, sf)
    est = sampling.support_pair_sample(p, UP, _N, seed=_SEED).select(F.col("support").alias("est"), "err")
    both = est.crossJoin(F.broadcast(exact.support_cumulative(p, UP).select("support")))
    return both.select(F.round("est", 9).alias("estimate"), F.round("support", 9).alias("support"), F.round(F.abs(F.col("est") - F.col("support")), 9).alias("abs_error"), F.round("err", 9).alias("err"))


_SIZES = (25, 100)


@query("var_vs_budget", " UNION ALL ".join(f"SELECT * FROM ({_study_sql(W.events_sql(kind='view'), n)})" for n in _SIZES))
def _(spark, sf):
    return variance.variance_study(W.events(spark, sf, kind="view"), UP, list(_SIZES)).withColumn("variance", F.round("variance", 9))


_VIEWS = W.events_sql(kind="view")


@query("var_vs_support", " UNION ALL ".join(f"SELECT {s}::DOUBLE AS s, * FROM ({_study_sql(_VIEWS, 25, f'SELECT lo, hi FROM ({_tight_sql(_VIEWS, s)})')})" for s in ("0.2", "0.5", "0.8")))
def _(spark, sf):
    """Variances of the samplers for statements of rising support: the tightest ranges with a fifth, half and four fifths of all pairs."""
    p = W.events(spark, sf, kind="view")
    d = diffs.pair_differences(p.drop("event_type", "user_id"))
    parts = []
    for s in ("0.2", "0.5", "0.8"):
        r = best.tightest_range(d, s).first()
        if r is not None:
            parts.append(variance.variance_study(p, Statement(r.lo, r.hi, "closed"), [25]).select(F.lit(float(s)).alias("s"), "method", "n", F.round("variance", 9).alias("variance")))
    return reduce(lambda a, b: a.unionAll(b), parts) if parts else spark.createDataFrame([], "s double, method string, n int, variance double")


_QUARTERS = (1, 2, 4)


def _first_quarters(points, k: int):
    """The first k quarters of each side by time: the experiments' growing n."""
    ranked = global_rank(points, ["side"], "t", "id")
    sizes = points.groupBy("side").agg(F.count("*").alias("size"))  # two rows
    return ranked.join(F.broadcast(sizes), "side").where(F.col("rank") * 4 < F.col("size") * k).drop("rank", "size")


def _quarters_sql(points: str, k: int) -> str:
    return f"SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY side ORDER BY t, id) - 1 AS place, count(*) OVER (PARTITION BY side) AS size FROM ({points})) WHERE place * 4 < size * {k}"


def _grows(sql) -> str:
    return " UNION ALL ".join(f"SELECT {k}::INT AS quarters, * FROM ({sql(k)})" for k in _QUARTERS)


def _growing(points, method):
    return reduce(lambda a, b: a.unionAll(b), [method(_first_quarters(points, k)).select(F.lit(k).alias("quarters"), "*") for k in _QUARTERS])


@query("sup_vs_n", _grows(lambda k: W.pairs_sql(_quarters_sql(W.orders_sql(), k), W.UP)))
def _(spark, sf):
    return _growing(W.orders(spark, sf), lambda p: exact.support_cumulative(p, UP))


@query("tightest_vs_n", _grows(lambda k: _tight_sql(_quarters_sql(_VIEWS, k), "0.8")))
def _(spark, sf):
    return _growing(W.events(spark, sf, kind="view").drop("event_type", "user_id"), lambda p: best.tightest_range(diffs.pair_differences(p), "0.8"))


@query("best_vs_n", _grows(lambda k: _best_sql(_quarters_sql(_VIEWS, k), 3000)))
def _(spark, sf):
    return _growing(W.events(spark, sf, kind="view").drop("event_type", "user_id"), lambda p: best.best_range(diffs.pair_differences(p), 3000))


@query("best_refined", _best_sql(_VIEWS, 3000))
def _(spark, sf):
    return best.refine_best(W.events(spark, sf, kind="view").drop("event_type", "user_id"), 3000)


@query("sup_sorted_pairs_points", _BY_NATION)
def _(spark, sf):
    return exact.support_sorted_pairs(W.seasonal(spark, sf), DOWN, ["nation"])


_RANKED = f"SELECT side, row_number() OVER (ORDER BY t, id) - 1 AS t, y, w FROM ({W.orders_sql(W.LONG)})"


@query("sup_rank_lag", W.pairs_sql(_RANKED, W.UP, "e.t - b.t BETWEEN 200 AND 700"))
def _(spark, sf):
    return constrained.support_rank_lag(W.orders(spark, sf, W.LONG), UP, Lag(200, 700))


_HEAVY = W.orders_sql(W.LONG).replace("1 AS w", "o_orderkey % 7 + 1 AS w")
_HEAVY_LAG = f"WITH p AS ({_HEAVY}), j AS (SELECT b.w * e.w AS w, e.y > b.y AS hit FROM p b JOIN p e ON b.side = 'b' AND e.side = 'e' AND e.t - b.t BETWEEN 180 AND 360) SELECT (sum(w) FILTER (hit))::BIGINT AS hits, sum(w)::BIGINT AS pairs, (sum(w) FILTER (hit))::DOUBLE / sum(w)::DOUBLE AS support FROM j"

for _name, _strategy in (("sup_weighted_lag", "auto"), ("sup_weighted_halo", "halo"), ("sup_weighted_dyadic", "dyadic")):
    query(_name, _HEAVY_LAG)(lambda spark, sf, s=_strategy: constrained.support_sliding(W.orders(spark, sf, W.LONG).withColumn("w", F.col("id") % 7 + 1), UP, Lag(180, 360), strategy=s))


@query("sup_claim", _F7)
def _(spark, sf):
    claim = Claim(PointSchema("o_totalprice", ["o_orderdate"]), UP, W.between("o_orderdate", W.LONG), Lag(180 * DAY_US, 361 * DAY_US - 1))
    return facade.support(W.table(spark, sf, "orders").withColumn("o_orderdate", F.to_timestamp(F.to_date("o_orderdate"))), claim, scale=100, point_id="o_orderkey").drop("method")


# --- workloads -----------------------------------------------------------------


@query("sup_tickers", W.pairs_sql(W.items_sql("l_extendedprice", W.TICKERS), W.UP, by="ticker"))
def _(spark, sf):
    return exact.support_cumulative(W.items(spark, sf, "l_extendedprice", W.TICKERS), UP, ["ticker"]).where("pairs > 0")


@query("sup_events_by_type", W.pairs_sql(W.events_sql(), "e.y - b.y > 1000", by="event_type"))
def _(spark, sf):
    return exact.support_cumulative(W.events(spark, sf), Statement(1000, None), ["event_type"])


@query("sup_by_user", W.pairs_sql(W.events_sql(), W.UP, by="user_id"))
def _(spark, sf):
    return exact.support_cumulative(W.events(spark, sf), UP, ["user_id"]).where("pairs > 0")


@query("sup_classifier", W.pairs_sql(W.QUALITY_SQL, W.UP))
def _(spark, sf):
    return exact.support_cumulative(W.quality(spark, sf), UP)


@query("sup_items_price", W.pairs_sql(W.items_sql("l_quantity"), W.UP))
def _(spark, sf):
    return exact.support_cumulative(W.items(spark, sf, "l_quantity"), UP)


from . import surroundings  # noqa: E402  the operators around the methods

QUERIES.update(surroundings.QUERIES)
ORACLE_SQL.update(surroundings.ORACLE_SQL)
