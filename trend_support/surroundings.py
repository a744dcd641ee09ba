"""Operators, sources, sinks and functions that users of the support methods need, one query each."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from . import workloads as W
from .functions.udfs import grouped_support, length_target, trendlines
from .model import Statement, parse_statement, vector_distance
from .operators import constrained, exact, ranking
from .sources.series import TableSeries
from .sources.storage import read_statements, work_folder, write_partitioned
from .streaming import support_stream as S

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLE_SQL[name] = sql
        return f

    return add


T = W.table
CENTS = "CAST(round(o_totalprice * 100) AS BIGINT)"
IN_97 = "o_orderdate >= TIMESTAMP '1997-01-01' AND o_orderdate < TIMESTAMP '1998-01-01'"


def in_97():
    return (F.col("o_orderdate") >= W.moment("1997-01-01")) & (F.col("o_orderdate") < W.moment("1998-01-01"))


# --- scans, projections, filters -------------------------------------------------


@query("scan_pruned", f"SELECT o_orderkey, o_orderdate, {CENTS} AS y FROM orders WHERE {IN_97}")
def _(spark, sf):
    return T(spark, sf, "orders").where(in_97()).select("o_orderkey", "o_orderdate", W.scaled("o_totalprice").alias("y"))


@query("scan_csv_json")
def _(spark, sf):
    rows = T(spark, sf, "nation").select(F.concat(F.lit("s"), F.col("n_nationkey")).alias("sid"), F.when(F.col("n_nationkey") > 0, F.col("n_nationkey") * 100).cast("long").alias("lo"), F.lit(None).cast("long").alias("hi"), F.lit("open").alias("bounds"))
    a, b = work_folder(spark, "csv"), work_folder(spark, "json")
    rows.write.option("header", True).csv(a)
    rows.write.json(b)
    return read_statements(spark, a).select(F.lit("csv").alias("kind"), "*").unionAll(read_statements(spark, b, "json").select(F.lit("json").alias("kind"), "*"))


@query("scan_stream", "SELECT event_id, event_type FROM events")
def _(spark, sf):
    return S.appended(S.event_stream(spark, f"{sf}/events.parquet").select("event_id", "event_type"))


@query("scan_datasource", "SELECT count(*) AS n, sum(CAST(round(value * 100) AS BIGINT))::BIGINT AS total FROM events")
def _(spark, sf):
    spark.dataSource.register(TableSeries)
    series = spark.read.format("trend_series").option("path", f"{sf}/events.parquet").option("t", "event_id").option("y", "value").load()
    return series.agg(F.count("*").alias("n"), F.sum(W.scaled("y")).alias("total"))


@query("sink_partitioned", f"SELECT month(o_orderdate) AS month, count(*) AS n, sum({CENTS})::BIGINT AS total FROM orders WHERE {IN_97} GROUP BY 1")
def _(spark, sf):
    path = work_folder(spark, "partitioned")
    o = T(spark, sf, "orders").where(in_97()).select(F.month("o_orderdate").alias("month"), W.scaled("o_totalprice").alias("y"))
    write_partitioned(o, path, ["month"])
    write_partitioned(o.where("month = 3"), path, ["month"])  # replaces one partition, keeps the others
    return spark.read.schema("y long, month int").parquet(path).groupBy("month").agg(F.count("*").alias("n"), F.sum("y").alias("total"))


@query("sink_foreach_batch", "SELECT event_type, CAST(round(value) AS BIGINT) AS v, count(*) AS n FROM events GROUP BY 1, 2")
def _(spark, sf):
    e = S.event_stream(spark, f"{sf}/events.parquet")
    return S.latest(e.groupBy("event_type", F.round("value").cast("long").alias("v")).agg(F.count("*").alias("n")))


@query("proj_scaled", "SELECT l_orderkey, l_linenumber, CAST(round(l_discount * 100) AS BIGINT) AS discount, CAST(round(l_extendedprice * 100) AS BIGINT) AS price FROM lineitem")
def _(spark, sf):
    return T(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", W.scaled("l_discount").alias("discount"), W.scaled("l_extendedprice").alias("price"))


@query("proj_null_drop", "SELECT count(v) AS kept, count(*) - count(v) AS dropped, sum(v)::BIGINT AS total FROM (SELECT CASE WHEN event_id % 17 <> 0 THEN CAST(round(value * 100) AS BIGINT) END AS v FROM events)")
def _(spark, sf):
    e = T(spark, sf, "events").select(F.when(F.col("event_id") % 17 != 0, W.scaled("value")).alias("v"))
    return e.agg(F.count("v").alias("kept"), F.count_if(F.col("v").isNull()).alias("dropped"), F.sum("v").alias("total"))


@query("filter_region_pair", f"SELECT side, count(*) AS n FROM ({W.orders_sql()}) GROUP BY side")
def _(spark, sf):
    return W.orders(spark, sf).groupBy("side").agg(F.count("*").alias("n"))


@query("filter_calendar", "SELECT isodow(o_orderdate) - 1 AS weekday, count(*) AS n FROM orders WHERE month(o_orderdate) IN (6, 7, 8) GROUP BY 1")
def _(spark, sf):
    return T(spark, sf, "orders").where(F.month("o_orderdate").isin(6, 7, 8)).groupBy(F.weekday("o_orderdate").cast("long").alias("weekday")).agg(F.count("*").alias("n"))


@query("filter_in_statement", f"SELECT count(*) FILTER (d > 0 AND d < 1000000) AS open, count(*) FILTER (d >= 0 AND d <= 1000000) AS closed, count(*) FILTER (d >= 0 AND d < 1000000) AS closed_open, count(*) FILTER (d > 0 AND d <= 1000000) AS open_closed FROM (SELECT {CENTS} - 15000000 AS d FROM orders)")
def _(spark, sf):
    d = T(spark, sf, "orders").select((W.scaled("o_totalprice") - 15000000).alias("d"))
    return d.agg(*[F.count_if(Statement(0, 1000000, b).holds(F.col("d"))).alias(b) for b in ("open", "closed", "closed_open", "open_closed")])


# --- joins -------------------------------------------------------------------


def _places(spark, sf, hint=None):
    o = T(spark, sf, "orders").select("o_orderkey", "o_custkey", W.scaled("o_totalprice").alias("y"))
    c = T(spark, sf, "customer").select("c_custkey", "c_nationkey")
    n = F.broadcast(T(spark, sf, "nation").select("n_nationkey", "n_name"))
    j = o.join(c.hint(hint) if hint else c, o.o_custkey == c.c_custkey)
    return j.join(n, F.col("c_nationkey") == n.n_nationkey)


@query("join_hash_dim", f"SELECT n_name, count(*) AS n, sum({CENTS})::BIGINT AS total FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
def _(spark, sf):
    return _places(spark, sf).groupBy("n_name").agg(F.count("*").alias("n"), F.sum("y").alias("total"))


_BIG = "SELECT o_orderpriority, count(*) AS n, sum(CAST(round(l_extendedprice * 100) AS BIGINT))::BIGINT AS total FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1"

for _name, _hint in (("join_sort_merge", "merge"), ("join_shuffle_hash", "shuffle_hash")):

    def _join(spark, sf, hint=_hint):
        l = T(spark, sf, "lineitem").select("l_orderkey", W.scaled("l_extendedprice").alias("y"))
        o = T(spark, sf, "orders").select("o_orderkey", "o_orderpriority")
        return l.join(o.hint(hint), l.l_orderkey == o.o_orderkey).groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum("y").alias("total"))

    query(_name, _BIG)(_join)


@query("join_nested_loop", W.pairs_sql(W.seasonal_sql(), W.DOWN))
def _(spark, sf):
    return exact.support_all_pairs(W.seasonal(spark, sf).drop("nation", "region"), Statement(None, 0))


@query("join_range_bins", f"WITH p AS ({W.orders_sql(W.LONG)}) SELECT e.t - b.t AS lag, count(*) AS n FROM (SELECT * FROM p WHERE side = 'b') b JOIN (SELECT * FROM p WHERE side = 'e') e ON e.t - b.t BETWEEN 180 AND 190 GROUP BY 1")
def _(spark, sf):
    from .model import Lag

    return constrained.lag_pairs(W.orders(spark, sf, W.LONG), Lag(180, 190)).groupBy((F.col("e_t") - F.col("t")).cast("long").alias("lag")).agg(F.count("*").alias("n"))


@query("join_interval", "SELECT a.event_type, count(*) AS n FROM (SELECT * FROM events WHERE event_type = 'error') a JOIN events b ON b.user_id = a.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR GROUP BY 1")
def _(spark, sf):
    e = T(spark, sf, "events")
    hour = lambda c: F.floor(W.micros(c) / 21_600_000_000)
    a = e.where("event_type = 'error'").select("user_id", F.col("ts").alias("t0"), "event_type").withColumn("bin", F.explode(F.sequence(hour("t0"), hour("t0") + 1)))
    b = e.select("user_id", "ts", hour("ts").alias("bin"))
    near = a.join(b, ["user_id", "bin"]).where("ts > t0 AND ts <= t0 + INTERVAL 6 HOURS")
    return near.groupBy("event_type").agg(F.count("*").alias("n"))


_ASOF = "SELECT o.o_orderkey, max_by(s.y, s.t) AS found FROM (SELECT o_orderkey, o_custkey AS k, date_diff('day', DATE '1970-01-01', o_orderdate::DATE) AS t FROM orders WHERE month(o_orderdate) = 6) o LEFT JOIN s ON s.k = o.k AND s.t {op} o.t GROUP BY 1"
_SERIES = f"WITH s AS (SELECT o_custkey AS k, date_diff('day', DATE '1970-01-01', o_orderdate::DATE) AS t, max({CENTS}) AS y FROM orders WHERE month(o_orderdate) <> 6 GROUP BY 1, 2) "


def _asof(spark, sf, direction):
    o = T(spark, sf, "orders").select("o_orderkey", F.col("o_custkey").alias("k"), W.day("o_orderdate").alias("t"), F.month("o_orderdate").alias("m"), W.scaled("o_totalprice").alias("c"))
    s = o.where("m <> 6").groupBy("k", "t").agg(F.max("c").alias("y"))
    return ranking.asof(o.where("m = 6").select("k", "t", "o_orderkey"), s, ["k"], "t", "y", direction).select("o_orderkey", "found")


@query("join_asof_back", _SERIES + _ASOF.format(op="<="))
def _(spark, sf):
    return _asof(spark, sf, "back")


@query("join_asof_fwd", _SERIES + _ASOF.format(op=">=").replace("max_by", "min_by"))
def _(spark, sf):
    return _asof(spark, sf, "forward")


@query("join_theta", "SELECT s_suppkey, count(*) AS n FROM supplier JOIN nation ON s_nationkey < n_nationkey AND s_acctbal > n_nationkey * 300 GROUP BY 1")
def _(spark, sf):
    s, n = T(spark, sf, "supplier").select("s_suppkey", "s_nationkey", "s_acctbal"), F.broadcast(T(spark, sf, "nation").select("n_nationkey"))
    return s.join(n, (s.s_nationkey < n.n_nationkey) & (s.s_acctbal > n.n_nationkey * 300)).groupBy("s_suppkey").agg(F.count("*").alias("n"))


_VALID = f"WITH p AS ({W.seasonal_sql()})"


@query("join_semi", f"{_VALID} SELECT id, y FROM p b WHERE side = 'b' AND EXISTS (SELECT 1 FROM p e WHERE e.side = 'e' AND e.nation = b.nation AND e.t - b.t BETWEEN 150 AND 200)")
def _(spark, sf):
    p = W.seasonal(spark, sf)
    e = p.where("side = 'e'").select(F.col("nation").alias("n2"), F.col("t").alias("t2"))
    return p.where("side = 'b'").join(e, (F.col("nation") == F.col("n2")) & (F.col("t2") - F.col("t")).between(150, 200), "left_semi").select("id", "y")


@query("join_anti", f"{_VALID} SELECT id, y FROM p b WHERE side = 'b' AND NOT EXISTS (SELECT 1 FROM p e WHERE e.side = 'e' AND e.nation = b.nation AND e.t - b.t BETWEEN 120 AND 125)")
def _(spark, sf):
    p = W.seasonal(spark, sf)
    e = p.where("side = 'e'").select(F.col("nation").alias("n2"), F.col("t").alias("t2"))
    return p.where("side = 'b'").join(e, (F.col("nation") == F.col("n2")) & (F.col("t2") - F.col("t")).between(120, 125), "left_anti").select("id", "y")


@query("join_full_keys", f"WITH p AS ({W.items_sql('l_quantity', W.TICKERS)}), b AS (SELECT ticker, count(*) AS nb FROM p WHERE side = 'b' GROUP BY 1), e AS (SELECT ticker, count(*) AS ne FROM p WHERE side = 'e' GROUP BY 1) SELECT coalesce(b.ticker, e.ticker) AS ticker, nb, ne, nb * ne AS pairs FROM b FULL JOIN e ON b.ticker = e.ticker")
def _(spark, sf):
    p = W.items(spark, sf, "l_quantity", W.TICKERS)
    b = p.where("side = 'b'").groupBy("ticker").agg(F.count("*").alias("nb"))
    e = p.where("side = 'e'").groupBy("ticker").agg(F.count("*").alias("ne"))
    return b.join(e, "ticker", "full_outer").select("ticker", "nb", "ne", (F.col("nb") * F.col("ne")).alias("pairs"))


@query("join_lateral", "SELECT n_name, x.n FROM nation, LATERAL (SELECT count(*) AS n FROM supplier WHERE s_nationkey = n_nationkey AND s_acctbal > n_nationkey * 100) x")
def _(spark, sf):
    T(spark, sf, "nation").createOrReplaceTempView("ts_nation")
    T(spark, sf, "supplier").createOrReplaceTempView("ts_supplier")
    return spark.sql("SELECT n_name, x.n FROM ts_nation, LATERAL (SELECT count(*) AS n FROM ts_supplier WHERE s_nationkey = n_nationkey AND s_acctbal > n_nationkey * 100) x")


# --- aggregation ---------------------------------------------------------------


@query("agg_partial_final", f"SELECT side, y, sum(w)::BIGINT AS w FROM ({W.items_sql()}) GROUP BY 1, 2")
def _(spark, sf):
    return ranking.value_histogram(W.items(spark, sf), [])


@query("agg_distinct", "SELECT count(DISTINCT CAST(round(l_extendedprice * 100) AS BIGINT)) AS v, count(*) AS n FROM lineitem")
def _(spark, sf):
    return T(spark, sf, "lineitem").agg(F.count_distinct(W.scaled("l_extendedprice")).alias("v"), F.count("*").alias("n"))


@query("agg_approx_distinct")
def _(spark, sf):
    x = W.scaled("l_extendedprice")
    a = T(spark, sf, "lineitem").agg(F.approx_count_distinct(x, 0.02).alias("about"), F.count_distinct(x).alias("exactly"))
    return a.select((F.abs(F.col("about") - F.col("exactly")) <= F.col("exactly") * 0.08).alias("within_tolerance"))


def _by_place(spark, sf):
    return exact.support_cumulative(W.seasonal(spark, sf), Statement(None, 0), ["region", "nation"])


_PLACE = W.pairs_sql(W.seasonal_sql(), W.DOWN, by="region, nation")


def _grouped(kind: str) -> str:
    return f"WITH s AS ({_PLACE}) SELECT region, nation, GROUPING(region, nation) AS level, sum(hits)::BIGINT AS hits, sum(pairs)::BIGINT AS pairs FROM s GROUP BY {kind}"


def _report(df):
    return df.agg(F.grouping_id().alias("level"), F.sum("hits").alias("hits"), F.sum("pairs").alias("pairs"))


@query("agg_rollup", _grouped("ROLLUP (region, nation)"))
def _(spark, sf):
    return _report(_by_place(spark, sf).rollup("region", "nation"))


@query("agg_cube", _grouped("CUBE (region, nation)"))
def _(spark, sf):
    return _report(_by_place(spark, sf).cube("region", "nation"))


@query("agg_grouping_sets", _grouped("GROUPING SETS ((region), (nation), ())"))
def _(spark, sf):
    return _report(_by_place(spark, sf).groupingSets([["region"], ["nation"], []], "region", "nation"))


@query("agg_argminmax", f"WITH s AS ({_PLACE}) SELECT min_by(nation, (support, nation)) AS least, min(support) AS low, max_by(nation, (support, nation)) AS most, max(support) AS high FROM s")
def _(spark, sf):
    s = _by_place(spark, sf)
    o = F.struct("support", "nation")
    return s.agg(F.min_by("nation", o).alias("least"), F.min("support").alias("low"), F.max_by("nation", o).alias("most"), F.max("support").alias("high"))


@query("agg_filtered", f"SELECT count(*) FILTER (side = 'b') AS begins, sum(CASE WHEN side = 'e' THEN y END)::BIGINT AS end_total, count(*) FILTER (side = 'e' AND y > 20000000) AS dear FROM ({W.orders_sql()})")
def _(spark, sf):
    return W.orders(spark, sf).agg(F.expr("count_if(side = 'b')").alias("begins"), F.sum(F.when(F.col("side") == "e", F.col("y"))).alias("end_total"), F.expr("count_if(side = 'e' AND y > 20000000)").alias("dear"))


@query("agg_moments", "SELECT event_type, round(avg(value), 6) AS mean, round(var_samp(value), 6) AS variance, round(stddev_samp(value), 6) AS sd FROM events GROUP BY 1")
def _(spark, sf):
    return T(spark, sf, "events").groupBy("event_type").agg(F.round(F.avg("value"), 6).alias("mean"), F.round(F.var_samp("value"), 6).alias("variance"), F.round(F.stddev_samp("value"), 6).alias("sd"))


@query("agg_percentile", "SELECT event_type, round(quantile_cont(value, 0.5), 6) AS median, round(quantile_cont(value, 0.9), 6) AS p90 FROM events GROUP BY 1")
def _(spark, sf):
    return T(spark, sf, "events").groupBy("event_type").agg(F.round(F.percentile("value", F.lit(0.5)), 6).alias("median"), F.round(F.percentile("value", F.lit(0.9)), 6).alias("p90"))


@query("agg_kll_rank")
def _(spark, sf):
    x = T(spark, sf, "lineitem").select("l_extendedprice")
    sketch = x.agg(F.expr("kll_sketch_agg_double(l_extendedprice)").alias("k"))
    about = sketch.select(F.expr("kll_sketch_get_rank_double(k, 30000D)").alias("about"))
    true = x.agg((F.expr("count_if(l_extendedprice <= 30000)") / F.count("*")).alias("exactly"))
    return about.crossJoin(true).select((F.abs(F.col("about") - F.col("exactly")) < 0.03).alias("within_tolerance"))


# --- windows, order, sets ---------------------------------------------------------


@query("win_rank_family", f"SELECT id, nation, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS q, round(percent_rank() OVER w, 9) AS pr, round(cume_dist() OVER (PARTITION BY nation ORDER BY y), 9) AS cd FROM ({W.seasonal_sql()}) WINDOW w AS (PARTITION BY nation ORDER BY y, id)")
def _(spark, sf):
    w = Window.partitionBy("nation").orderBy("y", "id")
    v = Window.partitionBy("nation").orderBy("y")
    return W.seasonal(spark, sf).select("id", "nation", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(w).alias("q"), F.round(F.percent_rank().over(w), 9).alias("pr"), F.round(F.cume_dist().over(v), 9).alias("cd"))


@query("win_lead_lag", f"SELECT nation, id, lead(t) OVER w - t AS width, y - lag(y) OVER w AS change FROM ({W.seasonal_sql()}) WINDOW w AS (PARTITION BY nation ORDER BY t, id)")
def _(spark, sf):
    w = Window.partitionBy("nation").orderBy("t", "id")
    return W.seasonal(spark, sf).select("nation", "id", (F.lead("t").over(w) - F.col("t")).cast("long").alias("width"), (F.col("y") - F.lag("y").over(w)).alias("change"))


@query("win_rows_frame", "SELECT l_partkey, l_orderkey, l_linenumber, sum(CAST(l_quantity AS BIGINT)) OVER (PARTITION BY l_partkey ORDER BY l_shipdate, l_orderkey, l_linenumber, l_quantity ROWS UNBOUNDED PRECEDING)::BIGINT AS running FROM lineitem")
def _(spark, sf):
    w = Window.partitionBy("l_partkey").orderBy("l_shipdate", "l_orderkey", "l_linenumber", "l_quantity").rowsBetween(Window.unboundedPreceding, 0)
    l = T(spark, sf, "lineitem")
    return l.select("l_partkey", "l_orderkey", "l_linenumber", F.sum(F.col("l_quantity").cast("long")).over(w).alias("running"))


@query("win_range_frame", f"SELECT nation, id, count(*) OVER (PARTITION BY nation ORDER BY y RANGE BETWEEN CURRENT ROW AND 1000000 FOLLOWING) AS near FROM ({W.seasonal_sql()})")
def _(spark, sf):
    return W.seasonal(spark, sf).select("nation", "id", F.count("*").over(Window.partitionBy("nation").orderBy("y").rangeBetween(0, 1000000)).alias("near"))


@query("win_interval_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 12 HOUR PRECEDING AND CURRENT ROW) AS n FROM events")
def _(spark, sf):
    return T(spark, sf, "events").selectExpr("event_id", "count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 12 HOURS PRECEDING AND CURRENT ROW) AS n")


@query("win_first_last", "SELECT event_id, last_value(CASE WHEN event_type = 'purchase' THEN CAST(round(value * 100) AS BIGINT) END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS last_bought FROM events")
def _(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return T(spark, sf, "events").select("event_id", F.last(F.when(F.col("event_type") == "purchase", W.scaled("value")), ignorenulls=True).over(w).alias("last_bought"))


@query("sort_total", f"SELECT id, nation, y FROM ({W.seasonal_sql()}) ORDER BY y, id")
def _(spark, sf):
    return W.seasonal(spark, sf).select("id", "nation", "y").orderBy("y", "id")


@query("topk_global", f"WITH s AS ({_PLACE}) SELECT nation, support FROM s ORDER BY support, nation LIMIT 5")
def _(spark, sf):
    return _by_place(spark, sf).select("nation", "support").orderBy("support", "nation").limit(5)


@query("topk_per_key", f"SELECT nation, id, y FROM (SELECT *, row_number() OVER (PARTITION BY nation ORDER BY y DESC, id) AS k FROM ({W.seasonal_sql()})) WHERE k <= 3")
def _(spark, sf):
    w = Window.partitionBy("nation").orderBy(F.desc("y"), "id")
    return W.seasonal(spark, sf).withColumn("k", F.row_number().over(w)).where("k <= 3").select("nation", "id", "y")


@query("set_union", f"SELECT v, kind, count(*) AS n FROM (SELECT y AS v, 'data' AS kind FROM ({W.items_sql()}) WHERE side = 'e' UNION ALL SELECT y + 2, 'query' FROM ({W.items_sql()}) WHERE side = 'b') GROUP BY 1, 2")
def _(spark, sf):
    p = W.items(spark, sf)
    rows = p.where("side = 'e'").select(F.col("y").alias("v"), F.lit("data").alias("kind")).unionByName(p.where("side = 'b'").select((F.col("y") + 2).alias("v"), F.lit("query").alias("kind")))
    return rows.groupBy("v", "kind").agg(F.count("*").alias("n"))


@query("set_intersect", "SELECT count(*) AS both_regions FROM (SELECT o_orderkey FROM orders WHERE o_totalprice > 100000 INTERSECT SELECT o_orderkey FROM orders WHERE month(o_orderdate) = 6)")
def _(spark, sf):
    o = T(spark, sf, "orders")
    return o.where("o_totalprice > 100000").select("o_orderkey").intersect(o.where(F.month("o_orderdate") == 6).select("o_orderkey")).agg(F.count("*").alias("both_regions"))


@query("set_except", "SELECT l_partkey, count(*) AS n FROM (SELECT l_partkey, l_quantity FROM lineitem EXCEPT ALL SELECT l_partkey, l_quantity FROM lineitem WHERE l_discount > 0.05) GROUP BY 1")
def _(spark, sf):
    l = T(spark, sf, "lineitem")
    return l.select("l_partkey", "l_quantity").exceptAll(l.where("l_discount > 0.05").select("l_partkey", "l_quantity")).groupBy("l_partkey").agg(F.count("*").alias("n"))


# --- functions, subqueries ---------------------------------------------------------


@query("fn_date", "SELECT o_orderkey, date_trunc('month', o_orderdate)::DATE AS month_start, (o_orderdate + INTERVAL 12 MONTH)::DATE AS year_on, date_diff('day', DATE '1995-01-01', o_orderdate::DATE) AS days, epoch_us(o_orderdate) AS us FROM orders")
def _(spark, sf):
    o = T(spark, sf, "orders")
    return o.select("o_orderkey", F.trunc("o_orderdate", "month").alias("month_start"), F.add_months("o_orderdate", 12).alias("year_on"), F.datediff(F.col("o_orderdate").cast("date"), F.lit("1995-01-01").cast("date")).cast("long").alias("days"), W.micros("o_orderdate").alias("us"))


@query("fn_math", "SELECT event_id, round(exp(-0.5 * value / 50), 6) AS weight, round(sqrt(value), 6) AS root, round(log2(value + 1), 6) AS bits, floor(value)::BIGINT AS low, ceil(value)::BIGINT AS high, round(pow(value / 100, 2), 6) AS square FROM events")
def _(spark, sf):
    v = F.col("value")
    return T(spark, sf, "events").select("event_id", F.round(F.exp(F.lit(-0.5) * v / 50), 6).alias("weight"), F.round(F.sqrt(v), 6).alias("root"), F.round(F.log2(v + 1), 6).alias("bits"), F.floor(v).alias("low"), F.ceil(v).alias("high"), F.round(F.pow(v / 100, F.lit(2.0)), 6).alias("square"))


_TEXTS = ["(0, inf)", "[-3, 5]", "(-inf, 0)", "[2, 4)"]


@query("fn_string", "SELECT s.text, count(*) FILTER (" + " OR ".join(f"(s.text = '{t}' AND {c})" for t, c in zip(_TEXTS, ["d > 0", "d >= -3 AND d <= 5", "d < 0", "d >= 2 AND d < 4"], strict=True)) + ") AS hits FROM (SELECT unnest(" + repr(_TEXTS) + ") AS text) s, (SELECT CAST(round(o_totalprice / 10000) AS BIGINT) - 15 AS d FROM orders) o GROUP BY 1")
def _(spark, sf):
    d = T(spark, sf, "orders").select((F.round(F.col("o_totalprice") / 10000).cast("long") - 15).alias("d"))
    s = spark.createDataFrame([(t,) for t in _TEXTS], "text string")
    part = lambda i: F.trim(F.regexp_extract("text", r"^[\[(]\s*([^,]*),\s*([^\])]*)[\])]$", i)).cast("double")
    x = d.crossJoin(F.broadcast(s.withColumns({"lo": part(1), "hi": part(2)})))
    low = F.when(F.startswith("text", F.lit("[")), F.col("d") >= F.col("lo")).otherwise(F.col("d") > F.col("lo"))
    high = F.when(F.endswith("text", F.lit("]")), F.col("d") <= F.col("hi")).otherwise(F.col("d") < F.col("hi"))
    return x.groupBy("text").agg(F.count_if(low & high).alias("hits"))


@query("fn_statement_text", "SELECT (count(*) FILTER (d > -3 AND d <= 5)) AS hits FROM (SELECT CAST(round(o_totalprice / 10000) AS BIGINT) - 15 AS d FROM orders)")
def _(spark, sf):
    d = T(spark, sf, "orders").select((F.round(F.col("o_totalprice") / 10000).cast("long") - 15).alias("d"))
    return d.agg(F.count_if(parse_statement("(-3, 5]").holds(F.col("d"))).alias("hits"))


_V = "CAST(embedding AS DOUBLE[])"


@query("fn_array", f"SELECT vec_id, round(list_sum(list_transform({_V}, lambda x: abs(x - 0.1))), 6) AS l1, round(sqrt(list_sum(list_transform({_V}, lambda x: (x - 0.1) * (x - 0.1)))), 6) AS l2, round(list_max(list_transform({_V}, lambda x: abs(x - 0.1))), 6) AS linf FROM embeddings")
def _(spark, sf):
    c = [0.1] * 64
    return T(spark, sf, "embeddings").select("vec_id", F.round(vector_distance("embedding", c, 1), 6).alias("l1"), F.round(vector_distance("embedding", c, 2), 6).alias("l2"), F.round(vector_distance("embedding", c, "inf"), 6).alias("linf"))


@query("fn_map", f"WITH s AS ({W.pairs_sql(W.events_sql(), W.UP, by='event_type')}) SELECT string_agg(event_type, ',' ORDER BY event_type) FILTER (support > 0.49) AS high, count(*) AS keys FROM s")
def _(spark, sf):
    s = exact.support_cumulative(W.events(spark, sf), Statement(0, None), ["event_type"])
    m = s.agg(F.map_from_entries(F.collect_list(F.struct("event_type", "support"))).alias("m"))
    return m.select(F.array_join(F.array_sort(F.map_keys(F.map_filter("m", lambda _, v: v > 0.49))), ",").alias("high"), F.size("m").cast("long").alias("keys"))


@query("fn_json", "SELECT CAST(props->>'k' AS INTEGER) AS k, count(*) AS n, round(avg(value), 6) AS mean FROM events GROUP BY 1")
def _(spark, sf):
    e = T(spark, sf, "events").select(F.from_json("props", "k int").getField("k").alias("k"), "value")
    return e.groupBy("k").agg(F.count("*").alias("n"), F.round(F.avg("value"), 6).alias("mean"))


@query("fn_struct", f"{_VALID} SELECT b.id AS b_id, e.id AS e_id, e.y - b.y AS diff FROM (SELECT * FROM p WHERE side = 'b') b JOIN (SELECT * FROM p WHERE side = 'e') e ON b.nation = e.nation WHERE b.nation = 'NATION_1'")
def _(spark, sf):
    p = W.seasonal(spark, sf).where("nation = 'NATION_1'")
    b = p.where("side = 'b'").select(F.struct("id", "t", "y").alias("b"))
    e = p.where("side = 'e'").select(F.struct("id", "t", "y").alias("e"))
    line = b.crossJoin(e).select(F.struct(F.col("b"), F.col("e")).alias("line"))
    return line.select(F.col("line.b.id").alias("b_id"), F.col("line.e.id").alias("e_id"), (F.col("line.e.y") - F.col("line.b.y")).alias("diff"))


@query("fn_conditional", "SELECT event_type, CASE WHEN event_type = 'view' THEN NULL ELSE 0.5::DOUBLE END AS lo, (count(*) FILTER (value > 200))::DOUBLE / nullif(count(*) FILTER (value > 150), 0) AS ratio FROM events GROUP BY 1")
def _(spark, sf):
    g = T(spark, sf, "events").groupBy("event_type").agg(F.expr("count_if(value > 200)").alias("a"), F.expr("count_if(value > 150)").alias("b"))
    return g.select("event_type", F.when(F.col("event_type") != "view", F.lit(0.5)).alias("lo"), F.try_divide(F.col("a").cast("double"), F.nullif(F.col("b"), F.lit(0))).alias("ratio"))


@query("sub_scalar", f"WITH s AS ({_PLACE}) SELECT nation, support FROM s WHERE support < (SELECT sum(hits)::DOUBLE / sum(pairs) FROM s)")
def _(spark, sf):
    _by_place(spark, sf).createOrReplaceTempView("ts_place")
    return spark.sql("SELECT nation, support FROM ts_place WHERE support < (SELECT CAST(sum(hits) AS DOUBLE) / sum(pairs) FROM ts_place)")


@query("sub_exists", f"{_VALID} SELECT nation, count(*) AS n FROM p b WHERE side = 'b' AND EXISTS (SELECT 1 FROM p e WHERE e.side = 'e' AND e.nation = b.nation AND e.y > b.y + 20000000) GROUP BY 1")
def _(spark, sf):
    W.seasonal(spark, sf).createOrReplaceTempView("ts_points")
    return spark.sql("SELECT nation, count(*) AS n FROM ts_points b WHERE side = 'b' AND EXISTS (SELECT 1 FROM ts_points e WHERE e.side = 'e' AND e.nation = b.nation AND e.y > b.y + 20000000) GROUP BY 1")


# --- streaming ---------------------------------------------------------------


def _stream(spark, sf):
    return S.event_stream(spark, f"{sf}/events.parquet")


def _flat(df, keys):
    return df.select(F.col("w.start").cast("timestamp_ntz").alias("start"), *keys)


@query("str_tumbling", "SELECT time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '2024-01-01') AS start, event_type, count(*) AS n, sum(CAST(round(value * 100) AS BIGINT))::BIGINT AS total FROM events GROUP BY 1, 2")
def _(spark, sf):
    return _flat(S.latest(S.window_totals(_stream(spark, sf), "6 hours")), ["event_type", "n", "total"])


@query("str_sliding", "SELECT b + INTERVAL (k) HOUR AS start, event_type, count(*) AS n, sum(v)::BIGINT AS total FROM (SELECT time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '2024-01-01') AS b, event_type, CAST(round(value * 100) AS BIGINT) AS v FROM events), (SELECT unnest([0, -6]) AS k) GROUP BY 1, 2")
def _(spark, sf):
    return _flat(S.latest(S.window_totals(_stream(spark, sf), "12 hours", "6 hours")), ["event_type", "n", "total"])


@query("str_session", "SELECT min(ts) AS start, user_id, count(*) AS n FROM (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s")
def _(spark, sf):
    return _flat(S.latest(S.sessions(_stream(spark, sf), "2 hours")), ["user_id", "n"])


@query("str_watermark_late")
def _(spark, sf):
    return S.late_rows(spark, T(spark, sf, "events").select("event_id", "ts"))


@query("str_stateful_support", W.pairs_sql(W.events_sql(), W.UP, by="event_type"))
def _(spark, sf):
    return S.running_support(_stream(spark, sf), "2024-01-16", Statement(0, None))


@query("str_static_join", "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1")
def _(spark, sf):
    c = T(spark, sf, "customer").select("c_custkey", "c_mktsegment")
    return S.latest(_stream(spark, sf).join(c, F.col("user_id") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n")))


@query("str_dedup", "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def _(spark, sf):
    return S.without_replays(_stream(spark, sf)).groupBy("event_type").agg(F.count("*").alias("n"))


# --- user-defined functions, SQL ---------------------------------------------------


@query("udf_target", "SELECT doc_id, length(text) AS score FROM documents")
def _(spark, sf):
    return T(spark, sf, "documents").select("doc_id", length_target(F.col("text")).alias("score"))


@query("udaf_support", f"WITH s AS ({W.pairs_sql(W.events_sql(), W.UP, by='user_id')}) SELECT user_id, round(support, 9) AS support FROM s")
def _(spark, sf):
    g = W.events(spark, sf).groupBy("user_id").agg(F.round(grouped_support("side", "y"), 9).alias("support"))
    return g.where(~F.isnan("support"))


@query("udtf_trendlines", f"{_VALID} SELECT b.id AS b_id, b.y AS yb, e.y AS ye, e.y - b.y AS diff FROM (SELECT * FROM p WHERE side = 'b' AND nation = 'NATION_2') b, (SELECT * FROM p WHERE side = 'e' AND nation = 'NATION_2') e")
def _(spark, sf):
    p = W.seasonal(spark, sf).where("nation = 'NATION_2'")
    ends = p.where("side = 'e'").groupBy("nation").agg(F.collect_list("y").alias("ends"))  # one place's ends, for inspection
    p.where("side = 'b'").join(ends, "nation").select(F.col("id").alias("b_id"), "y", "ends").createOrReplaceTempView("ts_begins")
    spark.udtf.register("ts_trendlines", trendlines)
    return spark.sql("SELECT b_id, t.yb, t.ye, t.diff FROM ts_begins, LATERAL ts_trendlines(y, ends) t")


@query("sql_surface", f"SELECT n_name, count(*) AS n, round(avg({CENTS}), 4) AS mean FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey WHERE {IN_97} AND o_totalprice > 100000 GROUP BY 1 HAVING count(*) > 10")
def _(spark, sf):
    for t in ("orders", "customer", "nation"):
        T(spark, sf, t).createOrReplaceTempView(f"ts_{t}")
    text = """SELECT n_name, count(*) AS n, round(avg(CAST(round(o_totalprice * 100) AS BIGINT)), 4) AS mean FROM ts_orders JOIN ts_customer ON o_custkey = c_custkey JOIN ts_nation ON c_nationkey = n_nationkey
      WHERE o_orderdate >= CAST(:a AS TIMESTAMP_NTZ) AND o_orderdate < CAST(:b AS TIMESTAMP_NTZ) AND o_totalprice > :floor GROUP BY n_name HAVING count(*) > :least"""
    return spark.sql(text, args={"a": "1997-01-01", "b": "1998-01-01", "floor": 100000, "least": 10})
