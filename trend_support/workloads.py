"""Point sets of the experiment workloads on the given tables: Spark and SQL side by side.

Every set has (key.., side, t, id, y, w); targets are integers (cents,
hundredths), positions are day numbers or microseconds, ids are unique where ranks need them.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .model import Rect, SupportRegion


def table(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


def scaled(column: str, factor: int = 100) -> Column:
    return F.round(F.col(column) * factor).cast("long")


def day(column: str) -> Column:
    return F.datediff(F.col(column).cast("date"), F.lit("1970-01-01").cast("date"))


def moment(text: str) -> Column:
    return F.lit(text).cast("timestamp_ntz")


def micros(column: str) -> Column:
    """Microseconds since 1970 of a timestamp without zone, whatever the session's zone is."""
    clock = f"extract(HOUR FROM {column}) * 3600000000L + extract(MINUTE FROM {column}) * 60000000L + cast(extract(SECOND FROM {column}) * 1000000 AS BIGINT)"
    return F.expr(f"cast(datediff(cast({column} AS DATE), DATE '1970-01-01') AS BIGINT) * 86400000000L + {clock}")


def between(column: str, spans: tuple[tuple[str, str], tuple[str, str]]) -> SupportRegion:
    """Half-open time ranges of the begin and the end region."""
    (a, b), (c, d) = spans
    return SupportRegion(Rect({column: (moment(a), moment(b))}, "left"), Rect({column: (moment(c), moment(d))}, "left"))


def _side_sql(column: str, spans) -> tuple[str, str]:
    (a, b), (c, d) = spans
    in_b = f"{column} >= TIMESTAMP '{a}' AND {column} < TIMESTAMP '{b}'"
    in_e = f"{column} >= TIMESTAMP '{c}' AND {column} < TIMESTAMP '{d}'"
    return f"CASE WHEN {in_b} THEN 'b' ELSE 'e' END", f"({in_b}) OR ({in_e})"


YEARS = (("1995-01-01", "1996-01-01"), ("1998-01-01", "1999-01-01"))
SEASONS = (("1996-12-01", "1997-03-01"), ("1997-06-01", "1997-09-01"))
SHIPPED = (("1996-01-01", "1997-01-01"), ("1997-01-01", "1998-01-01"))
TICKERS = (("1995-01-01", "1996-01-01"), ("2000-01-01", "2001-01-01"))
LONG = (("1990-01-01", "1998-01-01"), ("1998-01-01", "2010-01-01"))
HALVES = (("2024-01-01", "2024-01-16"), ("2024-01-16", "2025-01-01"))
DAILY = (("1997-01-01", "1998-01-01"), ("1998-01-01", "1999-01-01"))
FAR = (("1990-01-01", "2010-01-01"), ("1990-01-01", "2010-01-01"))


def orders(spark, sf, spans=YEARS) -> DataFrame:
    df = table(spark, sf, "orders").select("o_orderkey", "o_orderdate", "o_totalprice")
    return between("o_orderdate", spans).tag(df).select("side", day("o_orderdate").alias("t"), F.col("o_orderkey").alias("id"), scaled("o_totalprice").alias("y"), F.lit(1).cast("long").alias("w"))


def orders_sql(spans=YEARS) -> str:
    side, where = _side_sql("o_orderdate", spans)
    return f"SELECT {side} AS side, date_diff('day', DATE '1970-01-01', o_orderdate::DATE) AS t, o_orderkey AS id, CAST(round(o_totalprice * 100) AS BIGINT) AS y, 1 AS w FROM orders WHERE {where}"


def seasonal(spark, sf) -> DataFrame:
    """Orders of a winter and the next summer with their place; small dimensions are joined by Spark's own choice."""
    o = between("o_orderdate", SEASONS).tag(table(spark, sf, "orders").select("o_orderkey", "o_custkey", "o_orderdate", "o_totalprice"))
    c = table(spark, sf, "customer").select("c_custkey", "c_nationkey")
    n = table(spark, sf, "nation").select("n_nationkey", "n_name", "n_regionkey")
    j = o.join(c, o.o_custkey == c.c_custkey).join(F.broadcast(n), c.c_nationkey == n.n_nationkey)  # nation is a fixed list of places
    return j.select(F.col("n_name").alias("nation"), F.col("n_regionkey").alias("region"), "side", day("o_orderdate").alias("t"), F.col("o_orderkey").alias("id"), scaled("o_totalprice").alias("y"), F.lit(1).cast("long").alias("w"))


def seasonal_sql() -> str:
    side, where = _side_sql("o_orderdate", SEASONS)
    return (
        f"SELECT n_name AS nation, n_regionkey AS region, {side} AS side, date_diff('day', DATE '1970-01-01', o_orderdate::DATE) AS t, o_orderkey AS id, CAST(round(o_totalprice * 100) AS BIGINT) AS y, 1 AS w "
        f"FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey WHERE {where}"
    )


def items(spark, sf, target="l_discount", spans=SHIPPED, weight: str | None = None) -> DataFrame:
    cols = ["l_orderkey", "l_linenumber", "l_partkey", "l_shipdate", target] + ([weight] if weight else [])
    df = between("l_shipdate", spans).tag(table(spark, sf, "lineitem").select(*dict.fromkeys(cols)))
    w = F.col(weight).cast("int").cast("long") if weight else F.lit(1).cast("long")
    return df.select(F.col("l_partkey").alias("ticker"), "side", day("l_shipdate").alias("t"), scaled(target).alias("y"), w.alias("w"))


def items_sql(target="l_discount", spans=SHIPPED, weight: str | None = None) -> str:
    side, where = _side_sql("l_shipdate", spans)
    w = f"CAST({weight} AS INTEGER)" if weight else "1"
    return f"SELECT l_partkey AS ticker, {side} AS side, date_diff('day', DATE '1970-01-01', l_shipdate::DATE) AS t, CAST(round({target} * 100) AS BIGINT) AS y, {w} AS w FROM lineitem WHERE {where}"


def events(spark, sf, spans=HALVES, kind: str | None = None) -> DataFrame:
    df = table(spark, sf, "events").select("event_id", "ts", "user_id", "event_type", "value")
    df = df.where(F.col("event_type") == kind) if kind else df
    return between("ts", spans).tag(df).select("event_type", "user_id", "side", micros("ts").alias("t"), F.col("event_id").alias("id"), scaled("value").alias("y"), F.lit(1).cast("long").alias("w"))


def events_sql(spans=HALVES, kind: str | None = None) -> str:
    side, where = _side_sql("ts", spans)
    extra = f" AND event_type = '{kind}'" if kind else ""
    return f"SELECT event_type, user_id, {side} AS side, epoch_us(ts) AS t, event_id AS id, CAST(round(value * 100) AS BIGINT) AS y, 1 AS w FROM events WHERE ({where}){extra}"


def daily_series(spark, sf) -> DataFrame:
    """(t, d, y): cents of all orders of a day."""
    o = table(spark, sf, "orders").select(day("o_orderdate").alias("t"), F.col("o_orderdate").cast("date").alias("d"), scaled("o_totalprice").alias("c"))
    return o.groupBy("t", "d").agg(F.sum("c").alias("y"))


DAILY_SERIES_SQL = "SELECT date_diff('day', DATE '1970-01-01', o_orderdate::DATE) AS t, o_orderdate::DATE AS d, sum(CAST(round(o_totalprice * 100) AS BIGINT))::BIGINT AS y FROM orders GROUP BY 1, 2"


def daily(spark, sf, spans=DAILY) -> DataFrame:
    (a, b), (c, d) = spans
    s = daily_series(spark, sf)
    as_date = lambda x: F.lit(x).cast("date")
    in_b = (F.col("d") >= as_date(a)) & (F.col("d") < as_date(b))
    in_e = (F.col("d") >= as_date(c)) & (F.col("d") < as_date(d))
    return s.where(in_b | in_e).select(F.when(in_b, "b").otherwise("e").alias("side"), "t", F.col("t").cast("long").alias("id"), "y", F.lit(1).cast("long").alias("w"), "d")


def daily_sql(spans=DAILY) -> str:
    side, where = _side_sql("d", spans)
    return f"SELECT {side} AS side, t, t AS id, y, 1 AS w, d FROM ({DAILY_SERIES_SQL}) WHERE {where}"


def quality(spark, sf) -> DataFrame:
    """A mark of 0 or 1 as target: documents by language and source."""
    d = table(spark, sf, "documents").select("doc_id", "lang", "source")
    l = table(spark, sf, "labels").select("doc_id", "quality")
    j = d.join(l, "doc_id").where(F.col("lang").isin("en", "fr"))
    return j.select(F.when(F.col("lang") == "en", "b").otherwise("e").alias("side"), "source", F.col("doc_id").alias("id"), F.col("quality").cast("long").alias("y"), F.lit(1).cast("long").alias("w"))


QUALITY_SQL = "SELECT CASE WHEN lang = 'en' THEN 'b' ELSE 'e' END AS side, source, doc_id AS id, quality AS y, 1 AS w FROM documents JOIN labels USING (doc_id) WHERE lang IN ('en', 'fr')"


def pairs_sql(points: str, condition: str, valid: str = "true", by: str = "") -> str:
    """Support by making every pair: the SQL that all methods are held against.

    condition and valid speak of b.* and e.*.
    """
    keys = [k.strip() for k in by.split(",") if k.strip()]
    select = "".join(f"b.{k} AS {k}, " for k in keys)
    on = " AND ".join([f"b.{k} = e.{k}" for k in keys] + [f"({valid})"])
    group = f" GROUP BY {', '.join(f'b.{k}' for k in keys)}" if keys else ""
    return (
        f"WITH p AS ({points}), s AS (SELECT {select}coalesce(sum(CASE WHEN {condition} THEN b.w * e.w END), 0)::BIGINT AS hits, coalesce(sum(b.w * e.w), 0)::BIGINT AS pairs "
        f"FROM (SELECT * FROM p WHERE side = 'b') b JOIN (SELECT * FROM p WHERE side = 'e') e ON {on}{group}) "
        f"SELECT {''.join(f'{k}, ' for k in keys)}hits, pairs, hits::DOUBLE / nullif(pairs, 0)::DOUBLE AS support FROM s"
    )


UP = "e.y - b.y > 0"
DOWN = "e.y - b.y < 0"
