"""Mixing sources to target weights by Poisson replication.

A source with target share w of the N documents and n documents of its own is
repeated w * N / n times on average. Each document draws its number of copies by
inverting the Poisson distribution with that mean at a uniform number hashed from
(seed, doc_id); the copies are exploded and dealt over the partitions and within them
by a hash of (seed, doc_id, copy), a global shuffle that a rerun repeats exactly.

The uniform number is 52 bits of an MD5 digest, which SQL engines share. The inversion is
one built-in expression: the number of k with CDF(k) <= u, where k runs to 12
standard deviations and 25 beyond the mean. A mean above MAX_MEAN is cut into equal parts
below it, each with a uniform number of its own; their counts add up to the same distribution.

Defined results: documents without source form one source of their own (null). A null doc_id
hashes like the text 'null'. Sources without a given weight share what the given
weights leave to 1 in proportion to their sizes; with no weights given, every source gets the
same share. Rows that repeat a doc_id draw the same number. An empty table stays empty.
Other columns pass through, whatever their names; columns named like the two that are
added (copy number, place) are replaced by these.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import small_or_plain, stored, unused

MAX_MEAN = 600.0  # exp(-mean) stays a normal double


def uniform(*parts: Column) -> Column:
    """52 bits of md5 of the parts joined by ':' over 2**52."""
    text = F.concat_ws(":", *[F.coalesce(p.cast("string"), F.lit("null")) for p in parts])
    return F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("double") / F.lit(float(1 << 52))


def poisson_count(mean: Column, u: Column) -> Column:
    """Number of terms k = 0, 1, ... with CDF(k) <= u: the Poisson quantile function at u."""
    start = F.struct(F.exp(-mean).alias("p"), F.exp(-mean).alias("cdf"), F.lit(0).alias("n"))

    def step(s: Column, k: Column) -> Column:
        p = s["p"] * mean / k
        return F.struct(p.alias("p"), (s["cdf"] + p).alias("cdf"), (s["n"] + (s["cdf"] <= u).cast("int")).alias("n"))

    return F.aggregate(F.sequence(F.lit(1), F.ceil(mean + 12 * F.sqrt(mean) + 25).cast("int")), start, step, lambda s: s["n"])


def repetition_rates(docs: DataFrame, weights: dict[str, float] | None = None, source: str = "source") -> DataFrame:
    """(mix_source, n, rate): the mean number of copies of each source's documents, from counts over all rows."""
    sizes = docs.groupBy(F.col(f"`{source}`").alias("mix_source")).agg(F.count("*").alias("n"))
    if weights:
        if min(weights.values()) < 0 or sum(weights.values()) > 1 + 1e-9:
            raise ValueError("weights must be non-negative and sum to 1 at most")
        given = F.create_map(*[F.lit(x) for pair in weights.items() for x in pair])[F.col("mix_source")].cast("double")
        sizes = sizes.withColumn("given", given)
        totals = sizes.agg(F.sum("n").alias("all"), F.sum(F.when(F.col("given").isNull(), F.col("n"))).alias("open"))
        share = F.coalesce("given", F.lit(max(0.0, 1 - sum(weights.values()))) * F.col("n") / F.col("open"))
    else:
        totals = sizes.agg(F.sum("n").alias("all"), F.count("*").alias("sources"))
        share = F.lit(1.0) / F.col("sources")
    return sizes.crossJoin(F.broadcast(totals)).select("mix_source", "n", (share * F.col("all") / F.col("n")).alias("rate"))


def copies_of(mean: Column, seed: Column, doc_id: Column) -> Column:
    """The document's Poisson count; large means as a sum of independent parts."""
    parts = F.ceil(mean / MAX_MEAN).cast("int")
    draw = lambda i: F.when(i == 0, uniform(seed, doc_id)).otherwise(uniform(seed, doc_id, i))
    many = F.aggregate(F.sequence(F.lit(0), parts - 1), F.lit(0), lambda n, i: n + poisson_count(mean / parts, draw(i)))
    return F.when(mean <= MAX_MEAN, poisson_count(mean, uniform(seed, doc_id))).otherwise(many)


def replicate(docs: DataFrame, weights: dict[str, float] | None = None, seed: int = 7, source: str = "source", doc_id: str = "doc_id", copy: str = "mix_copy", order: str = "mix_order") -> DataFrame:
    """docs, each row as often as drawn, with its copy number (from 1) and its place in the shuffle."""
    rates = stored(repetition_rates(docs, weights, source), "rates")
    name, rate, n = (unused(docs, c) for c in ("mix_source", "mix_rate", "mix_n"))
    joined = docs.join(small_or_plain(rates.select(F.col("mix_source").alias(name), F.col("rate").alias(rate)), rates.count()), F.col(f"`{source}`").eqNullSafe(F.col(name)))
    drawn = joined.withColumn(n, copies_of(F.col(rate), F.lit(seed), F.col(f"`{doc_id}`")))
    copies = drawn.where(F.col(n) > 0).withColumn(copy, F.explode(F.sequence(F.lit(1), F.col(n)))).drop(name, rate, n)
    key = F.md5(F.concat_ws(":", F.lit(str(seed)), F.lit("order"), F.coalesce(F.col(f"`{doc_id}`").cast("string"), F.lit("null")), F.col(copy).cast("string")))
    placed = copies.withColumn(order, key)
    return placed.repartition(F.col(order)).sortWithinPartitions(order)


#: Target shares of the registered query: the hot source is held to a tenth, one source is doubled or so, the rest share by size.
TARGET = {"src0": 0.10, "src1": 0.10}


def op3_source_mixing(spark, sf_dir: str) -> DataFrame:
    """Every copy: the document, its copy number and its place in the global shuffle."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "source", "lang", "text")
    return replicate(docs, TARGET)


OP3_SQL = f"""
WITH RECURSIVE sizes AS (
  SELECT source, count(*) AS n, CASE source WHEN 'src0' THEN {TARGET["src0"]}::DOUBLE WHEN 'src1' THEN {TARGET["src1"]}::DOUBLE END AS given
  FROM documents GROUP BY source
), totals AS (SELECT sum(n)::BIGINT AS all_n, (sum(n) FILTER (given IS NULL))::BIGINT AS open_n FROM sizes),
rates AS (
  SELECT source, coalesce(given, {max(0.0, 1 - sum(TARGET.values()))!r}::DOUBLE * n / open_n) * all_n / n AS rate FROM sizes, totals
), terms AS (
  SELECT source, 0 AS k, exp(-rate) AS p, exp(-rate) AS cdf, rate FROM rates
  UNION ALL
  SELECT source, k + 1, p * rate / (k + 1), cdf + p * rate / (k + 1), rate FROM terms WHERE k < ceil(rate + 12 * sqrt(rate) + 25) - 1
), drawn AS (
  SELECT doc_id, source, lang, text, (('0x' || substr(md5('7:' || coalesce(doc_id::VARCHAR, 'null')), 1, 13))::BIGINT)::DOUBLE / {float(1 << 52)!r} AS u FROM documents
), counts AS (
  SELECT d.doc_id, d.source, d.lang, d.text, count(*) FILTER (t.cdf <= d.u) AS copies
  FROM drawn d JOIN terms t ON t.source IS NOT DISTINCT FROM d.source GROUP BY ALL
)
SELECT doc_id, source, lang, text, c::INTEGER AS mix_copy, md5('7:order:' || coalesce(doc_id::VARCHAR, 'null') || ':' || c) AS mix_order
FROM (SELECT *, unnest(range(1, copies + 1)) AS c FROM counts)
"""
