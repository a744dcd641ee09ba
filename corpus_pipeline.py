"""The corpus pipeline: toxicity, line dedup, n-gram Jaccard join, source mixing, sampled SentencePiece encoding.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; run() writes each
stage's result as Parquet into the cluster's shared folder and reads it back
as the next one's input. All but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from trend_support.llm.line_dedup import dedup_lines
from trend_support.llm.ngram_join import ngram_jaccard_components
from trend_support.llm.piece_sampling import sampled_segmentations
from trend_support.llm.shared import small_or_plain, stored, unused
from trend_support.llm.source_mixing import TARGET, replicate
from trend_support.llm.toxicity import without_toxic


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the toxicity field scores below 0.5; null and empty texts have no toxic word and stay."""
    return without_toxic(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without lines that an earlier line matches; one whose every line with words goes is dropped.

    n_chars follows the text. A document that had no words before stays.
    """
    out = dedup_lines(docs)
    gone = (F.col("_line_dedup_removed") > 0) & ~F.col("text").rlike(r"[^ \t\n\x0B\f\r]")
    left = out.where(~F.coalesce(gone, F.lit(False)))
    changed = F.when(F.col("_line_dedup_removed") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))
    return left.withColumn("n_chars", changed).select(docs.columns)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, that of the smallest doc_id, of each group linked by 5-word shingles at 0.8; rows without doc_id stay.

    Of rows that repeat that doc_id, one for each different text stays, the one with the smallest hash of the whole row.
    """
    groups = stored(ngram_jaccard_components(docs), "groups")
    extra = groups.where("doc_id <> component_id").select("doc_id").distinct()
    kept = docs.join(small_or_plain(extra, extra.count()), "doc_id", "left_anti")
    twice = groups.where("doc_id is not null").groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1").select("doc_id")
    n_twice = twice.count()
    if n_twice:
        again = small_or_plain(twice, n_twice)
        place, row = unused(docs, "place"), [F.col(f"`{c}`") for c in docs.columns]
        first = Window.partitionBy("doc_id", "text").orderBy(F.xxhash64(*row), *[c.cast("string") for c in row])
        one = kept.join(again, "doc_id", "left_semi").withColumn(place, F.row_number().over(first)).where(F.col(place) == 1).drop(place)
        kept = kept.join(again, "doc_id", "left_anti").unionByName(one)
    return kept.select(docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents replicated to the target source weights and globally shuffled; rows that repeat a doc_id draw the same number of copies."""
    return replicate(docs, TARGET).select(docs.columns)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Two sampled segmentations of each document, without replacement; one without pieces for a null or empty text."""
    return sampled_segmentations(docs, k=2).withColumnRenamed("id", "doc_id")


STAGES = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_repeated_lines),
    ("ngram_jaccard_join", drop_near_copies),
    ("source_mixing", mix_sources),
    ("piece_sampling", encode),
]

#: The toxicity field, its training and the sampled encoding can't be expressed in SQL; tests/llm hold the stages and run() against a brute-force chain.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = stored(stage(spark, docs, sf_dir), name)
    return docs
