"""Scans with explicit schemas, a working folder all executors see, and sinks."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

STATEMENT_SCHEMA = "sid string, lo long, hi long, bounds string"


def work_folder(spark: SparkSession, name: str) -> str:
    """A new path under spark.checkpoint.dir; under the warehouse, which is shared as well, where that is unset (tests)."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.sql.warehouse.dir")
    return f"{base.rstrip('/')}/trend-support/{name}-{uuid.uuid4().hex}"


def read_statements(spark: SparkSession, path: str, kind: str = "csv") -> DataFrame:
    """A statement table from CSV (with a header) or JSON lines; empty fields are infinite ends."""
    reader = spark.read.schema(STATEMENT_SCHEMA)
    return reader.option("header", True).csv(path) if kind == "csv" else reader.json(path)


def write_partitioned(df: DataFrame, path: str, keys: list[str]) -> None:
    """Overwrite only the partitions that df has."""
    df.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy(*keys).parquet(path)


def upsert(df: DataFrame, path: str, batch: int) -> None:
    """Idempotent micro-batch sink: a repeated batch number replaces its own files only."""
    df.write.mode("overwrite").parquet(f"{path}/batch={batch}")
