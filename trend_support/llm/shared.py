"""Tables in the cluster's shared folder, size-checked broadcasts, fixed-size
sketches and distributed connected components.

Nothing here keeps rows on the driver: what is collected is a sketch whose size
is fixed by its parameters.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .textkernel import mix, signed, unsigned

def shared_folder(spark: SparkSession) -> str:
    """The folder in spark.checkpoint.dir; where that is unset (tests), one in the warehouse, which is shared as well."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.sql.warehouse.dir")
    return f"{base.rstrip('/')}/trend-support"


def stored(df: DataFrame, name: str) -> DataFrame:
    """Write df as Parquet into the shared folder and read it back: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "snappy").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._stored_at = path  # noqa: SLF001
    return out


def discard(df: DataFrame) -> None:
    """Delete a table written by stored() that nothing lazy reads any more."""
    path = getattr(df, "_stored_at", None)
    if path:
        spark = df.sparkSession
        p = spark._jvm.org.apache.hadoop.fs.Path(path)  # noqa: SLF001
        p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)  # noqa: SLF001


BROADCAST_ROWS = 1_000_000


def small_or_plain(df: DataFrame, rows: int, limit: int = BROADCAST_ROWS) -> DataFrame:
    """A broadcast hint only for a side whose counted rows (a few longs each) stay below the limit."""
    return F.broadcast(df) if rows <= limit else df


# --- fixed-size count sketch -------------------------------------------------

SKETCH_BITS = 24
_BLOCK = 4096


def sketch_rows(counts: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Blocks of a task's counters that are not all zero, saturated at 255."""
    blocks = counts.reshape(-1, _BLOCK)
    for first in range(0, len(blocks), 512):
        small = np.minimum(blocks[first : first + 512], 255).astype(np.uint8)
        used = np.flatnonzero(small.any(axis=1))
        if len(used):
            yield pa.record_batch([pa.array((first + used).astype(np.int32)), pa.array([small[i].tobytes() for i in used], pa.binary())], names=["block", "counts"])


def _merge_blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total: dict[int, np.ndarray] = {}
    for batch in batches:
        for block, raw in zip(batch["block"].to_pylist(), batch["counts"], strict=True):
            part = np.frombuffer(raw.as_buffer(), np.uint8)
            if block in total:
                total[block] += part
            else:
                total[block] = part.astype(np.uint32)
    for block, x in total.items():
        level = np.where(x > 0, np.minimum(63, 1 + np.floor(3 * np.log2(np.maximum(x, 1)))), 0).astype(np.uint8)
        yield pa.record_batch([pa.array([block], pa.int32()), pa.array([level.tobytes()], pa.binary())], names=["block", "levels"])


def frequency_levels(partial: DataFrame, bits: int = SKETCH_BITS) -> np.ndarray:
    """Merge the tasks' counters into levels: 0 unseen, 1 seen once, then three steps an octave.

    A counter is never below the true count of a key, so level 1 proves that a
    key occurs once. The array has 2**bits bytes whatever the input.
    """
    merged = partial.repartition("block").mapInArrow(_merge_blocks, "block int, levels binary")
    levels = np.zeros(1 << bits, np.uint8)
    for row in merged.toLocalIterator():
        at = row["block"] * _BLOCK
        levels[at : at + _BLOCK] = np.frombuffer(row["levels"], np.uint8)
    return levels


def slot(hashes: np.ndarray, bits: int = SKETCH_BITS) -> np.ndarray:
    return (hashes >> np.uint64(64 - bits)).astype(np.int64)


# --- fixed-size bitmap of long keys ------------------------------------------


def key_bitmap(keys: DataFrame, key: str, bits: int) -> np.ndarray:
    """A bitmap with 2**bits bits of the keys' top bits; built by bit_or in the JVM, never larger than 2**bits / 8 bytes."""
    at = F.shiftrightunsigned(F.col(key), 64 - bits)
    words = keys.select(at.alias("at")).selectExpr("cast(shiftright(at, 6) as int) as word", "shiftleft(1L, cast(at & 63L as int)) as bit")
    rows = words.groupBy("word").agg(F.bit_or("bit").alias("bit")).toArrow()
    out = np.zeros(1 << (bits - 6), np.uint64)
    if rows.num_rows:
        out[rows["word"].to_numpy()] = rows["bit"].to_numpy().view(np.uint64)
    return out


def in_bitmap(bitmap: np.ndarray, hashes: np.ndarray, bits: int) -> np.ndarray:
    at = hashes >> np.uint64(64 - bits)
    return (bitmap[(at >> np.uint64(6)).astype(np.int64)] >> (at & np.uint64(63))) & np.uint64(1) == 1


def _bitmap_filter(bitmap, id_col: str, bits: int, inside: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch[id_col].cast(pa.int64())
            hit = in_bitmap(bitmap.value, mix(unsigned(ids.fill_null(0).to_numpy(zero_copy_only=False))), bits) & np.asarray(ids.is_valid())
            yield batch.filter(pa.array(hit if inside else ~hit))

    return run


def _mixed_ids(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        yield pa.record_batch([pa.array(signed(mix(unsigned(batch["id"].to_numpy()))))], names=["h"])


ID_BITS = 24


def split_by_ids(df: DataFrame, id_col: str, ids: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(rows that may have one of the ids, rows that surely have none), by a fixed-size bitmap: neither is shuffled."""
    bitmap = df.sparkSession.sparkContext.broadcast(key_bitmap(ids.select(F.col("id")).mapInArrow(_mixed_ids, "h long"), "h", ID_BITS))
    return df.mapInArrow(_bitmap_filter(bitmap, id_col, ID_BITS, True), df.schema), df.mapInArrow(_bitmap_filter(bitmap, id_col, ID_BITS, False), df.schema)


def only_ids(docs: DataFrame, ids: DataFrame, rows: int) -> DataFrame:
    """docs (id, ..) with one of the ids; no other row's text is shuffled, whatever the number of ids."""
    if rows <= BROADCAST_ROWS:
        return docs.join(F.broadcast(ids), "id", "left_semi")
    return split_by_ids(docs, "id", ids)[0].join(ids, "id", "left_semi")


# --- connected components ----------------------------------------------------


def _state(edges: DataFrame) -> tuple:
    row = edges.agg(F.count("*"), F.coalesce(F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")), F.lit(0))).first()
    return tuple(row)


def connected_components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(id, component_id) of every node with a link; component_id is the smallest id reachable.

    Large-star and small-star rounds (each a map-side combined minimum and an
    equi-join) until the set of edges stays as it is. Every round is written to
    the shared folder, so a lost executor costs at most one round.
    """
    e = edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u <> v").distinct()
    e = stored(e, "edges")
    before = _state(e)
    while before[0]:
        both = e.unionAll(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        e2 = stored(small.unionAll(least.select("u", F.col("m").alias("v"))).where("u <> v").distinct(), "edges")
        discard(e)
        e, after = e2, _state(e2)
        if after == before:
            break
        before = after
    roots = e.select(F.col("v").alias("id")).distinct()
    return e.select(F.col("u").alias("id"), F.col("v").alias("component_id")).unionAll(roots.select("id", F.col("id").alias("component_id")))


def clash_free(df: DataFrame, names: list[str]) -> DataFrame:
    """Only the named columns, so that extra columns can't clash with an operator's own."""
    return df.select(*[F.col(f"`{n}`") for n in names])


def unused(df: DataFrame, name: str) -> str:
    """The name, lengthened until df has no such column (names are compared as Spark does, without case)."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def long_id(name: str) -> Column:
    return F.col(name).cast("long")
