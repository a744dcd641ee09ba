"""Embedding near-dedup: random-hyperplane sign hashing in several tables, exact
cosine verification, distributed connected components.

A table keys each vector by the signs of `bits` projections; vectors meet where
they share a key. bits = log2(rows) - 4 (8 at least), so that a bucket of
unrelated vectors stays small at every size, and the number of tables is chosen
so that a pair at exactly the threshold meets in some table with probability `recall`
or more (closer pairs: more surely). Equal vectors are one node with a weight.

A pair is counted under the first table in which it meets, so no pair list is
needed for n_links: a bucket returns, per member, a count and the
smallest member of its found cluster. Large buckets are cut into tiles of TILE rows that
meet pairwise in separate rows of work, so no task holds more than two tiles.

Defined results: vectors that are null, empty, zero or hold null or non-finite
components link with nothing, nor do vectors of different lengths with each other.
A row without vec_id links with nothing. Rows that repeat a vec_id are vectors of their own, each with its
n_links (equal ones link), but one node of the components. Labels and other columns play no part.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import connected_components, stored
from .textkernel import list_array
from .vectors import by_length, directions, matrix, usable, vector_rows

THRESHOLD = 0.9
RECALL = 0.995
TILE = 1024


def tables_for(bits: int, threshold: float, recall: float) -> int:
    """Tables with which a pair at the threshold meets at least once with probability `recall`."""
    agree = 1 - math.acos(threshold) / math.pi
    return math.ceil(math.log(1 - recall) / math.log(1 - agree**bits))


def signature_kernel(bits: int, tables: int, seed: int):
    """(id, h, weight, v) -> also `keys`, the vector's key in each table."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for dim, part in by_length(batch):
                x = matrix(part["v"])
                planes = directions(bits * tables, dim, seed)
                signs = (x @ planes.T >= 0).reshape(len(x), tables, bits)
                keys = (signs @ (1 << np.arange(bits, dtype=np.int64))).astype(np.int32)
                first = np.arange(len(x) + 1) * tables
                cols = [part["id"], part["h"], part["weight"], part["v"], list_array(keys.ravel(), first, pa.int32())]
                yield pa.record_batch(cols, names=["id", "h", "weight", "v", "keys"])

    return run


def _pair_stats(a: tuple, b: tuple | None, table: int, threshold: float):
    """Found pairs of tile a with tile b (None: within a) that first meet in this table."""
    xa, ka = a[2:4]
    xb, kb = (b or a)[2:4]
    near = xa @ xb.T >= threshold - 1e-9
    if b is None:
        near = np.triu(near, 1)
    i, j = np.nonzero(near)
    if table and len(i):
        fresh = ~(ka[i, :table] == kb[j, :table]).any(axis=1)
        i, j = i[fresh], j[fresh]
    if len(i):
        ok = np.einsum("ij,ij->i", xa[i], xb[j]) >= threshold
        i, j = i[ok], j[ok]
    return i, j


def lowest_reached(ids: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """The smallest id that each node reaches over the links (i, j) of one unit of work."""
    label = np.arange(len(ids))
    while True:
        least = np.minimum(label[i], label[j])
        new = label.copy()
        np.minimum.at(new, i, least)
        np.minimum.at(new, j, least)
        new = new[new]
        if (new == label).all():
            break
        label = new
    low = ids.copy()
    np.minimum.at(low, label, ids)
    return low[label]


def bucket_kernel(threshold: float):
    """Rows sorted by work unit (key, tile pair): per member its new links and the smallest partner, streamed."""

    def emit(rows: list[pa.RecordBatch]):
        part = pa.Table.from_batches(rows).combine_chunks().to_batches()[0]
        side = part["side"].to_numpy()
        table = int(part["key"][0].as_py() >> 40)

        def tile(mask):
            p = part.filter(pa.array(mask))
            x = matrix(p["v"])
            return p["id"].to_numpy(), p["weight"].to_numpy(), x / np.linalg.norm(x, axis=1, keepdims=True), matrix(p["keys"]), p["h"].to_numpy()

        one = tile(side == 0)
        two = tile(side == 1) if (side == 1).any() else None
        if int(part["alone"][0].as_py()) == 0 and two is None:
            return None
        i, j = _pair_stats(one, two, table, threshold)
        other = two or one
        if not len(i):
            return None
        ids, names = (np.concatenate([one[c], other[c]]) if two else one[c] for c in (0, 4))
        links = np.zeros(len(ids), np.int64)
        shift = len(one[0]) if two else 0
        np.add.at(links, i, other[1][j])
        np.add.at(links, j + shift, one[1][i])
        low = lowest_reached(ids, i, j + shift)
        used = links > 0
        return pa.record_batch([pa.array(ids[used]), pa.array(names[used]), pa.array(links[used]), pa.array(low[used])], names=["id", "h", "links", "low"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        last = None
        for batch in batches:
            unit = np.stack([batch[c].to_numpy() for c in ("key", "dim", "t1", "t2")], axis=1)
            cut = [0, *(np.flatnonzero((unit[1:] != unit[:-1]).any(axis=1)) + 1).tolist(), len(unit)]
            for s, e in zip(cut[:-1], cut[1:], strict=True):
                if s == e:
                    continue
                now = tuple(unit[s])
                if now != last and held:
                    out = emit(held)
                    held = []
                    if out is not None:
                        yield out
                last = now
                held.append(batch.slice(s, e - s))
        if held:
            out = emit(held)
            if out is not None:
                yield out

    return run


def near_duplicates(df: DataFrame, vector: str = "embedding", vec_id: str = "vec_id", threshold: float = THRESHOLD, recall: float = RECALL, bits: int | None = None, seed: int = 11) -> DataFrame:
    """One row a vector: vec_id, n_links, component_id, kept."""
    rows = vector_rows(df, vector, vec_id)
    good = stored(rows.where(F.col("id").isNotNull() & usable("v")), "vectors")
    # equal vectors are one node: the smallest id, weighted by their number
    node = good.groupBy(F.xxhash64("v").alias("h"), F.hash("v").alias("g")).agg(F.min("id").alias("node"), F.count("*").alias("weight"))
    named = stored(good.withColumns({"h": F.xxhash64("v"), "g": F.hash("v")}).join(node, ["h", "g"]), "nodes")
    nodes = named.where("id = node").dropDuplicates(["h", "g"]).select("id", "h", "weight", "v")
    n = nodes.count()
    bits = bits or min(30, max(8, int(math.log2(max(n, 2))) - 4))
    tables = tables_for(bits, threshold, recall)
    keyed = stored(nodes.mapInArrow(signature_kernel(bits, tables, seed), "id long, h long, weight long, v array<double>, keys array<int>"), "signatures")
    each = keyed.select("h", F.posexplode("keys").alias("table", "key"), F.size("v").alias("dim"))
    each = each.select("h", F.shiftleft(F.col("table").cast("long"), 40).bitwiseOR(F.col("key").cast("long")).alias("key"), "dim")
    sizes = each.groupBy("key", "dim").agg(F.count("*").alias("size")).where("size > 1")
    # members of a bucket get a tile by hash; a tile pair (t1 <= t2) is one unit of work
    unit = each.join(sizes, ["key", "dim"]).withColumn("tiles", F.ceil(F.col("size") / TILE)).withColumn("tile", F.pmod(F.xxhash64("h", "key"), F.col("tiles")))
    pairs = F.transform(F.sequence(F.lit(0).cast("long"), F.col("tiles") - 1), lambda o: F.struct(F.least("tile", o).alias("t1"), F.greatest("tile", o).alias("t2"), (F.col("tile") > o).cast("int").alias("side"), (F.col("tile") == o).cast("int").alias("alone")))
    work = unit.select("h", "key", "dim", F.explode(pairs).alias("p")).select("h", "key", "dim", "p.*")
    full = work.join(keyed, "h").select("key", "dim", "t1", "t2", "side", "alone", "id", "h", "weight", "v", "keys")
    found = full.repartition("key", "t1", "t2").sortWithinPartitions("key", "dim", "t1", "t2").mapInArrow(bucket_kernel(threshold), "id long, h long, links long, low long")
    found = stored(found, "links")
    links = found.groupBy("h").agg(F.sum("links").alias("links"))
    edges = found.select(F.col("id").alias("a"), F.col("low").alias("b")).where("a <> b")
    twice = named.groupBy("id").agg(F.count("*").alias("rows")).where("rows > 1").select("id")
    edges = edges.unionAll(named.where("id <> node").join(twice, "id", "left_semi").select("id", "node"))
    part = connected_components(edges)
    out = named.select("id", "h", "node", "weight").join(links, "h", "left").join(part.withColumnRenamed("id", "node"), "node", "left")
    out = out.select("id", (F.coalesce("links", F.lit(0)) + F.col("weight") - 1).alias("n_links"), F.coalesce("component_id", "node").alias("component_id"))
    lost = rows.where(F.col("id").isNull() | ~usable("v")).select("id", F.lit(0).cast("long").alias("n_links"), F.col("id").alias("component_id"))
    return out.unionAll(lost).select(F.col("id").alias("vec_id"), "n_links", "component_id", F.coalesce(F.col("id") == F.col("component_id"), F.lit(True)).alias("kept"))


def op2_embedding_near_dedup(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))


OP2_SQL = """
WITH RECURSIVE v AS (
  SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings
), g AS (
  SELECT vec_id, e, sqrt(list_dot_product(e, e)) AS norm FROM v
), links AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM g a JOIN g b ON a.vec_id <> b.vec_id
  WHERE a.norm > 0 AND b.norm > 0 AND list_dot_product(a.e, b.e) / (a.norm * b.norm) >= 0.9
), reach AS (
  SELECT vec_id AS id, vec_id AS root FROM v
  UNION
  SELECT l.b, r.root FROM reach r JOIN links l ON l.a = r.id WHERE r.root < l.b
), comp AS (SELECT id, min(root) AS component_id FROM reach GROUP BY id)
SELECT v.vec_id, (SELECT count(*) FROM links l WHERE l.a = v.vec_id) AS n_links, c.component_id, c.component_id = v.vec_id AS kept
FROM v JOIN comp c ON c.id = v.vec_id
"""
