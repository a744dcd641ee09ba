"""Approximate nearest neighbours on shifted space-filling curves.

Each of CURVES curves rotates the vectors, takes DIMS coordinates, spreads them evenly (by
quantiles of a bounded sample), shifts the cube and orders all rows by their Hilbert
key; Spark range-partitions the keys, and rows are numbered over partition borders.
On every curve a query's window is the block of rows it stands in and the block on
either side. The windows of all curves are merged, and the candidates reranked by exact distance.

The block length is measured, not guessed: for up to SAMPLE queries (those with the smallest
hashes) the true neighbours are found among all rows, and the shortest block with which the windows
hold TARGET of them is taken. On data with structure a short one does; on vectors spread evenly in
64 dimensions about a third of the rows get read for 0.95. Work grows with queries * CURVES * block.

exhaustive=True compares every query with every row, in blocks, instead (the exact mode).

Defined results: vectors that are null, empty, zero or hold null or non-finite
components, rows without vec_id, and vectors of another length than the query take no
part. Equal distances go to the smaller vec_id; rows repeating a vec_id count once, with their nearest
vector. With up to k candidates all are returned.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .shared import discard, stored
from .textkernel import mix, unsigned
from .vectors import directions, matrix, usable, vector_rows

DIMS, DEPTH, CURVES = 8, 7, 48
SAMPLE, TARGET = 200, 0.95  # queries whose true neighbours fit the block length, and the share of these that windows must hold
FIT_ROWS, QUANTILES = 4096, 256  # rows whose projections give the quantiles
SHELF = 8192  # rows reranked in one task, about
BLOCKS = [2**i for i in range(8, 40)]


def hilbert_keys(cells: np.ndarray, depth: int) -> np.ndarray:
    """Position of each integer point (columns are dimensions) on the Hilbert curve of `depth` bits a dimension.

    Gray-code form: undo the excess rotations from the top bit down, then read
    the Gray code's bits dimension by dimension.
    """
    x = cells.astype(np.int64).T.copy()
    dims = len(x)
    for level in range(depth - 1, 0, -1):
        bit = np.int64(1 << level)
        low = bit - 1
        for d in range(dims):
            on = (x[d] & bit) != 0
            swap = np.where(on, 0, (x[0] ^ x[d]) & low)
            x[0] ^= np.where(on, low, swap)
            x[d] ^= swap
    for d in range(1, dims):
        x[d] ^= x[d - 1]
    carry = np.zeros_like(x[0])
    for level in range(depth - 1, 0, -1):
        bit = np.int64(1 << level)
        carry ^= np.where(x[-1] & bit, bit - 1, 0)
    x ^= carry
    key = np.zeros_like(x[0])
    for level in range(depth - 1, -1, -1):
        for d in range(dims):
            key = (key << 1) | ((x[d] >> level) & 1)
    return key


def _axes(length: int, curve: int) -> np.ndarray:
    """DIMS orthogonal directions of one curve; short vectors keep all their coordinates."""
    if length <= DIMS:
        return np.eye(length, DIMS)
    return np.linalg.qr(directions(length, length, 100 + curve).T)[0][:, :DIMS]


def _fitted(sample: np.ndarray) -> np.ndarray:
    """Quantiles of the sample's projections: curves x DIMS x QUANTILES."""
    return np.stack([np.quantile(sample @ _axes(sample.shape[1], c), np.linspace(0, 1, QUANTILES), axis=0).T for c in range(CURVES)])


def _keys(quantiles):
    """(curve, key, id, query) of each row on each curve."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, grid = quantiles.value, np.linspace(0, 1, QUANTILES)
        for batch in batches:
            x = matrix(batch["v"])
            for c in range(CURVES if len(x) else 0):
                p = x @ _axes(x.shape[1], c)
                shift = np.random.Generator(np.random.PCG64(200 + c)).random(DIMS) * 0.25
                unit = np.stack([np.interp(p[:, d], table[c, d], grid) for d in range(DIMS)], axis=1)
                cells = np.minimum((unit * 0.75 + shift) * (1 << DEPTH), (1 << DEPTH) - 1)
                yield pa.record_batch([pa.array(np.full(len(x), c, np.int32)), pa.array(hilbert_keys(cells, DEPTH)), batch["id"], batch["query"]], names=["curve", "key", "id", "query"])

    return run


def _placed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows in curve order -> also the task and the place inside it."""
    task, seen = TaskContext.get().partitionId(), 0
    for batch in batches:
        n = batch.num_rows
        yield pa.record_batch([pa.array(np.full(n, task, np.int32)), pa.array(seen + np.arange(n)), batch["curve"], batch["id"], batch["query"]], names=["task", "place", "curve", "id", "query"])
        seen += n


def placed_rows(keyed: DataFrame) -> DataFrame:
    return stored(keyed.repartitionByRange("curve", "key", "id").sortWithinPartitions("curve", "key", "id").mapInArrow(_placed, "task int, place long, curve int, id long, query boolean"), "curves")


def numbered(placed: DataFrame) -> DataFrame:
    """(curve, rank, id, query): place of every row on its curve, over all range partitions; a short row for each task and curve goes over the driver."""
    spark = placed.sparkSession
    sizes = placed.groupBy("curve", "task").agg(F.count("*").alias("n"), F.min("place").alias("low"))
    before = F.coalesce(F.sum("n").over(Window.partitionBy("curve").orderBy("task").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = sizes.select("curve", "task", (before - F.col("low")).alias("add")).collect()
    add = spark.createDataFrame(offsets, "curve int, task int, add long") if offsets else sizes.select("curve", "task", F.lit(0).cast("long").alias("add"))
    return placed.join(F.broadcast(add), ["curve", "task"]).select("curve", (F.col("place") + F.col("add")).alias("rank"), "id", "query")


def nearest(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Squared distances, by one matrix product; exact enough to choose, not to report."""
    return np.maximum((q * q).sum(axis=1)[:, None] + (x * x).sum(axis=1)[None] - 2 * q @ x.T, 0)


def _scan(ids, vectors, k: int):
    """Each batch's k + 1 nearest rows of every broadcast query."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        qid, qv = ids.value, vectors.value
        for batch in batches:
            x, names = matrix(batch["v"]), batch["id"].to_numpy()
            for a in range(0, len(x), 4096):
                d = nearest(qv, x[a : a + 4096])
                d[qid[:, None] == names[None, a : a + 4096]] = np.inf
                m = min(k + 1, d.shape[1])
                best = np.argpartition(d, m - 1, axis=1)[:, :m]
                rows = np.repeat(np.arange(len(qid)), m)
                yield pa.record_batch([pa.array(qid[rows]), pa.array(names[a : a + 4096][best.ravel()]), pa.array(d[rows, best.ravel()])], names=["q", "id", "d2"])

    return run


def true_neighbours(good: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """(q, id): the k nearest rows of a bounded number of queries, among all rows."""
    sc, rows = good.sparkSession.sparkContext, queries.select("id", "v").collect()
    ids, vectors = sc.broadcast(np.array([r.id for r in rows], np.int64)), sc.broadcast(np.array([r.v for r in rows], float))
    found = good.mapInArrow(_scan(ids, vectors, k), "q long, id long, d2 double").where("d2 < double('infinity')").groupBy("q", "id").agg(F.min("d2").alias("d2"))
    return found.withColumn("n", F.row_number().over(Window.partitionBy("q").orderBy("d2", "id"))).where(f"n <= {k}").select("q", "id")


def block_length(ranked: DataFrame, truth: list) -> tuple[int, float]:
    """(shortest block whose windows hold TARGET of the true neighbours, the share they hold). truth: (q, id) pairs, SAMPLE * k at most."""
    if not truth:
        return BLOCKS[0], 1.0
    wanted = sorted({i for pair in truth for i in pair})
    spark = ranked.sparkSession
    few = F.broadcast(spark.createDataFrame([(i,) for i in wanted], "id long"))
    rank = np.full((len(wanted), CURVES), -1, np.int64)
    for r in ranked.join(few, "id", "left_semi").groupBy("id", "curve").agg(F.min("rank").alias("rank")).toLocalIterator():
        rank[np.searchsorted(wanted, r["id"]), r["curve"]] = r["rank"]
    q, n = (rank[np.searchsorted(wanted, [p[i] for p in truth])] for i in (0, 1))
    for length in BLOCKS:
        held = float((np.abs(q // length - n // length) <= 1).any(axis=1).mean())
        if held >= TARGET:
            return length, held
    raise AssertionError("the longest block holds every row")


def _merged_windows(shelves: int):
    """Rows (q, ids) sorted by q -> (shelf, q, distinct ids); one query's windows in memory."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, held = None, []

        def close():
            ids = np.unique(np.concatenate(held))
            ids = ids[ids != at]
            shelf = (mix(unsigned(ids)) % np.uint64(shelves)).astype(np.int32)
            order = np.argsort(shelf, kind="stable")
            ids, shelf = ids[order], shelf[order]
            edge = np.searchsorted(shelf, np.arange(shelves + 1))
            some = np.flatnonzero(np.diff(edge))
            yield pa.record_batch([pa.array(some.astype(np.int32)), pa.array(np.full(len(some), at)), pa.array([ids[edge[i] : edge[i + 1]].tobytes() for i in some], pa.binary())], names=["shelf", "q", "ids"])

        for batch in batches:
            for q, ids in zip(batch["q"].to_pylist(), batch["ids"], strict=True):
                if q != at and held:
                    yield from close()
                    held = []
                at = q
                held.append(ids.values.to_numpy())
        if held:
            yield from close()

    return run


def _rerank(k: int):
    """A shelf's vectors and its queries' candidate ids -> each query's k nearest there, by exact distance."""

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        out = []
        if left.num_rows and right.num_rows:
            ids, x = left["id"].to_numpy(), matrix(left["v"])
            order = np.argsort(ids, kind="stable")
            ids, x = ids[order], x[order]
            asked = right.filter(right["ids"].is_null())
            vectors = dict(zip(asked["q"].to_pylist(), matrix(asked["qv"]), strict=True))
            lists = right.filter(right["ids"].is_valid())
            for q, raw in zip(lists["q"].to_pylist(), lists["ids"].to_pylist(), strict=True):
                v = vectors[q]
                want = np.frombuffer(raw, np.int64)
                lo, hi = np.searchsorted(ids, want), np.searchsorted(ids, want, side="right")
                rows = np.repeat(lo, hi - lo) + np.arange((hi - lo).sum()) - np.repeat(np.cumsum(hi - lo) - (hi - lo), hi - lo)
                d = ((x[rows] - v) ** 2).sum(axis=1)
                one, first = np.unique(ids[rows], return_index=True)
                if len(one) < len(rows):
                    d = np.minimum.reduceat(d, first)
                kth = np.partition(d, k - 1)[k - 1] if len(d) > k else np.inf
                near = d <= kth * (1 + 1e-9)  # ties and rounding stay for the final order
                out.append((np.full(near.sum(), q), one[near]))
        cat = lambda i: np.concatenate([o[i] for o in out]) if out else np.zeros(0, np.int64)
        return pa.table({"q": pa.array(cat(0), pa.int64()), "id": pa.array(cat(1), pa.int64())})

    return run


def window_candidates(good: DataFrame, k: int) -> DataFrame:
    """(q, id): the k nearest of each query among the rows in its windows."""
    sc = good.sparkSession.sparkContext
    n = good.count()
    fit = good.orderBy(F.xxhash64("id"), "id").limit(FIT_ROWS).select("v").toArrow()
    quantiles = sc.broadcast(_fitted(matrix(fit["v"])))
    placed = placed_rows(good.mapInArrow(_keys(quantiles), "curve int, key long, id long, query boolean"))
    ranked = ranked_table = stored(numbered(placed), "ranks")
    discard(placed)
    probe = good.where("query").orderBy(F.xxhash64("id", F.lit(1)), "id").limit(SAMPLE)
    truth = [(r.q, r.id) for r in true_neighbours(good, probe, k).toLocalIterator()]
    length, _ = block_length(ranked, truth)
    ranked = ranked.withColumn("block", F.floor(F.col("rank") / length))
    blocks = ranked.groupBy("curve", "block").agg(F.collect_list("id").alias("ids"))  # `length` ids each
    asked = ranked.where("query").select("curve", F.col("id").alias("q"), F.explode(F.array(*[F.col("block") + i for i in (-1, 0, 1)])).alias("block")).distinct()
    shelves = max(1, -(-n // SHELF))
    lists = asked.join(blocks, ["curve", "block"]).select("q", "ids").repartition("q").sortWithinPartitions("q").mapInArrow(_merged_windows(shelves), "shelf int, q long, ids binary")
    # a query's vector goes to every shelf, its lists go to theirs
    vectors = good.where("query").select(F.explode(F.sequence(F.lit(0), F.lit(shelves - 1))).alias("shelf"), F.col("id").alias("q"), F.lit(None).cast("binary").alias("ids"), F.col("v").alias("qv"))
    right = lists.withColumn("qv", F.lit(None).cast("array<double>")).unionByName(vectors)
    out = stored(good.mapInArrow(_shelved(shelves), "shelf int, id long, v array<double>").groupBy("shelf").cogroup(right.groupBy("shelf")).applyInArrow(_rerank(k), "q long, id long"), "windows")
    discard(ranked_table)
    return out


def _shelved(shelves: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            shelf = (mix(unsigned(batch["id"].to_numpy())) % np.uint64(shelves)).astype(np.int32)
            yield pa.record_batch([pa.array(shelf), batch["id"], batch["v"]], names=["shelf", "id", "v"])

    return run


def _all_within(k: int):
    """A shelf's vectors and a chunk of queries: each query's k nearest on the shelf."""

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows or not right.num_rows:
            return pa.table({"q": pa.array([], pa.int64()), "id": pa.array([], pa.int64())})
        ids, qs = left["id"].to_numpy(), right["q"].to_numpy()
        d = nearest(matrix(right["qv"]), matrix(left["v"]))
        d[qs[:, None] == ids[None]] = np.inf
        m = min(k, d.shape[1])
        kth = np.partition(d, m - 1, axis=1)[:, m - 1 :][:, :1]
        i, j = np.nonzero((d <= kth * (1 + 1e-9) + 1e-9) & np.isfinite(d))
        return pa.table({"q": qs[i], "id": ids[j]})

    return run


def every_candidate(good: DataFrame, k: int, chunk: int = 1024) -> DataFrame:
    """(q, id) by the exact mode: queries against all rows, shelf by shelf."""
    shelves = max(1, -(-good.count() // SHELF))
    queries = good.where("query").select(F.col("id").alias("q"), F.col("v").alias("qv"))
    chunks = max(1, -(-queries.count() // chunk))
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    left = good.mapInArrow(_shelved(shelves), "shelf int, id long, v array<double>").withColumn("chunk", every(chunks))
    right = queries.withColumn("chunk", F.pmod(F.xxhash64("q"), F.lit(chunks)).cast("int")).withColumn("shelf", every(shelves))
    return stored(left.groupBy("shelf", "chunk").cogroup(right.groupBy("shelf", "chunk")).applyInArrow(_all_within(k), "q long, id long"), "all")


def nearest_neighbours(df: DataFrame, is_query, k: int = 10, vector: str = "embedding", vec_id: str = "vec_id", exhaustive: bool = False) -> DataFrame:
    """(query_id, rank, vec_id, score) for rows where is_query(id column) holds; score is the Euclidean distance."""
    rows = vector_rows(df, vector, vec_id).where(F.col("id").isNotNull() & usable("v"))
    good = stored(rows.withColumn("query", is_query(F.col("id"))), "points")
    lengths = [r[0] for r in good.where("query").select(F.size("v")).distinct().collect()]
    out = None
    for length in sorted(lengths):  # vectors of one length are the rule; each other length is a search of its own
        same = good.where(F.size("v") == length)
        found = every_candidate(same, k) if exhaustive else window_candidates(same, k)
        out = found if out is None else out.unionAll(found)
    if out is None:
        return good.select(F.col("id").alias("query_id"), F.lit(1).alias("rank"), F.col("id").alias("vec_id"), F.lit(0.0).alias("score")).where("false")
    pair = out.where("q <> id").distinct()
    both = pair.join(good.where("query").select(F.col("id").alias("q"), F.col("v").alias("qv")), "q").join(good.select("id", "v"), "id").where(F.size("v") == F.size("qv"))
    score = F.sqrt(F.aggregate(F.zip_with("qv", "v", lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, x: s + x))
    scored = both.select("q", "id", score.alias("score")).groupBy("q", "id").agg(F.min("score").alias("score"))
    ranked = scored.withColumn("rank", F.row_number().over(Window.partitionBy("q").orderBy("score", "id"))).where(f"rank <= {k}")
    return ranked.select(F.col("q").alias("query_id"), F.col("rank").cast("int"), F.col("id").alias("vec_id"), "score")


def op9_curve_neighbours(spark, sf_dir: str) -> DataFrame:
    return nearest_neighbours(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), lambda i: i % 100 == 0)


OP9_SQL = """
WITH v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings),
d AS (
  SELECT q.vec_id AS query_id, c.vec_id AS vec_id, sqrt(list_sum(list_transform(list_zip(q.e, c.e), lambda z: (z[1] - z[2]) * (z[1] - z[2])))) AS score
  FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 100 = 0
), r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score, vec_id) AS rn FROM d)
SELECT query_id, rn::INTEGER AS rank, vec_id, score FROM r WHERE rn <= 10
"""
