"""N-gram Jaccard join: which documents share at least 80 % of their 5-word shingles.

The document by shingle incidence matrix is multiplied with its transpose in blocks,
in three passes; rows with the same set are one row of the matrix (a class).

1. Column blocks (ranges of shingle hashes, as many as the data needs) count for every
   document how many of its shingles other documents have. A partner must share
   0.8 n of n shingles at least, so a document with fewer has none and goes.
2. Of the rest, documents meet under the shingles that the size bounds can't skip (the
   prefix in an order by frequency, see setjoin). Size, position and parity bounds
   discard entries of the product at once; what remains is the product's mask.
3. Row blocks (one document with up to BLOCK partners) accumulate the overlap count
   of every entry under the mask over all its shingles; entries below the bound
   100 * overlap >= 80 * (n1 + n2 - overlap) are dropped.

Column blocks hold 32 bits of a hash beside the block's own; a chance equality
there, or a copy in another flush, only keeps a document that pass 3 then judges
by its full 64-bit shingles.

Defined results: a null or empty text, or one of white space, has no shingles and links
with nothing. Rows with equal doc_id are one node, with the shingles of each of
their texts. A row without doc_id gets its n_shingles, links with nothing and has a
null component_id. Other columns of the input play no part.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .setjoin import LONG, SET_SCHEMA, links, meet, ordered_sets, per_segment, set_columns, shingle_sets, text_sets
from .shared import BROADCAST_ROWS, clash_free, connected_components, discard, frequency_levels, only_ids, sketch_rows, slot, small_or_plain, stored
from .textkernel import U64, batches_of_words, distinct_in_segments, mix, signed, trim, trimmed, unsigned

SKETCH_BITS = 20  # an order by frequency needs no exact counts
BLOCK_ENTRIES = 1 << 20  # entries of a column block, on average
BLOCK = 64  # partners of a document in one row block


def _class_keys(values: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two hashes of each set of distinct shingles; the first one names its class."""
    spread = mix(values)
    return per_segment(np.add, spread, first), per_segment(np.add, mix(spread ^ U64(0x5BD1E995)), first)


def _sets(column):
    """(first row, last row + 1, distinct shingles, where each text's start) by chunks."""
    for a, b, w in batches_of_words(column, lower=True):
        yield a, b, *distinct_in_segments(*shingle_sets(w))


@trimmed
def _measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for a, b, values, first in _sets(batch["text"]):
            h1, h2 = _class_keys(values, first)
            yield pa.record_batch([batch["id"].slice(a, b - a), pa.array(np.diff(first).astype(np.int32)), pa.array(signed(h1)), pa.array(signed(h2))], names=["id", "n", "h1", "h2"])


# --- pass 1: column blocks -----------------------------------------------------


def _raw(x: np.ndarray) -> bytes:
    return np.ascontiguousarray(x).tobytes()


def _row(block: int, flush: int, docs: bytes, values: bytes) -> pa.RecordBatch:
    return pa.record_batch([pa.array([block], pa.int32()), pa.array([flush], pa.int64()), pa.array([docs]), pa.array([values])], names=["block", "flush", "docs", "values"])


def _blocks_of(bits: int, entries: int):
    """The incidence matrix in wide rows: (column block, flush, 16-bit row numbers inside the flush, 32 bits of each shingle).

    A flush is a run of texts of one task; its table of class keys travels as a row of its own
    under a block number beyond all column blocks. Copies inside a flush are one row of the matrix.
    """

    def write(parts: list[tuple], flush: int) -> Iterator[pa.RecordBatch]:
        values, keys, n = (np.concatenate(x) for x in zip(*parts, strict=True))
        known, lead = np.unique(keys, return_index=True)
        number = np.full(len(keys), -1)
        number[lead] = np.arange(len(known))
        yield _row((1 << bits) + flush % 997, flush, _raw(known), b"")
        doc = np.repeat(number, n)
        values, doc = values[doc >= 0], doc[doc >= 0].astype(np.uint16)
        block = (values >> U64(64 - bits)).astype(np.uint32) if bits else np.zeros(len(values), np.uint32)
        order = np.argsort(block, kind="stable")
        block, doc, small = block[order], doc[order], (values[order] >> U64(32 - bits)).astype(np.uint32)
        edge = np.flatnonzero(np.append(True, block[1:] != block[:-1]))
        for e0, e1 in zip(edge.tolist(), [*edge[1:].tolist(), len(block)], strict=True):
            yield _row(int(block[e0]), flush, _raw(doc[e0:e1]), _raw(small[e0:e1]))

    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        flush, parts, size, rows = TaskContext.get().partitionId() << 24, [], 0, 0
        for batch in batches:
            for _, _, values, first in _sets(batch["text"]):
                n = np.diff(first)
                full = n > 0
                if not full.any():
                    continue
                if size >= entries or rows + full.sum() > 1 << 16:
                    yield from write(parts, flush)
                    flush, parts, size, rows = flush + 1, [], 0, 0
                parts.append((values, _class_keys(values, first)[0][full], n[full]))
                size += len(values)
                rows += int(full.sum())
        if parts:
            yield from write(parts, flush)

    return run


def _by_group(batches: Iterator[pa.RecordBatch], group: str) -> Iterator[tuple[int, list[dict]]]:
    """Groups of wide rows sorted by `group`."""
    at, held = None, []
    for batch in batches:
        for i, name in enumerate(batch[group].to_pylist()):
            if name != at and held:
                yield at, held
                held = []
            at = name
            held.append({c: batch[c][i] for c in batch.schema.names})
    if held:
        yield at, held


def _numbers(rows: list[dict], column: str, kind) -> np.ndarray:
    return np.concatenate([np.frombuffer(r[column].as_buffer(), kind) for r in rows])


def _shared_counts(bits: int):
    """Column blocks -> per flush (row numbers, how many of the row's shingles in the block other rows have); tables pass through."""

    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for block, rows in _by_group(batches, "block"):
            if block >= 1 << bits:
                for r in rows:
                    yield _row(-1, r["flush"].as_py(), r["docs"].as_py(), b"")
                continue
            of = np.repeat(np.arange(len(rows)), [len(r["docs"].as_buffer()) // 2 for r in rows])
            where = (of << 16) | _numbers(rows, "docs", np.uint16)  # one number for a row of the matrix
            values = _numbers(rows, "values", np.uint32)
            if len(rows) <= 1 << 16:
                entry = np.sort((values.astype(np.uint64) << U64(32)) | where.astype(np.uint64))
                values, where = entry >> U64(32), (entry & U64(0xFFFFFFFF)).astype(np.int64)
            else:
                order = np.argsort(values)
                values, where = values[order], where[order]
            same = values[1:] == values[:-1]
            several = where[np.append(False, same) | np.append(same, False)]
            where, m = np.unique(several, return_counts=True)
            edge = np.searchsorted(where, np.arange(len(rows) + 1) << 16)
            for i, (e0, e1) in enumerate(zip(edge[:-1].tolist(), edge[1:].tolist(), strict=True)):
                if e1 > e0:
                    yield _row(block, rows[i]["flush"].as_py(), _raw(where[e0:e1].astype(np.uint16)), _raw(m[e0:e1].astype(np.uint32)))

    return run


@trimmed
def _summed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for _, rows in _by_group(batches, "flush"):
        known = _numbers([r for r in rows if r["block"].as_py() < 0], "docs", np.uint64)
        counts = [r for r in rows if r["block"].as_py() >= 0]
        if counts:
            m = np.bincount(_numbers(counts, "docs", np.uint16), weights=_numbers(counts, "values", np.uint32), minlength=len(known)).astype(np.int64)
            yield pa.record_batch([pa.array(signed(known[m > 0])), pa.array(m[m > 0])], names=["h1", "m"])


def shared_shingles(docs: DataFrame, total: int) -> DataFrame:
    """(h1, m): at most how many of a class's shingles other classes have; classes with none are left out."""
    bits = min(24, max(0, -(-total // BLOCK_ENTRIES) - 1).bit_length())
    entries = int(np.clip(64 << bits, 1 << 20, 1 << 22))
    tasks = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    schema = "block int, flush long, docs binary, values binary"
    wide = docs.select("text").mapInArrow(_blocks_of(bits, entries), schema)
    blocks = wide.repartition(max(1, min(1 << bits, max(tasks, (1 << bits) // 4))), "block").sortWithinPartitions("block")
    counts = blocks.mapInArrow(_shared_counts(bits), schema)
    sums = counts.repartition("flush").sortWithinPartitions("flush").mapInArrow(_summed, "h1 long, m long")
    return sums.groupBy("h1").agg(F.max("m").alias("m"))


# --- pass 2: the mask ------------------------------------------------------------


@trimmed
def _count_shingles(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    counts = np.zeros(1 << SKETCH_BITS, np.uint32)
    for batch in batches:
        for _, _, values, _ in _sets(batch["text"]):
            np.add.at(counts, slot(values, SKETCH_BITS), np.uint32(1))
    yield from sketch_rows(counts)


def prefix_shingles(docs: DataFrame, levels) -> DataFrame:
    """(id, class, size, prefix shingles) of each row."""

    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = levels.value
        for batch in batches:
            for a, b, values, first in _sets(batch["text"]):
                key, _ = _class_keys(values, first)
                keys, first = ordered_sets(values, first, table, lambda h: slot(h, SKETCH_BITS))
                columns = {"id": batch["id"].slice(a, b - a), "class": pa.array(signed(key)), **set_columns(keys, first, drop_single=False)}
                yield pa.record_batch(list(columns.values()), names=list(columns))

    return docs.mapInArrow(run, "id long, class long, " + SET_SCHEMA)


# --- pass 3: overlap counts in row blocks ------------------------------------------


@trimmed
def _overlaps(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by (a, chunk, role): a document's own row, then its partners'. Pairs whose overlap reaches the bound."""
    at, own = None, np.zeros(0, np.uint64)
    for batch in batches:
        a, chunk, role, b = (batch[c].to_numpy() for c in ("a", "chunk", "role", "b"))
        left, right = [], []
        for lo in range(0, len(a), 256):
            sets = text_sets(batch["text"].slice(lo, 256), True)
            for i, values in enumerate(sets, lo):
                of = unsigned(np.array([b[i] if role[i] else a[i]]))[0]
                if not len(values) or _class_keys(values, np.array([0, len(values)]))[0][0] != of:
                    continue  # another text under the same doc_id
                if not role[i]:
                    at, own = (a[i], chunk[i]), values
                elif at == (a[i], chunk[i]) and links(len(own), len(values), int(np.isin(values, own, assume_unique=True).sum())):
                    left.append(a[i])
                    right.append(b[i])
        if left:
            yield pa.record_batch([pa.array(left, pa.int64()), pa.array(right, pa.int64())], names=["a", "b"])


def masked_product(mask: DataFrame, reps: DataFrame, docs: DataFrame) -> DataFrame:
    """The pairs (a, b) of classes under the mask whose overlap count reaches the bound; each text goes once to every row block that needs it."""
    n = mask.count()
    if not n:
        return mask
    sizes = mask.groupBy("a").agg(F.count("*").alias("n"))
    cut = mask.join(sizes, "a").select("a", "b", F.pmod(F.xxhash64("b"), F.ceil(F.col("n") / BLOCK)).cast("int").alias("chunk"))
    units = cut.select("a", "chunk", F.lit(0).alias("role"), "a").distinct().toDF("a", "chunk", "role", "b").unionAll(cut.select("a", "chunk", F.lit(1), "b"))
    units = stored(units.join(reps.select(F.col("class").alias("b"), "id"), "b").select("id", "a", "chunk", "role", "b"), "units")
    few = 2 * n <= BROADCAST_ROWS // 4
    rows = (docs if few else only_ids(docs, units.select("id").distinct(), 2 * n)).join(F.broadcast(units) if few else units, "id")
    return rows.repartition("a", "chunk").sortWithinPartitions("a", "chunk", "role").select("a", "chunk", "role", "b", "text").mapInArrow(_overlaps, "a long, b long").distinct()


def linked_documents(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> tuple[DataFrame, DataFrame]:
    """(one row (id, n) for each input row, edges (a, b) whose components are those of all links).

    Exact copies appear as one edge to their smallest id; of all pairs in a
    dense group only those that its connectedness needs are listed.
    """
    spark = docs.sparkSession
    docs = clash_free(docs, [doc_id, text]).toDF("id", "text").withColumn("id", F.col("id").cast("long")).withColumn("text", F.col("text").cast("string"))
    known = docs.where("id is not null and text is not null")
    sizes = stored(docs.mapInArrow(_measure, "id long, n int, h1 long, h2 long"), "sizes")
    usable = sizes.where("n > 0 and id is not null")
    classes = usable.groupBy("h1", "h2", "n").agg(F.min("id").alias("rep"), F.count("*").alias("rows"), F.max("id").alias("last"))
    copies = usable.join(classes.where("rep < last"), ["h1", "h2", "n"]).where("id <> rep").select(F.col("id").alias("a"), F.col("rep").alias("b"))
    total = int(classes.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0])
    near = stored(classes.join(shared_shingles(known, total), "h1").where("100 * m >= 80 * n").select(F.col("h1").alias("class"), F.col("rep").alias("id")), "near")
    n_near = near.count()
    asked = only_ids(known, near.select("id").distinct(), n_near)
    levels = spark.sparkContext.broadcast(frequency_levels(asked.select("text").mapInArrow(_count_shingles, "block int, counts binary"), SKETCH_BITS))
    prefixes = prefix_shingles(asked, levels).join(small_or_plain(near, n_near, BROADCAST_ROWS // 4), ["id", "class"], "left_semi")
    zero = F.lit(0).cast("long")
    found = stored(meet(prefixes.select(F.explode("tokens").alias("token"), F.col("class").alias("id"), zero.alias("sub"), "bits", "bits2"), False), "pairs")
    levels.destroy()
    trim()
    mask = stored(found.where("kind = 0").select(F.least("id", "id2").alias("a"), F.greatest("id", "id2").alias("b")).distinct(), "mask")
    found_links = stored(masked_product(mask, near, known), "links")
    open_rows = found.where("kind = 1")
    if open_rows.limit(1).count():
        rest = stored(_open_pairs(open_rows, connected_components(found_links)), "open")
        more = stored(masked_product(rest, near, known), "links")
        found_links = found_links.unionAll(more)
        discard(rest)
    discard(found)
    discard(mask)
    named = found_links.join(near.toDF("a", "ida"), "a").join(near.toDF("b", "idb"), "b").select(F.col("ida").alias("a"), F.col("idb").alias("b"))
    return sizes.select("id", "n"), stored(named.unionAll(copies), "edges")


def _open_pairs(rows: DataFrame, part: DataFrame) -> DataFrame:
    """Pairs of open groups whose members the overlaps so far haven't connected."""
    named = rows.join(part, "id", "left").select("token", "id", "n", "pos", "bits", "bits2", F.coalesce("component_id", "id").alias("c"))
    mixed = named.groupBy("token").agg(F.min("c").alias("low"), F.max("c").alias("high")).where("low <> high").select("token")
    named = stored(named.join(mixed, "token", "left_semi"), "mixed")
    other = named.select("token", *[F.col(c).alias(f"{c}_2") for c in ("id", "n", "pos", "bits", "bits2", "c")])
    pairs = named.join(other, "token").where((F.col("id") < F.col("id_2")) & (F.col("c") != F.col("c_2")) & bounds_in_sql("_2"))
    return pairs.select(F.col("id").alias("a"), F.col("id_2").alias("b")).distinct()


def bounds_in_sql(mark: str):
    """setjoin.bounds_hold for a row joined with one whose columns end in `mark`."""
    n, n2, pos, pos2 = F.col("n"), F.col("n" + mark), F.col("pos"), F.col("pos" + mark)
    need = F.ceil((n + n2) * 80 / 180)
    most = F.lit(1) + F.least(n - pos - 1, n2 - pos2 - 1)
    apart = F.bit_count(F.col("bits").bitwiseXOR(F.col("bits" + mark))) + F.bit_count(F.col("bits2").bitwiseXOR(F.col("bits2" + mark)))
    return ((most >= need) & (80 * F.greatest(n, n2) <= 100 * F.least(n, n2)) & (n + n2 - apart >= 2 * need)) | (F.greatest(n, n2) == LONG)


def ngram_jaccard_components(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """One row a document row: doc_id, n_shingles, component_id."""
    sizes, edges = linked_documents(docs, text, doc_id)
    out = sizes.join(connected_components(edges), "id", "left")
    return out.select(F.col("id").alias("doc_id"), F.col("n").cast("long").alias("n_shingles"), F.coalesce("component_id", "id").alias("component_id"))


def op5_ngram_jaccard_join(spark, sf_dir: str) -> DataFrame:
    return ngram_jaccard_components(spark.read.parquet(f"{sf_dir}/documents.parquet"))


OP5_SQL = r"""
WITH w AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[ \t\n\x0B\f\r]+'), lambda x: x <> '') AS w FROM documents
), s AS (
  SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
    ELSE list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))) END AS s FROM w
), e AS (SELECT doc_id, len(s) AS n, unnest(list_transform(s, lambda t: hash(t))) AS x FROM s),
links AS (
  SELECT a.doc_id AS a, b.doc_id AS b FROM e a JOIN e b ON a.x = b.x AND a.doc_id <> b.doc_id
  WHERE 100 * a.n >= 80 * b.n AND 100 * b.n >= 80 * a.n
  GROUP BY a.doc_id, b.doc_id HAVING 100 * count(*) >= 80 * (any_value(a.n) + any_value(b.n) - count(*))
), reach AS (
  WITH RECURSIVE r(id, low) AS (SELECT doc_id, doc_id FROM s UNION SELECT links.b, r.low FROM r JOIN links ON links.a = r.id AND r.low < links.b)
  SELECT id, min(low) AS low FROM r GROUP BY id
)
SELECT s.doc_id, len(s.s)::BIGINT AS n_shingles, reach.low AS component_id FROM s JOIN reach ON reach.id = s.doc_id
"""
