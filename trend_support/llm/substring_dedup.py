"""Substring dedup by relative Lempel-Ziv parsing.

Every document is factored against all documents with a smaller doc_id (the
reference). Reference blocks are named by content: each window of 50 words
belongs to the block named by the smallest hash among its 41 runs of ten words,
so equal windows always lie in equal blocks, wherever they stand. Of blocks that two different
documents share, a document sends the stretch of words its windows there cover. A block's index holds,
for every 50 words that start in it, the earliest document and place. Each stretch is factored greedily from
the left: the next indexed start of an earlier document is extended, word by word, to the
longest match with that place; the factor is a duplicate span. Parsing goes on inside the factor's last 49
words, so that windows across a factor's end are checked as well.

Blocks of more than HOT documents (a passage that many repeat) aren't gathered: there each window is
a block of its own, found again by a 128-bit hash of its words, after each chunk of texts has settled its own repeats.
Documents whose word sequence equals an earlier one are one factor and settled before all that.

Words are runs of bytes outside ASCII white space, unchanged. Defined results: a
null text has no words. Rows that repeat a doc_id, with whatever texts, are no
earlier documents of one another; each is judged by its own text. A row without doc_id keeps all its words and serves
no other as reference. Other columns play no part.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .line_dedup import text_tag
from .shared import clash_free, in_bitmap, key_bitmap, small_or_plain, stored
from .textkernel import U64, batches_of_words, distinct_in_segments, list_array, mix, run_hash, signed, trimmed

WINDOW = 50
GRAM = 10
BITMAP_BITS = 27
HOT = 2000  # documents of a block that is gathered in one task, at most
FACTORED = 4000  # stretches factored together, about


def _sliding_min(x: np.ndarray, k: int) -> np.ndarray:
    """Minimum of each k consecutive entries, by doubling."""
    span = 1
    while span * 2 <= k:
        x = np.minimum(x[:-span], x[span:])
        span *= 2
    return np.minimum(x[: len(x) - (k - span)], x[k - span :]) if k > span else x


def _windows(w, window: int) -> tuple[np.ndarray, np.ndarray]:
    """Start words of all windows inside one text, and their blocks."""
    if len(w.hash) < window:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    block = _sliding_min(run_hash(w.hash, GRAM), window - GRAM + 1)
    start = np.flatnonzero(w.text[: len(w.text) - window + 1] == w.text[window - 1 :])
    return start, block[start]


def index_kernel(window: int):
    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, w in batches_of_words(batch["text"], lower=False):
                start, block = _windows(w, window)
                # a block's name seldom changes from one window to the next
                change = np.ones(len(start), bool)
                change[1:] = (block[1:] != block[:-1]) | (w.text[start][1:] != w.text[start][:-1])
                names, text = block[change], w.text[start][change]
                names, first = distinct_in_segments(names, np.searchsorted(text, np.arange(b - a + 1)))
                word = w.first_word()
                n = np.diff(word)
                place = np.arange(len(w.hash)) - word[:-1][w.text]
                marked = mix(w.hash + mix(place.astype(np.uint64)))
                total, other = (np.concatenate([[U64(0)], np.cumsum(x)]) for x in (marked, mix(marked ^ U64(0xA5A5A5A5))))
                yield pa.record_batch(
                    [batch["id"].slice(a, b - a), batch["tag"].slice(a, b - a), pa.array(n.astype(np.int32)), pa.array(signed(total[word[1:]] - total[word[:-1]])), pa.array(signed(other[word[1:]] - other[word[:-1]])), list_array(signed(names), first, pa.int64())],
                    names=["id", "tag", "n", "h1", "h2", "blocks"],
                )

    return run


STRETCH = "block long, other long, id long, tag long, start int, words binary"
_NAMES = [c.split()[0] for c in STRETCH.split(", ")]


def stretch_kernel(window: int, shared_blocks, hot_blocks, bits: int):
    """Of each document the stretches of words under windows of shared blocks; of hot blocks the windows, by hash.

    A row without words is one window; `other` is the second half of its hash. A window that a smaller id of the same
    chunk has too is found already: such rows have no `other` and a block by their own place.
    """

    def rows(block, other, ids, tags, start, words):
        return pa.record_batch([pa.array(signed(block)), pa.array(other, pa.int64()), pa.array(ids), pa.array(tags), pa.array(start.astype(np.int32)), words], names=_NAMES)

    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shared, hot = shared_blocks.value, hot_blocks.value
        for batch in batches:
            all_ids, all_tags = (batch[c].to_numpy(zero_copy_only=False).astype(np.int64) for c in ("id", "tag"))
            for a, _, w in batches_of_words(batch["text"], lower=False):
                start, block = _windows(w, window)
                keep = in_bitmap(shared, block, bits)
                start, block = start[keep], block[keep]
                if not len(start):
                    continue
                first = w.first_word()
                text = w.text[start]
                warm = in_bitmap(hot, block, bits)
                if warm.any():
                    s, t = start[warm], text[warm]
                    one = run_hash(w.hash, window)[s]
                    two = signed(run_hash(mix(w.hash ^ U64(0x3C6EF372FE94F82B)), window)[s])
                    ids, tags, at = all_ids[a + t], all_tags[a + t], s - first[t]
                    order = np.lexsort((ids, two, one))
                    same = np.zeros(len(s), bool)
                    same[1:] = (one[order][1:] == one[order][:-1]) & (two[order][1:] == two[order][:-1])
                    lead = ids[order][np.maximum.accumulate(np.where(same, 0, np.arange(len(s))))]
                    found = np.zeros(len(s), bool)
                    found[order] = ids[order] > lead
                    one = np.where(found, mix(ids.view(np.uint64) + at.astype(np.uint64)), one)
                    yield rows(one, np.ma.array(two, mask=found) if found.any() else two, ids, tags, at, pa.nulls(len(s), pa.binary()))
                s, t, b = start[~warm], text[~warm], block[~warm]
                if not len(s):
                    continue
                new = np.ones(len(s), bool)
                new[1:] = (b[1:] != b[:-1]) | (t[1:] != t[:-1]) | (s[1:] != s[:-1] + 1)
                lo = np.flatnonzero(new)
                begin, end = s[lo], s[np.append(lo[1:], len(s)) - 1] + window
                raw = [w.hash[x:y].tobytes() for x, y in zip(begin.tolist(), end.tolist(), strict=True)]
                t = t[lo]
                yield rows(b[lo], np.zeros(len(lo), np.int64), all_ids[a + t], all_tags[a + t], begin - first[t], pa.array(raw, pa.binary()))

    return run


def parse(words: np.ndarray, low: int, high: int, place: np.ndarray, stop: np.ndarray, window: int) -> list[tuple[int, int]]:
    """Greedy factors of the stretch words[low:high]: (start, end) inside it.

    place: for each start the earliest place of the same window in an earlier document, or -1; stop: the end of the
    stretch at a place. The places lie in `words` as well.
    """
    out, at = [], low
    while True:
        hits = np.flatnonzero(place[at : high - window + 1] >= 0)
        if not len(hits):
            return out
        begin = at + int(hits[0])
        ref = int(place[begin])
        reach = min(high - begin, int(stop[ref]) - ref)
        differ = np.flatnonzero(words[begin + window : begin + reach] != words[ref + window : ref + reach])
        length = window + int(differ[0]) if len(differ) else reach
        out.append((begin - low, begin - low + length))
        at = begin + length - window + 1  # windows across the factor's end


def _factor(block, ids, starts, raw, window: int) -> tuple[list, list, list]:
    """(row, first word, end) of the factors of whole blocks' stretches."""
    words = np.frombuffer(b"".join(raw), np.uint64)
    size = np.array([len(r) // 8 for r in raw])
    end = np.cumsum(size)
    of = np.repeat(np.arange(len(raw)), size)
    hashes = run_hash(words, window)
    inside = np.flatnonzero(of[: len(hashes)] == of[window - 1 :])
    row = of[inside]
    _, name = np.unique(block, return_inverse=True)
    key = mix(hashes[inside] + mix(name[row].astype(np.uint64)))
    order = np.lexsort((inside, ids[row], key))  # the index: windows by content, the earliest document first
    new = np.ones(len(order), bool)
    new[1:] = key[order][1:] != key[order][:-1]
    lead = order[np.maximum.accumulate(np.where(new, np.arange(len(order)), 0))]
    place = np.full(len(words), -1)
    earlier = ids[row[lead]] < ids[row[order]]
    place[inside[order[earlier]]] = inside[lead[earlier]]
    stop = end[of]
    rows, lows, highs = [], [], []
    for i in np.unique(of[place >= 0]).tolist():
        for s, e in parse(words, int(end[i] - size[i]), int(end[i]), place, stop, window):
            rows.append(i)
            lows.append(int(starts[i]) + s)
            highs.append(int(starts[i]) + e)
    return rows, lows, highs


def factor_kernel(window: int):
    """Rows sorted by (block, other, id) -> factors (id, tag, low, high). Holds FACTORED stretches of whole blocks, or one row of a window."""

    def spans(ids, tags, lows, highs):
        return pa.record_batch([pa.array(ids, pa.int64()), pa.array(tags, pa.int64()), pa.array(lows, pa.int32()), pa.array(highs, pa.int32())], names=["id", "tag", "low", "high"])

    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        size, last = 0, None

        def flush(rest: bool):
            nonlocal held, size
            block, ids, tags, starts = (np.concatenate([h[i] for h in held]) for i in range(4))
            raw = [x for h in held for x in h[4]]
            cut = len(block) if rest else int(np.flatnonzero(block != block[-1])[-1]) + 1 if (block != block[-1]).any() else 0
            if cut:
                rows, lows, highs = _factor(block[:cut], ids[:cut], starts[:cut], raw[:cut], window)
                yield spans(ids[rows], tags[rows], lows, highs)
            held = [(block[cut:], ids[cut:], tags[cut:], starts[cut:], raw[cut:])] if cut < len(block) else []
            size = len(block) - cut

        for batch in batches:
            single = np.asarray(batch["words"].is_null())
            if single.any():
                part = batch.filter(pa.array(single))
                block, ids, tags, start = (part[c].to_numpy() for c in ("block", "id", "tag", "start"))
                known = np.asarray(part["other"].is_null())
                other = part["other"].fill_null(0).to_numpy()
                new = np.ones(len(block), bool)
                new[1:] = (block[1:] != block[:-1]) | (other[1:] != other[:-1]) | known[1:] | known[:-1]
                if last is not None and not known[0] and last[:2] == (block[0], other[0]):
                    new[0] = False
                first = np.maximum.accumulate(np.where(new, np.arange(len(block)), -1))
                lead = np.where(first >= 0, ids[np.maximum(first, 0)], last[2] if last else 0)
                hit = known | (lead < ids)
                yield spans(ids[hit], tags[hit], start[hit], start[hit] + window)
                last = None if known[-1] else (block[-1], other[-1], lead[-1])
            if not single.all():
                part = batch.filter(pa.array(~single))
                held.append((*(part[c].to_numpy() for c in ("block", "id", "tag", "start")), part["words"].to_pylist()))
                size += part.num_rows
                if size >= FACTORED:
                    yield from flush(False)
        if held:
            yield from flush(True)

    return run


def duplicate_factors(docs: DataFrame, window: int = WINDOW, bits: int = BITMAP_BITS, hot: int = HOT) -> tuple[DataFrame, DataFrame]:
    """docs (id, tag, text) -> (rows (id, tag) whose words equal an earlier document's, factors (id, tag, low, high) of the others)."""
    sc = docs.sparkSession.sparkContext
    docs = docs.where("id is not null and text is not null")
    index = stored(docs.mapInArrow(index_kernel(window), "id long, tag long, n int, h1 long, h2 long, blocks array<long>"), "blocks").where(f"n >= {window}")
    classes = index.groupBy("h1", "h2", "n").agg(F.min("id").alias("rep"), F.max("id").alias("last")).where("rep < last").select("h1", "h2", "n", "rep")
    copies = stored(index.join(classes, ["h1", "h2", "n"]).where("id <> rep").select("id", "tag").distinct(), "copies")
    n_copies = copies.count()
    rest = lambda df: df.join(small_or_plain(copies, n_copies), ["id", "tag"], "left_anti")
    blocks = rest(index).select("id", F.explode("blocks").alias("block"))
    several = stored(blocks.groupBy("block").agg(F.min("id").alias("low"), F.max("id").alias("high"), F.count("*").alias("n")).where("low < high").select("block", "n"), "several")
    table = sc.broadcast(key_bitmap(several, "block", bits))
    warm = sc.broadcast(key_bitmap(several.where(F.col("n") > hot), "block", bits))
    rows = rest(docs).select("id", "tag", "text").mapInArrow(stretch_kernel(window, table, warm, bits), STRETCH)
    found = rows.repartition("block").sortWithinPartitions("block", "other", "id").mapInArrow(factor_kernel(window), "id long, tag long, low int, high int")
    spans = stored(found, "factors")
    table.destroy()
    warm.destroy()
    return copies, spans


def merged(low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Spans that touch or overlap as one, in order."""
    if not len(low):
        return low, high
    order = np.argsort(low, kind="stable")
    low, reach = low[order], np.maximum.accumulate(high[order])
    new = np.append(True, low[1:] > reach[:-1])
    return low[new], reach[np.append(np.flatnonzero(new)[1:], len(low)) - 1]


def _cut(with_text: bool):
    names = ["id", "n_words", "n_removed", "kept_sha256"] + ["kept", "span_starts", "span_ends"] * with_text

    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n_words, n_removed, digest, kept, lows, highs = [], [], [], [], [], []
            for text, whole, starts, ends in zip(batch["text"], batch["whole"], batch["lows"], batch["highs"], strict=True):
                words = text.as_py().encode().split() if text.is_valid else []
                if whole.is_valid:
                    low, high = np.array([0]), np.array([len(words)])
                else:
                    low, high = merged(starts.values.to_numpy(), ends.values.to_numpy()) if starts.is_valid else (np.zeros(0, int), np.zeros(0, int))
                out, at = [], 0
                for s, e in zip(low.tolist(), high.tolist(), strict=True):
                    out += words[at:s]
                    at = e
                out += words[at:]
                joined = b" ".join(out)
                n_words.append(len(words))
                n_removed.append(len(words) - len(out))
                digest.append(hashlib.sha256(joined).hexdigest())
                if with_text:
                    kept.append(joined.decode())
                    lows.append(low.tolist())
                    highs.append(high.tolist())
            columns = [batch["id"], pa.array(n_words, pa.int64()), pa.array(n_removed, pa.int64()), pa.array(digest, pa.string())]
            columns += [pa.array(kept, pa.string()), pa.array(lows, pa.list_(pa.int32())), pa.array(highs, pa.list_(pa.int32()))] * 1 if with_text else []
            yield pa.record_batch(columns, names=names)

    return run


def remove_repeated_windows(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", window: int = WINDOW, with_text: bool = True, hot: int = HOT) -> DataFrame:
    """One row a document row: id, n_words, n_removed, kept_sha256 and, with_text, the kept words and the removed word spans."""
    docs = clash_free(docs, [doc_id, text]).toDF("id", "text").withColumn("id", F.col("id").cast("long")).withColumn("text", F.col("text").cast("string"))
    docs = docs.withColumn("tag", text_tag(F.col("text")))
    copies, spans = duplicate_factors(docs, window, hot=hot)
    lists = spans.groupBy("id", "tag").agg(F.collect_list(F.struct("low", "high")).alias("s")).select("id", "tag", F.lit(None).cast("boolean").alias("whole"), F.col("s.low").alias("lows"), F.col("s.high").alias("highs"))
    none = F.lit(None).cast("array<int>")
    marks = stored(lists.unionByName(copies.select("id", "tag", F.lit(True).alias("whole"), none.alias("lows"), none.alias("highs"))), "marks")
    joined = docs.join(marks, ["id", "tag"], "left").select("id", "text", "whole", "lows", "highs")
    schema = "id long, n_words long, n_removed long, kept_sha256 string" + ", kept string, span_starts array<int>, span_ends array<int>" * with_text
    return joined.mapInArrow(_cut(with_text), schema)


def op8_substring_dedup(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return remove_repeated_windows(docs, with_text=False).withColumnRenamed("id", "doc_id")


OP8_SQL = r"""
WITH t AS (
  SELECT doc_id, list_filter(regexp_split_to_array(coalesce(text, ''), '[ \t\n\x0B\f\r]+'), lambda x: x <> '') AS w FROM documents
), words AS (SELECT doc_id, w, unnest(w) AS word, unnest(range(1, len(w) + 1)) AS i FROM t),
h AS (SELECT doc_id, i, word, CASE WHEN i + 49 <= len(w) THEN hash(w[i:i + 49]) END AS h FROM words),
first AS (SELECT h, min(doc_id) AS low FROM h WHERE h IS NOT NULL GROUP BY h),
hit AS (SELECT h.doc_id, h.i, h.word, coalesce(first.low < h.doc_id, false)::INTEGER AS found FROM h LEFT JOIN first ON first.h = h.h),
gone AS (SELECT doc_id, i, word, sum(found) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN 49 PRECEDING AND CURRENT ROW) > 0 AS gone FROM hit),
d AS (SELECT doc_id, count(*) AS n, count(*) FILTER (gone) AS r, string_agg(word, ' ' ORDER BY i) FILTER (NOT gone) AS kept FROM gone GROUP BY doc_id)
SELECT t.doc_id, coalesce(n, 0)::BIGINT AS n_words, coalesce(r, 0)::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256 FROM t LEFT JOIN d USING (doc_id)
"""
