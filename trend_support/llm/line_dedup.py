"""Line dedup: remove each line that is similar to an earlier line of the corpus.

A line (text between \\n) is the set of its words, lower-cased over A-Z. Lines
match at a Jaccard similarity of 0.8 or more; earlier means a smaller (doc_id,
line number). A line with a match among all earlier lines of the input goes,
whether or not that earlier line itself stays. The search is the exact
set-similarity join of setjoin: words rarest first, prefix, position and length
filters, then verification on the whole lines.

Equal lines are settled before that: inside a chunk of texts first, so that a line
that a third of all rows repeat sends one row a chunk through the shuffle.

Defined results: lines without words always stay. Rows that repeat doc_id and text are
copies of one document and share its decisions; other texts under one doc_id are
documents of their own, ordered by a hash of the text. Rows without doc_id stay as they
are and match nothing. A null text stays null. A document that loses every line
with words is reported with its remaining blank lines (n_kept_words 0). Other
columns pass through untouched, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .ngram_join import bounds_in_sql
from .setjoin import SET_SCHEMA, chunks_of_lines, meet, ordered_sets, set_columns, verify_kernel
from .shared import clash_free, discard, frequency_levels, only_ids, sketch_rows, slot, small_or_plain, split_by_ids, stored
from .textkernel import trim, trimmed

SKETCH_BITS = 24
DECISIONS = 250_000  # documents whose decisions are broadcast


@trimmed
def _count_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    counts = np.zeros(1 << SKETCH_BITS, np.uint32)
    for batch in batches:
        for _, w, _, _ in chunks_of_lines(batch["text"]):
            np.add.at(counts, slot(w.hash, SKETCH_BITS), np.uint32(1))  # occurrences: never fewer than lines
    yield from sketch_rows(counts)


def word_levels(docs: DataFrame) -> np.ndarray:
    return frequency_levels(docs.select("text").mapInArrow(_count_words, "block int, counts binary"), SKETCH_BITS)


def text_tag(text: Column) -> Column:
    """31 bits that tell apart different texts under one doc_id."""
    return F.shiftrightunsigned(F.xxhash64(text), 33)


def _runs(h1, h2, ids, sub, last: tuple | None) -> tuple[np.ndarray, np.ndarray, tuple | None]:
    """Of sorted rows, after the run whose first row is `last`: which start a run of one set, which repeat the run's first line (copies of a row), and the last run's first row."""
    same = np.zeros(len(h1), bool)
    same[1:] = (h1[1:] == h1[:-1]) & (h2[1:] == h2[:-1])
    if last is not None and len(h1):
        same[0] = last[:2] == (h1[0], h2[0])
    first = np.maximum.accumulate(np.where(same, -1, np.arange(len(h1))))
    own = first >= 0
    lead_id, lead_sub = (np.where(own, c[first], last[k] if last else 0) for c, k in ((ids, 2), (sub, 3)))
    twin = same & (ids == lead_id) & (sub == lead_sub)
    if len(h1):
        last = (h1[-1], h2[-1], lead_id[-1], lead_sub[-1])
    return ~same, twin, last


def line_sets(docs: DataFrame, levels) -> DataFrame:
    """(id, sub, size, set hash, rarest words) of lines with words; lead: no earlier line of the chunk has the same set.

    sub is the text's tag and the line number in one. Lines that aren't lead carry a hash of their own place, so that they spread.
    """

    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = levels.value
        for batch in batches:
            ids, tags = batch["id"].to_numpy(zero_copy_only=False), batch["tag"].to_numpy(zero_copy_only=False).astype(np.int64)
            for a, w, text, number in chunks_of_lines(batch["text"]):
                keys, first = ordered_sets(w.hash.copy(), w.first_word(), table, lambda h: slot(h, SKETCH_BITS))
                columns = set_columns(keys, first, drop_single=True)
                h1, h2 = columns["h1"].to_numpy(), columns["h2"].to_numpy()
                id_, sub = ids[a + text], (tags[a + text] << 32) | number
                lead, twin = np.ones(len(sub), bool), np.zeros(len(sub), bool)
                order = np.lexsort((sub, id_, h2, h1))
                lead[order], twin[order], _ = _runs(*(c[order] for c in (h1, h2, id_, sub)), None)
                columns |= {"h1": pa.array(np.where(lead, h1, id_ * 1_000_003 + sub)), "id": pa.array(id_), "sub": pa.array(sub), "lead": pa.array(lead)}
                empty = pa.array(~lead)
                columns["tokens"] = pa.compute.if_else(empty, pa.scalar(None, pa.list_(pa.int64())), columns["tokens"])
                full = pa.array((np.diff(first) > 0) & ~twin)
                yield pa.record_batch([columns[c].filter(full) for c in _LINE], names=_LINE)

    return docs.mapInArrow(run, LINE_SCHEMA)


LINE_SCHEMA = "lead boolean, id long, sub long, " + SET_SCHEMA
_LINE = [c.split()[0] for c in LINE_SCHEMA.split(", ")]


@trimmed
def _first_of_sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by (h1, h2, id, sub): lead stays true for the first line of each set; only its row keeps its words. One row in memory."""
    last = None
    for batch in batches:
        if not batch.num_rows:
            continue
        lead = batch["lead"].to_numpy(zero_copy_only=False).astype(bool)
        h1, h2, ids, sub = (batch[c].to_numpy() for c in ("h1", "h2", "id", "sub"))
        at = np.flatnonzero(lead)
        twin = np.zeros(len(lead), bool)
        if len(at):
            lead[at], twin[at], last = _runs(*(c[at] for c in (h1, h2, ids, sub)), last)
        keep = pa.array(~twin)
        tokens = pa.compute.if_else(pa.array(lead), batch["tokens"], pa.scalar(None, pa.list_(pa.int64())))
        columns = [pa.array(lead) if c == "lead" else tokens if c == "tokens" else batch[c] for c in _LINE]
        yield pa.record_batch([c.filter(keep) for c in columns], names=_LINE)


def _verified(pairs: DataFrame, docs: DataFrame) -> DataFrame:
    """Lines (id2, sub2) of the pairs whose whole lines match; only texts of documents in question move."""
    n = pairs.count()
    if not n:
        return pairs.select("id2", "sub2")
    spots = pairs.select("id", "sub").unionAll(pairs.select("id2", "sub2")).distinct()
    ids = spots.select("id").distinct()
    near = only_ids(docs, ids, 2 * n).select("id", "tag", F.posexplode(F.split("text", "\n", -1)).alias("line", "words"))
    lines = near.select("id", (F.shiftleft("tag", 32) + F.col("line")).alias("sub"), "words").join(small_or_plain(spots, 2 * n), ["id", "sub"], "left_semi").dropDuplicates(["id", "sub"])
    rows = pairs.join(lines.toDF("id", "sub", "text1"), ["id", "sub"]).join(lines.toDF("id2", "sub2", "text2"), ["id2", "sub2"])
    return rows.select("id2", "sub2", "text1", "text2").mapInArrow(verify_kernel(["id2", "sub2"]), "id2 long, sub2 long").distinct()


def repeated_lines(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """(id, sub) of every line that an earlier line matches; sub is the text's tag in the upper and the line number in the lower 32 bits."""
    spark = docs.sparkSession
    docs = clash_free(docs, [doc_id, text]).toDF("id", "text").withColumn("id", F.col("id").cast("long")).withColumn("text", F.col("text").cast("string")).where("id is not null and text is not null")
    docs = docs.withColumn("tag", text_tag(F.col("text")))
    levels = spark.sparkContext.broadcast(word_levels(docs))
    sets = line_sets(docs, levels).repartition("h1").sortWithinPartitions("h1", "h2", "id", "sub").mapInArrow(_first_of_sets, LINE_SCHEMA)
    sets = stored(sets, "lines")
    levels.destroy()  # the table is written; nothing reads the sketch again
    trim()
    again = sets.where("not lead").select("id", "sub")
    # sets of up to three words match equal sets only; an emptied prefix matches nothing else either
    wide = sets.where("lead and n > 3 and size(tokens) > 0")
    found = stored(meet(wide.select(F.explode("tokens").alias("token"), "id", "sub", "bits", "bits2"), True), "pairs")
    pairs = stored(found.where("kind = 0").select("id", "sub", "id2", "sub2").distinct(), "direct")
    close = stored(_verified(pairs, docs), "close")
    open_rows = found.where("kind > 0")
    if open_rows.limit(1).count():
        rest = stored(_open_pairs(open_rows, close, pairs), "open")
        close = close.unionAll(stored(_verified(rest, docs), "close2"))
        discard(rest)
    out = stored(again.unionAll(close.toDF("id", "sub")).distinct(), "removed")
    for table in (found, sets, pairs):
        discard(table)
    return out


def _open_pairs(rows: DataFrame, close: DataFrame, seen: DataFrame) -> DataFrame:
    """Pairs of open lines (kind 1) that no verified pair has settled with the earlier lines of their groups."""
    todo = rows.where("kind = 1").join(close.toDF("id", "sub"), ["id", "sub"], "left_anti")
    early = rows.select("token", *[F.col(c).alias(f"{c}_0") for c in ("id", "sub", "n", "pos", "bits", "bits2")])
    earlier = (F.col("id_0") < F.col("id")) | ((F.col("id_0") == F.col("id")) & (F.col("sub_0") < F.col("sub")))
    pairs = todo.join(early, "token").where(earlier & bounds_in_sql("_0")).select(F.col("id_0").alias("id"), F.col("sub_0").alias("sub"), F.col("id").alias("id2"), F.col("sub").alias("sub2"))
    return pairs.distinct().join(seen, ["id", "sub", "id2", "sub2"], "left_anti")


def removal_marks(removed: DataFrame) -> DataFrame:
    """(id, tag, n_gone, gone): the lines to remove of each text as bits, 64 lines a long, in line order."""
    line = removed.select("id", F.shiftright("sub", 32).alias("tag"), (F.col("sub").bitwiseAND(F.lit((1 << 32) - 1))).cast("int").alias("line"))
    words = line.groupBy("id", "tag", F.shiftright("line", 6).alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, line & 63)")).alias("bits"), F.count("*").alias("k"))
    texts = words.groupBy("id", "tag").agg(F.sum("k").cast("int").alias("n_gone"), F.max("word").alias("last"), F.map_from_entries(F.collect_list(F.struct("word", "bits"))).alias("at"))
    return texts.select("id", "tag", "n_gone", F.transform(F.sequence(F.lit(0), "last"), lambda w: F.coalesce(F.element_at("at", w), F.lit(0).cast("long"))).alias("gone"))


def dedup_lines(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", prefix: str = "_line_dedup_") -> DataFrame:
    """docs with repeated lines removed from `text`; adds {prefix}lines and {prefix}removed (counts).

    Decisions on few documents (DECISIONS) are broadcast. Beyond that only rows that may lose a line (a
    fixed-size bitmap of their ids tells) are shuffled to meet them; all others stay where they are.
    """
    removed = repeated_lines(docs, text, doc_id)
    marks = stored(removal_marks(removed), "gone")
    discard(removed)
    id_col, tag_col, gone_col, n_col = (f"{prefix}{c}" for c in ("id", "tag", "gone", "n"))
    body = F.col(f"`{text}`")
    lines = F.split(body, "\n", -1)
    n_marks = marks.count()
    decisions = marks.toDF(id_col, tag_col, n_col, gone_col)
    if n_marks <= DECISIONS:
        touched, rest, decisions = docs, None, F.broadcast(decisions)
    else:
        touched, rest = split_by_ids(docs, doc_id, marks)
    joined = touched.join(decisions, (F.col(f"`{doc_id}`").cast("long") == F.col(id_col)) & (text_tag(body.cast("string")) == F.col(tag_col)), "left")
    bit = lambda i: F.getbit(F.coalesce(F.get(F.col(gone_col), F.shiftright(i, 6)), F.lit(0).cast("long")), i.bitwiseAND(F.lit(63)))
    new = F.when(F.col(gone_col).isNull(), body).otherwise(F.array_join(F.filter(lines, lambda _, i: bit(i) == 0), "\n"))
    changed = joined.withColumns({text: new, f"{prefix}lines": F.size(lines), f"{prefix}removed": F.coalesce(F.col(n_col), F.lit(0))}).drop(id_col, tag_col, gone_col, n_col)
    if rest is None:
        return changed
    return changed.unionByName(rest.withColumns({f"{prefix}lines": F.size(lines), f"{prefix}removed": F.lit(0)}))


def op10_line_dedup(spark, sf_dir: str) -> DataFrame:
    """One row a document: doc_id, n_lines, n_removed, and the kept text."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    out = dedup_lines(docs)
    n = lambda c: F.greatest(F.col(c), F.lit(0)).cast("long")  # noqa: E731  size of null is -1
    return out.select("doc_id", n("_line_dedup_lines").alias("n_lines"), n("_line_dedup_removed").alias("n_removed"), "text")


OP10_SQL = r"""
WITH l AS (
  SELECT doc_id, text, unnest(string_split(text, chr(10))) AS line, unnest(range(len(string_split(text, chr(10))))) AS i FROM documents WHERE text IS NOT NULL
), s AS (
  SELECT doc_id, i, line, list_sort(list_distinct(list_filter(regexp_split_to_array(translate(line, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[ \t\x0B\f\r]+'), lambda x: x <> ''))) AS s FROM l
), c AS (
  SELECT s, len(s) AS n, min((doc_id, i)) AS first, row_number() OVER () AS cid FROM s WHERE len(s) > 0 GROUP BY s
), words AS (SELECT cid, n, unnest(s) AS x FROM c),
freq AS (SELECT x, count(*) AS f FROM words GROUP BY x),
prefix AS (SELECT cid, x, n FROM (SELECT w.cid, w.x, w.n, row_number() OVER (PARTITION BY w.cid ORDER BY f, w.x) AS p FROM words w JOIN freq USING (x)) WHERE p <= n + (-80 * n) // 100 + 1),
cand AS (SELECT DISTINCT a.cid AS a, b.cid AS b FROM prefix a JOIN prefix b ON a.x = b.x AND a.cid < b.cid WHERE 100 * a.n >= 80 * b.n AND 100 * b.n >= 80 * a.n),
linked AS (
  SELECT c1.first AS f1, c2.first AS f2, a, b FROM cand JOIN c c1 ON c1.cid = a JOIN c c2 ON c2.cid = b
  WHERE 100 * len(list_intersect(c1.s, c2.s)) >= 80 * (c1.n + c2.n - len(list_intersect(c1.s, c2.s)))
), low AS (
  SELECT cid, min(f) AS f FROM (SELECT cid, first AS f FROM c UNION ALL SELECT a, f2 FROM linked UNION ALL SELECT b, f1 FROM linked) GROUP BY cid
), judged AS (
  SELECT s.doc_id, s.i, s.line, coalesce((s.doc_id, s.i) > low.f, false) AS gone FROM s LEFT JOIN c ON c.s = s.s LEFT JOIN low ON low.cid = c.cid
), texts AS (
  SELECT doc_id, count(*) AS n_lines, count(*) FILTER (gone) AS n_removed, coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (NOT gone), '') AS text FROM judged GROUP BY doc_id
)
SELECT d.doc_id, coalesce(t.n_lines, 0)::BIGINT AS n_lines, coalesce(t.n_removed, 0)::BIGINT AS n_removed, t.text FROM documents d LEFT JOIN texts t USING (doc_id)
"""
