"""Toxicity: a linear-chain conditional random field over words.

Labels exist for documents only, so token labels are inferred on a bounded
sample of labelled rows (TRAIN_TOXIC and TRAIN_CLEAN rows at most, smallest hashes of doc_id first): a
word of a toxic document is a toxic token if its form, or its first 4 to 7
bytes, is tied to toxic documents by a likelihood-ratio test. The field has two
states, learnt weights for those word and prefix features, a bias and a transition
matrix, fitted on windows around such tokens (EVENT_WINDOWS at most) and on a window at a hashed place of each clean
document (CLEAN_WINDOWS at most); where there are more, those of the smallest hashes are taken.

Scoring runs forward-backward over every whole text. Words without a feature
share one emission, so runs of them are powers of one 2 x 2 matrix and only words
with features are steps. The words' marginals give the offending spans (code
point offsets) and, through a small logistic model, the document's score.

Words are runs of ASCII letters, digits and non-ASCII characters; A-Z are lowered. Label, language, source
and doc_id are no inputs of a score. Defined results: a null or empty text has no tokens and gets the score of a
text without evidence. Without any usable label the score is 0 everywhere. Rows of labels
that are null or contradict each other (same doc_id, both labels) aren't learnt from.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import clash_free
from .textkernel import U64, row_chunks, string_buffers, trim, trimmed, words_of

TRAIN_TOXIC, TRAIN_CLEAN = 2000, 4000
PREFIXES = (4, 5, 6, 7)
MIN_RATIO = 40.0
WINDOW = 6
EVENT_WINDOWS, CLEAN_WINDOWS = 20_000, 4000
_BREAK = np.ones(256, bool)
_BREAK[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = False


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def training_sample(docs: DataFrame, labels: DataFrame, toxic_rows: int = TRAIN_TOXIC, clean_rows: int = TRAIN_CLEAN) -> pa.Table:
    """(text, toxic) of at most toxic_rows + clean_rows labelled documents that aren't held out."""
    known = labels.select(F.col("doc_id").cast("long").alias("id"), F.col("toxic").cast("int").alias("toxic")).where("id is not null and toxic in (0, 1)")
    known = known.where(~held_out(F.col("id"))).groupBy("id").agg(F.min("toxic").alias("toxic"), F.max("toxic").alias("high")).where("toxic = high").select("id", "toxic")
    pick = [known.where(f"toxic = {t}").orderBy(F.xxhash64("id"), "id").limit(n) for t, n in ((1, toxic_rows), (0, clean_rows))]
    chosen = F.broadcast(pick[0].unionAll(pick[1]))  # a fixed number of rows at most
    return docs.join(chosen, "id").where("text is not null").groupBy("id").agg(F.first("text").alias("text"), F.first("toxic").alias("toxic")).select("text", "toxic").toArrow()


@dataclass
class Model:
    features: np.ndarray  # sorted hashes
    weights: np.ndarray
    bias: float
    transition: np.ndarray  # 2 x 2 log potentials
    document: np.ndarray  # logistic weights over document statistics
    sieve: np.ndarray  # 2**16 flags: features by their top bits


def _feature_hashes(w) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(word numbers, hashes) of the whole forms and of each prefix length."""
    yield np.arange(len(w.hash)), w.hash
    size = w.end - w.start
    for k in PREFIXES:
        at = np.flatnonzero(size > k)
        yield at, w.span_hash(w.start[at], w.start[at] + k) ^ U64(k)


def _hits(w, model: Model) -> tuple[np.ndarray, np.ndarray]:
    """Word numbers with features and their summed weights."""
    total = np.zeros(len(w.hash))
    hit = np.zeros(len(w.hash), bool)
    for at, h in _feature_hashes(w):
        maybe = np.flatnonzero(model.sieve[(h >> U64(48)).astype(np.int64)])
        pos = np.searchsorted(model.features, h[maybe])
        pos[pos == len(model.features)] = 0
        real = model.features[pos] == h[maybe]
        total[at[maybe[real]]] += model.weights[pos[real]]
        hit[at[maybe[real]]] = True
    words = np.flatnonzero(hit)
    return words, total[words]


def _sieve(features: np.ndarray) -> np.ndarray:
    out = np.zeros(1 << 16, bool)
    out[(features >> U64(48)).astype(np.int64)] = True
    return out


def marginals(model: Model, doc: np.ndarray, place: np.ndarray, length: np.ndarray, score: np.ndarray) -> np.ndarray:
    """P(toxic) of event words (doc, place in the doc, summed weight); length: words of each doc. Sorted by doc, place."""
    if not len(doc):
        return np.zeros(0)
    e = np.exp(model.transition)
    d0 = np.array([1.0, np.exp(model.bias)])
    q = d0[:, None] * e
    powers = [np.eye(2)]
    for _ in range(64):
        m = powers[-1] @ q
        powers.append(m / m.sum())
    powers = np.array(powers)
    first = np.flatnonzero(np.concatenate([[True], doc[1:] != doc[:-1]]))
    count = np.diff(np.concatenate([first, [len(doc)]]))
    order = np.argsort(-count, kind="stable")  # docs with most events first: at step k the first alive[k] take part
    first, count = first[order], count[order]
    emission = np.stack([np.ones(len(doc)), np.exp(np.minimum(model.bias + score, 50))], axis=1)
    gap = place.copy()
    gap[1:] = np.where(doc[1:] == doc[:-1], place[1:] - place[:-1] - 1, place[1:])
    gap = np.minimum(gap, 64)
    alpha = np.zeros((len(doc), 2))
    beta = np.ones((len(doc), 2))
    a = np.einsum("i,nij->nj", np.ones(2), powers[gap[first]]) * emission[first]
    alpha[first] = a / a.sum(axis=1, keepdims=True)
    steps = int(count[0])
    alive = np.searchsorted(-count, -np.arange(1, steps + 1), side="right")
    for k in range(1, steps):
        i = first[: alive[k]] + k
        a = np.einsum("ni,nij->nj", alpha[i - 1] @ e, powers[gap[i]]) * emission[i]
        alpha[i] = a / a.sum(axis=1, keepdims=True)
    last = first + count - 1
    tail = length[doc[last]] - place[last] - 1
    ending = np.einsum("nij,j->ni", powers[np.clip(tail - 1, 0, 64)], d0) @ e.T
    beta[last] = np.where(tail[:, None] > 0, ending / ending.sum(axis=1, keepdims=True), 0.5)
    for k in range(steps - 1, 0, -1):
        i = first[: alive[k]] + k
        b = np.einsum("nij,nj->ni", powers[gap[i]], emission[i] * beta[i]) @ e.T
        beta[i - 1] = b / b.sum(axis=1, keepdims=True)
    p = alpha * beta
    return p[:, 1] / p.sum(axis=1)


def document_statistics(n: int, doc: np.ndarray, p: np.ndarray, length: np.ndarray) -> np.ndarray:
    """(1, log of the expected number of toxic words, largest marginal, toxic share) of each text."""
    total, most = np.zeros(n), np.zeros(n)
    np.add.at(total, doc, p)
    np.maximum.at(most, doc, p)
    return np.stack([np.ones(n), np.log1p(total), most, np.sqrt(total / np.maximum(length, 1))], axis=1)


def _fit_field(features, events, clean_windows, rounds=150):
    """Weights, bias and transitions by gradient ascent on windows of (feature lists, token labels)."""
    feats, labels = [], []
    for f, y in [*events, *clean_windows]:
        feats.append(f)
        labels.append(y)
    n, size = len(labels), max(len(y) for y in labels)
    y = np.zeros((n, size), np.int64)
    on = np.zeros((n, size), bool)
    rows, cols, ids = [], [], []
    for i, (f, lab) in enumerate(zip(feats, labels, strict=True)):
        y[i, : len(lab)], on[i, : len(lab)] = lab, True
        for t, fs in enumerate(f):
            rows += [i] * len(fs)
            cols += [t] * len(fs)
            ids += fs
    rows, cols, ids = np.array(rows, int), np.array(cols, int), np.array(ids, int)
    theta = np.zeros(features + 5)
    m, v = np.zeros_like(theta), np.zeros_like(theta)
    pair_on = on[:, 1:]
    counts = np.array([[(pair_on & (y[:, :-1] == a) & (y[:, 1:] == b)).sum() for b in (0, 1)] for a in (0, 1)], float)
    for step in range(1, rounds + 1):
        w, bias, tr = theta[:features], theta[features], theta[features + 1 :].reshape(2, 2)
        u = np.full((n, size), bias)
        np.add.at(u, (rows, cols), w[ids])
        e, em = np.exp(tr), np.stack([np.ones((n, size)), np.exp(np.clip(u, -30, 30))], axis=2)
        em[~on] = 1
        al, be = np.zeros((n, size, 2)), np.ones((n, size, 2)) / 2
        al[:, 0] = em[:, 0] / em[:, 0].sum(axis=1, keepdims=True)
        for t in range(1, size):
            a = np.where(on[:, t, None], (al[:, t - 1] @ e) * em[:, t], al[:, t - 1])
            al[:, t] = a / a.sum(axis=1, keepdims=True)
        for t in range(size - 2, -1, -1):
            b = np.where(on[:, t + 1, None], (em[:, t + 1] * be[:, t + 1]) @ e.T, be[:, t + 1])
            be[:, t] = b / b.sum(axis=1, keepdims=True)
        p = al * be
        p = p[..., 1] / p.sum(axis=2)
        resid = (y - p) * on
        pair = al[:, :-1, :, None] * e * (em[:, 1:] * be[:, 1:])[:, :, None, :]
        pair /= pair.sum(axis=(2, 3), keepdims=True)
        grad = np.zeros_like(theta)
        np.add.at(grad, ids, resid[rows, cols])
        grad[features] = resid.sum()
        grad[features + 1 :] = (counts - (pair * pair_on[:, :, None, None]).sum(axis=(0, 1))).ravel()
        grad -= 0.05 * theta
        m, v = 0.9 * m + 0.1 * grad, 0.99 * v + 0.01 * grad * grad
        theta = theta + 0.1 * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-8)
    return theta[:features], float(theta[features]), theta[features + 1 :].reshape(2, 2)


def fit(sample: pa.Table) -> Model:
    """The field and the document model; the driver's working memory is given back."""
    try:
        return _fit(sample)
    finally:
        trim()


def _fit(sample: pa.Table) -> Model:
    toxic = sample["toxic"].to_numpy().astype(int) if sample.num_rows else np.zeros(0, int)
    nt, nc = int(toxic.sum()), int((toxic == 0).sum())
    empty = Model(np.zeros(1, np.uint64), np.zeros(1), -8.0, np.zeros((2, 2)), np.array([-50.0, 0, 0, 0]), np.zeros(1 << 16, bool))
    if not nt or not nc:
        return empty
    h, ct, cc = np.zeros(0, np.uint64), np.zeros(0), np.zeros(0)
    for a, _, w in batches_of_text(sample["text"]):  # counts of documents by feature, merged chunk by chunk
        for at, found in _feature_hashes(w):
            f, d = _distinct_pairs(found, a + w.text[at])
            h, ct, cc = _merged(np.concatenate([h, f]), np.concatenate([ct, toxic[d]]), np.concatenate([cc, 1 - toxic[d]]))
    expected = (ct + cc) * nt / (nt + nc)
    ratio = 2 * (ct * np.log(np.maximum(ct, 1e-9) / expected) + cc * np.log(np.maximum(cc, 1e-9) / np.maximum(ct + cc - expected, 1e-9)))
    strong = (ratio >= MIN_RATIO) & ((ct + 0.5) / nt >= 8 * (cc + 0.5) / nc)
    features = h[strong]
    if not len(features):
        return empty
    model = Model(features, np.ones(len(features)), 0.0, np.zeros((2, 2)), np.zeros(4), _sieve(features))
    events, clean = [], []  # (hash, window)
    for a, _, w in batches_of_text(sample["text"]):
        lists: dict[int, list[int]] = {}
        for at, hh in _feature_hashes(w):
            maybe = np.flatnonzero(model.sieve[(hh >> U64(48)).astype(np.int64)])
            pos = np.minimum(np.searchsorted(features, hh[maybe]), len(features) - 1)
            for i, f in zip(at[maybe][features[pos] == hh[maybe]].tolist(), pos[features[pos] == hh[maybe]].tolist(), strict=True):
                lists.setdefault(i, []).append(f)
        first = w.first_word()
        named = [zlib.crc32(t.encode()) for t in sample["text"].slice(a, w.n_texts).to_pylist()]
        taken = -1
        for i in sorted(lists):
            if i <= taken:
                continue
            t = w.text[i]
            lo, hi = max(first[t], i - WINDOW), min(first[t + 1], i + WINDOW + 1)
            taken = hi
            mark = int(toxic[a + t])
            events.append((_hash(named[t], i - first[t]), ([lists.get(j, []) for j in range(lo, hi)], [int(mark and j in lists) for j in range(lo, hi)])))
        for t in range(w.n_texts):
            if not toxic[a + t] and first[t + 1] > first[t]:
                lo = first[t] + _hash(named[t], -1) % max(1, first[t + 1] - first[t] - 2 * WINDOW)
                hi = min(first[t + 1], lo + 2 * WINDOW + 1)
                clean.append((_hash(named[t], -2), ([lists.get(j, []) for j in range(lo, hi)], [0] * (hi - lo))))
    model.weights, model.bias, model.transition = _fit_field(len(features), _drawn(events, EVENT_WINDOWS), _drawn(clean, CLEAN_WINDOWS))
    stats = np.concatenate([_score_chunk(w, model)[0] for _, _, w in batches_of_text(sample["text"])])
    model.document = _logistic(stats, toxic)
    return model


def _hash(text: int, at: int) -> int:
    return zlib.crc32(f"{text} {at}".encode())


def _drawn(windows: list[tuple], most: int) -> list[tuple]:
    """The windows of the smallest hashes; which they are doesn't depend on the order of the sample."""
    return [w for _, w in sorted(windows, key=lambda x: x[0])[:most]]


def _merged(h: np.ndarray, *counts: np.ndarray) -> tuple[np.ndarray, ...]:
    order = np.argsort(h, kind="stable")
    h = h[order]
    cut = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]])) if len(h) else np.zeros(0, int)
    return h[cut], *(np.add.reduceat(c[order].astype(float), cut) if len(h) else c for c in counts)


def _distinct_pairs(h: np.ndarray, d: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    order = np.lexsort((d, h))
    h, d = h[order], d[order]
    keep = np.ones(len(h), bool)
    keep[1:] = (h[1:] != h[:-1]) | (d[1:] != d[:-1])
    return h[keep], d[keep]


def _logistic(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Penalised logistic regression by Newton steps."""
    w = np.zeros(x.shape[1])
    for _ in range(40):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -40, 40)))
        g = x.T @ (y - p) - 0.1 * w
        h = (x * (p * (1 - p))[:, None]).T @ x + 0.1 * np.eye(len(w))
        step = np.linalg.solve(h, g)
        w = w + step * min(1.0, 5 / max(1e-9, np.abs(step).max()))
    return w


def batches_of_text(column) -> Iterator[tuple]:
    raw, offsets = string_buffers(column)
    for a, b in row_chunks(offsets):
        yield a, b, words_of(raw[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], True, _BREAK)


def _score_chunk(w, model: Model):
    first = w.first_word()
    words, score = _hits(w, model)
    doc = w.text[words]
    p = marginals(model, doc, words - first[doc], np.diff(first), score)
    return document_statistics(w.n_texts, doc, p, np.diff(first)), words, doc, p


def score_kernel(shared_model):
    """(id, text) -> (id, score, span_starts, span_ends, span_scores)."""

    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared_model.value
        for batch in batches:
            for a, b, w in batches_of_text(batch["text"]):
                stats, words, doc, p = _score_chunk(w, model)
                score = 1 / (1 + np.exp(-np.clip(stats @ model.document, -60, 60)))
                bad = p >= 0.5
                words, doc, p = words[bad], doc[bad], p[bad]
                points = np.zeros(len(w.data) + 1, np.int64)
                np.cumsum((w.data & 0xC0) != 0x80, out=points[1:])
                base = points[w.bounds[doc]]
                at = np.searchsorted(doc, np.arange(b - a + 1)).astype(np.int32)
                lists = lambda x, kind: pa.ListArray.from_arrays(pa.array(at), pa.array(x, kind))  # noqa: B023, E731
                yield pa.record_batch(
                    [batch["id"].slice(a, b - a), pa.array(score), lists(points[w.start[words]] - base, pa.int64()), lists(points[w.end[words]] - base, pa.int64()), lists(p, pa.float64())],
                    names=["id", "score", "span_starts", "span_ends", "span_scores"],
                )

    return run


def toxicity_scores(docs: DataFrame, labels: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """One row a document row: id, score, spans of toxic words (code point offsets) with their marginals."""
    docs = clash_free(docs, [doc_id, text]).toDF("id", "text").withColumn("id", F.col("id").cast("long")).withColumn("text", F.col("text").cast("string"))
    model = docs.sparkSession.sparkContext.broadcast(fit(training_sample(docs, labels)))
    return docs.mapInArrow(score_kernel(model), "id long, score double, span_starts array<long>, span_ends array<long>, span_scores array<double>")


def without_toxic(docs: DataFrame, labels: DataFrame, threshold: float = 0.5, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """The rows of docs, as they are, whose text scores below the threshold; scored and filtered in one pass, without a join."""
    sample = clash_free(docs, [doc_id, text]).toDF("id", "text").withColumn("id", F.col("id").cast("long")).withColumn("text", F.col("text").cast("string"))
    model = docs.sparkSession.sparkContext.broadcast(fit(training_sample(sample, labels)))

    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, w in batches_of_text(batch[text]):
                stats = _score_chunk(w, model.value)[0]
                keep = 1 / (1 + np.exp(-np.clip(stats @ model.value.document, -60, 60))) < threshold
                yield batch.slice(a, b - a).filter(pa.array(keep))

    return docs.mapInArrow(run, docs.schema)


def op1_toxicity_crf(spark, sf_dir: str) -> DataFrame:
    out = toxicity_scores(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return out.select(F.col("id").alias("doc_id"), held_out(F.col("id")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), F.size("span_starts").alias("n_spans"))
