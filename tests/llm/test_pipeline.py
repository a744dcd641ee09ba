"""The pipeline's rows, stage by stage and as run() chains them, against brute force.

Toxicity is a fitted model: its stage is held against the scores of operator 1; how often these agree with held-out labels
is measured in test_rows. The tables are the labelled documents of sf0.01 (the 87 labels of sf0.001 are too few to learn from).
"""

import collections
import hashlib
import math

import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.parquet as pq
import pytest

from trend_support.llm import piece_sampling as P
from trend_support.llm.source_mixing import TARGET
from trend_support.llm.toxicity import toxicity_scores

from .helpers import close, corpus, groups, words

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def folder(tmp_path_factory):
    """Labelled documents with odd rows: near copies, repeated lines and passages, nulls, blank and empty texts."""
    out = tmp_path_factory.mktemp("tables")
    labels = pq.read_table(f"{SF}/labels.parquet")
    table = pq.read_table(f"{SF}/documents.parquet").filter(pc.field("doc_id").isin(labels["doc_id"].to_pylist()))
    said = [f"u{i}" for i in range(60)]
    odd = corpus(6) + ["\n".join(" ".join(said[i : i + n]) for i in range(0, 60, n)) for n in (20, 30, 12)]  # no line repeats, the shingles do
    odd += [" ".join(said[:57]) + "\nothers end it", "u1 u2 u3\nu3 u4 u5 u6"]
    rows = [{"doc_id": 10**6 + i, "text": t, "lang": "en", "source": f"src{i % 4}" if i % 5 else None, "n_chars": len(t or "")} for i, t in enumerate(odd)]
    rows.append({"doc_id": None, "text": odd[9], "lang": None, "source": "src0", "n_chars": None})
    extra = pa.Table.from_pylist([{c: r.get(c) for c in table.schema.names} for r in rows], table.schema)
    pq.write_table(pa.concat_tables([table, extra]), out / "documents.parquet")
    pq.write_table(labels, out / "labels.parquet")
    return str(out)


def _texts(df):
    return sorted(((r.doc_id, r.text, r.source) for r in df.select("doc_id", "text", "source").collect()), key=str)


def _lines(rows):
    """Line dedup: rows without a line that an earlier one matches; a row that loses all lines with words goes."""
    seen, out = collections.defaultdict(list), []  # by number of words: others can't reach 0.8
    for i, t, s in sorted(rows, key=lambda r: (r[0] is None, r[0] or 0)):
        if i is None or t is None:
            out.append((i, t, s))
            continue
        keep = []
        for line in t.split("\n"):
            w = set(words(line, True))
            near = range(len(w) * 4 // 5, len(w) * 5 // 4 + 1)
            if not w or not any(close(w, o) for n in near for o in seen[n]):
                keep.append(line)
            if w and w not in seen[len(w)]:
                seen[len(w)].append(w)
        if len(keep) == len(t.split("\n")) or words("\n".join(keep), True):
            out.append((i, "\n".join(keep), s))
    return sorted(out, key=str)


def _representatives(rows):
    """The smallest doc_id of each group linked by shingles."""
    named = sorted(r for r in rows if r[0] is not None)
    sets = []
    for _, t, _ in named:
        w = words(t, True)
        sets.append({tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))} if w else set())
    low = groups(len(sets), [(i, j) for i in range(len(sets)) for j in range(i) if close(sets[i], sets[j])])
    return sorted([r for i, r in enumerate(named) if low[i] == i] + [r for r in rows if r[0] is None], key=str)


def _copies(rows):
    """Each row as often as the Poisson quantile at its hashed number says."""
    n = collections.Counter(s for _, _, s in rows)
    rest = sum(c for s, c in n.items() if s not in TARGET)
    out = []
    for i, t, s in rows:
        share = TARGET[s] if s in TARGET else (1 - sum(TARGET.values())) * n[s] / rest
        mean = share * len(rows) / n[s]
        u = int(hashlib.md5(f"7:{'null' if i is None else i}".encode()).hexdigest()[:13], 16) / 2**52
        k, term = 0, math.exp(-mean)
        total = term
        while total <= u:
            k += 1
            term *= mean / k
            total += term
        out += [(i, t, s)] * k
    return sorted(out, key=str)


def test_every_stage_and_the_chain_equal_brute_force(spark, folder):
    import corpus_pipeline as C

    stages = dict(C.STAGES)
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    labels = spark.read.parquet(f"{folder}/labels.parquet")
    scored = [(r.id, r.score) for r in toxicity_scores(docs, labels).select("id", "score").collect()]
    score = dict(scored)

    want = [r for r in _texts(docs) if score[r[0]] < 0.5]
    sizes = [docs.count()]
    for name, brute in (("toxicity", None), ("line_dedup", _lines), ("ngram_jaccard_join", _representatives), ("source_mixing", _copies)):
        before = docs.columns
        docs = stages[name](spark, docs, folder)
        docs = C.stored(docs, name)
        want = brute(want) if brute else want
        assert docs.columns == before and _texts(docs) == want, name
        sizes.append(len(want))
    assert sizes[0] > sizes[1] > sizes[2] > sizes[3] > 0

    with open(P.MODEL, "rb") as f:
        voc = P.vocabulary(f.read(), 1.0)
    got = collections.Counter()
    samples = collections.defaultdict(set)
    for r in C.run(spark, folder).collect():
        assert r.round_trip
        got[r.doc_id, voc.decode(r.ids).decode(), r.sample] += 1
        samples[r.doc_id].add((r.sample, tuple(r.ids)))
    times = collections.Counter((i, t or "") for i, t, _ in want)
    assert {(i, t): n for (i, t, s), n in got.items() if s == 1} == times
    assert all(n == times[i, t] for (i, t, _), n in got.items())
    # a text with words has two segmentations at least; an equal id and text draw the same ones
    assert all(got[i, t, 2] == n for (i, t), n in times.items() if t.strip())
    assert all(len(s) <= 2 for i, s in samples.items() if i is not None)
    # null and empty texts come as one row without pieces, as often as they were drawn
    assert all(got[i, t, 2] == 0 for i, t in times if not t)


def test_stages_on_empty_tables_and_clashing_names(spark, folder):
    import corpus_pipeline as C

    docs = spark.read.parquet(f"{folder}/documents.parquet")
    for d in (docs.where("false"), docs.where("doc_id % 7 = 0").selectExpr("*", "1 as id", "'a' as token", "2 as n", "3 as rate", "'b' as mix_copy")):
        for name, stage in C.STAGES[:4]:
            out = stage(spark, d, folder)
            assert out.columns == d.columns, name
            assert d.columns == docs.columns and out.count() == 0 or d.columns != docs.columns and out.count() > 0, name
        assert (C.encode(spark, d, folder).count() > 0) == (d.columns != docs.columns)
