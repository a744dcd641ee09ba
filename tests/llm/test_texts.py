"""N-gram join, line dedup and substring dedup against brute force."""

import hashlib

import numpy as np
import pyarrow as pa
import pytest

from trend_support.llm import setjoin
from trend_support.llm.line_dedup import dedup_lines
from trend_support.llm.ngram_join import ngram_jaccard_components
from trend_support.llm.substring_dedup import merged, parse, remove_repeated_windows

from .helpers import close, corpus, docs, groups, words


def test_ngram_join_equals_brute_force(spark):
    texts = corpus()
    sets = []
    for t in texts:
        w = words(t, True)
        sets.append({tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set()))
    edges = [(i, j) for i in range(len(texts)) for j in range(i) if close(sets[i], sets[j])]
    low = groups(len(texts), edges)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngram_jaccard_components(docs(spark, texts)).collect()}
    assert got == {i: (len(s), low[i]) for i, s in enumerate(sets)}
    assert len({c for _, c in got.values()}) < len(texts)


def test_ngram_join_without_ids_and_with_repeats(spark):
    texts = ["a b c d e f", "a b c d e f", "a b c d e f", "q r s t u v"]
    got = sorted(map(str, ngram_jaccard_components(docs(spark, texts, [7, 7, None, 9])).collect()))
    assert got == ["Row(doc_id=7, n_shingles=2, component_id=7)"] * 2 + ["Row(doc_id=9, n_shingles=2, component_id=9)", "Row(doc_id=None, n_shingles=2, component_id=None)"]


def test_line_dedup_equals_brute_force(spark):
    texts = corpus(2)
    seen, want = [], {}
    for i, t in enumerate(texts):
        keep = []
        for line in (t or "").split("\n"):
            s = set(words(line, True))
            if not any(close(s, o) for o in seen):
                keep.append(line)
            if s:
                seen.append(s)
        want[i] = None if t is None else "\n".join(keep)
    out = dedup_lines(docs(spark, texts))
    assert {"id", "token", "token2", "n"} <= set(out.columns)
    got = {r.doc_id: r.text for r in out.collect()}
    assert got == want


def test_rows_of_one_id_with_other_texts_are_documents_of_their_own(spark):
    ids, texts = [1, 5, 5, 5, 5, 9], ["p q r s t", "p q r s t\nu v w", "m n o p2 q2\nz y x", "m n o p2 q2\nz y x", "p q r s t\nu v w", "z y x"]
    want = sorted([(1, "p q r s t"), (5, "u v w"), (5, "u v w"), (5, "m n o p2 q2\nz y x"), (5, "m n o p2 q2\nz y x"), (9, "")])
    for parts in (1, 4):
        assert sorted((r.doc_id, r.text) for r in dedup_lines(docs(spark, texts, ids).repartition(parts)).collect()) == want


def test_long_documents_lose_lines_beyond_the_first_words_of_marks(spark):
    lines = [f"a{i} b{i} c{i}" for i in range(300)]
    got = {r.doc_id: r.text for r in dedup_lines(docs(spark, ["\n".join(lines[::7]), "\n".join(lines)])).collect()}
    assert got[1] == "\n".join(x for i, x in enumerate(lines) if i % 7)


def test_line_of_four_words_matches_one_of_five(spark):
    out = {r.doc_id: r.text for r in dedup_lines(docs(spark, ["a b c d", "a b c d e", "a b c", "a b c x y"])).collect()}
    assert out == {0: "a b c d", 1: "", 2: "a b c", 3: "a b c x y"}


@pytest.mark.parametrize(("window", "hot"), [(50, 2000), (12, 2000), (12, 2)])
def test_substring_dedup_equals_brute_force(spark, window, hot):
    texts = corpus(3)
    w = [words(t, False) for t in texts]
    first = {}
    for i, x in enumerate(w):
        for j in range(len(x) - window + 1):
            first.setdefault(tuple(x[j : j + window]), i)
    got = {r.id: r for r in remove_repeated_windows(docs(spark, texts), window=window, hot=hot).collect()}
    for i, x in enumerate(w):
        gone = [False] * len(x)
        for j in range(len(x) - window + 1):
            if first[tuple(x[j : j + window])] < i:
                gone[j : j + window] = [True] * window
        kept = b" ".join(a for a, g in zip(x, gone, strict=True) if not g)
        assert (got[i].n_words, got[i].n_removed, got[i].kept_sha256, got[i].kept) == (len(x), sum(gone), hashlib.sha256(kept).hexdigest(), kept.decode())
    assert any(r.n_removed for r in got.values())


def test_empty_tables(spark):
    none = docs(spark, [])
    assert ngram_jaccard_components(none).count() == dedup_lines(none).count() == remove_repeated_windows(none).count() == 0


def test_factors_are_greedy_and_go_on_across_their_ends():
    ref1, ref2 = list(range(100, 120)), list(range(115, 140))
    words = np.array([*range(98, 142), *ref1, *ref2], np.uint64)
    place = np.full(len(words), -1)
    for s in range(len(words)):
        for at, end in ((44, 64), (64, 89)):
            for r in range(at, end - 4):
                if s < 40 and place[s] < 0 and (words[s : s + 5] == words[r : r + 5]).all():
                    place[s] = r
    stop = np.repeat([44, 64, 89], [44, 20, 25])
    assert parse(words, 0, 44, place, stop, 5) == [(2, 22), (18, 42)]  # 20 words of the first, then from inside its last four the second
    assert parse(words, 0, 44, np.full(len(words), -1), stop, 5) == []
    assert [x.tolist() for x in merged(np.array([53, 3, 200]), np.array([110, 53, 250]))] == [[3, 200], [110, 250]]


@pytest.mark.parametrize("hot", [2000, 0])
def test_rows_of_one_id_keep_what_no_earlier_id_has(spark, hot):
    a, b = (" ".join(f"{c}{i}" for i in range(60)) for c in "ab")
    ids, texts = [1, 5, 5, 5, 9, 9], [a, a, b, b, b, "x " + b]
    got = sorted((r.id, r.n_removed) for r in remove_repeated_windows(docs(spark, texts, ids), hot=hot).collect())
    assert got == [(1, 0), (5, 0), (5, 0), (5, 60), (9, 60), (9, 60)]


def test_results_come_through_the_factors(spark, monkeypatch):
    from trend_support.llm import substring_dedup as S

    texts = corpus(3)
    monkeypatch.setattr(S, "_factor", lambda *a: ([], [], []))
    df = docs(spark, texts)
    assert all(r.n_removed in (0, r.n_words) for r in remove_repeated_windows(df, window=12).collect())


def test_large_group_is_not_expanded():
    n = 2000
    rows = setjoin._Rows([np.full(n, (5 << 24) | (2 << 12) | 40), np.arange(n), np.zeros(n, np.int64), np.zeros(n, np.uint64), np.zeros(n, np.uint64)])
    out = [b for b in setjoin._emit(rows, later_first=False)]
    kinds = np.concatenate([b["kind"].to_numpy() for b in out])
    assert (kinds == 0).sum() <= setjoin.OFFERS * n and (kinds == 1).sum() == n


def test_bounds_never_lose_a_linked_pair():
    rng = np.random.default_rng(4)
    for _ in range(300):
        a = set(rng.integers(0, 60, rng.integers(3, 50)).tolist())
        b = (a | set(rng.integers(0, 60, 3).tolist())) - set(rng.integers(0, 60, 3).tolist())
        if not close(a, b):
            continue
        x, y = sorted(a), sorted(b)
        common = next(v for v in x if v in b)
        i, j = x.index(common), y.index(common)
        assert i < setjoin.prefix_length(np.array([len(x)]))[0] and j < setjoin.prefix_length(np.array([len(y)]))[0]
        parity = lambda s: np.array([np.bitwise_xor.reduce([np.uint64(1) << np.uint64(v % 64) for v in s])])
        zero = np.zeros(1, np.uint64)
        assert setjoin.bounds_hold((np.array([len(x)]), np.array([i]), parity(x), zero), (np.array([len(y)]), np.array([j]), parity(y), zero))[0]


def test_common_token_compares_only_lines_that_sizes_allow(monkeypatch):
    rng = np.random.default_rng(3)
    n = np.sort(rng.integers(5, 60, 3000))
    pos = (rng.random(len(n)) * setjoin.prefix_length(n)).astype(int)
    packed = (np.int64(7) << 24) | (pos << 12) | n
    near = rng.integers(0, 2**62, 4).astype(np.uint64)
    columns = [packed, rng.permutation(len(n)), rng.integers(0, 3, len(n)), *(near[rng.integers(0, 4, len(n))] ^ (np.uint64(1) << rng.integers(0, 64, len(n)).astype(np.uint64)) for _ in range(2))]
    order = np.argsort(packed, kind="stable")
    rows = setjoin._Rows([c[order] for c in columns])
    held, bounds = [0], setjoin.bounds_hold

    def counted(one, two):
        ok = bounds(one, two)
        held[0] += ok.size
        return ok

    monkeypatch.setattr(setjoin, "bounds_hold", counted)
    out = pa.Table.from_batches(setjoin._emit(rows, later_first=True)).to_pylist()
    assert held[0] < len(n) ** 2 / 20  # all earlier and later rows were held against each other before: half the square at least
    i, j = np.nonzero(rows.id[:, None] < rows.id[None])
    ok = bounds(rows.shape(i), rows.shape(j))
    offered = {(r["id"], r["id2"]) for r in out if r["kind"] == 0}
    todo, kept = {r["id"] for r in out if r["kind"] == 1}, {r["id"] for r in out if r["kind"] > 0}
    partners = list(zip(rows.id[i[ok]].tolist(), rows.id[j[ok]].tolist(), strict=True))
    assert todo and len(partners) > 1000
    assert all((a, b) in offered or (b in todo and a in kept) for a, b in partners)
