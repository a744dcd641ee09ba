"""Embedding near-dedup and curve search against brute force."""

import numpy as np
from pyspark.sql import functions as F

from trend_support.llm.curve_search import DEPTH, DIMS, hilbert_keys, nearest_neighbours
from trend_support.llm.embedding_dedup import near_duplicates, tables_for

from .helpers import groups


def table(spark, n=160, dim=12, seed=3):
    rng = np.random.default_rng(seed)
    x = rng.standard_normal((n, dim))
    x[40:60] = x[0] + 0.05 * rng.standard_normal((20, dim))
    x[60:64] = x[1]
    x[64:80] = x[64:80] * 0 + x[2] + 0.25 * rng.standard_normal((16, dim))
    rows = [(i, [float(v) for v in r], i, "e", "k") for i, r in enumerate(x)]
    bad = [(n, None), (n + 1, [0.0] * dim), (n + 2, [float("nan")] * dim), (n + 3, [None] + [1.0] * (dim - 1)), (n + 4, []), (n + 5, [1.0, 2.0]), (n + 6, [float("inf")] * dim)]
    rows += [(i, v, 0, "e", "k") for i, v in bad] + [(None, [1.0] * dim, 0, "e", "k")]
    return spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int, v string, id string"), x


def test_near_dedup_equals_brute_force(spark):
    df, x = table(spark)
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    near = (u @ u.T) >= 0.9
    np.fill_diagonal(near, False)
    low = groups(len(x), list(zip(*np.nonzero(near), strict=True)))
    got = {r.vec_id: r for r in near_duplicates(df, recall=0.99999).collect()}
    assert len(got) == len(x) + 8
    for i in range(len(x)):
        assert (got[i].n_links, got[i].component_id, got[i].kept) == (int(near[i].sum()), low[i], low[i] == i)
    for i in range(len(x), len(x) + 7):
        assert (got[i].n_links, got[i].component_id, got[i].kept) == (0, i, True)
    assert got[None].n_links == 0


def test_rows_that_repeat_an_id_keep_their_own_links(spark):
    rng = np.random.default_rng(12)
    base = rng.standard_normal((30, 12))
    x = base[rng.integers(0, 30, 60)] + 0.15 * rng.standard_normal((60, 12)) * rng.integers(0, 2, (60, 1))
    ids = rng.integers(0, 40, 60)
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    near = u @ u.T >= 0.9
    np.fill_diagonal(near, False)
    low = groups(40, [(ids[i], ids[j]) for i, j in zip(*np.nonzero(near), strict=True)])
    df = spark.createDataFrame([(int(i), [float(a) for a in v]) for i, v in zip(ids, x, strict=True)], "vec_id long, embedding array<double>")
    got = sorted((r.vec_id, r.n_links, r.component_id, r.kept) for r in near_duplicates(df, recall=0.99999).collect())
    assert got == sorted((i, int(n.sum()), low[i], low[i] == i) for i, n in zip(ids.tolist(), near, strict=True))
    assert len({tuple(g) for g in got}) > len(set(ids.tolist()))


def _neighbours(df, n, **how):
    got = {}
    for r in nearest_neighbours(df, lambda i: i % n == 0, **how).orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append((r.vec_id, r.score))
    return got


def test_search_by_windows_and_exhaustive_mode_against_brute_force(spark):
    df, x = table(spark, 600, 16, 5)
    d = np.sqrt(((x[::20, None] - x[None]) ** 2).sum(-1))
    windows, every = _neighbours(df, 20, k=5), _neighbours(df, 20, k=5, exhaustive=True)
    hit = 0
    for q, row in zip(range(0, 600, 20), d, strict=True):
        row[q] = np.inf
        want = sorted((v, i) for i, v in enumerate(row))[:5]
        assert [i for i, _ in every[q]] == [i for _, i in want]
        assert np.allclose([s for _, s in every[q]], [v for v, _ in want])
        assert np.allclose([s for _, s in windows[q]], [row[i] for i, _ in windows[q]])
        hit += len({i for i, _ in windows[q]} & {i for _, i in want})
    assert hit >= 0.9 * 30 * 5


def test_windows_of_structured_vectors_read_few_rows(spark, monkeypatch):
    """A short block holds the neighbours; in any other order than the curves' it doesn't."""
    from trend_support.llm import curve_search as C

    rng = np.random.default_rng(8)
    x = rng.standard_normal((6000, 4)) @ rng.standard_normal((4, 32))
    df = spark.createDataFrame([(i, [float(v) for v in r]) for i, r in enumerate(x)], "vec_id long, embedding array<double>")
    lengths = []
    monkeypatch.setattr(C, "BLOCKS", [2**i for i in range(3, 20)])
    real = C.block_length
    monkeypatch.setattr(C, "block_length", lambda *a: lengths.append(real(*a)) or lengths[-1])
    got = _neighbours(df, 100)
    d = ((x[::100, None] - x[None]) ** 2).sum(-1)
    d[np.arange(60), np.arange(0, 6000, 100)] = np.inf
    best = np.argsort(d, axis=1)[:, :10]
    recall = np.mean([len({i for i, _ in got[q * 100]} & set(b.tolist())) / 10 for q, b in enumerate(best)])
    assert recall >= 0.95 and lengths[0][0] <= 64 and lengths[0][1] >= C.TARGET
    ranks = [(c, int(r), i) for c in range(C.CURVES) for i, r in enumerate(rng.permutation(6000))]
    truth = [(q * 100, int(i)) for q, b in enumerate(best) for i in b]
    assert real(spark.createDataFrame(ranks, "curve int, rank long, id long"), truth)[0] > lengths[0][0]


def test_few_candidates_and_empty_tables(spark):
    df = spark.createDataFrame([(0, [1.0, 2.0]), (1, [1.0, 2.5]), (2, None)], "vec_id long, embedding array<double>")
    assert [(r.query_id, r.rank, r.vec_id) for r in nearest_neighbours(df, lambda i: i % 100 == 0).collect()] == [(0, 1, 1)]
    none = df.where("vec_id < 0")
    assert nearest_neighbours(none, lambda i: i % 100 == 0).count() == near_duplicates(none).count() == 0
    assert near_duplicates(df.select("vec_id", F.col("embedding"))).count() == 3


def test_hilbert_keys_are_a_curve():
    side = 8
    cells = np.array([(i, j) for i in range(side) for j in range(side)])
    keys = hilbert_keys(cells, 3)
    assert sorted(keys.tolist()) == list(range(side * side))
    walk = cells[np.argsort(keys)]
    assert (np.abs(np.diff(walk, axis=0)).sum(axis=1) == 1).all()  # consecutive keys are neighbouring cells
    assert DIMS * DEPTH < 63


def test_tables_reach_the_recall():
    import math

    agree = 1 - math.acos(0.9) / math.pi
    for bits in (8, 12, 20):
        assert 1 - (1 - agree**bits) ** tables_for(bits, 0.9, 0.995) >= 0.995
