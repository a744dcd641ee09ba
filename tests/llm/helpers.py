"""Small fixtures with nulls, empty and repeated rows, and clashing extra columns."""

import math
import random

DOC_SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, id string, token string, token2 string, n int"


def docs(spark, texts, ids=None):
    ids = list(range(len(texts))) if ids is None else ids
    rows = [(i, t, None if k % 5 == 0 else "en", f"s{k % 3}" if k % 4 else None, None if t is None else len(t), "x", "y", "z", k) for k, (i, t) in enumerate(zip(ids, texts, strict=True))]
    return spark.createDataFrame(rows, DOC_SCHEMA)


def sentence(rng: random.Random, n: int, words=400) -> str:
    return " ".join(f"w{rng.randrange(words)}" for _ in range(n))


def corpus(seed=1):
    """Texts with copies, near copies, shared passages, short, blank and missing ones."""
    rng = random.Random(seed)
    base = [sentence(rng, rng.randrange(20, 90)) for _ in range(12)]
    passage = sentence(rng, 60)
    texts = [None, "", "  \t\n", "one", "one two three", "ONE two three", "a b c d e", "a b c d e", *base, base[0], base[0].upper(), base[3] + "\n" + base[4]]
    for b in base[:5]:
        w = b.split()
        w[len(w) // 2] = "changed"
        texts.append(" ".join(w))
    for i in range(4):
        texts.append(sentence(rng, 30) + f"\n{passage}\n" + sentence(rng, 10))
    texts += ["\n".join([base[1], base[1], "x y z w v", "x y z w v u"]), "é ü ß x", base[2] + "   tail"]
    return texts


def words(text, lower):
    raw = (text or "").encode()
    return (raw.lower() if lower else raw).split()


def groups(n_nodes, edges):
    low = list(range(n_nodes))
    changed = True
    while changed:
        changed = False
        for a, b in edges:
            m = min(low[a], low[b])
            if low[a] != m or low[b] != m:
                low[a] = low[b] = m
                changed = True
    return low


def close(a: set, b: set) -> bool:
    return bool(a) and bool(b) and 100 * len(a & b) >= 80 * len(a | b)


def isnan(x):
    return isinstance(x, float) and math.isnan(x)
