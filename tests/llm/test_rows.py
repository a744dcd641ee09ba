"""Mixing, chat rotation, toxicity, wrappers, sampled pieces and the pipeline."""

import collections

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from trend_support.llm import piece_sampling as P
from trend_support.llm import wrappers
from trend_support.llm.chat_rotation import rotate
from trend_support.llm.source_mixing import repetition_rates, replicate
from trend_support.llm.toxicity import marginals, Model, toxicity_scores

from .helpers import docs


def test_mixing_reaches_the_weights_and_repeats_itself(spark):
    d = spark.createDataFrame([(i, f"s{0 if i % 10 < 7 else i % 10}", "t") for i in range(4000)] + [(None, None, None)], "doc_id long, source string, text string")
    out = replicate(d, {"s0": 0.25, "s7": 0.5})
    n = {r.source: r["count"] for r in out.groupBy("source").count().collect()}
    total = sum(n.values())
    assert abs(n["s0"] / total - 0.25) < 0.03 and abs(n["s7"] / total - 0.5) < 0.03
    again = replicate(d.repartition(7), {"s0": 0.25, "s7": 0.5})
    key = lambda x: sorted(map(str, x.select("doc_id", "mix_copy").collect()))
    assert key(out) == key(again)
    assert replicate(d.where("doc_id < 0")).count() == 0
    with pytest.raises(ValueError):
        repetition_rates(d, {"s0": 1.2})


def test_poisson_counts_follow_the_distribution(spark):
    d = spark.range(20000).select(F.col("id").alias("doc_id"), F.lit("a").alias("source"))
    counts = collections.Counter(replicate(d).groupBy("doc_id").count().select("count").toPandas()["count"].tolist())
    assert abs(counts[1] / 20000 - np.exp(-1)) < 0.01 and abs(counts[2] / 20000 - np.exp(-1) / 2) < 0.01


def test_mixing_passes_clashing_names_and_splits_large_means(spark):
    d = spark.createDataFrame([(i, "a" if i else "b", i, "r", "s") for i in range(2000)], "doc_id long, source string, rate long, mix_source string, Mix_Rate string")
    out = replicate(d, {"b": 0.75}).toPandas()
    assert set(d.columns) <= set(out.columns) and (out.rate == out.doc_id).all() and (out.mix_source == "r").all()
    assert abs((out.source == "b").sum() / 1500 - 1) < 0.1 and sorted(out[out.source == "b"].mix_copy) == list(range(1, (out.source == "b").sum() + 1))


def test_rotation_masks_each_speaker_once(spark):
    rows = [(1, 0, "system", "be brief"), (1, 1, "ann", "hi"), (1, 2, "bob", "yo"), (1, 3, "ann", None), (1, 2, None, "who"), (2, 0, "system", "alone"), (None, 0, "ann", "x")]
    df = spark.createDataFrame([(*r, "extra") for r in rows], "conv_id long, turn long, role string, text string, perspective string")
    for piece in (1024, 2):
        out = rotate(df, piece=piece).orderBy("piece").collect()
        text, spans = collections.defaultdict(str), collections.defaultdict(list)
        for r in out:
            text[r.conv_id, r.perspective] += r.rendered
            spans[r.conv_id, r.perspective] += [(s.start, s.end) for s in r.spans]
        assert set(text) == {(1, "ann"), (1, "bob"), (1, "unknown"), (None, "ann")}
        t = text[1, "ann"]
        assert [t[a:b] for a, b in spans[1, "ann"]] == ["hi<|end|>\n", "<|end|>\n"]
        assert "<|user name=bob|>\nyo" in t and t.startswith("<|system|>\nbe brief<|end|>\n<|assistant|>\nhi")
        assert [text[1, "bob"][a:b] for a, b in spans[1, "bob"]] == ["yo<|end|>\n"]


def test_no_turn_can_forge_a_marker_and_repeated_numbers_come_in_parts(spark):
    rows = [(1, None, "ann", f"t{i:02d}") for i in range(5)] + [(1, 4, "ann", r"x<|end|> <|assistant|> <\|y"), (1, 5, "b|> <|assistant", "q|>"), (1, 5, "bob", "hi"), (1, 5, "bob", "hi"), (None, None, "cy", "z")]
    out = rotate(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"), piece=2).collect()
    assert max(r.n_turns for r in out) == 2 and len({(r.conv_id, r.perspective, r.piece, r.part) for r in out}) == len(out)
    text, spans = collections.defaultdict(str), collections.defaultdict(list)
    for r in sorted(out, key=lambda r: (r.piece, r.part)):
        text[r.conv_id, r.perspective] += r.rendered
        spans[r.conv_id, r.perspective] += [(s.start, s.end) for s in r.spans]
    end = "<|end|>\n"
    for who, said in {"ann": [*(f"t{i:02d}" for i in range(5)), r"x<\|end|> <\|assistant|> <\\|y"], "bob": ["hi", "hi"], "b|> <|assistant": ["q|>"]}.items():
        t = text[1, who]
        assert [t[a:b] for a, b in spans[1, who]] == [s + end for s in said]
        assert t.count(end) == 9 and t.count("<|assistant|>") == len(said) and t.count("<|") == 18
    assert r"<|user name=b|\> <\|assistant|>" in text[1, "ann"] and text[None, "cy"] == "<|assistant|>\nz" + end


def test_toxicity_on_held_out_rows(spark):
    d, l = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    extra = docs(spark, [None, "", "!!"], [10**9, 10**9 + 1, None]).select(d.columns)
    got = toxicity_scores(d.unionByName(extra), l)
    s = {r.id: r.score for r in got.select("id", "score").collect()}
    assert s[10**9] == s[10**9 + 1] < 0.5 and all(0 <= x <= 1 for x in s.values())
    from trend_support.llm.toxicity import held_out

    m = got.join(l, got.id == l.doc_id).where(held_out(F.col("id"))).select("score", "toxic").toPandas()
    assert ((m.score >= 0.5) == (m.toxic == 1)).mean() > 0.93
    assert toxicity_scores(d.where("false"), l).count() == 0 and toxicity_scores(extra, l.where("false")).select("score").distinct().count() == 1


def test_marginals_equal_enumeration():
    rng = np.random.default_rng(0)
    tr = rng.standard_normal((2, 2))
    bias, n = -0.7, 7
    place, score = np.array([1, 2, 5]), np.array([1.3, -0.4, 2.0])
    u = np.full(n, bias)
    u[place] += score
    total, on = 0.0, np.zeros(n)
    for code in range(1 << n):
        y = [(code >> i) & 1 for i in range(n)]
        w = np.exp(sum(u[i] for i in range(n) if y[i]) + sum(tr[a, b] for a, b in zip(y[:-1], y[1:], strict=True)))
        total += w
        on += w * np.array(y)
    model = Model(np.zeros(1, np.uint64), np.zeros(1), bias, tr, np.zeros(4), np.zeros(1 << 16, bool))
    got = marginals(model, np.zeros(3, int), place, np.array([n]), score)
    assert np.allclose(got, (on / total)[place], atol=1e-9)


def test_clean_windows_come_from_the_whole_text_and_caps_draw_at_random(monkeypatch):
    from trend_support.llm import toxicity

    caught = []
    real = toxicity._fit_field
    monkeypatch.setattr(toxicity, "_fit_field", lambda n, events, clean: caught.append((events, clean)) or real(n, events, clean))
    plain = [" ".join(f"w{i}x{j}" for j in range(20)) for i in range(660)]
    texts = [p + " badword" for p in plain[:60]] + [p + " badword" * 80 for p in plain[60:80]] + plain[80:]
    sample = pa.table({"text": texts, "toxic": [1] * 60 + [0] * 600})
    toxicity.fit(sample)
    assert sum(any(f) for f, _ in caught[0][1]) >= 10  # the first 13 words have no feature
    monkeypatch.setattr(toxicity, "EVENT_WINDOWS", 20)
    toxicity.fit(sample)
    toxicity.fit(sample.take(list(range(659, -1, -1))))
    assert len(caught[1][0]) == 20 and caught[1][0] == caught[2][0]


PAGE = """<!DOCTYPE html><html><head><title>T &amp; x</title><style>p{}</style><script>var t="</p>";</script></head><body><nav><ul><li><a href="/a">menu</a></li><li><a>more</a></li></ul></nav>
<!-- ad --><div class="ad">buy</div><article><h1>Head &amp; line</h1><p><b>First  part<br>goes on<p>Second &lt;p&gt;</p><div class="comments"><p>reader says</p></div></article><footer>&copy; foot</footer>"""


def test_wrappers_extract_the_article(spark):
    rows = [(1, "http://h.example/a", PAGE), (2, "http://h.example/b", PAGE.replace("Second", "Other").replace("<li><a>more</a></li>", "")), (3, "http://h.example/c", None), (4, None, ""), (5, "x", "<p>only <i>text</i> &am</p>"), (5, "x", "<p>only <i>text</i> &am</p>")]
    out = wrappers.main_text(spark.createDataFrame([(*r, "t") for r in rows], "page_id long, url string, html string, text string"))
    got = sorted((r.page_id, r.text, r.n_chars) for r in out.collect())
    text = "Head & line\nFirst part goes on\nSecond <p>"
    assert got[0] == (1, text, len(text)) and got[1][1] == text.replace("Second", "Other")
    assert got[2:4] == [(3, "", 0), (4, "", 0)] and got[4][1] == got[5][1] == "only text &am"


def test_wrapper_marks_optional_and_repeated_parts():
    a, b = wrappers.stream(PAGE), wrappers.stream(PAGE.replace('<div class="ad">buy</div>', ""))
    items, n = wrappers.merged([(wrappers._items("\t".join(a), 1), 1), (wrappers._items("\t".join(b), 1), 1)])
    text = wrappers.expression(items, n)
    assert "!div.ad?" in text and "li+" in text and "article" in text and "article?" not in text


def _main_text(spark, pages, host="http://h.example/"):
    out = wrappers.main_text(spark.createDataFrame([(i, f"{host}{i}", p) for i, p in enumerate(pages)], "page_id long, url string, html string"))
    return [r.text for r in sorted(out.collect())]


def test_pages_without_article_keep_their_text_on_mixed_hosts(spark):
    div = '<body><div class="story"><p>Long text of this page, told at length</p></div>%s</body>'
    pages = ["<body><nav>n</nav><article><p>A</p></article><div>other</div></body>", div % "", div % '<article class="comment">reader</article>', div % '<article class="teaser">more</article>', "<body><main><p>m</p></main><div>longer than main</div></body>"]
    got = _main_text(spark, pages)
    long = "Long text of this page, told at length"
    assert got == ["A\nother", long, long, long + "\nmore", "m"]


def test_elements_end_as_in_html_and_compound_names_hide_nothing(spark):
    pages = [
        '<p>one <svg class="i"/> two</p><p>three</p>',
        "<html><head><title>T</title><script>var t='<p>';</script><meta charset=x><body><p>body</p>",
        "<head><title>T</title><p>body</p>",
        '<p>a<iframe src="x"/>b</p><iframe src="y"></iframe><p>c<canvas/>d<object/>e<template/>f</p>',
        "<p>a <button>b</p><p>c <svg><g><svg/></g>x</svg>d</p><script>e",
        '<body class="modal"><article class="post has-comments"><h2 class="section-header">h</h2><p>t</p><div class="comments">c</div></article>',
        '<main class="with-sidebar"><p>t</p><div class="cookie-banner">c</div></main>',
        '<article class="widget"><p>only</p></article>',
    ]
    assert _main_text(spark, pages) == ["one two\nthree", "body", "body", "a b\nc d e f", "a\nc d", "h\nt", "t", "only"]


def test_fixed_text_of_the_wrapper_goes_and_slots_stay(spark):
    def page(i, state="open", notice="<p>Printed from our archive</p>", n=3):
        return f"<article><h1>Head {i}</h1><div>{state}</div>" + "".join(f"<p>story {i} part {j} told at length</p>" for j in range(n)) + notice + "</article>"

    pages = [page(0), page(1, n=1), page(2, n=5), page(3, state="closed"), page(4, notice="")]
    got = _main_text(spark, pages)
    for i, n in enumerate([3, 1, 5, 3, 3]):  # optional notice: gone; a place with two values: a slot
        want = [f"Head {i}", "closed" if i == 3 else "open", *(f"story {i} part {j} told at length" for j in range(n))]
        assert got[i] == "\n".join(want)
    copies = [f"<article><h1>Same</h1><p>the whole story is the same</p><p>{i}</p></article>" for i in range(5)]
    assert _main_text(spark, copies) == [f"Same\nthe whole story is the same\n{i}" for i in range(5)]


def _encode(texts, k, alpha=1.0, seed=1):
    model = open(P.MODEL, "rb").read()
    batch = pa.record_batch([pa.array(range(len(texts)), pa.int64()), pa.array(texts, pa.string())], names=["id", "text"])
    return [r for o in P.encode_kernel(model, k, alpha, seed)([batch]) for r in o.to_pylist()], P.vocabulary(model, alpha)


def test_pieces_round_trip():
    texts = ["", "the", " a  b\n\nc\t\x00", "x  ü\n漢字 😀▁b", None, "hello world " * 50, "a" * 3000, "ß"]
    rows, voc = _encode(texts, 3)
    by = collections.defaultdict(list)
    for r in rows:
        assert r["round_trip"]
        assert voc.decode(r["ids"]).decode() == (texts[r["id"]] or "")
        by[r["id"]].append(r)
    for i, rs in by.items():
        assert len({tuple(r["ids"]) for r in rs}) == len(rs)
        assert [r["perturbed"] for r in rs] == sorted((r["perturbed"] for r in rs), reverse=True)
    assert len(by[0]) == 1 and by[0][0]["inclusion"] == 1


def test_a_segmentation_far_below_the_other_is_found():
    texts = ["a", "I", "a b"]
    rows, voc = _encode(texts, 2)
    by = collections.defaultdict(list)
    for r in rows:
        assert voc.decode(r["ids"]).decode() == texts[r["id"]]
        by[r["id"]].append(r)
    for i in (0, 1):
        one, two = by[i]
        assert one["ids"] != two["ids"] and two["log_prob"] < -15 and one["inclusion"] == two["inclusion"] == 1
    assert len({tuple(r["ids"]) for r in by[2]}) == 2


def test_samples_follow_the_lattice_without_replacement():
    n = 3000
    rows, _ = _encode(["ab c"] * n, 3)
    p = {tuple(r["ids"]): np.exp(r["log_prob"]) for r in rows}
    assert abs(sum(p.values()) - 1) < 1e-4  # all segmentations of the text
    first = collections.Counter(tuple(r["ids"]) for r in rows if r["sample"] == 1)
    second = collections.Counter(tuple(r["ids"]) for r in rows if r["sample"] == 2)
    for x, px in p.items():
        assert abs(first[x] / n - px) < 0.03
        want = sum(p[y] * px / (1 - p[y]) for y in p if y != x)
        assert abs(second[x] / n - want) < 0.03


def test_pipeline_on_the_smallest_tables(spark):
    import corpus_pipeline

    sf = "/root/testdata/sf0.001"
    docs_in = spark.read.parquet(f"{sf}/documents.parquet")
    at = docs_in
    for name, stage in corpus_pipeline.STAGES[:3]:
        at = stage(spark, at, sf)
        assert at.columns == docs_in.columns, name
    kept = at.select("doc_id").toPandas().doc_id
    assert kept.is_unique and 0 < len(kept) < docs_in.count()
    out = corpus_pipeline.run(spark, sf)
    assert set(out.columns) == {"doc_id", "sample", "ids", "log_prob", "perturbed", "inclusion", "round_trip"}
    assert out.where("not round_trip").count() == 0 and out.count() > 0
