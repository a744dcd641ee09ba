"""HTML main text by wrappers: union-free regular expressions inferred for each host.

A page is a stream of tags and texts. A text that stands at the same path on most of the host's pages with text there
(FIXED_PAGES at least, pages of equal texts counted once) is a symbol of its own; any other text is a slot. Adjacent equal
stretches of the stream are folded to one repeated group, and a host's distinct folded streams are aligned
one after another: what they share stays required, what only some have becomes optional, a group that repeats
somewhere becomes repeated, and a place that holds different texts becomes a slot. The outcome is the
host's wrapper. Each page is matched to it: its fixed texts go, be they required, optional or repeated, its slots stay.

Which slots are content is not in the wrapper, so names decide it: all that aren't inside a menu, header, footer, sidebar, notice,
advert, form or comment list. Each page for itself is narrowed to its main element where that has text, or to
its articles where they hold most of the text; any other page falls back on all of body with the same exclusions.
A page that would lose more than half of its content as fixed text is a near copy of others and keeps all of it.

Alignment is hierarchical (SHARDS parts of a host's streams, then the parts), and takes in only distinct
streams with their counts, so one host may hold most pages. No page is left out.

Defined results: a null html or one without content gives an empty text; a page whose url
has no host belongs to the host ''; repeated page_ids are rows of their own; other columns play no part.
"""

from __future__ import annotations

import difflib
import functools
import hashlib
import html as html_codec
import json
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import clash_free, stored

SHARDS = 64
BROADCAST_BYTES = 4 << 20
FIXED_PAGES = 3
_HIDDEN = re.compile(r"<!--|<(script|style|noscript|template|svg|iframe|select|button|textarea|object|canvas|head)(?=[\s/>])([^>]*)>|<[!?][^>]*>", re.I)
_COMMENT = re.compile(r"<!--(?:-?>|.*?(?:--!?>|\Z))", re.S)
_IN_HEAD = re.compile(
    r"\s+|<!--.*?(?:-->|\Z)|<(title|script|style|noscript|template)(?=[\s/>])[^>]*>.*?</\1\s*>|<title[^>]*>[^<]*"
    r"|<(?:meta|link|base|basefont|bgsound)(?=[\s/>])[^>]*>|</(?!(?:body|html|br)[\s>])[a-z][^>]*>",
    re.S | re.I,
)
_BLOCK = re.compile(
    r"</?(?:address|article|aside|blockquote|body|center|dd|details|div|dl|dt|fieldset|figcaption|figure|footer|form|h[1-6]|header|hr|html|li|main|menu|nav|ol|p|pre|section|table|tbody|td|tfoot|th|thead|tr|ul)(?=[\s/>])",
    re.I,
)
_SPLIT = re.compile(r"(</?[a-zA-Z][^>]*>)")
_TAG = re.compile(r"<(/?)([a-zA-Z][\w:-]*)(.*)>", re.S)
_ATTR = re.compile(r"""\b(?:class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+))""", re.I)
_REPEAT = re.compile(r"(.{1,12}?)(?:\1)+", re.S)

# HTML elements by kind, and words of class, id or role that name page furniture.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q s samp small span strike strong sub sup time tt u var wbr img".split())
RAW = frozenset("script style textarea iframe".split())
WHOLE = frozenset("html body main".split())
FURNITURE = frozenset("nav header footer aside form menu dialog".split())
FURNITURE_WORDS = frozenset(
    "ad ads adv advert advertisement advertisements adsense banner promo promotion sponsor sponsored nav navbar navigation menu breadcrumb breadcrumbs header masthead footer sidebar "
    "aside cookie cookies consent notice notices gdpr popup modal overlay comment comments disqus respond reply share sharing social related recommended newsletter subscribe signup login search "
    "widget pagination pager toolbar skip contentinfo complementary banner".split()
)


@functools.lru_cache(maxsize=1 << 14)
def symbol(tag: str) -> tuple[str, str, bool]:
    """(kind, name with its naming attributes, is furniture); kind is 'open', 'close' or 'void'."""
    m = _TAG.match(tag)
    closing, name, rest = m[1], m[2].lower(), m[3]
    if closing:
        return "close", name, False
    words = sorted({w for found in _ATTR.findall(rest) for part in found for w in part.lower().split()}) if "=" in rest else []
    full = ".".join([name, *[re.sub(r"\d+", "#", w) for w in words]])
    kind = "void" if name in VOID or rest.rstrip().endswith("/") and name not in ("p", "div") else "open"
    return kind, full, name in FURNITURE or name not in WHOLE and any(map(_names_furniture, words))


def _names_furniture(word: str) -> bool:
    """Whether each part of a word names furniture: 'comments' and 'cookie-banner', not 'has-comments' or 'section-header'."""
    parts = [p for p in re.split(r"[-_\d]+", word) if p]
    return bool(parts) and FURNITURE_WORDS.issuperset(parts)


def _cached(tag: str) -> tuple[str, str, bool]:
    if " " not in tag:
        return symbol(tag)
    return symbol(_bare(tag))


_HREF = re.compile(r"""\s(?!class\b|id\b|role\b)[\w:-]+\s*=\s*(?:"[^"]*"|'[^']*'|[^\s>]+)""", re.I)


def _bare(tag: str) -> str:
    """The tag without attributes that name nothing, so that it can be looked up."""
    return _HREF.sub("", tag)


@functools.cache
def _tags_of(name: str) -> re.Pattern:
    return re.compile(rf"<(/?){name}(?=[\s/>])([^>]*)>", re.I)


def _closed(page: str, name: str) -> dict[int, int]:
    """Start of each element of that name that is closed by name -> its end; they may nest."""
    ends: dict[int, int] = {}
    opened: list[int] = []
    for m in _tags_of(name).finditer(page):
        if not m[1]:
            if not (name == "svg" and m[2].endswith("/")):
                opened.append(m.start())
        elif opened:
            ends[opened.pop()] = m.end()
    return ends


def visible(page: str) -> str:
    """The page without comments, head and elements that show no text, each ended as HTML does.

    A head ends at the first thing that can't stand in it. A self-closed element ends at once, other than svg
    only if its name isn't closed before it is opened again. Of elements never closed, those of raw text run to the end of
    the page, and others to the next block.
    """
    out: list[str] = []
    ends: dict[str, dict[int, int]] = {}
    at = 0
    while m := _HIDDEN.search(page, at):
        out.append(page[at : m.start()])
        at, name = m.end(), (m[1] or "").lower()
        if not name:
            if m[0] == "<!--":
                at = _COMMENT.match(page, m.start()).end()
        elif name == "head":
            while inner := _IN_HEAD.match(page, at):
                at = inner.end()
        elif m[2].endswith("/"):
            after = None if name == "svg" else _tags_of(name).search(page, at)
            if after and after[1]:
                at = after.end()
        elif name in RAW:
            after = next((x for x in _tags_of(name).finditer(page, at) if x[1]), None)
            at = after.end() if after else len(page)
        else:
            if name not in ends:
                ends[name] = _closed(page, name)
            end = ends[name].get(m.start())
            if end is None:
                after = _BLOCK.search(page, at)
                end = after.start() if after else len(page)
            at = end
    out.append(page[at:])
    return " ".join(out)


def walk(page: str) -> Iterator[tuple[str, str, tuple[str, ...], str]]:
    """(event, symbol, path, text): 'text' with its path, 'block' at block borders, 'tag' for the stream."""
    stack: list[tuple[str, str]] = []
    for i, part in enumerate(_SPLIT.split(visible(page))):
        if not i % 2:
            if part and not part.isspace():
                yield "text", "", tuple(s for _, s in stack), part
            continue
        kind, full, bad = _cached(part)
        name = full.split(".", 1)[0]
        if name in INLINE or name == "br":
            if name == "br":
                yield "break", "br", (), ""
            continue  # inline markup neither opens a block nor shapes a wrapper
        yield "block", "", (), ""
        if kind == "void":
            continue
        names = [n for n, _ in stack]
        if kind == "open":
            keep = len(stack)
            if "p" in names:
                keep = names.index("p")  # a paragraph ends where the next block starts
            elif name in ("li", "tr", "td", "th", "dt", "dd", "option") and names and names[-1] == name:
                keep -= 1
        elif name in names:
            keep = len(names) - 1 - names[::-1].index(name)
        else:
            continue
        for n in names[keep:][::-1]:  # closed by name or, where the page leaves it out, by rule
            yield "tag", "/" + n, (), ""
        del stack[keep:]
        if kind == "open":
            stack.append((name, "!" + full if bad else full))
            yield "tag", stack[-1][1], (), ""
    for n, _ in stack[::-1]:
        yield "tag", "/" + n, (), ""


Part = tuple[str, tuple[str, ...], str]  # symbol, path and text; tags have neither


def pieces(page: str) -> list[Part]:
    """Tags and whole blocks of text in page order; white space inside a block becomes one space."""
    out: list[Part] = []
    now: list[str] = []
    at: tuple[str, ...] = ()
    for event, sym, path, text in walk(page):
        if event == "text":
            at = path
            now.append(html_codec.unescape(text) if "&" in text else text)
            continue
        if event == "break":
            now.append(" ")
            continue
        if now:
            block = " ".join("".join(now).split())
            now.clear()
            if block:
                out.append(("#text", at, block))
        if event == "tag":
            out.append((sym, (), ""))
    block = " ".join("".join(now).split())
    return [*out, ("#text", at, block)] if block else out


def _hashed(*words: str) -> int:
    return int.from_bytes(hashlib.blake2b("\n".join(words).encode("utf-8", "surrogatepass"), digest_size=8).digest(), "big", signed=True)


def symbols(parts: list[Part], fixed: frozenset[int]) -> list[str]:
    """A symbol for each part; a text that is fixed at its path has one of its own, '=' and its hash."""
    if not fixed:
        return [s for s, _, _ in parts]
    return [f"={h}" if s == "#text" and (h := _hashed(*path, text)) in fixed else s for s, path, text in parts]


def fold(syms: list[str]) -> tuple[list[str], list[int]]:
    """The folded stream, and the place in it of each symbol; slots side by side are one."""
    code: dict[str, str] = {}
    chars, at_char, last = [], [], ""
    for s in syms:
        if not (s == "#text" == last):
            chars.append(code.setdefault(s, chr(0x4E00 + len(code))))
        at_char.append(len(chars) - 1)
        last = s
    names = {c: s for s, c in code.items()}
    text = "".join(chars)
    out: list[str] = []
    spot: list[int] = []
    at = 0

    def plain(upto: int):
        spot.extend(range(len(out), len(out) + upto - at))
        out.extend(names[c] for c in text[at:upto])

    for m in _REPEAT.finditer(text):
        plain(m.start())
        n = len(m[1])
        spot.extend(len(out) + i % n for i in range(m.end() - m.start()))
        out.extend(names[c] + "+" for c in m[1])
        at = m.end()
    plain(len(text))
    return out, [spot[i] for i in at_char]


def stream(page: str, fixed: frozenset[int] = frozenset()) -> list[str]:
    """The folded stream of a page; symbols of a folded group are followed by '+'."""
    return fold(symbols(pieces(page), fixed))[0]


Item = tuple[str, int, bool]  # symbol, pages that have it, repeated


def align(one: list[Item], n1: int, two: list[Item], n2: int) -> list[Item]:
    """The wrapper of two wrappers that stand for n1 and n2 pages; an item of fewer pages than all is optional."""
    a, b = [s for s, _, _ in one], [s for s, _, _ in two]
    if a == b:
        return [(s, x + y, p or q) for (s, x, p), (_, y, q) in zip(one, two, strict=True)]
    out: list[Item] = []
    for op, i, j, k, m in difflib.SequenceMatcher(None, a, b, autojunk=False).get_opcodes():
        if op == "equal":
            out += [(s, x + y, p or q) for (s, x, p), (_, y, q) in zip(one[i:j], two[k:m], strict=True)]
        elif op == "replace" and j - i == m - k == 1 and a[i][0] in "#=" and b[k][0] in "#=":  # a place of several texts is a slot
            out.append(("#text", one[i][1] + two[k][1], one[i][2] or two[k][2]))
        else:  # a mismatch becomes optional parts, never an alternative
            out += one[i:j]
            # a stretch that repeats what stands just before it is a repetition of it
            extra = two[k:m]
            before = out[len(out) - len(extra) :] if extra and len(extra) <= len(out) else []
            if extra and [s for s, _, _ in before] == [s for s, _, _ in extra]:
                out[len(out) - len(extra) :] = [(s, x, True) for s, x, _ in before]
            else:
                out += extra
    return out


def merged(parts: list[tuple[list[Item], int]]) -> tuple[list[Item], int]:
    items, n = parts[0]
    for other, m in parts[1:]:
        items, n = align(items, n, other, m), n + m
    return items, n


def expression(items: list[Item], n: int) -> str:
    """The wrapper as a union-free expression: ? optional, + repeated, #text a slot."""
    return " ".join(s + ("+" if plus else "") + ("?" if count < n else "") for s, count, plus in items)


def template(items: list[Item]) -> list[str]:
    """The wrapper's symbols for matching pages; a fixed text that too few pages show is a slot."""
    return ["#text" if s[0] == "=" and count < FIXED_PAGES else s for s, count, _ in items]


def matched(folded: list[str], wrapper: list[str]) -> set[int]:
    """Places of a page's stream that hold fixed text of its host's wrapper; one that meets a slot is no fixed text."""
    page = [s.rstrip("+") for s in folded]
    gone: set[int] = set()
    for op, i, j, k, m in difflib.SequenceMatcher(None, page, wrapper, autojunk=False).get_opcodes():
        if not (op == "replace" and j - i == m - k == 1 and wrapper[k] == "#text"):
            gone.update(x for x in range(i, j) if page[x][0] == "=")
    return gone


def place(path: tuple[str, ...]) -> int:
    """0: in furniture or a title; else 1: in an article that is named as furniture, 4: in a main element, 3: in an article, 2: elsewhere."""
    names = [x.lstrip("!").split(".")[0] for x in path]
    marked = {n for n, x in zip(names, path, strict=True) if x.startswith("!")}
    if "title" in names or marked - {"article"}:
        return 0
    return 1 if marked else 4 if "main" in names else 3 if "article" in names else 2


def chosen(blocks: list[tuple[int, str, bool]]) -> list[str]:
    """A page's content of its blocks (place, text, fixed): main if it has text, articles that hold most of the text, else all but furniture.

    Articles that are named as furniture count only where nothing else has text. Fixed text goes unless it is
    more than half of the content: such a page is a near copy of others rather than another one in a template.
    """
    size = [0] * 5
    for at, text, _ in blocks:
        size[at] += len(text)
    least = 4 if size[4] else 3 if size[3] > size[2] else 2 if size[2] else 1
    kept = [(text, fixed) for at, text, fixed in blocks if at >= least]
    if 2 * sum(len(text) for text, fixed in kept if fixed) > sum(len(text) for text, _ in kept):
        return [text for text, _ in kept]
    return [text for text, fixed in kept if not fixed]


class Reader:
    """Reads pages with one host's wrapper, given as template() has it."""

    def __init__(self, wrapper: list[str]):
        self.wrapper = wrapper
        self.fixed = frozenset(int(s[1:]) for s in wrapper if s[0] == "=")
        self.places: dict[tuple[str, ...], int] = {}
        self.known: dict[tuple[str, ...], set[int]] = {}

    def extract(self, page: str) -> str:
        """Content blocks in page order, one a line."""
        parts = pieces(page)
        gone: set[int] = set()
        spot: list[int] = []
        if self.fixed:
            syms = symbols(parts, self.fixed)
            if any(s[0] == "=" for s in syms):
                folded, spot = fold(syms)
                key = tuple(folded)
                if key not in self.known:
                    if len(self.known) >= 4096:
                        self.known.clear()
                    self.known[key] = matched(folded, self.wrapper)
                gone = self.known[key]
        blocks = []
        for i, (s, path, text) in enumerate(parts):
            if s == "#text":
                at = self.places.get(path)
                if at is None:
                    if len(self.places) >= 4096:
                        self.places.clear()
                    at = self.places[path] = place(path)
                if at:
                    blocks.append((at, text, bool(gone) and spot[i] in gone))
        return "\n".join(chosen(blocks))


def _text_keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(host, path, key, page) of each text outside furniture, and with a null key of each path; page names the page by its texts."""
    for batch in batches:
        seen: dict[tuple, None] = {}
        for host, page in zip(batch["host"].to_pylist(), batch["html"], strict=True):
            texts = [(path, text) for s, path, text in pieces(page.as_py() or "") if s == "#text" and place(path) > 1]
            if texts:
                name = _hashed(*(text for _, text in texts))
                for path in {path for path, _ in texts}:
                    seen[host, _hashed(*path), None, name] = None
                for path, text in texts:
                    seen[host, _hashed(*path), _hashed(*path, text), name] = None
        cols = list(zip(*seen, strict=True)) or [[]] * 4
        yield pa.record_batch([pa.array(c, t) for c, t in zip(cols, [pa.string(), pa.int64(), pa.int64(), pa.int64()], strict=True)], names=["host", "path", "key", "page"])


def fixed_texts(pages: DataFrame) -> DataFrame:
    """pages (host, html) -> (host, fixed), the texts on at least FIXED_PAGES different pages and on most of those with text at that path."""
    rows = pages.select("host", "html").mapInArrow(_text_keys, "host string, path long, key long, page long").distinct()
    counts = stored(rows.groupBy("host", "path", "key").agg(F.count("*").alias("n")).where(F.col("n") >= FIXED_PAGES), "texts")
    of_path = counts.where("key is null").select("host", "path", F.col("n").alias("total"))
    return counts.where("key is not null").join(of_path, ["host", "path"]).where("2 * n > total").groupBy("host").agg(F.collect_set("key").alias("fixed"))


def _streams(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        seen: Counter = Counter()
        for host, page, fixed in zip(batch["host"].to_pylist(), batch["html"], batch["fixed"].to_pylist(), strict=True):
            seen[host, "\t".join(stream(page.as_py() or "", frozenset(fixed or ())))] += 1
        yield pa.record_batch([pa.array([h for h, _ in seen], pa.string()), pa.array([s for _, s in seen], pa.string()), pa.array(list(seen.values()), pa.int64())], names=["host", "stream", "n"])


def _items(text: str, n: int) -> list[Item]:
    return [(s[:-1], n, True) if s.endswith("+") else (s, n, False) for s in text.split("\t") if s]


def _first_level(key, table):
    rows = sorted(zip(table["stream"].to_pylist(), table["n"].to_pylist(), strict=True), key=lambda r: (-r[1], r[0]))
    items, n = merged([(_items(s, k), k) for s, k in rows])
    return pa.table({"host": [key[0].as_py()], "items": [json.dumps(items)], "n": [n]})


def _second_level(key, table):
    rows = sorted(zip(table["items"].to_pylist(), table["n"].to_pylist(), strict=True), key=lambda r: (-r[1], r[0]))
    items, n = merged([([tuple(x) for x in json.loads(t)], k) for t, k in rows])
    labels = template(items)
    text = json.dumps(labels) if any(s[0] == "=" for s in labels) else ""
    return pa.table({"host": [key[0].as_py()], "wrapper": [expression(items, n)], "labels": [text], "pages": [n]})


def _with_host(pages: DataFrame, table: DataFrame, size: Column) -> DataFrame:
    """pages with the table's columns, one row a host; a table of few bytes is broadcast."""
    total = table.agg(F.coalesce(F.sum(size + F.length("host")), F.lit(0))).first()[0]
    return pages.join(F.broadcast(table) if total <= BROADCAST_BYTES else table, "host", "left")


def infer_wrappers(pages: DataFrame) -> DataFrame:
    """pages (host, html) -> (host, wrapper, labels, pages); labels is the wrapper for matching, empty without fixed text."""
    known = _with_host(pages.select("host", "html"), stored(fixed_texts(pages), "fixed"), 8 * F.size("fixed"))
    distinct = known.mapInArrow(_streams, "host string, stream string, n long").groupBy("host", "stream").agg(F.sum("n").alias("n"))
    shards = distinct.withColumn("shard", F.pmod(F.xxhash64("stream"), F.lit(SHARDS)))
    part = shards.groupBy("host", "shard").applyInArrow(_first_level, "host string, items string, n long")
    return part.groupBy("host").applyInArrow(_second_level, "host string, wrapper string, labels string, pages long")


def _extract_kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    known: dict[str | None, Reader] = {}
    for batch in batches:
        texts = []
        for page, labels in zip(batch["html"], batch["labels"].to_pylist(), strict=True):
            if labels not in known:
                if len(known) >= 256:
                    known.clear()
                known[labels] = Reader(json.loads(labels) if labels else [])
            texts.append(known[labels].extract(page.as_py()) if page.is_valid else "")
        text = pa.array(texts, pa.string())
        yield pa.record_batch([batch["page_id"], batch["url"], text, pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])


def main_text(pages: DataFrame, html: str = "html", url: str = "url", page_id: str = "page_id") -> DataFrame:
    """One row a page: page_id, url, text, n_chars."""
    p = clash_free(pages, [page_id, url, html]).toDF("page_id", "url", "html").withColumn("html", F.col("html").cast("string"))
    p = p.withColumn("host", F.lower(F.regexp_extract(F.coalesce(F.col("url").cast("string"), F.lit("")), r"^[a-zA-Z][\w+.-]*://(?:[^/@]*@)?([^/:?#]*)", 1)))
    wrappers = stored(infer_wrappers(p), "wrappers").select("host", "labels")
    joined = _with_host(p, wrappers.where("labels <> ''"), F.length("labels")).select("page_id", "url", "html", "labels")
    kinds = {f.name: f.dataType.simpleString() for f in joined.schema}
    return joined.mapInArrow(_extract_kernel, f"page_id {kinds['page_id']}, url {kinds['url']}, text string, n_chars long")


def op6_html_wrappers(spark, sf_dir: str) -> DataFrame:
    return main_text(spark.read.parquet(f"{sf_dir}/pages.parquet"))
