"""SentencePiece encoding and decoding with Gumbel top-k sampled segmentations.

The lattice of a text has a node at every character and an arc for every piece
of the vocabulary; a piece never reaches over a space or a line break, so the
lattice is a chain of word lattices. An arc weighs -alpha * ln(2 + rank), rank being the
piece's place in the BPE model's merge order; characters without a piece are
one arc of byte pieces. Backward sums over the lattice turn weights into exact
conditional probabilities of arcs.

k distinct segmentations are drawn without replacement by perturbed A-star
search, top down: the root holds the text's maximal Gumbel value; a rollout from a
node fixes its best leaf and leaves, at every word, the node of all texts that
agree up to there and differ in that word, with a Gumbel value truncated at its parent's. The
open node with the highest value is expanded next; what is on top after k leaves is the
threshold that gives each sample's inclusion probability. All random numbers are hashes of
(seed, row key, round, word, step), so results don't depend on partitioning.

Defined results: a null or empty text has no pieces: one sample without pieces,
log_prob 0, inclusion 1. A text with fewer than k segmentations gives all of them, each with
inclusion 1. A null row key counts as key 0. Rows repeating a key and text repeat their samples.
"""

from __future__ import annotations

import copy
import functools
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import clash_free
from .textkernel import U64, _TABLES, mix, powers, row_chunks, string_buffers, trimmed

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
REACH = 16  # characters of the longest piece, checked on loading
LATTICE_BYTES = 1 << 20  # text whose distinct words share one set of lattices
CHUNK = 1 << 19  # text sampled at a time
_WORD, _STEP, _ROUND = U64(0x9E3779B97F4A7C15), U64(0xC2B2AE3D27D4EB4F), U64(0x165667B19E3779F9)


class Vocabulary:
    """Pieces by hash of their bytes (a space where the model writes its own mark)."""

    def __init__(self, model: bytes, alpha: float):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_proto=model)
        n = sp.vocab_size()
        self.bytes: list[bytes] = []
        keys, ids, ranks = [], [], []
        self.byte_id = np.zeros(256, np.int32)
        for i in range(n):
            piece = sp.id_to_piece(i)
            if sp.is_byte(i):
                self.byte_id[int(piece[3:5], 16)] = i
                self.bytes.append(bytes([int(piece[3:5], 16)]))
            elif sp.is_control(i) or sp.is_unknown(i):
                self.bytes.append(b"")
            else:
                raw = piece.replace("▁", " ").encode()
                self.bytes.append(raw)
                score = sp.get_score(i)
                if score > -1e8 and b" " not in raw[1:]:  # runs of spaces are no merges of this model
                    if len(piece) > REACH:
                        raise ValueError(f"piece of more than {REACH} characters")
                    keys.append(raw)
                    ids.append(i)
                    ranks.append(-score)
        up = powers(64)[0]
        hashed = np.array([mix((_TABLES[False][np.frombuffer(k, np.uint8)] * up[: len(k)]).sum(dtype=np.uint64)[None])[0] for k in keys], np.uint64)
        self.size = np.array([len(b) for b in self.bytes])
        self.poly = np.array([(_TABLES[False][np.frombuffer(b, np.uint8)] * up[: len(b)]).sum(dtype=np.uint64) for b in self.bytes], np.uint64)
        order = np.argsort(hashed)
        self.hash, self.id = hashed[order], np.array(ids, np.int32)[order]
        self.weight = (-alpha * np.log(2 + np.array(ranks)))[order].astype(np.float32)
        self.byte_weight = np.float32(-alpha * np.log(2 + n))
        top = (self.hash >> U64(44)).astype(np.int64)  # pieces by their top 20 bits: first place, and how many share them at most
        self.place = np.searchsorted(top, np.arange(1 << 20)).astype(np.int32)
        count = np.bincount(top, minlength=1 << 20)
        self.sieve, self.shared = count > 0, int(count.max(initial=0))

    def find(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(which of the hashes are pieces, their places)."""
        top = (h >> U64(44)).astype(np.int64)
        maybe = np.flatnonzero(self.sieve.take(top))
        h, pos = h.take(maybe), self.place.take(top.take(maybe))
        for _ in range(self.shared - 1):
            wrong = np.flatnonzero(self.hash[pos] != h)
            pos[wrong] = np.minimum(pos[wrong] + 1, len(self.hash) - 1)
        real = np.flatnonzero(self.hash.take(pos) == h)
        return maybe.take(real), pos.take(real)

    def decode(self, ids) -> bytes:
        """The text's bytes; the space before the first word is the encoder's own."""
        return b"".join([self.bytes[i] for i in ids])[1:]


@functools.lru_cache(maxsize=2)
def vocabulary(model: bytes, alpha: float) -> Vocabulary:
    return Vocabulary(model, alpha)


def distinct(h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(first index of each distinct value, number of the value at each index): a plain sort of value and index packed in one word."""
    n = len(h)
    bits = max(1, (n - 1).bit_length()) if n else 1
    low = U64((1 << bits) - 1)
    packed = np.sort((h & ~low) | np.arange(n, dtype=np.uint64))
    index = (packed & low).astype(np.int64)
    new = np.ones(n, bool)
    new[1:] = (packed[1:] & ~low) != (packed[:-1] & ~low)
    first = index[new]
    number = np.empty(n, np.int64)
    number[index] = np.cumsum(new) - 1
    if (h[first][number] != h).any():  # values that agree in the packed bits only
        _, first, number = np.unique(h, return_index=True, return_inverse=True)
    return first, number


class Lattices:
    """Lattices of the distinct words of a chunk; equal rests of words share one node, a dense row of REACH arcs."""

    def __init__(self, prefix: np.ndarray, char: np.ndarray, lo: np.ndarray, hi: np.ndarray, voc: Vocabulary):
        """char: byte offset of each character and the end; lo, hi: character ranges of the distinct words."""
        size = hi - lo
        self.root = np.concatenate([[0], np.cumsum(size + 1)])[:-1]  # a place is a character of a distinct word, or its end
        word = np.repeat(np.arange(len(size)), size + 1)
        inside = np.arange(len(word)) - self.root[word]
        at = lo[word] + inside
        left = size[word] - inside
        self.end = left == 0
        down = powers(len(prefix))[1]
        stop = char[hi][word]
        rest = mix((prefix[stop] - prefix[char[at]]) * down[char[at]])
        first, self.node = distinct(rest)
        order = np.argsort(np.minimum(left[first], 32767).astype(np.int16), kind="stable") if left.max(initial=0) < 32767 else np.argsort(left[first], kind="stable")
        first, rank = first[order], np.empty(len(order), np.int64)  # nodes by what is left of the word
        rank[order] = np.arange(len(order))
        self.node = rank.take(self.node)
        n, at, left, place = len(first), at[first], left[first], first
        self.id = np.full((n, REACH), -1, np.int32)
        weight = np.full((n, REACH), -np.inf, np.float32)
        node = np.flatnonzero(left > 0)
        begin = char[at[node]]
        low, scale, spot = prefix[begin], down[begin], at[node]
        for k in range(1, min(REACH, int(left.max(initial=0))) + 1):
            if k > 1:
                long = np.flatnonzero(left.take(node) >= k)
                node, low, scale, spot = (x.take(long) for x in (node, low, scale, spot))
            h = mix((prefix.take(char.take(spot + k)) - low) * scale)
            which, pos = voc.find(h)
            hit = node[which]
            self.id[hit, k - 1] = voc.id[pos]
            weight[hit, k - 1] = voc.weight[pos]
        plain = np.flatnonzero((left > 0) & (self.id[:, 0] < 0))
        if len(plain):  # characters of bytes only: code -2 - byte offset
            s, e = char[at[plain]], char[at[plain] + 1]
            self.id[plain, 0] = -2 - s
            weight[plain, 0] = (e - s) * voc.byte_weight
        beta = np.zeros(n, np.float32)
        self.log_p, self.cdf = weight, np.zeros((n, REACH), np.float32)
        self.rests: dict[int, float] = {}
        steps = np.searchsorted(left, np.arange(1, int(left.max(initial=0)) + 2)).tolist()
        for r in range(1, len(steps)):
            some, k = slice(steps[r - 1], steps[r]), min(r, REACH)
            if some.start == some.stop:
                continue
            x = weight[some, :k]
            x += beta.take(self.node.take(place[some, None] + np.arange(1, k + 1)))
            top = x.max(axis=1)[:, None]
            share = np.exp(x - top).cumsum(axis=1, dtype=np.float32)
            whole = share[:, -1:]
            beta[some, None] = top + np.log(whole)
            x -= beta[some, None]
            self.cdf[some, :k] = share
            self.cdf[some, k:] = whole

    def sample(self, start: np.ndarray, base: np.ndarray):
        """Walks from the places `start`: (walk number, step, id) of every arc, and each walk's log probability."""
        walk, place = np.arange(len(start)), start.copy()
        flat_id, flat_p = self.id.ravel(), self.log_p.ravel()
        walks, steps, ids, gains, t = [], [], [], [], 0
        while len(walk):
            u = (mix(base + (np.full(1, t, np.uint64) * _STEP)) >> U64(40)).astype(np.float32) * np.float32(2.0**-24)
            node = self.node.take(place)
            row = self.cdf.take(node, axis=0)
            below = (row <= (u * row[:, -1])[:, None]).view(np.uint64)  # REACH flags of a byte each
            k = (np.bitwise_count(below[:, 0]) + np.bitwise_count(below[:, 1])).astype(np.int64)
            arc = node * REACH + k
            walks.append(walk)
            steps.append(np.full(len(walk), t, np.int32))
            ids.append(flat_id.take(arc))
            gains.append(flat_p.take(arc))
            place = place + k + 1
            go = np.flatnonzero(~self.end.take(place))
            walk, place, base, t = walk.take(go), place.take(go), base.take(go), t + 1
        cat = lambda x, kind: np.concatenate(x) if x else np.zeros(0, kind)
        walks = cat(walks, np.int64)
        log_p = np.bincount(walks, weights=cat(gains, np.float32), minlength=len(start)) if len(start) else np.zeros(0)
        return walks, cat(steps, np.int32), cat(ids, np.int32), log_p

    def sample_other(self, root: int, excluded: list[tuple], rng: np.random.Generator) -> tuple[tuple, float]:
        """A segmentation of one word that is none of `excluded` (tuples of arc lengths), exactly in proportion."""
        node, path, log_p = root, (), 0.0
        alive = [(x, self._log_path(root, x)) for x in excluded]
        while not self.end[node]:
            p = np.exp(self.log_p[self.node[node]].astype(float))
            for x, lp in alive:
                p[x[len(path)] - 1] -= np.exp(lp)
            p = np.where(np.isfinite(self.log_p[self.node[node]]), np.maximum(p, 0), 0)
            for k in np.flatnonzero(p):  # rounding may leave a trace of an arc whose only continuations are excluded
                if p[k] < 1e-9 and any(x[len(path)] == k + 1 for x, _ in alive) and not self._other_below(node + k + 1, [x[len(path) + 1 :] for x, _ in alive if x[len(path)] == k + 1]):
                    p[k] = 0
            total = p.sum()
            k = int(np.searchsorted(np.cumsum(p), rng.random() * total, side="right"))
            k = min(k, int(np.flatnonzero(p)[-1])) if total > 0 else int(np.argmax(self.log_p[self.node[node]]))
            alive = [(x, lp - float(self.log_p[self.node[node], k])) for x, lp in alive if x[len(path)] == k + 1 and len(x) > len(path) + 1]
            log_p += float(self.log_p[self.node[node], k])
            path += (k + 1,)
            node += k + 1
        return path, log_p

    def _log_path(self, node: int, path: tuple) -> float:
        total = 0.0
        for k in path:
            total += float(self.log_p[self.node[node], k - 1])
            node += k
        return total

    def _other_below(self, node: int, paths: list[tuple]) -> bool:
        """Whether the node has a continuation that is none of the given ones."""
        if self.end[node]:
            return () not in paths
        for k in np.flatnonzero(np.isfinite(self.log_p[self.node[node]])):
            if self._other_below(node + k + 1, [p[1:] for p in paths if p and p[0] == k + 1]):
                return True
        return False

    def arcs(self, root: int, path: tuple) -> list[int]:
        out, node = [], root
        for k in path:
            out.append(int(self.id[self.node[node], k - 1]))
            node += k
        return out


def _gumbel_below(phi, top, u):
    """A Gumbel value with location phi, conditioned on being at most `top`."""
    with np.errstate(divide="ignore", over="ignore", invalid="ignore"):
        return np.where(np.isneginf(phi), -np.inf, phi - np.log(np.exp(phi - top) - np.log(u)))


def _unit(x: np.ndarray) -> np.ndarray:
    return ((mix(x) >> U64(11)).astype(np.float64) + 0.5) * 2.0**-53


class _Chunk:
    """A run of texts, each with a space put before it, cut into words."""

    def __init__(self, raw: np.ndarray, offsets: np.ndarray, voc: Vocabulary):
        self.data, self.bounds, self.voc = raw, offsets, voc
        n = len(raw)
        opens = np.zeros(n + 1, bool)
        opens[offsets[:-1]] = True
        newline = raw == 10
        opens[:-1] |= newline | (raw == 32)
        opens[1:] |= newline
        opens[n] = False
        self.start = np.flatnonzero(opens)
        self.finish = np.append(self.start[1:], n)
        self.doc = np.repeat(np.arange(len(offsets) - 1), np.diff(np.searchsorted(self.start, offsets)))
        self.prefix = np.zeros(n + 1, np.uint64)
        up, down = powers(n + 1)
        np.cumsum(_TABLES[False][raw] * up[:n], out=self.prefix[1:])
        h = mix((self.prefix[self.finish] - self.prefix[self.start]) * down[self.start])
        first, self.kind = distinct(h)
        lead = (raw & 0xC0) != 0x80
        seen = np.cumsum(lead, dtype=np.int32)
        self.lattices = Lattices(self.prefix, np.append(np.flatnonzero(lead), n), seen[self.start[first]].astype(np.int64) - 1, seen[self.finish[first] - 1].astype(np.int64), voc)
        self.first = np.searchsorted(self.doc, np.arange(len(offsets)))

    def part(self, a: int, b: int) -> _Chunk:
        """Texts a .. b - 1 over the same lattices."""
        out = copy.copy(self)
        lo, hi = self.first[a], self.first[b]
        out.bounds, out.start, out.kind = self.bounds[a : b + 1], self.start[lo:hi], self.kind[lo:hi]
        out.doc, out.first = self.doc[lo:hi] - a, self.first[a : b + 1] - lo
        return out

    def decodes(self, pieces: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Whether the pieces of each text, put together, have its length and the 64-bit hash of its bytes."""
        size = np.concatenate([[0], np.cumsum(self.voc.size.take(pieces))])
        up = powers(len(self.data) + 1)[0]
        n = size[ends[1:]] - size[ends[:-1]]
        same = n == np.diff(self.bounds)
        doc = np.repeat(np.arange(len(n)), np.diff(ends))
        at = size[:-1] + (self.bounds[:-1] - size[ends[:-1]]).take(doc)
        if not same.all():
            at[~same[doc]] = 0
        total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(self.voc.poly.take(pieces) * up.take(at))])
        return same & (total[ends[1:]] - total[ends[:-1]] == self.prefix[self.bounds[1:]] - self.prefix[self.bounds[:-1]])

    def expand(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Arc codes -> piece ids (byte arcs become their bytes) and the number of pieces of each arc."""
        count = np.ones(len(ids), np.int64)
        odd = np.flatnonzero(ids < 0)
        if not len(odd):
            return ids, count
        at = -2 - ids[odd].astype(np.int64)
        lead = self.data[at]
        count[odd] = np.where(lead < 0x80, 1, np.where(lead < 0xE0, 2, np.where(lead < 0xF0, 3, 4)))
        out = np.repeat(ids, count)
        into = np.cumsum(count) - count
        for b in range(4):
            has = count[odd] > b
            out[into[odd[has]] + b] = self.voc.byte_id[self.data[at[has] + b]]
        return out, count


class _Path:
    """One leaf for every text: arc codes by word, and the words' log probabilities."""

    def __init__(self, codes, first, log_p):
        self.codes, self.first, self.log_p = codes, first, log_p


def _ordered(walks, steps, ids, n):
    """Arcs sorted by walk and step, and where each walk starts."""
    count = np.bincount(walks, minlength=n)
    first = np.concatenate([[0], np.cumsum(count)])
    out = np.empty(len(ids), np.int32)
    out[first[walks] + steps] = ids
    return out, first


def _log_rests(lat, root, codes, first, words) -> np.ndarray:
    """Log mass of all segmentations but the drawn one, summed over the arcs that leave it; -inf where there is none.

    The drawn ones have almost all the mass, so words of one root share it, in all rounds and parts.
    """
    roots, one, back = np.unique(root[words], return_index=True, return_inverse=True)
    out = np.full(len(roots), -np.inf)
    for i, (at, word) in enumerate(zip(roots.tolist(), words[one].tolist(), strict=True)):
        if at in lat.rests:
            out[i] = lat.rests[at]
            continue
        node, mass, before = at, 0.0, 0.0
        for n in _lengths(lat, node, codes[first[word] : first[word + 1]]):
            row = lat.log_p[lat.node[node]].astype(float)
            mass += math.exp(before) * (np.exp(row[: n - 1]).sum() + np.exp(row[n:]).sum())
            before += row[n - 1]
            node += n
        if mass:
            out[i] = math.log(mass)
        lat.rests[at] = out[i]
    return out[back]


def sample_chunk(c: _Chunk, keys: np.ndarray, k: int) -> list[tuple]:
    """k rounds over the texts of a chunk: per round (codes, arcs per word, alive, log_prob, G), then the thresholds."""
    lat, n_docs, n_words = c.lattices, len(c.bounds) - 1, len(c.start)
    root = lat.root[c.kind]
    place = np.arange(n_words) - c.first[c.doc]
    top = -np.log(-np.log(_unit(keys + _ROUND)))
    spawn = np.zeros(n_docs, np.int64)  # word of each text at which this round's path leaves its parent
    paths: list[_Path] = []
    value: list[np.ndarray] = []  # Gumbel values of the nodes left open at each word by each round
    barred: list = []  # by round: text -> segmentations excluded at the spawning word
    out = []
    alive = np.diff(c.first) > 0
    parent = np.zeros(n_docs, np.int64)
    for r in range(k):
        base = mix(keys[c.doc] + place.astype(np.uint64) * _WORD + U64(r + 2) * _ROUND)
        if r == 0:
            w, s, ids, log_p = lat.sample(root, base)
            codes, first = _ordered(w, s, ids, n_words)
            bars: dict = {}
        else:
            redo = alive[c.doc] & (place > spawn[c.doc])
            again = np.flatnonzero(redo)
            w, s, ids, lp = lat.sample(root[again], base[again])
            fresh, fresh_first = _ordered(w, s, ids, len(again))
            log_p = np.zeros(n_words)
            count = np.zeros(n_words, np.int64)
            bars = {}
            at_words, at_codes, at_first, at_lp = _other_segmentations(c, root, base, paths, barred, spawn_of, parent, spawn, alive, bars)
            log_p[at_words] = at_lp
            count[at_words] = np.diff(at_first)
            log_p[again] = lp
            count[again] = np.diff(fresh_first)
            keep = alive[c.doc] & (place < spawn[c.doc])
            for q in range(r):
                sel = np.flatnonzero(keep & (parent[c.doc] == q))
                log_p[sel] = paths[q].log_p[sel]
                count[sel] = np.diff(paths[q].first)[sel]
            first = np.concatenate([[0], np.cumsum(count)])
            codes = np.empty(first[-1], np.int32)
            codes[_ranges(first[again], np.diff(fresh_first))] = fresh
            for q in range(r):
                sel = np.flatnonzero(keep & (parent[c.doc] == q))
                codes[_ranges(first[sel], count[sel])] = paths[q].codes[_ranges(paths[q].first[sel], count[sel])]
            codes[_ranges(first[at_words], np.diff(at_first))] = at_codes
        paths.append(_Path(codes, first, log_p))
        barred.append(bars["paths"] if r else (lambda d: []))
        if r == 0:
            spawn_of = [spawn.copy()]
            spawn_of[0][:] = -1
        else:
            spawn_of.append(spawn.copy())
        before = np.concatenate([[0.0], np.cumsum(log_p)])
        lead = before[:-1] - before[c.first[:-1]][c.doc]
        with np.errstate(divide="ignore", invalid="ignore"):
            rest = np.log1p(-np.minimum(np.exp(log_p), 1.0))
            sure = np.flatnonzero(log_p > -1e-6)  # 1 - p is rounding here
            rest[sure] = _log_rests(lat, root, codes, first, sure)
            if r:
                mass = np.exp(log_p[at_words]) + bars["mass"]
                rest[at_words] = np.log(np.maximum(1e-12, 1 - mass))
                for i in np.flatnonzero(mass > 1 - 1e-5).tolist():  # is anything left, or is the rest rounding?
                    word = int(at_words[i])
                    rt = int(root[word])
                    seen = [*bars["paths"](int(c.doc[word])), _lengths(lat, rt, codes[first[word] : first[word + 1]])]
                    if not lat._other_below(rt, seen):  # noqa: SLF001
                        rest[word] = -np.inf
        phi = lead + rest
        # nodes before the spawning word stay with the parent's round
        phi[(place < spawn[c.doc]) if r else np.zeros(n_words, bool)] = -np.inf
        phi[~alive[c.doc]] = -np.inf
        value.append(_gumbel_below(phi, top[c.doc], _unit(base ^ U64(0x6A09E667F3BCC909))))
        total = before[c.first[1:]] - before[c.first[:-1]]
        out.append((codes, first, alive.copy(), total, top.copy()))
        best = np.full(n_docs, -np.inf)
        spot, who = np.zeros(n_docs, np.int64), np.zeros(n_docs, np.int64)
        full = np.flatnonzero(np.diff(c.first))
        for q, v in enumerate(value):
            if not len(full):
                break
            most = np.full(n_docs, -np.inf)
            most[full] = np.maximum.reduceat(v, c.first[:-1][full])
            where = np.flatnonzero((v == most[c.doc]) & np.isfinite(v))
            where = where[np.unique(c.doc[where], return_index=True)[1]]
            better = most[c.doc[where]] > best[c.doc[where]]
            d = c.doc[where[better]]
            best[d], spot[d], who[d] = most[d], place[where[better]], q
        alive = np.isfinite(best)
        for q, v in enumerate(value):
            sel = alive & (who == q)
            v[c.first[:-1][sel] + spot[sel]] = -np.inf
        top, spawn, parent = best, spot, who
    barred.clear()  # its closures hold the chunk
    return [*out, top]


def _path_hash(walks: np.ndarray, steps: np.ndarray, ids: np.ndarray, n: int) -> np.ndarray:
    out = np.zeros(n, np.uint64)
    np.add.at(out, walks, mix(ids.astype(np.int64).view(np.uint64) + mix(steps.astype(np.uint64) + U64(1))))
    return out


TRIES = 8


def _other_segmentations(c, root, base, paths, barred, spawn_of, parent, spawn, alive, bars):
    """For each text in play another segmentation of its spawning word: (words, codes, code starts, log probabilities).

    Where one segmentation is excluded, draws are repeated until they differ (at most TRIES
    times); the rest, and words with several exclusions, get the exact conditional draw.
    """
    lat = c.lattices
    docs = np.flatnonzero(alive)
    words = c.first[docs] + spawn[docs]
    source = parent[docs]
    nested = np.array([bool(spawn_of[q][d] == spawn[d]) for q, d in zip(source.tolist(), docs.tolist(), strict=True)], bool) if len(paths) > 1 else np.zeros(len(docs), bool)
    old_hash, old_p = np.zeros(len(docs), np.uint64), np.zeros(len(docs))
    for q, path in enumerate(paths):
        sel = np.flatnonzero(source == q)
        size = path.first[words[sel] + 1] - path.first[words[sel]]
        walk = np.repeat(np.arange(len(sel)), size)
        step = np.arange(len(walk)) - np.repeat(np.cumsum(size) - size, size)
        old_hash[sel] = _path_hash(walk, step, path.codes[_ranges(path.first[words[sel]], size)], len(sel))
        old_p[sel] = np.exp(path.log_p[words[sel]])

    def excluded(d: int) -> list[tuple]:
        q, word = int(parent_now[d]), int(c.first[d] + spawn_now[d])
        own = _lengths(lat, int(root[word]), paths[q].codes[paths[q].first[word] : paths[q].first[word + 1]])
        return [*(barred[q](d) if spawn_of[q][d] == spawn_now[d] else []), own]

    parent_now, spawn_now = parent.copy(), spawn.copy()
    bars["paths"] = excluded
    mass = old_p.copy()
    log_p = np.zeros(len(docs))
    got_walk, got_codes = [], []
    todo = np.flatnonzero(~nested)
    for attempt in range(TRIES):
        if not len(todo):
            break
        w, s, ids, lp = lat.sample(root[words[todo]], mix(base[words[todo]] + np.full(1, attempt + 1, np.uint64) * U64(0xD1B54A32D192ED03)))
        fresh = _path_hash(w, s, ids, len(todo)) != old_hash[todo]
        codes, first = _ordered(w, s, ids, len(todo))
        good = np.flatnonzero(fresh)
        size = np.diff(first)[good]
        got_walk.append(np.repeat(todo[good], size))
        got_codes.append(codes[_ranges(first[good], size)])
        log_p[todo[good]] = lp[good]
        todo = todo[~fresh]
    for i in [*np.flatnonzero(nested).tolist(), *todo.tolist()]:
        rt, ex = int(root[words[i]]), excluded(int(docs[i]))
        path, log_p[i] = lat.sample_other(rt, ex, np.random.Generator(np.random.PCG64(int(base[words[i]]))))
        mass[i] = sum(np.exp(lat._log_path(rt, x)) for x in ex)  # noqa: SLF001
        got_walk.append(np.full(len(path), i))
        got_codes.append(np.array(lat.arcs(rt, path), np.int32))
    bars["mass"] = mass
    walk = np.concatenate(got_walk) if got_walk else np.zeros(0, np.int64)
    codes = np.concatenate(got_codes) if got_codes else np.zeros(0, np.int32)
    order = np.argsort(walk, kind="stable")
    return words, codes[order], np.concatenate([[0], np.cumsum(np.bincount(walk, minlength=len(docs)))]), log_p


def _ranges(start: np.ndarray, count: np.ndarray) -> np.ndarray:
    """start[0] .. start[0] + count[0] - 1, start[1] .., in one array."""
    total = int(count.sum())
    skip = np.cumsum(count) - count
    return np.arange(total) - np.repeat(skip - start, count)


def _lengths(lat: Lattices, root: int, codes: np.ndarray) -> tuple:
    """The arc lengths of a word's path given its arc codes."""
    out, node = (), root
    for code in codes.tolist():
        k = int(np.flatnonzero(lat.id[lat.node[node]] == code)[0]) if code >= 0 else 0
        out += (k + 1,)
        node += k + 1
    return out


def encode_kernel(model: bytes, k: int, alpha: float, seed: int):
    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import pyarrow.compute as pc

        voc = vocabulary(model, alpha)
        for batch in batches:
            _, offsets = string_buffers(batch["text"])
            for a, b in row_chunks(offsets, LATTICE_BYTES):
                part = batch.slice(a, b - a)
                text = pc.fill_null(part["text"], "")
                raw, ends = string_buffers(pc.if_else(pc.equal(text, ""), "", pc.binary_join_element_wise(" ", text, "")))
                keys = mix(pc.fill_null(part["id"], 0).to_numpy(zero_copy_only=False).view(np.uint64) ^ mix(np.array([seed], np.uint64)))
                yield from _encode_rows(part["id"], raw[ends[0] : ends[-1]], ends - ends[0], keys, k, voc)

    return run


NAMES = ["id", "sample", "ids", "log_prob", "perturbed", "inclusion", "round_trip"]
SCHEMA = "id long, sample int, ids array<int>, log_prob double, perturbed double, inclusion double, round_trip boolean"


def _encode_rows(ids, raw, offsets, keys, k, voc):
    if not len(raw):
        n = len(offsets) - 1
        yield _batch(ids, 1, np.zeros(0, np.int32), np.zeros(n + 1, np.int64), np.zeros(n), np.zeros(n), np.ones(n), np.ones(n, bool))
        return
    whole = _Chunk(raw, offsets, voc)
    for a, b in row_chunks(offsets, CHUNK):
        yield from _encode_part(whole.part(a, b), ids.slice(a, b - a), keys[a:b], k)


def _encode_part(c, ids, keys, k):
    *rounds, limit = sample_chunk(c, keys, k)
    empty = np.diff(c.first) == 0
    for r, (codes, first, alive, log_p, top) in enumerate(rounds):
        rows = np.flatnonzero(alive | (empty & (r == 0)))
        pieces, count = c.expand(codes)
        ends = np.concatenate([[0], np.cumsum(count)])[first[c.first]]
        # texts that aren't sampled in this round have no arcs in it
        with np.errstate(over="ignore"):
            inclusion = np.where(np.isneginf(limit), 1.0, -np.expm1(-np.exp(log_p - limit)))
        ok = c.decodes(pieces, ends)[rows]
        size = np.diff(ends)[rows]
        lists = np.concatenate([[0], np.cumsum(size)])
        yield _batch(ids.take(pa.array(rows)), r + 1, pieces[_ranges(ends[:-1][rows], size)], lists, log_p[rows], np.where(empty[rows], 0.0, top[rows]), np.where(empty[rows], 1.0, inclusion[rows]), ok)


def _batch(ids, sample, pieces, lists, log_p, top, inclusion, ok):
    columns = [ids, pa.array(np.full(len(ids), sample, np.int32)), pa.ListArray.from_arrays(pa.array(lists.astype(np.int32)), pa.array(pieces, pa.int32())), pa.array(log_p), pa.array(top), pa.array(inclusion), pa.array(ok)]
    return pa.record_batch(columns, names=NAMES)


def sampled_segmentations(docs: DataFrame, k: int = 2, alpha: float = 1.0, seed: int = 17, model: str = MODEL, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """k rows a text (fewer, if it has fewer segmentations): piece ids, log probability, perturbed value, inclusion probability, whether decoding gives the text back."""
    with open(model, "rb") as f:
        proto = f.read()
    docs = clash_free(docs, [doc_id, text]).toDF("id", "text").withColumn("id", F.col("id").cast("long")).withColumn("text", F.col("text").cast("string"))
    return docs.mapInArrow(encode_kernel(proto, k, alpha, seed), SCHEMA)


def decode_pieces(encoded: DataFrame, ids: str = "ids", model: str = MODEL) -> DataFrame:
    """Adds the decoded text to rows with piece ids."""
    with open(model, "rb") as f:
        proto = f.read()

    @F.pandas_udf("string")
    def decode(column):
        voc = vocabulary(proto, 1.0)
        return column.map(lambda x: voc.decode(x).decode("utf-8", "replace"))

    return encoded.withColumn("decoded", decode(F.col(f"`{ids}`")))


def op7_piece_sampling(spark, sf_dir: str) -> DataFrame:
    out = sampled_segmentations(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return out.withColumnRenamed("id", "doc_id")
