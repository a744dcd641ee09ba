"""Exact set-similarity joins on token sets: shared by the n-gram Jaccard join
and line dedup.

Threshold: 100 * |A n B| >= 80 * |A u B|. Every unit's distinct tokens are put in
one global order, rarest first (levels of a fixed-size frequency sketch over all
units, then the token hash; any order that all units share gives exact results).
Two sets that reach the threshold share a token among the first
n - ceil(0.8 n) + 1 of each, so only those go through the shuffle. Units meet
under a shared prefix token and are held against size, position and parity-bitmap
bounds, none of which can lose a true pair. Survivors are verified on whole texts.

A group whose members pass those bounds with many others (near copies) isn't
expanded into pairs: each member is offered the few most central members, and
the group's rows are kept aside; after verification only what is still open in
them is compared.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textkernel import U64, batches_of_words, distinct_in_segments, list_array, mix, row_chunks, run_hash, signed, string_buffers, trimmed, unsigned, words_of

NUM, DEN = 80, 100
OFFERS = 3
MATRIX_FROM = 256
RANGES_FROM = 48
SHINGLE = 5
LONG = (1 << 12) - 1
_LOW58 = U64((1 << 58) - 1)


def needed_overlap(na: np.ndarray, nb: np.ndarray) -> np.ndarray:
    """Smallest intersection with which sets of these sizes link."""
    s = na + nb
    return -((-NUM * s) // (NUM + DEN))


def prefix_length(n: np.ndarray) -> np.ndarray:
    return np.where(n > 0, n + (-NUM * n) // DEN + 1, 0)


def shingle_sets(w) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of each text's 5-word runs (one hash of all words, if fewer) and the texts' starts in it."""
    first = w.first_word()
    sizes = np.diff(first)
    runs = run_hash(w.hash, SHINGLE)
    own = np.ones(len(runs), bool)
    if len(runs):
        own = w.text[: len(runs)] == w.text[SHINGLE - 1 :]
    text = w.text[: len(runs)][own]
    values = runs[own]
    short = np.flatnonzero((sizes > 0) & (sizes < SHINGLE))
    if len(short):
        total = np.zeros(len(short), np.uint64)
        for j in range(SHINGLE - 1):
            has = sizes[short] > j
            at = first[:-1][short][has] + j
            total[has] = mix(total[has] + w.hash[at] + U64(j + 1))
        total = mix(total ^ (sizes[short].astype(np.uint64) << U64(48)))
        where = np.searchsorted(text, short)
        values, text = np.insert(values, where, total), np.insert(text, where, short)
    return values, np.searchsorted(text, np.arange(w.n_texts + 1))


def ordered_sets(values: np.ndarray, first: np.ndarray, levels: np.ndarray, slots) -> tuple[np.ndarray, np.ndarray]:
    """Distinct tokens of each unit in the global order: the level in the top six bits, then the hash."""
    keys = (levels[slots(values)].astype(np.uint64) << U64(58)) | (values & _LOW58)
    return distinct_in_segments(keys, first)


def per_segment(op, values: np.ndarray, first: np.ndarray) -> np.ndarray:
    """op.reduceat over segments, 0 for empty ones."""
    out = np.zeros(len(first) - 1, values.dtype)
    full = np.flatnonzero(np.diff(first))
    if len(full):
        out[full] = op.reduceat(values, first[:-1][full])
    return out


def set_columns(keys: np.ndarray, first: np.ndarray, drop_single: bool) -> dict[str, pa.Array]:
    """Columns of one unit each: size, 128-bit set hash, prefix tokens, parity bitmap.

    A prefix token is one long: 40 bits of hash, 12 of its position and 12 of the
    unit's size (LONG: that or more, and no bound is applied). Tokens that share the
    40 bits by chance meet as candidates and fail verification.

    drop_single leaves out prefix tokens of level 1: no other unit has them.
    """
    n = np.diff(first)
    size = prefix_length(n)
    unit = np.repeat(np.arange(len(n)), n)
    pos = np.arange(len(keys)) - first[:-1][unit]
    chosen = pos < size[unit]
    if drop_single:
        chosen &= (keys >> U64(58)) > U64(1)
    start = np.searchsorted(unit[chosen], np.arange(len(n) + 1))
    spread = mix(keys & _LOW58)
    short = np.minimum(n, LONG).astype(np.uint64)[unit[chosen]]
    packed = (mix(keys[chosen]) & ~U64((1 << 24) - 1)) | (np.minimum(pos[chosen], LONG).astype(np.uint64) << U64(12)) | short
    return {
        "n": pa.array(n.astype(np.int32)),
        "h1": pa.array(signed(per_segment(np.add, spread, first))),
        "h2": pa.array(signed(per_segment(np.add, mix(spread ^ U64(0x5BD1E995)), first))),
        "tokens": list_array(signed(packed), start, pa.int64()),
        **{name: pa.array(signed(per_segment(np.bitwise_xor, np.where(spread & U64(64) == half, U64(1) << (spread & U64(63)), U64(0)), first))) for name, half in (("bits", U64(0)), ("bits2", U64(64)))},
    }


SET_SCHEMA = "n int, h1 long, h2 long, tokens array<long>, bits long, bits2 long"


# --- candidate pairs under one token ------------------------------------------


class _Rows:
    """Rows (packed token, id, sub, two halves of the parity bitmap) sorted by token, then position, then id."""

    NAMES = ("token", "id", "sub", "bits", "bits2")

    def __init__(self, columns: list[np.ndarray]):
        self.columns = columns
        packed, self.id, self.sub, self.bits, self.bits2 = columns
        self.token, self.pos, self.n = packed >> 24, (packed >> 12) & LONG, packed & LONG

    def __len__(self) -> int:
        return len(self.token)

    def part(self, sel) -> _Rows:
        return _Rows([c[sel] for c in self.columns])

    def shape(self, sel, axis=slice(None)) -> tuple:
        """Size, position and bitmap of chosen rows."""
        return tuple(c[sel][axis] for c in (self.n, self.pos, self.bits, self.bits2))


def bounds_hold(one: tuple, two: tuple) -> np.ndarray:
    """Size, position and parity bounds of a pair that shares a token at positions p1 and p2.

    The position bound assumes that the token is the pair's first common one; a
    linked pair's first common token never fails it.
    """
    (n1, p1, b1, c1), (n2, p2, b2, c2) = one, two
    need = needed_overlap(n1, n2)
    most = 1 + np.minimum(n1 - p1 - 1, n2 - p2 - 1)
    ok = (most >= need) & (NUM * np.maximum(n1, n2) <= DEN * np.minimum(n1, n2))
    apart = np.bitwise_count(b1 ^ b2).astype(n1.dtype) + np.bitwise_count(c1 ^ c2)
    return (ok & ((n1 + n2 - apart) // 2 >= need)) | (np.maximum(n1, n2) == LONG)


def _small_groups(r: _Rows, later_first: bool) -> tuple[np.ndarray, np.ndarray]:
    """All passing (earlier, later) row pairs, comparing every row with the d-th after it, d = 1, 2, ..."""
    left, right = [], []
    alive, d = np.arange(len(r) - 1), 1
    while True:
        alive = alive[alive + d < len(r)]
        alive = alive[r.token[alive] == r.token[alive + d]]
        if not len(alive):
            break
        i, j = alive, alive + d
        ok = bounds_hold(r.shape(i), r.shape(j))
        i, j = i[ok], j[ok]
        if later_first:
            swap = (r.id[i] > r.id[j]) | ((r.id[i] == r.id[j]) & (r.sub[i] > r.sub[j]))
            i, j = np.where(swap, j, i), np.where(swap, i, j)
        left.append(i)
        right.append(j)
        d += 1
    if not left:
        return np.zeros(0, int), np.zeros(0, int)
    return np.concatenate(left), np.concatenate(right)


def _large_group(r: _Rows, a: int, b: int, later_first: bool) -> tuple[np.ndarray, np.ndarray]:
    """For each row of one large group its first OFFERS + 1 passing partners, in blocks."""
    left, right = [], []
    for j0 in range(a, b, 512):
        j = np.arange(j0, min(b, j0 + 512))
        found = np.zeros(len(j), int)
        for i0 in range(a, b if later_first else j[-1] + 1, 2048):
            i = np.arange(i0, min(b, i0 + 2048))
            ok = bounds_hold(r.shape(i, (slice(None), None)), r.shape(j, (None, slice(None))))
            if later_first:
                ok &= (r.id[i][:, None] < r.id[j][None]) | ((r.id[i][:, None] == r.id[j][None]) & (r.sub[i][:, None] < r.sub[j][None]))
            else:
                ok &= i[:, None] < j[None]
            ok &= found + np.cumsum(ok, axis=0) <= OFFERS + 1
            x, y = np.nonzero(ok)
            left.append(i[x])
            right.append(j[y])
            found += ok.sum(axis=0)
            if (found > OFFERS).all():
                break
    return np.concatenate(left), np.concatenate(right)


def _size_ranges(r: _Rows, group: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(order, row, start, end): each row's partners that the size and position bounds allow, as stretches of the rows in
    order of (group, size, position). A row has one stretch a size at most, so the work grows with rows and not with their square."""
    key = (group << 24) | (r.n << 12) | r.pos
    order = np.argsort(key, kind="stable")
    key = key[order]
    rows, starts, ends = [], [], []
    alive, size, top = np.arange(len(r)), -((-NUM * r.n) // DEN), DEN * r.n // NUM
    while len(alive):
        n2, n1 = r.n[alive], size[alive]
        need = needed_overlap(n1, n2)
        base = (group[alive] << 24) | (n1 << 12)
        a, b = np.searchsorted(key, base), np.searchsorted(key, base + (n1 - need), "right")
        fits = (r.pos[alive] <= n2 - need) & (b > a)
        rows.append(alive[fits])
        starts.append(a[fits])
        ends.append(b[fits])
        size[alive] += 1
        alive = alive[size[alive] <= top[alive]]
    rows = np.concatenate(rows) if rows else np.zeros(0, int)
    by_row = np.argsort(rows, kind="stable")
    return order, rows[by_row], *(np.concatenate(c)[by_row] if c else np.zeros(0, int) for c in (starts, ends))


def _ranged_groups(r: _Rows, group: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Earlier partners of the rows of larger groups, at least the first OFFERS + 1 that pass where there are more, and
    (last) which rows are possible partners of a row that has more than OFFERS."""
    order, row, start, end = _size_ranges(r, group)
    first = np.searchsorted(row, np.arange(len(r) + 1))
    done = np.concatenate([[0], np.cumsum(end - start)])
    before = done[:-1] - done[first[row]]  # partners in the row's stretches before this one
    size = done[first[1:]] - done[first[:-1]]
    found, left, right = np.zeros(len(r), int), [], []
    alive, low, step = np.flatnonzero(size), 0, 64
    while len(alive):
        block = max(1, 500_000 // step)
        for x in range(0, len(alive), block):
            own = alive[x : x + block]
            at = _spans(first[own], first[own + 1])
            a = start[at] + np.maximum(low - before[at], 0)
            b = np.minimum(end[at], start[at] + low + step - before[at])
            some = b > a
            at, a, b = at[some], a[some], b[some]
            j, i = np.repeat(row[at], b - a), order[_spans(a, b)]
            ok = (r.id[i] < r.id[j]) | ((r.id[i] == r.id[j]) & (r.sub[i] < r.sub[j]))
            i, j = i[ok], j[ok]
            ok = bounds_hold(r.shape(i), r.shape(j))
            left.append(i[ok])
            right.append(j[ok])
            np.add.at(found, j[ok], 1)
        low, step = low + step, step * 4
        alive = alive[(size[alive] > low) & (found[alive] <= OFFERS)]
    edge = np.zeros(len(r) + 1, int)
    many = found[row] > OFFERS
    np.add.at(edge, start[many], 1)
    np.add.at(edge, end[many], -1)
    partner = np.zeros(len(r), bool)
    partner[order] = np.cumsum(edge[:-1]) > 0
    return np.concatenate(left) if left else np.zeros(0, int), np.concatenate(right) if right else np.zeros(0, int), partner


def _spans(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The numbers of all ranges [a, b), one after another."""
    n = b - a
    return np.arange(n.sum()) + np.repeat(a - (np.cumsum(n) - n), n)


PAIR_SCHEMA = "kind int, token long, id long, sub long, n int, pos int, bits long, bits2 long, id2 long, sub2 long"


def _emit(r: _Rows, later_first: bool) -> Iterator[pa.RecordBatch]:
    edge = np.flatnonzero(np.diff(r.token)) + 1
    starts = np.concatenate([[0], edge, [len(r)]])
    sizes = np.diff(starts)
    group = np.repeat(np.arange(len(sizes)), sizes)
    near = np.ones(len(r), bool)  # rows that a row with more than OFFERS partners must be held against
    lefts, rights = [], []
    ranged = np.zeros(len(sizes), bool)
    if later_first:
        # sizes that LONG stands for are unknown: such groups have no ranges
        ranged = (sizes > RANGES_FROM) & (np.maximum.reduceat(r.n, starts[:-1]) < LONG)
        at = np.flatnonzero(np.repeat(ranged, sizes))
        if len(at):
            x, y, near[at] = _ranged_groups(r.part(at), group[at])
            lefts.append(at[x])
            rights.append(at[y])
    big = np.flatnonzero((sizes > MATRIX_FROM) & ~ranged)
    small = np.repeat((sizes > 1) & (sizes <= MATRIX_FROM) & ~ranged, sizes)
    at = np.flatnonzero(small)
    x, y = _small_groups(r.part(at), later_first)
    lefts.append(at[x])
    rights.append(at[y])
    for g in big.tolist():
        x, y = _large_group(r, int(starts[g]), int(starts[g + 1]), later_first)
        lefts.append(x)
        rights.append(y)
    left, right = np.concatenate(lefts), np.concatenate(rights)
    if not len(left):
        return
    order = np.lexsort((left, right))
    left, right = left[order], right[order]
    new = np.concatenate([[True], right[1:] != right[:-1]])
    rank = np.arange(len(right)) - np.maximum.accumulate(np.where(new, np.arange(len(right)), 0))
    more = right[rank >= OFFERS]
    over = np.unique(group[more])
    keep = rank < OFFERS
    left, right = left[keep], right[keep]
    other = (r.id[left] != r.id[right]) | (r.sub[left] != r.sub[right])
    left, right = left[other], right[other]
    # the same two units often meet under several tokens of one task
    pair = np.lexsort((r.sub[right], r.id[right], r.sub[left], r.id[left]))
    left, right = left[pair], right[pair]
    if len(left):
        first = np.ones(len(left), bool)
        first[1:] = (r.id[left][1:] != r.id[left][:-1]) | (r.sub[left][1:] != r.sub[left][:-1]) | (r.id[right][1:] != r.id[right][:-1]) | (r.sub[right][1:] != r.sub[right][:-1])
        left, right = left[first], right[first]
    unsettled = np.full(len(r), not later_first)
    unsettled[more] = True
    rows = np.flatnonzero(np.isin(group, over) & (unsettled | near)) if len(over) else np.zeros(0, int)
    both = np.concatenate([left, rows])
    kind = np.concatenate([np.zeros(len(left), np.int32), np.where(unsettled[rows], 1, 2).astype(np.int32)])
    id2 = np.concatenate([r.id[right], np.zeros(len(rows), np.int64)])
    sub2 = np.concatenate([r.sub[right], np.zeros(len(rows), np.int64)])
    for a in range(0, len(both), 20_000):
        s, e = both[a : a + 20_000], slice(a, a + 20_000)
        yield pa.record_batch(
            [
                pa.array(kind[e]), pa.array(r.token[s]), pa.array(r.id[s]), pa.array(r.sub[s]), pa.array(r.n[s].astype(np.int32)), pa.array(r.pos[s].astype(np.int32)),
                pa.array(signed(r.bits[s])), pa.array(signed(r.bits2[s])), pa.array(id2[e]), pa.array(sub2[e]),
            ],
            names=["kind", "token", "id", "sub", "n", "pos", "bits", "bits2", "id2", "sub2"],
        )


def candidate_kernel(later_first: bool):
    """For mapInArrow over rows sorted by token: pairs (kind 0) and rows of groups left open (kind 1).

    later_first: id2 is the later unit of a pair, and every unit is offered
    earlier units only; the rows left open are those with more partners than offered, and
    kind 2 are the other rows that may be their partners. Otherwise links have no direction.
    """

    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[_Rows] = []
        size = 0
        for batch in batches:
            cols = [batch[n].to_numpy(zero_copy_only=False).astype(np.int64) for n in _Rows.NAMES]
            cols[-2:] = [unsigned(c) for c in cols[-2:]]
            if not len(cols[0]):
                continue
            held.append(_Rows(cols))
            size += len(cols[0])
            if size < 60_000 or held[0].token[0] == cols[0][-1] >> 24:
                continue
            rows = _Rows([np.concatenate(c) for c in zip(*[h.columns for h in held], strict=True)])
            cut = int(np.searchsorted(rows.token, rows.token[-1]))  # the last group may go on
            yield from _emit(rows.part(slice(0, cut)), later_first)
            held = [rows.part(slice(cut, None))]
            size = len(held[0])
        if held:
            yield from _emit(_Rows([np.concatenate(c) for c in zip(*[h.columns for h in held], strict=True)]), later_first)

    return run


def meet(rows: DataFrame, later_first: bool) -> DataFrame:
    """Rows (token, id, sub, bits, bits2) -> candidate pairs and open groups, one shuffle by token."""
    return rows.repartition(F.shiftright("token", 24)).sortWithinPartitions("token", "id", "sub").mapInArrow(candidate_kernel(later_first), PAIR_SCHEMA)


# --- verification on whole texts ----------------------------------------------


def text_sets(column: pa.Array, shingles: bool) -> list[np.ndarray]:
    out: list[np.ndarray] = []
    for _, _, w in batches_of_words(column, lower=True):
        values, first = shingle_sets(w) if shingles else (w.hash.copy(), w.first_word())
        keys, first = distinct_in_segments(values, first)
        out += np.split(keys, first[1:-1])
    return out


def links(size: int, sizes: np.ndarray, common: np.ndarray) -> np.ndarray:
    """Whether sets of these sizes with these intersections reach the threshold."""
    return DEN * common >= NUM * (size + sizes - common)


def verify_kernel(keep: list[str]):
    """For mapInArrow over rows with two lines (text1, text2): the `keep` columns of pairs that reach the threshold."""

    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a in range(0, batch.num_rows, 512):
                part = batch.slice(a, 512)
                one, two = text_sets(part["text1"], False), text_sets(part["text2"], False)
                ok = [bool(len(s)) and bool(links(len(s), len(t), len(np.intersect1d(s, t, assume_unique=True)))) for s, t in zip(one, two, strict=True)]
                yield pa.record_batch([part[k].filter(pa.array(ok)) for k in keep], names=keep)

    return run


def lines_of(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(line starts and the end, text of each line, line number) of the texts raw[offsets[i]:offsets[i+1]], offsets[0] = 0."""
    breaks = np.flatnonzero(raw == 10) + 1
    bounds = np.unique(np.concatenate([offsets, breaks]))
    bounds = bounds[bounds < len(raw)] if len(raw) else bounds[:0]
    text = np.searchsorted(offsets, bounds, side="right") - 1
    number = np.searchsorted(breaks, bounds, side="right") - np.searchsorted(breaks, offsets[text], side="right")
    return np.concatenate([bounds, [len(raw)]]), text, number


def chunks_of_lines(column: pa.Array):
    """(first row, words by line, row of each line, line number) for chunks of a string column."""
    raw, offsets = string_buffers(column)
    for a, b in row_chunks(offsets):
        data = raw[offsets[a] : offsets[b]]
        bounds, text, number = lines_of(data, offsets[a : b + 1] - offsets[a])
        yield a, words_of(data, bounds, lower=True), text, number
