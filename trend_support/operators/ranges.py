"""Tightest and best ranges, the list of differences and ranked differences from the points of a key, without a shuffle of pairs.

A key's distinct targets of both sides come to one task, sorted. H(t), the weight of the
differences up to t, then costs one binary search a begin, so that only stretches of differences
that can hold the answer are enumerated, CHUNK differences at a time. Keys with more
distinct targets than KEY_ROWS don't come to one task: callers choose the DataFrame methods for those.
"""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Iterator, Sequence
from decimal import Decimal

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .ranking import value_histogram

#: Distinct targets of a key, both sides together, that one task holds (16 bytes each).
KEY_ROWS = 8_000_000
#: Types of targets that the kernels here hold as longs.
WHOLE = ("tinyint", "smallint", "int", "bigint")
#: Differences that are enumerated at once.
CHUNK = 2_000_000


class Differences:
    """The differences e - b of two weighted sets of distinct targets, in order, without their list."""

    def __init__(self, b: np.ndarray, wb: np.ndarray, e: np.ndarray, we: np.ndarray):
        order = np.argsort(b), np.argsort(e)
        self.b, self.wb = b[order[0]], wb[order[0]]
        self.e, self.we = e[order[1]], we[order[1]]
        self.running = np.concatenate([[0], np.cumsum(self.we)])
        self.plain = bool((self.wb == 1).all() and (self.we == 1).all())
        self.m = int(self.wb.sum()) * int(self.we.sum())
        self.low, self.high = (int(self.e[0] - self.b[-1]) - 1, int(self.e[-1] - self.b[0])) if len(b) and len(e) else (0, 0)
        self._known: dict[int, int] = {}
        self._at, self._h = [self.low, self.high], [0, self.m]

    def up_to(self, t: int) -> int:
        """H(t): the weight of all differences <= t."""
        if t <= self.low or not self.m:
            return 0
        if t >= self.high:
            return self.m
        if t not in self._known:
            self._known[t] = int((self.wb * self.running[np.searchsorted(self.e, self.b + t, "right")]).sum())
            i = bisect_left(self._at, t)
            self._at.insert(i, t)
            self._h.insert(i, self._known[t])
        return self._known[t]

    def rows(self, low: int, high: int) -> int:
        """Number of pairs of distinct targets with a difference in (low, high]."""
        if self.plain:
            return self.up_to(high) - self.up_to(low)
        return int((np.searchsorted(self.e, self.b + high, "right") - np.searchsorted(self.e, self.b + low, "right")).sum())

    def inside(self, low: int, high: int) -> tuple[np.ndarray, np.ndarray]:
        """Distinct differences in (low, high] in order, with their weights."""
        first, last = np.searchsorted(self.e, self.b + low, "right"), np.searchsorted(self.e, self.b + high, "right")
        n = last - first
        at = np.arange(n.sum()) + np.repeat(first - (np.cumsum(n) - n), n)
        diff = self.e[at] - np.repeat(self.b, n)
        if self.plain:
            diff.sort()
            weight = np.ones(len(diff), np.int64)
        else:
            weight = self.we[at] * np.repeat(self.wb, n)
            order = np.argsort(diff)
            diff, weight = diff[order], weight[order]
        if not len(diff):
            return diff, weight
        new = np.flatnonzero(np.concatenate([[True], diff[1:] != diff[:-1]]))
        return diff[new], np.add.reduceat(weight, new)

    def bracket(self, count: int, width: int = 1) -> tuple[int, int]:
        """(low, high] of at most `width` values with the smallest t that has H(t) >= count, 0 < count <= m."""
        i = bisect_left(self._h, count)
        low, high = self._at[i - 1], self._at[i]
        while high - low > width:
            mid = (low + high) // 2
            low, high = (low, mid) if self.up_to(mid) >= count else (mid, high)
        return low, high

    def first_at(self, count: int) -> int:
        return self.bracket(count)[1]

    def cut(self, low: int, high: int, most: int) -> Iterator[tuple[int, int]]:
        """(low, high] in order in parts of at most `most` rows, or of one value."""
        todo = [(low, high)]
        while todo:
            a, z = todo.pop()
            n = self.rows(a, z)
            if n <= most or z - a <= 1:
                if n:
                    yield a, z
                continue
            k = min(z - a, 2 + n // most)
            todo += [(a + (z - a) * i // k, a + (z - a) * (i + 1) // k) for i in range(k)][::-1]

    def _refine(self, worth, pieces: int, reach) -> list[tuple[int, int]]:
        """Cells of starts that can hold the answer, cut until they and their ends have CHUNK rows or can't be cut."""
        cells = [(self.low, self.high)]
        while True:
            cells = worth(cells)
            if sum(self.rows(g, h) + self.rows(*reach(g, h)) for g, h in cells) <= CHUNK or all(h - g == 1 for g, h in cells) or len(cells) > 4096:
                return cells
            cells = sorted({(g + (h - g) * i // pieces, g + (h - g) * (i + 1) // pieces) for g, h in cells for i in range(pieces)})
            cells, pieces = [(g, h) for g, h in cells if g < h], 8

    def tightest(self, need: int, offset: bool = False) -> tuple[int, int, int] | None:
        """(lo, hi, hits) of the narrowest range that holds `need` of the pairs, ties to the smaller lo."""
        if not self.m or need > self.m:
            return None
        need = max(1, need)
        answer: list = [None]

        def goals(g: int, h: int) -> tuple[int, int]:
            """Stretch of the ends of starts in (g, h]; its borders are as close as the cell is wide."""
            first, last = self.up_to(g) + need, min(self.m, self.up_to(h) - (0 if offset else 1) + need)
            return (self.bracket(first, h - g)[0], self.bracket(max(first, last), h - g)[1]) if first <= self.m else (g, g)

        def worth(cells):
            spans = [(g, h, *self.bracket(self.up_to(g) + need, h - g)) for g, h in cells if self.up_to(h) > self.up_to(g) and self.up_to(g) + need <= self.m]
            best = min((end - g - 1 for g, _, _, end in spans), default=0)  # a range that opens at g + 1 or later and ends with the first goal's end
            return [(g, h) for g, h, before, _ in spans if before + 1 - h <= best]

        for g, h in self._refine(worth, 64, goals):
            for a, z in self.cut(g, h, CHUNK // 2):
                lo, weight = self.inside(a, z)
                upto = self.up_to(a) + np.cumsum(weight)
                below = upto - weight
                asks = np.concatenate([below, upto - 1]) + need if offset else below + need
                lo, below = (np.tile(lo, 2), np.tile(below, 2)) if offset else (lo, below)
                ok = asks <= self.m
                self._ends(lo[ok], below[ok], asks[ok], answer)
        return answer[0]

    def _ends(self, lo, below, asks, answer) -> None:
        if not len(lo):
            return
        first, last = self.first_at(int(asks.min())) - 1, self.first_at(int(asks.max()))
        for a, z in self.cut(first, last, CHUNK):
            hi, weight = self.inside(a, z)
            upto = self.up_to(a) + np.cumsum(weight)
            mine = (asks > self.up_to(a)) & (asks <= upto[-1])
            at = np.searchsorted(upto, asks[mine], "left")
            if len(at):
                start = lo[mine]
                i = np.lexsort((start, hi[at] - start))[0]
                got = (int(hi[at][i] - start[i]), int(start[i]), int(hi[at][i]), int(upto[at][i] - below[mine][i]))
                if answer[0] is None or got[:2] < (answer[0][1] - answer[0][0], answer[0][0]):
                    answer[0] = (got[1], got[2], got[3])

    def best(self, reach: int) -> tuple[int, int, int] | None:
        """(lo, largest difference inside, hits) of the range [lo, lo + reach] with the most pairs, lo one of the differences, ties to the smaller."""
        if not self.m:
            return None

        def worth(cells):
            sums = [(g, h, self.up_to(g)) for g, h in cells if self.up_to(h) > self.up_to(g)]
            reached = max(self.up_to(g + 1 + reach) - x for g, _, x in sums)
            return [(g, h) for g, h, x in sums if self.up_to(h + reach) - x >= reached]

        top = (-1, 0)
        for g, h in self._refine(worth, 64, lambda g, h: (g + reach, h + reach)):
            for a, z in self.cut(g, h, CHUNK // 2):
                lo, weight = self.inside(a, z)
                below = self.up_to(a) + np.cumsum(weight) - weight
                for c, d in [(a + reach, z + reach)] if self.rows(a + reach, z + reach) <= CHUNK else self._parts(a + reach, z + reach):
                    hi, more = self.inside(c, d)
                    upto = np.concatenate([[0], np.cumsum(more)]) + self.up_to(c)
                    mine = (lo + reach > c) & (lo + reach <= d)
                    hits = upto[np.searchsorted(hi, lo[mine] + reach, "right")] - below[mine]
                    if len(hits):
                        i = int(np.argmax(hits))
                        top = max(top, (int(hits[i]), -int(lo[mine][i])))
        hits, lo = top[0], -top[1]
        room = np.searchsorted(self.e, self.b + lo + reach, "right")
        return lo, int((self.e[room[room > 0] - 1] - self.b[room > 0]).max()), hits

    def _parts(self, low: int, high: int) -> list[tuple[int, int]]:
        """(low, high] whole, in parts of at most CHUNK rows; parts without rows are kept."""
        ends = [low]
        for a, z in self.cut(low, high, CHUNK):
            ends += [a, z]
        ends = sorted({*ends, high})
        return list(zip(ends[:-1], ends[1:], strict=True))


def targets(points: DataFrame, by: Sequence[str]) -> DataFrame:
    """(by, side, y, w): distinct targets with their weights, as longs."""
    from .exact import with_weight

    return value_histogram(with_weight(points), by).select(*by, "side", F.col("y").cast("long").alias("y"), F.col("w").cast("long").alias("w"))


def differences_of(table) -> Differences:
    """From an Arrow table of one key's targets."""
    side = np.array(table["side"].to_pylist()) == "b"
    y, w = table["y"].to_numpy(), table["w"].to_numpy()
    used = w != 0
    return Differences(y[side & used], w[side & used], y[~side & used], w[~side & used])


def fits_one_task(rows: DataFrame, by: Sequence[str]) -> bool:
    """Whether no key has more than KEY_ROWS targets."""
    most = rows.groupBy(*by).count().agg(F.max("count")).first()[0]
    return (most or 0) <= KEY_ROWS


def by_key(rows: DataFrame, by: Sequence[str], find, columns: str) -> DataFrame:
    """find(Differences) -> list of tuples, for each key's targets in one task."""
    key = list(by) or ["_key"]
    rows = rows if by else rows.withColumn("_key", F.lit(0))
    types = dict(rows.dtypes)
    names, kinds = zip(*(c.split() for c in columns.split(", ")), strict=True)

    def run(keys, table):
        import pyarrow as pa

        arrow = {"string": pa.string(), "long": pa.int64(), "double": pa.float64()}
        got = find(differences_of(table))
        cells = [pa.array([k.as_py()] * len(got), k.type) for k in keys]
        return pa.table([*cells, *[pa.array([g[i] for g in got], arrow[kind]) for i, kind in enumerate(kinds)]], names=[*key, *names])

    out = rows.groupBy(*key).applyInArrow(run, ", ".join([*(f"`{k}` {types[k]}" for k in key), columns]))
    return out.select(*by, *names)


def need_of(s, m: int, variant: str) -> int:
    share = Decimal(str(s)) * m
    return int(share.to_integral_value("ROUND_CEILING")) if variant == "count" else int(share.to_integral_value("ROUND_FLOOR")) + 1


_RANGE = "s string, lo long, hi long, width long, hits long, pairs long, support double"
_BEST = "d long, lo long, hi long, hull_hi long, width long, hits long, pairs long, support double"


def tightest_ranges(rows: DataFrame, shares: Sequence[str], by: Sequence[str], variant: str) -> DataFrame:
    def find(d: Differences) -> list[tuple]:
        out = []
        for s in shares:
            r = d.tightest(need_of(s, d.m, variant), variant == "offset")
            if r is not None:
                out.append((s, r[0], r[1], r[1] - r[0], r[2], d.m, r[2] / d.m))
        return out

    return by_key(rows, by, find, _RANGE)


def best_ranges(rows: DataFrame, widths: Sequence[int], by: Sequence[str], closed: bool) -> DataFrame:
    def find(d: Differences) -> list[tuple]:
        out = []
        for w in widths:
            r = d.best(w if closed else w - 1)
            if r is not None:
                out.append((w, r[0], r[0] + w, r[1], w, r[2], d.m, r[2] / d.m))
        return out

    return by_key(rows, by, find, _BEST)


# --- pairs by slices: every difference is made, none is shuffled ----------------


def in_slices(rows: DataFrame, by: Sequence[str], work, columns: str, names: Sequence[str], most: int = 2 * CHUNK) -> DataFrame:
    """work(Differences, low, high) -> arrays, for slices (low, high] of each key's differences with at most `most` pairs; each slice is a task's group.

    A slice meets its key's targets, so what is shuffled are targets times slices.
    """
    by = list(by)
    key = by or ["_key"]
    if not by:
        rows = rows.withColumn("_key", F.lit(0))
    types = dict(rows.dtypes)
    head = ", ".join(f"`{k}` {types[k]}" for k in key)

    def cut(keys, table):
        import pyarrow as pa

        d = differences_of(table)
        parts = list(d.cut(d.low, d.high, most)) if d.m else []
        ends = [pa.array([p[i] for p in parts], pa.int64()) for i in (0, 1)]
        return pa.table([*[pa.array([k.as_py()] * len(parts), k.type) for k in keys], *ends], names=[*key, "_low", "_high"])

    def run(keys, table):
        import pyarrow as pa

        low, high = table["_low"][0].as_py(), table["_high"][0].as_py()
        out = work(differences_of(pa.Table.from_struct_array(table["_points"].combine_chunks().flatten())), low, high)
        return pa.table([*[pa.array([k.as_py()] * len(out[0]), k.type) for k in keys[: len(key)]], *[pa.array(c) for c in out]], names=[*key, *names])

    slices = rows.groupBy(*key).applyInArrow(cut, f"{head}, _low long, _high long")
    held = rows.groupBy(*key).agg(F.collect_list(F.struct("side", "y", "w")).alias("_points"))
    out = slices.join(held, key).groupBy(*key, "_low").applyInArrow(run, f"{head}, {columns}")
    return out.select(*by, *names)


def difference_list(rows: DataFrame, by: Sequence[str]) -> DataFrame:
    """(by, diff, cnt): the compressed list of differences."""
    return in_slices(rows, by, lambda d, low, high: d.inside(low, high), "diff long, cnt long", ["diff", "cnt"])


def ranked_counts(rows: DataFrame, by: Sequence[str], stmt) -> DataFrame:
    """(by, hits, pairs): every difference is made and ranked, slices in order, and the statement's ends are looked up in each slice's ranked list."""

    def work(d: Differences, low: int, high: int):
        diff, weight = d.inside(low, high)
        upto = np.concatenate([[0], np.cumsum(weight)])
        top = upto[-1] if stmt.hi is None else upto[np.searchsorted(diff, stmt.hi, "right" if stmt.upper_closed else "left")]
        under = 0 if stmt.lo is None else upto[np.searchsorted(diff, stmt.lo, "left" if stmt.lower_closed else "right")]
        return [np.array([0 if stmt.empty else max(0, int(top - under))]), np.array([int(upto[-1])])]

    parts = in_slices(rows, by, work, "hits long, pairs long", ["hits", "pairs"])
    return parts.groupBy(*by).agg(F.coalesce(F.sum("hits"), F.lit(0)).alias("hits"), F.coalesce(F.sum("pairs"), F.lit(0)).alias("pairs"))


#: Points of one side in a block of pairs; where a side would have more than SIDE_BLOCKS of them, blocks are larger, up to four times.
BLOCK, SIDE_BLOCKS = 16_384, 8
#: Pairs that are tested at once (a byte each), ends in a row of them at most, and partitions that block pairs are dealt out to at most.
TILE, TILE_ENDS, BLOCK_TASKS = 1 << 18, 16_384, 2_000
#: Pairs of weights that a block pair is split by at most; with more of them each pair is weighed.
SPLITS = 64


def narrowed(end: np.ndarray, asks: Sequence[np.ndarray]) -> tuple[np.ndarray, list[np.ndarray]]:
    """Ends and what they are compared with, in fewer bytes with the same outcomes: ends count from 0, asks outside of them are held one beyond."""
    least, most, whole = int(end.min()), int(end.max()), np.iinfo(np.int64)
    kind = next((k for k in (np.int16, np.int32) if most - least + 1 <= np.iinfo(k).max), None)
    if kind is None or any(a.dtype != np.int64 for a in asks):
        return end, list(asks)
    low, high = max(least - 1, whole.min), min(most + 1, whole.max)
    return (end - least).astype(kind), [(np.clip(a, low, high) - least).astype(kind) for a in asks]


def pairs_that_hold(b: np.ndarray, e: np.ndarray, tests: Sequence[tuple], weights: tuple[np.ndarray, np.ndarray] | None = None) -> int:
    """Number (with weights of both sides, weight) of the pairs for which each of the tests (comparison of end and begin + bound, bound) holds.

    Every pair is tested, TILE at a time.
    """
    if not tests or not len(b) or not len(e):
        return len(b) * len(e) if weights is None else int(weights[0].sum()) * int(weights[1].sum())
    end, asks = narrowed(e, [b + bound for _, bound in tests])
    width = -(-len(end) // -(-len(end) // TILE_ENDS))
    rows = max(1, TILE // width)
    room = [np.empty(rows * width, bool) for _ in tests]
    hits = 0
    for x in range(0, len(end), width):
        part = end[None, x : x + width]
        for y in range(0, len(b), rows):
            shape = min(rows, len(b) - y), part.shape[1]
            ok = [test(part, at[y : y + rows, None], out=r[: shape[0] * shape[1]].reshape(shape)) for (test, _), at, r in zip(tests, asks, room, strict=True)]
            for more in ok[1:]:
                np.logical_and(ok[0], more, out=ok[0])
            hits += int(np.count_nonzero(ok[0])) if weights is None else int(weights[0][y : y + rows] @ (ok[0] @ weights[1][x : x + width]))
    return hits


def block_counts(rows: DataFrame, stmt) -> DataFrame:
    """(hits, pairs) over all pairs of rows (side, y, w, ..): every begin is held against every end, a block of each side a group.

    Block pairs have partitions of their own, however few bytes they are: adaptive execution would put them in one or two tasks.
    """
    sizes = {r["side"]: r["count"] for r in rows.groupBy("side").count().collect()}
    blocks = {s: max(1, -(-n // min(4 * BLOCK, max(BLOCK, n // SIDE_BLOCKS)))) for s in "be" for n in [sizes.get(s, 0)]}

    def side(s: str) -> DataFrame:
        own = rows.where(F.col("side") == s)
        block = F.pmod(F.xxhash64(*own.columns), F.lit(blocks[s])).alias(f"{s}_block")
        held = own.groupBy(block).agg(F.collect_list(F.struct(F.col("y").cast("long").alias("y"), "w")).alias("p"))
        return held.select(f"{s}_block", F.col("p.y").alias(f"{s}_points"), F.col("p.w").alias(f"{s}_weights"))

    tests = [] if stmt.lo is None else [(np.greater_equal if stmt.lower_closed else np.greater, stmt.lo)]
    tests += [] if stmt.hi is None else [(np.less_equal if stmt.upper_closed else np.less, stmt.hi)]
    empty = stmt.empty

    def count(keys, table):
        import pyarrow as pa

        b, wb, e, we = (table[f"{s}_{c}"].combine_chunks().flatten().to_numpy(zero_copy_only=False) for s in "be" for c in ("points", "weights"))
        weights = [(u, v) for u in np.unique(wb).tolist() for v in np.unique(we).tolist()]
        if empty:
            hits = 0
        elif len(weights) > SPLITS:
            hits = pairs_that_hold(b, e, tests, (wb, we))
        else:
            hits = sum(u * v * pairs_that_hold(b[wb == u], e[we == v], tests) for u, v in weights)  # targets of one weight are counted without it
        return pa.table({"hits": [hits], "pairs": [int(wb.sum()) * int(we.sum())]})

    both = side("b").crossJoin(side("e")).repartition(min(BLOCK_TASKS, blocks["b"] * blocks["e"]), "b_block", "e_block")
    got = both.groupBy("b_block", "e_block").applyInArrow(lambda keys, table: count(keys, table), "hits long, pairs long")
    big = "decimal(38,0)"
    return got.agg(F.coalesce(F.sum(F.col("hits").cast(big)), F.lit(0)).alias("hits"), F.coalesce(F.sum(F.col("pairs").cast(big)), F.lit(0)).alias("pairs"))
