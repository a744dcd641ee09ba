"""Local order statistics: used inside one task, on one chunk of points."""

from __future__ import annotations

import bisect

import numpy as np


class RankIndex:
    """Insert, delete and count-below over a fixed set of possible values (a Fenwick tree).

    kind='array' keeps a sorted list with shifting inserts instead, for comparison.
    """

    def __init__(self, values, kind: str = "tree"):
        self.kind = kind
        self.values = np.unique(np.asarray(list(values)))
        self.tree = [0] * (len(self.values) + 1)
        self.list: list = []

    def _change(self, value, by: int) -> None:
        if self.kind == "array":
            if by > 0:
                bisect.insort(self.list, value)
            else:
                self.list.pop(bisect.bisect_left(self.list, value))
            return
        i = int(np.searchsorted(self.values, value)) + 1
        while i < len(self.tree):
            self.tree[i] += by
            i += i & -i

    def add(self, value) -> None:
        self._change(value, 1)

    def remove(self, value) -> None:
        self._change(value, -1)

    def count_less(self, value, inclusive: bool = False) -> int:
        if self.kind == "array":
            return (bisect.bisect_right if inclusive else bisect.bisect_left)(self.list, value)
        i = int(np.searchsorted(self.values, value, side="right" if inclusive else "left"))
        total = 0
        while i:
            total += self.tree[i]
            i -= i & -i
        return total


def count_in_windows(y: np.ndarray, lo: np.ndarray, hi: np.ndarray, left: np.ndarray, right: np.ndarray, weight: np.ndarray | None = None) -> np.ndarray:
    """For each query: how many of y[left:right] lie in [lo, hi), or the sum of their integer weights. Merge-sort tree by levels, fully vectorised.

    Each level keeps y sorted inside blocks of 2^level; a query range is covered by two blocks a level at most.
    """
    n, out = len(y), np.zeros(len(left), np.int64)
    if not n or not len(left):
        return out
    a, b = left.astype(np.int64).copy(), right.astype(np.int64).copy()
    order = np.argsort(y, kind="stable")
    rank_lo, rank_hi = np.searchsorted(y[order], lo, side="left"), np.searchsorted(y[order], hi, side="left")
    rank = np.empty(n, np.int64)
    rank[order] = np.arange(n)
    level = 0
    while (a < b).any():
        block = np.arange(n) >> level
        key = block * n + rank
        if weight is None:
            key.sort()
        else:
            place = np.argsort(key)
            key, running = key[place], np.concatenate([[0], np.cumsum(weight[place])])

        def inside(q, at):
            base = at[q] * n
            below, upto = np.searchsorted(key, base + rank_lo[q]), np.searchsorted(key, base + rank_hi[q])  # noqa: B023
            upto = np.maximum(upto, below)
            return upto - below if weight is None else running[upto] - running[below]  # noqa: B023

        odd = np.flatnonzero((a < b) & (a & 1 == 1))
        out[odd] += inside(odd, a)
        a[odd] += 1
        odd = np.flatnonzero((a < b) & (b & 1 == 1))
        b[odd] -= 1
        out[odd] += inside(odd, b)
        a >>= 1
        b >>= 1
        level += 1
    return out
