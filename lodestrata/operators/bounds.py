"""Lower and upper bounds on supports from supports already known; numbers or columns alike."""

from __future__ import annotations

from itertools import combinations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def drop(of_set, with_item):
    """How many transactions a set loses when the item is added."""
    return of_set - with_item


def lb_one(of_larger, dropped):
    """Bound for a larger set plus one item, from the drop seen at one of its subsets."""
    return of_larger - dropped


def lb_many(of_larger, drops):
    """Bound for a larger set plus several items."""
    if isinstance(drops, Column):
        return of_larger - F.aggregate(drops, F.lit(0).cast("bigint"), lambda a, x: a + x)
    return of_larger - sum(drops)


def child_bounds(head_support: int, tail_supports) -> np.ndarray:
    """Bound on the long set of the child at each tail position: one suffix sum; never falls to the right."""
    drops = head_support - np.asarray(tail_supports, np.int64)
    return head_support - np.cumsum(drops[::-1])[::-1]


def child_bounds_column(head_support: Column, tail_supports: Column) -> Column:
    """The same for array columns, without a shuffle."""
    drops = F.transform(tail_supports, lambda s: head_support - s)
    return F.transform(F.sequence(F.lit(1), F.size(drops)), lambda p: head_support - F.aggregate(F.slice(drops, p, F.size(drops)), F.lit(0).cast("bigint"), lambda a, x: a + x))


class Level:
    """Sets of one length with lower and upper bounds of their supports, looked up many at a time."""

    def __init__(self, sets: list[tuple[int, ...]], lower: dict, upper: dict, k: int):
        self.rows = np.array(sets, np.int64).reshape(-1, k)
        keys = self._keys(self.rows)
        order = np.argsort(keys, kind="stable")
        self.rows, self.keys = self.rows[order], keys[order]
        self.lower = np.array([lower[s] for s in sets], np.int64)[order]
        self.upper = np.array([upper[s] for s in sets], np.int64)[order]

    @staticmethod
    def _keys(rows: np.ndarray) -> np.ndarray:
        key = np.zeros(len(rows), np.uint64)
        for column in rows.T:
            key = (key ^ column.astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
            key ^= key >> np.uint64(29)
        return key

    def find(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places of the sets, and whether they are there; keys only lead to a set, which is then compared."""
        if not len(self.keys):
            return np.zeros(len(rows), np.int64), np.zeros(len(rows), bool)
        at = np.minimum(np.searchsorted(self.keys, self._keys(rows)), len(self.keys) - 1)
        return at, (self.rows[at] == rows).all(1)


def level_bounds(candidates: list[tuple[int, ...]], level: Level, below: Level) -> tuple[np.ndarray, np.ndarray]:
    """bound_support for all candidates of a length, from the two levels below: a few array operations per pair of items."""
    sets = np.array(candidates, np.int64)
    m, k = sets.shape
    keep = [np.delete(np.arange(k), j) for j in range(k)]
    found = [level.find(sets[:, c]) for c in keep]
    lower = [np.where(ok, level.lower[at], -(1 << 62)) for at, ok in found]
    most = np.full(m, np.iinfo(np.int64).max)
    for at, ok in found:
        most = np.where(ok, np.minimum(most, level.upper[at]), most)
    best = np.zeros(m, np.int64)
    for i, j in combinations(range(k), 2):
        at, ok = below.find(np.delete(sets, (i, j), axis=1))
        best = np.maximum(best, np.where(ok, lower[i] + lower[j] - below.upper[at], 0))
    return best, np.where(most == np.iinfo(np.int64).max, 0, most)


def bound_support(itemset: tuple[int, ...], lower: dict, upper: dict) -> tuple[int, int]:
    """(lower, upper) bound of a set of at least two items, from bounds of its subsets with one and two items less.

    Dropping i then j gives the same value as j then i, so unordered pairs suffice. Subsets without known
    bounds give none; a lower bound is at least 0.
    """
    best, most = 0, None
    without = {i: tuple(x for x in itemset if x != i) for i in itemset}
    for s in without.values():
        if s in upper:
            most = upper[s] if most is None else min(most, upper[s])
    if len(itemset) > 2:
        for i, j in combinations(itemset, 2):
            a, b = without[i], without[j]
            common = tuple(x for x in itemset if x != i and x != j)
            if a in lower and b in lower and common in upper:
                best = max(best, lower[a] + lower[b] - upper[common])
    return best, most if most is not None else 0
