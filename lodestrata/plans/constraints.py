"""Constraints that are pushed into the search."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F


class Constraint:
    """exclude(label): leave an item out of the domain. prune_node(labels of the long set, head size): drop a
    node that can't lead to a wanted set. prune_itemset(labels): drop a found set. The last two must only
    drop sets none of whose wanted supersets lies below, so that results stay maximal among wanted ones."""

    def exclude(self, label: str) -> bool:
        return False

    def prune_node(self, labels: list[str]) -> bool:
        return False

    def prune_itemset(self, labels: list[str]) -> bool:
        return False

    def keeps(self, items: Column, rank: dict[str, int]) -> Column | None:
        """For searches in frames: the sets, and the nodes by their long set, that stay. None: the constraint has no such form."""
        return None


@dataclass
class MinLength(Constraint):
    k: int

    def prune_node(self, labels):
        return len(labels) < self.k

    prune_itemset = prune_node

    def keeps(self, items, rank):
        return F.size(items) >= self.k


@dataclass
class MustContain(Constraint):
    items: list[str]

    def prune_node(self, labels):
        return not set(self.items) <= set(labels)

    prune_itemset = prune_node

    def keeps(self, items, rank):
        if not set(self.items) <= set(rank):
            return F.lit(False)
        return F.size(F.array_except(F.array(*(F.lit(rank[x]) for x in self.items)).cast("array<int>"), items)) == 0


@dataclass
class Exclude(Constraint):
    items: list[str] = field(default_factory=list)

    def exclude(self, label):
        return label in self.items

    def keeps(self, items, rank):
        return F.lit(True)  # such items are no part of the domain


@dataclass
class LongestLevels(Constraint):
    """Only sets whose length is among the k greatest lengths there can be: at least the longest minus k - 1.

    k = 1 is the longest-only search. The longest known set only grows, so what is dropped stays out.
    """

    k: int = 1

    def keeps(self, items, rank):
        return F.lit(True)  # the search itself compares lengths after each pass
