"""Subset joins and antichains: on frames without cross products, and on the driver's bounded state."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.itemset import is_subset, itemset_sig, sig_in


def subset_join(a: DataFrame, b: DataFrame, strict: bool = False, how: str = "left_semi", column: str = "itemset", other: str = "itemset") -> DataFrame:
    """Rows of a whose set is in some set of b (left_semi, left_anti), or the pairs (inner: b's set as `superset`).

    Equi-join on the least item of a's set with every item of b's sets; signatures, then containment. Empty
    sets have no least item; they match any row of b under an item of their own.
    """
    none = F.lit(-(2**31)).cast("int")
    left = a.withColumn("_key", F.coalesce(F.array_min(column), none)).withColumn("_sa", itemset_sig(F.col(column)))
    right = b.select(F.col(other).alias("_set"), itemset_sig(F.col(other)).alias("_sb"), F.explode(F.array_union(F.array_distinct(other), F.array(none))).alias("_key")).distinct()
    test = (left["_key"] == right["_key"]) & sig_in(left["_sa"], right["_sb"]) & is_subset(left[column], right["_set"])
    if strict:
        test &= F.size(left[column]) < F.size(right["_set"])
    out = left.join(right, test, how)
    if how == "inner":
        return out.select(*[left[c] for c in a.columns], right["_set"].alias("superset"))
    return out.select(*a.columns)


def maximal_only(known: DataFrame, column: str = "itemset") -> DataFrame:
    """Sets without a proper superset in the frame; arrays are sorted sets and equal ones count once."""
    once = known.dropDuplicates([column])
    return subset_join(once, once.select(F.col(column).alias("_other")), strict=True, how="left_anti", column=column, other="_other")


def drop_covered(frontier: DataFrame, known: DataFrame) -> DataFrame:
    """Frontier rows whose long set is in no known frequent set (equal counts as in)."""
    long = frontier.withColumn("_long", F.concat("head", "tail"))
    return subset_join(long, known.select(F.col("itemset").alias("_other")), how="left_anti", column="_long", other="_other").select(*frontier.columns)


class Cover:
    """Known frequent sets as bit masks, indexed by item."""

    def __init__(self):
        self.by_item: dict[int, list[int]] = {}
        self.all: set[int] = set()

    @staticmethod
    def mask(items) -> int:
        out = 0
        for x in items:
            out |= 1 << x
        return out

    def add(self, items) -> None:
        m = self.mask(items)
        if m not in self.all:
            self.all.add(m)
            for x in items:
                self.by_item.setdefault(x, []).append(m)

    def covers(self, items) -> bool:
        """Is the set in (or equal to) a known one?"""
        if not items:
            return bool(self.all)
        lists = [self.by_item.get(x, ()) for x in items]
        m = self.mask(items)
        return any(m & ~k == 0 for k in min(lists, key=len))


def maximal_sets(sets) -> list[tuple[int, ...]]:
    """Antichain of a bounded list of sets: longest first, each kept unless covered."""
    cover, out = Cover(), []
    for s in sorted({tuple(sorted(x)) for x in sets}, key=lambda s: (-len(s), s)):
        if not cover.covers(s):
            cover.add(s)
            out.append(s)
    return out
