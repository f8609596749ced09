"""Column functions on itemsets (arrays)."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def is_subset(a, b) -> Column:
    return F.size(F.array_except(a, b)) == 0


def set_union(a, b) -> Column:
    return F.array_sort(F.array_union(a, b))


def set_minus(a, b) -> Column:
    return F.array_except(a, b)


def jaccard(a, b) -> Column:
    both = F.size(F.array_intersect(a, b))
    return both / F.size(F.array_union(a, b))


def prefix(a) -> Column:
    return F.slice(a, 1, F.size(a) - 1)


def last_item(a) -> Column:
    return F.element_at(a, -1)


def subsets_minus_one(a) -> Column:
    """All subsets with one item less, as an array of arrays."""
    a = F.col(a) if isinstance(a, str) else a
    return F.transform(a, lambda x: F.filter(a, lambda y: y != x))


def itemset_sig(a) -> Column:
    """64-bit mask of an itemset: if a is in b, then sig(a) & sig(b) = sig(a)."""
    a = F.col(a) if isinstance(a, str) else a
    return F.aggregate(a, F.lit(0).cast("bigint"), lambda s, x: s.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("bigint"), F.pmod(F.hash(x), F.lit(64)))))


def sig_in(a: Column, b: Column) -> Column:
    return a.bitwiseAND(b) == a


def escape(label) -> Column:
    return F.replace(F.replace(label, F.lit("\\"), F.lit("\\\\")), F.lit(","), F.lit("\\,"))


def set_key(labels) -> Column:
    """Canonical text of a set of labels: sorted by bytes, commas escaped, joined by commas."""
    return F.array_join(F.transform(F.array_sort(labels), escape), ",")
