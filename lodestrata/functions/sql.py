"""Registration of the functions and table functions for use from SQL."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="subset: array<string>")
class Subsets:
    """subsets(items, max_size): the non-empty subsets of at most max_size items."""

    def eval(self, items, max_size: int):
        for k in range(1, min(max_size, len(items or ())) + 1):
            for c in combinations(sorted(items), k):
                yield (list(c),)


@udtf(returnType="antecedent: array<string>, consequent: string")
class RulesOf:
    """rules_of(items): every item against the rest."""

    def eval(self, items):
        for x in sorted(items or ()):
            yield [y for y in sorted(items) if y != x], x


def register(spark: SparkSession) -> None:
    """SQL functions is_subset, set_key, itemset_sig (native) and table functions subsets, rules_of."""
    statements = (
        "CREATE OR REPLACE TEMPORARY FUNCTION is_subset(a ARRAY<STRING>, b ARRAY<STRING>) RETURNS BOOLEAN RETURN size(array_except(a, b)) = 0",
        "CREATE OR REPLACE TEMPORARY FUNCTION set_key(a ARRAY<STRING>) RETURNS STRING RETURN array_join(transform(array_sort(a), x -> replace(replace(x, '\\\\', '\\\\\\\\'), ',', '\\\\,')), ',')",
        "CREATE OR REPLACE TEMPORARY FUNCTION itemset_sig(a ARRAY<STRING>) RETURNS BIGINT RETURN aggregate(a, 0L, (s, x) -> s | shiftleft(1L, pmod(hash(x), 64)))",
    )
    for s in statements:
        spark.sql(s)
    spark.udtf.register("subsets", Subsets)
    spark.udtf.register("rules_of", RulesOf)
