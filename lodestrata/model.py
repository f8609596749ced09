"""Schemas and value types of the mining engine."""

from __future__ import annotations

from dataclasses import dataclass, field
from decimal import ROUND_CEILING, Decimal

from pyspark.sql import types as T

TRANSACTIONS_LONG = T.StructType([T.StructField("tid", T.LongType()), T.StructField("item", T.StringType())])
TRANSACTIONS = T.StructType([T.StructField("items", T.ArrayType(T.IntegerType())), T.StructField("weight", T.LongType())])
ITEM_DICT = T.StructType([T.StructField("item", T.StringType()), T.StructField("item_id", T.IntegerType()), T.StructField("support", T.LongType())])
BLOCKS = T.StructType([T.StructField("n_rows", T.IntegerType()), T.StructField("item_ids", T.BinaryType()), T.StructField("bits", T.BinaryType()), T.StructField("weights", T.BinaryType())])
FRONTIER = T.StructType([T.StructField("head", T.ArrayType(T.IntegerType())), T.StructField("tail", T.ArrayType(T.IntegerType())), T.StructField("head_support", T.LongType())])
COUNTS = T.StructType([*FRONTIER.fields, T.StructField("tail_supports", T.ArrayType(T.LongType())), T.StructField("full_support", T.LongType())])
FREQUENT = T.StructType([T.StructField("itemset", T.ArrayType(T.IntegerType())), T.StructField("support", T.LongType()), T.StructField("support_lb", T.LongType()), T.StructField("proof", T.StringType()), T.StructField("found_pass", T.IntegerType())])
RESULT = T.StructType([T.StructField("itemset", T.StringType()), T.StructField("n_items", T.LongType()), T.StructField("support", T.LongType())])
PASS_LOG = T.StructType(
    [T.StructField("method", T.StringType()), T.StructField("pass", T.IntegerType())]
    + [T.StructField(n, T.LongType()) for n in ("nodes_counted", "itemsets_counted", "bounded_hits", "covered_nodes", "infrequent_tails", "frequent_found", "physical_scans", "frontier_rows", "known_rows")]
    + [T.StructField("seconds", T.DoubleType())]
)


def absolute_minsup(minsup: float | int | str, n: int) -> int:
    """A number below 1 (or a float, or a string such as '10%') is a share of n, rounded up exactly; an int is a count."""
    if isinstance(minsup, str):
        share = Decimal(minsup.rstrip("%")) / (100 if minsup.endswith("%") else 1)
    elif isinstance(minsup, float) or isinstance(minsup, Decimal):
        share = Decimal(str(minsup))
    else:
        if minsup < 1:
            raise ValueError("minsup must be at least 1")
        return int(minsup)
    if not 0 < share <= 1:
        raise ValueError("a minsup share must be in (0, 1]")
    return max(1, int((share * n).to_integral_value(ROUND_CEILING)))


@dataclass
class Node:
    """Search-tree node: `head` is enumerated, `tail` is what may still be appended, in expansion order."""

    head: tuple[int, ...]
    tail: tuple[int, ...]
    support: int

    @property
    def long_set(self) -> tuple[int, ...]:
        return self.head + self.tail


@dataclass
class Known:
    """What is known of a frequent set; support is None where only a bound proves it frequent."""

    support: int | None
    lower: int
    proof: str
    found_pass: int


@dataclass
class PassLog:
    rows: list[dict] = field(default_factory=list)

    def add(self, method: str, **values) -> dict:
        row = dict.fromkeys(PASS_LOG.fieldNames(), 0) | {"method": method, "pass": len(self.rows) + 1, "seconds": 0.0} | values
        self.rows.append(row)
        return row

    def total(self, name: str) -> int:
        return sum(r[name] for r in self.rows)

    @property
    def passes(self) -> int:
        """Logical passes that read data."""
        return sum(r["physical_scans"] > 0 for r in self.rows if r["pass"] > 0 and not r.get("finishing"))


class TooManyPatterns(RuntimeError):
    """The search outgrew its guard; a higher minsup or the longest-only miner may help."""
