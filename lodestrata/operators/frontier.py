"""Seeding and expanding the frontier: driver form for bounded state, frame form beyond it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Node
from .bounds import child_bounds


def seed_nodes(supports: list[int]) -> tuple[list[Node], tuple[int, ...] | None]:
    """Root nodes of all items but the last, and the last item as a frequent set. Items are ranks 0, 1, …"""
    n = len(supports)
    nodes = [Node((i,), tuple(range(i + 1, n)), supports[i]) for i in range(n - 1)]
    return nodes, (n - 1,) if n else None


def order_tail(kept: list[tuple[int, int]], order: str, labels: list[str]) -> list[tuple[int, int]]:
    """kept: (support, item). 'dynamic' by support with this head, 'initial' by rank, 'static' by label."""
    if order == "dynamic":
        return sorted(kept, key=lambda x: (x[0], labels[x[1]]))
    return sorted(kept, key=lambda x: x[1])


def expand(node: Node, tail_supports, minsup: int, labels: list[str], order: str = "dynamic", bounds: bool = True) -> tuple[list[Node], tuple[tuple[int, ...], int, bool], int]:
    """Children, the set found on the way (items, lower bound of its support, exact?), and dropped tail items."""
    kept = [(int(s), i) for s, i in zip(tail_supports, node.tail) if s >= minsup]
    lost = len(node.tail) - len(kept)
    kept = order_tail(kept, order, labels)
    if not kept:
        return [], (node.head, node.support, True), lost
    items, supports = [i for _, i in kept], [s for s, _ in kept]
    cut = len(kept) - 1
    lower = supports[-1]
    if bounds:
        lb = child_bounds(node.support, supports)
        cut = int((lb >= minsup).argmax())  # the last position always qualifies: its bound is its support
        lower = int(lb[cut])
    children = [Node(node.head + (items[p],), tuple(items[p + 1 :]), supports[p]) for p in range(cut)]
    return children, (node.head + tuple(items[cut:]), lower, cut == len(kept) - 1), lost


def split_closed(counts: DataFrame, minsup: int) -> tuple[DataFrame, DataFrame]:
    """COUNTS into nodes whose long set is frequent, and the others."""
    closed = F.coalesce(F.col("full_support") >= minsup, F.lit(False))
    return counts.where(closed), counts.where(~closed)


def expand_frame(counts: DataFrame, minsup: int, bounds: bool = True, order: str = "dynamic") -> tuple[DataFrame, DataFrame]:
    """COUNTS -> (child FRONTIER, found sets (itemset, support_lb, exact)); arrays only, no shuffle.

    Tails are ordered by support with their head (ties by rank) if 'dynamic', else by rank.
    """
    pairs = F.filter(F.arrays_zip(F.col("tail_supports").alias("s"), F.col("tail").alias("i")), lambda x: x["s"] >= minsup)
    in_order = F.array_sort(pairs) if order == "dynamic" else F.transform(F.array_sort(F.transform(pairs, lambda x: F.struct(x["i"].alias("i"), x["s"].alias("s")))), lambda x: F.struct(x["s"].alias("s"), x["i"].alias("i")))
    kept = counts.select("head", "head_support", in_order.alias("kept"))
    kept = kept.withColumn("n", F.size("kept"))
    # bound of the child at p: head support minus all drops from p on; built from the right end
    walk = F.aggregate(
        F.reverse("kept"),
        F.struct(F.lit(0).cast("bigint").alias("lost"), F.lit(0).alias("good"), F.lit(0).cast("bigint").alias("lb")),
        lambda a, x: F.struct(
            (a["lost"] + F.col("head_support") - x["s"]).alias("lost"),
            (a["good"] + F.when(F.col("head_support") - (a["lost"] + F.col("head_support") - x["s"]) >= minsup, 1).otherwise(0)).alias("good"),
            F.when(F.col("head_support") - (a["lost"] + F.col("head_support") - x["s"]) >= minsup, F.col("head_support") - (a["lost"] + F.col("head_support") - x["s"])).otherwise(a["lb"]).alias("lb"),
        ),
    )
    kept = kept.withColumn("w", walk).withColumn("cut", F.when(F.col("n") == 0, 0).otherwise(F.col("n") - (F.col("w.good") if bounds else F.lit(1))))
    items = F.transform("kept", lambda x: x["i"])
    found = kept.select(
        F.array_sort(F.concat("head", F.slice(items, F.col("cut") + 1, F.greatest(F.col("n") - F.col("cut"), F.lit(0))))).alias("itemset"),
        F.when(F.col("n") == 0, F.col("head_support")).when(F.col("cut") == F.col("n") - 1, F.element_at("kept", -1)["s"]).otherwise(F.col("w.lb")).alias("support_lb"),
        (F.col("n") - F.col("cut") <= 1).alias("exact"),
    )
    child = kept.where("cut > 0").select("head", items.alias("items"), "kept", "n", F.explode(F.sequence(F.lit(1), F.col("cut"))).alias("p"))
    children = child.select(F.concat("head", F.array(F.element_at("items", F.col("p")))).alias("head"), F.slice("items", F.col("p") + 1, F.col("n")).alias("tail"), F.element_at("kept", F.col("p"))["s"].alias("head_support"))
    return children, found
