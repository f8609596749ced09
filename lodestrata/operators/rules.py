"""Expansion of maximal sets to all frequent sets, membership, cover, and association rules."""

from __future__ import annotations

import random
from itertools import combinations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import RESULT, TooManyPatterns
from ..plans.lookahead import MiningResult, set_text
from .antichain import subset_join
from .counting import count_nodes
from .encode import encode

RULES = "antecedent string, consequent string, support bigint, confidence double, lift double"


def _supports(tx: DataFrame, minsup, sets: list[frozenset]) -> dict[frozenset, int]:
    """Supports of label sets made of frequent items, in one scan."""
    data = encode(tx, minsup)
    try:
        rank = {x: k for k, x in enumerate(data.labels)}
        keys = [tuple(sorted(rank[x] for x in s)) for s in sets]
        _, tails = count_nodes(data.blocks, [(k[:-1], k[-1:]) for k in keys], with_full=False)
        return {s: int(t[0]) for s, t in zip(sets, tails)}
    finally:
        data.release()


def support_of(tx: DataFrame, sets: DataFrame) -> DataFrame:
    """(itemset array<string>) -> with exact support; sets of any items, by a join on the least item."""
    keyed = sets.select("itemset").distinct()
    rows = tx.groupBy("tid").agg(F.collect_set("item").alias("items"))
    hit = rows.select("items", F.explode("items").alias("_key")).join(keyed.withColumn("_key", F.array_min("itemset")), "_key").where(F.size(F.array_except("itemset", "items")) == 0)
    counts = hit.groupBy("itemset").agg(F.count(F.lit(1)).alias("support"))
    return keyed.join(counts, "itemset", "left").select("itemset", F.coalesce("support", F.lit(0).cast("bigint")).alias("support"))


def all_frequent(tx: DataFrame, result: MiningResult, limit: int = 500_000) -> DataFrame:
    """Every frequent set with its support: subsets of the maximal ones, counted in one more scan."""
    sets: set[frozenset] = set()
    for labels, _ in result.label_sets():
        if 2 ** len(labels) > 4 * limit:
            raise TooManyPatterns(f"a maximal set of {len(labels)} items implies {2 ** len(labels) - 1} sets")
        for k in range(1, len(labels) + 1):
            sets.update(map(frozenset, combinations(labels, k)))
        if len(sets) > limit:
            raise TooManyPatterns(f"more than {limit} frequent sets")
    supports = _supports(tx, result.minsup, sorted(sets, key=sorted))
    return result.spark.createDataFrame([(set_text(sorted(s)), len(s), n) for s, n in supports.items()], RESULT)


def rules_from_nodes(result: MiningResult, min_confidence: float) -> DataFrame:
    """Rules head -> tail item from counts made on the way (mine with keep_counts=True); free but incomplete."""
    if (counts := getattr(result, "counts", None)) is not None:
        pairs = counts.select("head", "head_support", F.explode(F.arrays_zip("tail", "tail_supports")).alias("x")).select("head", "head_support", F.array("x.tail").alias("item"), F.col("x.tail_supports").alias("support"))
        good = pairs.where((F.col("support") >= result.minsup) & (F.col("support") >= min_confidence * F.col("head_support")))
        heads, items = result.texts(good, "head").withColumnRenamed("text", "antecedent"), result.texts(good, "item").withColumnRenamed("text", "consequent")
        return good.join(heads, "head").join(items, "item").select("antecedent", "consequent", "support", (F.col("support") / F.col("head_support")).alias("confidence"), F.lit(None).cast("double").alias("lift"))
    rows = []
    for node, counts in result.node_counts:
        for item, s in zip(node.tail, counts):
            if s >= result.minsup and s >= min_confidence * node.support:
                rows.append((set_text([result.labels[i] for i in node.head]), set_text([result.labels[item]]), int(s), s / node.support, None))
    return result.spark.createDataFrame(rows, RULES)


def rules_complete(tx: DataFrame, result: MiningResult, min_confidence: float, limit: int = 500_000) -> DataFrame:
    """All rules set minus one item -> that item, over all frequent sets of at least two items."""
    sets: set[frozenset] = set()
    for labels, _ in result.label_sets():
        if 2 ** len(labels) > 4 * limit:
            raise TooManyPatterns("too many implied sets")
        for k in range(1, len(labels) + 1):
            sets.update(map(frozenset, combinations(labels, k)))
        if len(sets) > limit:
            raise TooManyPatterns(f"more than {limit} frequent sets")
    supports = _supports(tx, result.minsup, sorted(sets, key=sorted))
    rows = []
    for s, n in supports.items():
        for x in s if len(s) > 1 else ():
            rest = s - {x}
            if n >= min_confidence * supports[rest]:
                rows.append((set_text(sorted(rest)), set_text([x]), n, n / supports[rest], n * result.n / (supports[rest] * supports[frozenset([x])])))
    return result.spark.createDataFrame(rows, RULES)


def rules_sampled(tx: DataFrame, result: MiningResult, n: int, seed: int = 0) -> DataFrame:
    """Rules drawn at random inside the space of the maximal sets: a set is drawn, then a subset and its split."""
    rng, drawn = random.Random(seed), set()
    pool = [labels for labels, _ in result.label_sets() if len(labels) > 1]
    for _ in range(n if pool else 0):
        labels = rng.choice(pool)
        own = rng.sample(labels, rng.randint(2, len(labels)))
        drawn.add((frozenset(own[:-1]), own[-1]))
    sets = {a for a, _ in drawn} | {a | {c} for a, c in drawn} | {frozenset([c]) for _, c in drawn}
    supports = _supports(tx, result.minsup, sorted(sets, key=sorted)) if sets else {}
    rows = [(set_text(sorted(a)), set_text([c]), supports[a | {c}], supports[a | {c}] / supports[a], supports[a | {c}] * result.n / (supports[a] * supports[frozenset([c])])) for a, c in sorted(drawn, key=lambda r: (sorted(r[0]), r[1]))]
    return result.spark.createDataFrame(rows, RULES)


def label_frame(result: MiningResult) -> DataFrame:
    return result.spark.createDataFrame([(labels, s) for labels, s in result.label_sets()], "itemset array<string>, support bigint")


def is_frequent(result: MiningResult, queries: DataFrame) -> DataFrame:
    """queries (itemset array<string>) -> with `frequent`: is it inside a maximal set?"""
    rank = {x: k for k, x in enumerate(result.labels)}
    sets = result.spark.createDataFrame([([*map(int, s)],) for s in result.sets], "itemset array<int>") if result.sets else None
    known = result.spark.createDataFrame([(x, k) for x, k in rank.items()], "item string, id int")
    exploded = queries.select("itemset", F.explode("itemset").alias("item")).join(F.broadcast(known), "item", "left")
    ids = exploded.groupBy("itemset").agg(F.array_sort(F.collect_set("id")).alias("ids"), F.count("id").alias("n")).where(F.col("n") == F.size(F.array_distinct("itemset")))
    yes = subset_join(ids.select("itemset", "ids"), sets.select(F.col("itemset").alias("_other")), column="ids", other="_other").select("itemset", F.lit(True).alias("frequent")) if sets is not None else queries.select("itemset", F.lit(True).alias("frequent")).limit(0)
    return queries.select("itemset").distinct().join(yes, "itemset", "left").select("itemset", F.coalesce("frequent", F.lit(False)).alias("frequent"))


def cover(tx: DataFrame, result: MiningResult) -> DataFrame:
    """(tid, itemset): which maximal sets each transaction carries."""
    sets = label_frame(result).select("itemset", F.array_min("itemset").alias("_key"))
    rows = tx.groupBy("tid").agg(F.collect_set("item").alias("items"))
    keyed = rows.select("tid", "items", F.explode("items").alias("_key"))
    return keyed.join(sets, "_key").where(F.size(F.array_except("itemset", "items")) == 0).select("tid", "itemset")


def uncovered(tx: DataFrame, result: MiningResult) -> DataFrame:
    return tx.select("tid").distinct().join(cover(tx, result).select("tid"), "tid", "left_anti")


def union_patterns(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.unionByName(b).dropDuplicates(["itemset"])


def common_patterns(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("itemset").intersect(b.select("itemset"))


def pattern_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """Sets of a that aren't in b."""
    return a.join(b.select("itemset"), "itemset", "left_anti")


def top_patterns(result: DataFrame, k: int, by: str = "n_items") -> DataFrame:
    return result.orderBy(F.desc(by), "itemset").limit(k)


def longest_length(result: DataFrame) -> int:
    return result.agg(F.max("n_items")).first()[0] or 0


def length_histogram(result: DataFrame) -> DataFrame:
    return result.groupBy("n_items").agg(F.count(F.lit(1)).alias("patterns"))


def symmetric_difference(a: DataFrame, b: DataFrame) -> DataFrame:
    """Sets in one of the two only, with the side they are on."""
    return pattern_diff(a, b).select("itemset", F.lit("left").alias("side")).unionByName(pattern_diff(b, a).select("itemset", F.lit("right").alias("side")))


def pattern_stats(rows: DataFrame, how: str = "rollup") -> DataFrame:
    """rows (workload, n_items, support) -> counts over workload and length by 'rollup', 'cube', or 'sets'
    (each of the two alone)."""
    measures = [F.grouping_id().alias("level"), F.count(F.lit(1)).alias("patterns"), F.max("support").alias("max_support")]
    if how == "sets":
        return rows.groupingSets([["workload"], ["n_items"]], "workload", "n_items").agg(*measures)
    return getattr(rows, how)("workload", "n_items").agg(*measures)


def support_ntiles(result: DataFrame, parts: int = 4) -> DataFrame:
    """Patterns with the part of the support range they are in (1: most frequent); for results, not data."""
    return result.withColumn("part", F.ntile(parts).over(Window.orderBy(F.desc("support"), "itemset")))


def top_per_length(result: DataFrame, k: int) -> DataFrame:
    """The k most frequent patterns of each length."""
    w = Window.partitionBy("n_items").orderBy(F.desc("support"), "itemset")
    return result.withColumn("nth", F.row_number().over(w)).where(F.col("nth") <= k)


def as_view(result: MiningResult, name: str) -> None:
    """Registers the patterns as the temporary view mfi_<name>."""
    result.to_frame().createOrReplaceTempView(f"mfi_{name}")
