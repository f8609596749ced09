"""Level-by-level baselines: all frequent sets or the maximal ones, with and without support bounds."""

from __future__ import annotations

import time
from itertools import groupby

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.itemset import last_item, prefix, set_minus, subsets_minus_one
from ..model import Known, PassLog, TooManyPatterns
from ..operators.antichain import maximal_sets
from ..operators.bounds import Level, level_bounds
from ..operators.counting import count_frontier, count_itemsets, count_nodes
from ..operators.encode import Encoded, encode
from ..sources.tables import stored
from .lookahead import STATE_NODES, FrameResult, MiningResult, with_supports

#: a level as a frame: bounds equal the support where it was counted
LEVEL = "itemset array<int>, support bigint, lb bigint, ub bigint"


def generate(level: list[tuple[int, ...]]) -> list[tuple[int, ...]]:
    """Sets one item longer, all of whose subsets with one item less are in the level."""
    have, out = set(level), []
    for _, group in groupby(sorted(level), key=lambda s: s[:-1]):
        own = list(group)
        for a in range(len(own)):
            for b in own[a + 1 :]:
                c = own[a] + b[-1:]
                if all(c[:k] + c[k + 1 :] in have for k in range(len(c) - 2)):
                    out.append(c)
    return out


def mine_levelwise(tx: DataFrame, minsup, *, output: str = "all", bounds: bool = False, exact_support: bool = True, grouped_index: bool = False, state: str = "driver", max_itemsets: int = STATE_NODES) -> MiningResult:
    """output: 'all' frequent sets, or 'maximal' (sets are forgotten once a longer one has them).

    bounds: candidates proven frequent by bounds from the two levels below aren't counted; if all of a level
    are proven, its scan is skipped. Supports left open are counted at the end (exact_support).
    grouped_index: candidates are counted by shared prefix instead of one key per set.
    state: 'driver' (at most max_itemsets candidates of a level) | 'frames' (levels in tables, no limit; takes every option).
    """
    spark = tx.sparkSession
    began = time.time()
    data = encode(tx, minsup)
    log, method = PassLog(), "levelwise-lb" if bounds else "levelwise"
    log.add(method, itemsets_counted=len(data.labels), frequent_found=len(data.labels), physical_scans=1, seconds=time.time() - began)
    if state == "frames":
        try:
            return _mine_frames(spark, data, log, method, output, bounds, exact_support, grouped_index)
        finally:
            data.release()
    result: dict[tuple[int, ...], Known] = {}
    lower = {(i,): s for i, s in enumerate(data.supports)}
    upper = dict(lower)
    exact = dict(lower)
    level, k, passes = sorted(lower), 1, 1
    try:
        while level:
            candidates = generate(level)
            if len(candidates) > max_itemsets:
                raise TooManyPatterns(f"{len(candidates)} candidates of {k + 1} items")
            began, k = time.time(), k + 1
            proven, to_count = [], candidates
            new_lower, new_upper = {}, {}
            if bounds and k > 2:
                to_count = []
                one, two = (Level(own, lower, upper, n) for own, n in (([s for s in lower if len(s) == k - 1], k - 1), ([s for s in lower if len(s) == k - 2], k - 2)))
                lb, ub = level_bounds(candidates, one, two) if candidates else ((), ())
                for c, low, high in zip(candidates, map(int, lb), map(int, ub)):
                    if low >= data.minsup:
                        proven.append(c)
                        new_lower[c], new_upper[c] = low, high
                    else:
                        to_count.append(c)
            supports: list[int] = []
            if to_count:
                supports = _grouped(data.blocks, to_count) if grouped_index else count_itemsets(data.blocks, to_count).tolist()
                passes += 1
            found = proven + [c for c, s in zip(to_count, supports) if s >= data.minsup]
            counted = dict(zip(to_count, supports))
            for c in found:
                if c in counted:
                    new_lower[c] = new_upper[c] = counted[c]
            covered = {c[:j] + c[j + 1 :] for c in found for j in range(len(c))} if output == "maximal" else set()
            for s in level:
                if s not in covered:
                    result[s] = Known(exact.get(s), lower[s], "counted" if s in exact else "bounded", k - 1)
            log.add(method, nodes_counted=len(to_count), itemsets_counted=len(to_count), bounded_hits=len(proven), frequent_found=len(found), physical_scans=int(bool(to_count)), frontier_rows=len(found), known_rows=len(result), seconds=time.time() - began)
            # bounds need the two levels below the next one
            lower = {s: v for s, v in lower.items() if len(s) == k - 1} | new_lower
            upper = {s: v for s, v in upper.items() if len(s) == k - 1} | new_upper
            exact = {c: counted[c] for c in found if c in counted}
            level = sorted(found)
        if output == "maximal":
            result = {s: result[s] for s in maximal_sets(result)}
        open_ = [s for s, v in result.items() if v.support is None]
        if exact_support and open_:
            for s, v in zip(open_, count_itemsets(data.blocks, open_).tolist()):
                result[s].support = v
            log.add("finish", itemsets_counted=len(open_), physical_scans=1)
        return MiningResult(spark, data.labels, data.n, data.minsup, result, log, passes)
    finally:
        data.release()


def _grouped(blocks, sets: list[tuple[int, ...]]) -> list[int]:
    """One key per shared prefix."""
    nodes, at = [], {}
    for prefix, group in groupby(sorted(sets), key=lambda s: s[:-1]):
        tail = tuple(s[-1] for s in group)
        nodes.append((prefix, tail))
    _, tails = count_nodes(blocks, nodes, with_full=False)
    for (prefix, tail), counts in zip(nodes, tails):
        at |= {prefix + (x,): int(c) for x, c in zip(tail, counts)}
    return [at[s] for s in sets]


def generate_frame(level: DataFrame, k: int) -> DataFrame:
    """(itemset): sets of k items, all of whose subsets with one item less are in the level; sets are sorted arrays.

    Sets of one prefix are joined as a head with all later last items, dealt anew by head before they are taken
    apart, so the prefix shared by all items (the empty one) doesn't make its pairs in one task.
    """
    groups = level.groupBy(prefix("itemset").alias("prefix")).agg(F.array_sort(F.collect_list(last_item("itemset"))).alias("lasts"))
    heads = groups.select("prefix", "lasts", F.posexplode("lasts").alias("p", "x"))
    heads = heads.select(F.concat("prefix", F.array("x")).alias("head"), F.slice("lasts", F.col("p") + 2, F.size("lasts")).alias("tail")).where(F.size("tail") > 0)
    made = heads.repartition("head").select("head", F.explode("tail").alias("x")).select(F.concat("head", F.array("x")).alias("itemset"))
    if k < 3:
        return made
    # the two subsets that made the set are in the level; the others lack one of its first items
    others = made.select("itemset", F.explode(F.slice("itemset", 1, k - 2)).alias("x")).select("itemset", set_minus(F.col("itemset"), F.array("x")).alias("subset"))
    return others.join(level.select(F.col("itemset").alias("subset")), "subset").groupBy("itemset").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") == k - 2).select("itemset")


def bounds_frame(candidates: DataFrame, level: DataFrame, below: DataFrame) -> DataFrame:
    """(itemset, lb, ub): the best bounds from the two levels below, as equi-joins on the subsets."""
    less = candidates.select("itemset", F.explode("itemset").alias("x")).withColumn("subset", set_minus(F.col("itemset"), F.array("x")))
    one = less.join(level.select(F.col("itemset").alias("subset"), "lb", "ub"), "subset")
    one = one.groupBy("itemset").agg(F.array_sort(F.collect_list(F.struct("x", "lb"))).alias("own"), F.min("ub").alias("ub"))
    pairs = one.select("itemset", "ub", "own", F.posexplode("own").alias("p", "a")).select("itemset", "ub", "a", F.explode(F.slice("own", F.col("p") + 2, F.size("own"))).alias("b"))
    pairs = pairs.select("itemset", "ub", (F.col("a.lb") + F.col("b.lb")).alias("both"), set_minus(F.col("itemset"), F.array("a.x", "b.x")).alias("common"))
    two = pairs.join(below.select(F.col("itemset").alias("common"), F.col("ub").alias("most")), "common")
    return two.groupBy("itemset").agg(F.greatest(F.max(F.col("both") - F.col("most")), F.lit(0)).alias("lb"), F.min("ub").alias("ub"))


def _supports_frame(rows: DataFrame, sets: DataFrame, grouped_index: bool) -> DataFrame:
    """(itemset, support) by the join plan, a node per set or per shared prefix."""
    nodes = sets.select(prefix("itemset").alias("head"), last_item("itemset").alias("x"))
    nodes = nodes.groupBy("head").agg(F.array_sort(F.collect_list("x")).alias("tail")) if grouped_index else nodes.select("head", F.array("x").alias("tail"))
    told = count_frontier(rows, nodes.withColumn("head_support", F.lit(0).cast("bigint")), False)
    return told.select("head", F.explode(F.arrays_zip("tail", "tail_supports")).alias("c")).select(F.concat("head", F.array("c.tail")).alias("itemset"), F.col("c.tail_supports").alias("support"))


def _mine_frames(spark, data: Encoded, log: PassLog, method: str, output: str, bounds: bool, exact_support: bool, grouped_index: bool) -> FrameResult:
    """The same levels in tables of the shared folder; the driver only sees their sizes."""
    rows = stored(data.rows(), "rows")
    level = spark.createDataFrame([([i], s, s, s) for i, s in enumerate(data.supports)], LEVEL)
    below, known, size, k, passes = None, None, len(data.supports), 1, 1
    while size or known is None:
        began, k = time.time(), k + 1
        made = generate_frame(level, k)
        made = bounds_frame(made, level, below) if bounds and k > 2 else made.select("itemset", F.lit(0).cast("bigint").alias("lb"), F.lit(None).cast("bigint").alias("ub"))
        made = stored(made, "candidates")
        n = made.agg(F.count_if(F.col("lb") >= data.minsup).alias("proven"), F.count_if(F.col("lb") < data.minsup).alias("open")).first()
        found = made.where(F.col("lb") >= data.minsup).select("itemset", F.lit(None).cast("bigint").alias("support"), "lb", "ub")
        if n["open"]:
            counted = _supports_frame(rows, made.where(F.col("lb") < data.minsup), grouped_index).where(F.col("support") >= data.minsup)
            found = found.unionByName(counted.select("itemset", "support", F.col("support").alias("lb"), F.col("support").alias("ub")))
            passes += 1
        found = stored(found, "level")
        done = level.join(found.select(F.explode(subsets_minus_one("itemset")).alias("itemset")).distinct(), "itemset", "left_anti") if output == "maximal" else level
        done = done.select("itemset", "support", F.col("lb").alias("support_lb"), F.when(F.col("support").isNull(), "bounded").otherwise("counted").alias("proof"), F.lit(k - 1).alias("found_pass"))
        done = stored(done, "done")
        known = done if known is None else known.unionByName(done)
        size = found.count()
        log.add(method, nodes_counted=n["open"], itemsets_counted=n["open"], bounded_hits=n["proven"], frequent_found=size, physical_scans=int(n["open"] > 0), frontier_rows=size, seconds=time.time() - began)
        below, level = level, found
    return FrameResult(spark, data, with_supports(rows, known) if exact_support else stored(known, "known"), log, passes, None)
