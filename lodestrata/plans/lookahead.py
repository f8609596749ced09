"""The lookahead miner: all and only the maximal frequent itemsets; and its longest-only variant.

Breadth-first over head/tail nodes. A pass counts the whole frontier in one scan. The search state depends on
the number of patterns, not of rows: it is kept on the driver while it is small (STATE_NODES), or in tables
that are written each pass, whatever their size (state='frames'). Both give the same sets and take the same options.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field
from functools import cached_property, reduce
from operator import and_

from pyspark.sql import DataFrame, SparkSession
from pyspark.errors import AnalysisException
from pyspark.sql import functions as F

from ..model import FREQUENT, RESULT, Known, Node, PassLog, TooManyPatterns
from ..operators.antichain import Cover, drop_covered, maximal_only, maximal_sets
from ..operators.counting import as_frontier, count_frontier, count_nodes
from ..operators.encode import Encoded, encode
from ..operators.frontier import expand, expand_frame, seed_nodes, split_closed
from ..sources.tables import load_state, save_state, stored
from .constraints import Constraint, LongestLevels

STATE_NODES = 2_000_000


@dataclass
class MiningResult:
    spark: SparkSession
    labels: list[str]
    n: int
    minsup: int
    sets: dict[tuple[int, ...], Known]
    log: PassLog
    passes: int
    node_counts: list[tuple[Node, list[int]]] = field(default_factory=list)

    def label_sets(self) -> list[tuple[list[str], int | None]]:
        return [(sorted(self.labels[i] for i in s), k.support) for s, k in self.sets.items()]

    def to_frame(self) -> DataFrame:
        """RESULT rows: itemset text, n_items, support."""
        rows = [(set_text(labels), len(labels), support) for labels, support in self.label_sets()]
        return self.spark.createDataFrame(rows, RESULT)

    @property
    def longest(self) -> int:
        return max(map(len, self.sets), default=0)

    @property
    def nodes_counted(self) -> int:
        return self.log.total("nodes_counted")


class FrameResult(MiningResult):
    """A result whose sets stay in a frame (FREQUENT rows over ranks); `sets` collects them when it is asked for."""

    def __init__(self, spark: SparkSession, data: Encoded, known: DataFrame, log: PassLog, passes: int, counts: DataFrame | None):
        self.spark, self.labels, self.n, self.minsup = spark, data.labels, data.n, data.minsup
        self.known, self.log, self.passes, self.counts, self.node_counts = known, log, passes, counts, []

    @cached_property
    def sets(self) -> dict[tuple[int, ...], Known]:
        return {tuple(r["itemset"]): Known(r["support"], r["support_lb"], r["proof"], r["found_pass"]) for r in self.known.collect()}

    @property
    def longest(self) -> int:
        return self.known.agg(F.max(F.size("itemset"))).first()[0] or 0

    def dictionary(self) -> DataFrame:
        return self.spark.createDataFrame([(k, set_text([x])) for k, x in enumerate(self.labels)], "rank int, label string")

    def texts(self, sets: DataFrame, column: str) -> DataFrame:
        """Distinct rows (column, text) of an array column of ranks."""
        once = sets.select(column).distinct()
        named = once.select(column, F.explode(column).alias("rank")).join(self.dictionary(), "rank")
        return named.groupBy(column).agg(F.array_join(F.array_sort(F.collect_list("label")), ",").alias("text"))

    def to_frame(self) -> DataFrame:
        return self.known.join(self.texts(self.known, "itemset"), "itemset").select(F.col("text").alias("itemset"), F.size("itemset").cast("bigint").alias("n_items"), "support")


def set_text(labels: list[str]) -> str:
    return ",".join(x.replace("\\", "\\\\").replace(",", "\\,") for x in sorted(labels))


def mine_maximal(
    tx: DataFrame,
    minsup: float | int | str,
    *,
    order: str = "dynamic",
    bounds: bool = True,
    root_bounds: bool = False,
    pass2: str = "pairs",
    superset: str = "both",
    exact_support: bool = True,
    constraints: tuple[Constraint, ...] = (),
    longest_only: bool = False,
    state: str = "driver",
    collapse: bool = False,
    max_nodes: int = STATE_NODES,
    keep_counts: bool = False,
    run_dir: str | None = None,
    resume: bool = False,
) -> MiningResult:
    """tx: distinct (tid, item) rows.

    order: 'dynamic' | 'initial' | 'static'; bounds: stop expanding at the first child proven frequent;
    pass2: 'pairs' (long sets not counted) | 'full'; superset: 'own' | 'known' | 'both' | 'none';
    state: 'driver' | 'frames' (with every option; constraints need a frame form). run_dir: blocks are stored there, and frontier and known sets after each pass;
    with resume, a run over the same run_dir goes on after its last stored pass and reads no raw data.
    """
    spark = tx.sparkSession
    if longest_only:
        constraints = (*constraints, LongestLevels(1))
    saved = last_state(spark, run_dir) if run_dir and resume else None
    if saved and state == "frames":
        return _mine_frames(spark, saved[0], PassLog(), order, bounds, False, pass2, superset, exact_support, constraints, keep_counts, run_dir, saved[1:])
    if saved:
        saved = (saved[0], *_collected(*saved[1:3]), saved[3])
        return _mine(spark, saved[0], PassLog(), order, bounds, False, pass2, superset, exact_support, constraints, max_nodes, keep_counts, run_dir, saved[1:])
    for c in constraints:
        drop = getattr(c, "items", None)
        if drop and type(c).exclude is not Constraint.exclude:
            tx = tx.select(F.filter("items", lambda x: ~x.isin(list(drop))).alias("items")) if "items" in tx.columns else tx.where(~F.col("item").isin(list(drop)))
    began = time.time()
    data = encode(tx, minsup, "label" if order == "static" else "support", collapse, run_dir)
    log = PassLog()
    log.add("lookahead", itemsets_counted=len(data.labels), frequent_found=len(data.labels), physical_scans=1, seconds=time.time() - began)
    try:
        if state == "frames":
            return _mine_frames(spark, data, log, order, bounds, root_bounds, pass2, superset, exact_support, constraints, keep_counts, run_dir, None)
        return _mine(spark, data, log, order, bounds, root_bounds, pass2, superset, exact_support, constraints, max_nodes, keep_counts, run_dir, None)
    finally:
        data.release()


def last_state(spark: SparkSession, run_dir: str) -> tuple[Encoded, DataFrame, DataFrame, int] | None:
    """(data, frontier, known sets, pass) of the last pass stored under run_dir."""
    found, k = None, 2
    while True:
        try:
            found = (*load_state(spark, run_dir, k), k)
        except AnalysisException:
            break
        k += 1
    if not found:
        return None
    frontier, known, about, k = found
    blocks = spark.read.parquet(f"{run_dir}/blocks")
    data = Encoded(blocks, about["labels"], about["supports"], about["n"], about["minsup"])
    return data, frontier, known, k


def _collected(frontier: DataFrame, known: DataFrame) -> tuple[list[Node], dict[tuple[int, ...], Known]]:
    nodes = [Node(tuple(r["head"]), tuple(r["tail"]), r["head_support"]) for r in frontier.collect()]
    return nodes, {tuple(r["itemset"]): Known(r["support"], r["support_lb"], r["proof"], r["found_pass"]) for r in known.collect()}


def mine_longest(tx: DataFrame, minsup: float | int | str, **options) -> MiningResult:
    """All maximal sets of greatest length."""
    return mine_maximal(tx, minsup, longest_only=True, **options)


def _mine(spark, data: Encoded, log, order, bounds, root_bounds, pass2, superset, exact_support, constraints, max_nodes, keep_counts, run_dir, saved) -> MiningResult:
    labels, minsup = data.labels, data.minsup
    known: dict[tuple[int, ...], Known] = {}

    def learn(items, support, lower, proof, k):
        items = tuple(sorted(items))
        if any(c.prune_itemset([labels[i] for i in items]) for c in constraints):
            return
        old = known.get(items)
        if old is None or old.support is None and support is not None:
            known[items] = Known(support, lower, proof, k)

    nodes, last = seed_nodes(data.supports)
    if last:
        learn(last, data.supports[-1], data.supports[-1], "item", 1)
    if root_bounds and nodes:
        every = Node((), tuple(range(len(labels))), data.n)
        nodes, (items, lower, exact), _ = expand(every, data.supports, minsup, labels, "initial", True)
        learn(items, lower if exact else None, lower, "counted" if exact else "bounded", 1)
    kept_counts: list = []
    k = 1
    if saved:
        nodes, known, k = saved
    levels = min((c.k for c in constraints if isinstance(c, LongestLevels)), default=None)
    while nodes:
        k += 1
        began = time.time()
        if len(nodes) > max_nodes:
            raise TooManyPatterns(f"{len(nodes)} nodes in pass {k}; raise minsup, or use the longest-only miner or state='frames'")
        with_full = superset in ("own", "both") and not (k == 2 and pass2 == "pairs")
        full, tails = count_nodes(data.blocks, [(n.head, n.tail) for n in nodes], with_full)
        children, found, bounded, lost = [], 0, 0, 0
        for node, f, s in zip(nodes, full.tolist(), tails):
            if keep_counts:
                kept_counts.append((node, s.tolist()))
            if with_full and f >= minsup:
                learn(node.long_set, f, f, "counted", k)
                found += 1
                continue
            own, (items, lower, exact), dropped = expand(node, s, minsup, labels, order, bounds)
            learn(items, lower if exact else None, lower, "counted" if exact else "bounded", k)
            children += own
            found, bounded, lost = found + 1, bounded + (not exact), lost + dropped
        if levels and known:
            least = max(map(len, known)) - levels + 1
            known = {s: v for s, v in known.items() if len(s) >= least}
            children = [n for n in children if len(n.head) + len(n.tail) >= least]
        children = [n for n in children if not any(c.prune_node([labels[i] for i in n.long_set]) for c in constraints)]
        best = maximal_sets(known)
        known = {s: known[s] for s in best}
        before = len(children)
        if superset in ("known", "both"):
            cover = Cover()
            for s in best:
                cover.add(s)
            children = [n for n in children if not cover.covers(n.long_set)]
        log.add(
            "lookahead", nodes_counted=len(nodes), itemsets_counted=sum(len(n.tail) + with_full for n in nodes), bounded_hits=bounded, covered_nodes=before - len(children),
            infrequent_tails=lost, frequent_found=found, physical_scans=1, frontier_rows=len(children), known_rows=len(known), seconds=time.time() - began,
        )
        nodes = children
        if run_dir:
            rows = [([*s], v.support, v.lower, v.proof, v.found_pass) for s, v in known.items()]
            save_state(run_dir, k, as_frontier(spark, nodes), spark.createDataFrame(rows, FREQUENT), {"labels": labels, "supports": data.supports, "n": data.n, "minsup": minsup})
    passes = k
    if exact_support:
        open_ = [s for s, v in known.items() if v.support is None]
        if open_:
            began = time.time()
            for s, support in zip(open_, supports_of(data, open_)):
                known[s].support = support
            log.add("finish", itemsets_counted=len(open_), physical_scans=1, seconds=time.time() - began)
    return MiningResult(spark, labels, data.n, minsup, known, log, passes, kept_counts)


def supports_of(data: Encoded, sets: list[tuple[int, ...]]) -> list[int]:
    """Exact supports of any sets, in one scan."""
    _, tails = count_nodes(data.blocks, [(s[:-1], s[-1:]) for s in sets], with_full=False)
    return [int(t[0]) for t in tails]


def with_supports(rows: DataFrame, known: DataFrame) -> DataFrame:
    """FREQUENT rows with the supports that were left open counted, in one scan of rows (items, weight)."""
    whole = F.col("support").isNotNull()
    asked = known.where(~whole).select(F.slice("itemset", F.lit(1), F.size("itemset") - 1).alias("head"), F.slice("itemset", -1, 1).alias("tail"), F.lit(0).cast("bigint").alias("head_support"), "itemset", "support_lb", "proof", "found_pass")
    told = count_frontier(rows, asked.select("head", "tail", "head_support"), False).select("head", "tail", F.element_at("tail_supports", 1).alias("support"))
    return stored(known.where(whole).unionByName(asked.join(told, ["head", "tail"]).select("itemset", "support", "support_lb", "proof", "found_pass")), "known")


def _mine_frames(spark, data: Encoded, log, order, bounds, root_bounds, pass2, superset, exact_support, constraints, keep_counts, run_dir, saved) -> FrameResult:
    """The same search with frontier and known sets in tables that are written each pass; no limit on either.

    Counting is the join plan. Without run_dir the tables lie in the shared folder.
    """
    rank = {x: k for k, x in enumerate(data.labels)}
    lacking = [c for c in constraints if c.keeps(F.col("x"), rank) is None]
    if lacking:
        raise ValueError(f"{lacking[0]} has no form for frames; use state='driver'")
    wanted = lambda column: reduce(and_, (c.keeps(F.col(column), rank) for c in constraints), F.lit(True))
    levels = min((c.k for c in constraints if isinstance(c, LongestLevels)), default=None)
    about = {"labels": data.labels, "supports": data.supports, "n": data.n, "minsup": data.minsup}
    rows = stored(data.rows(), "rows")
    kept_counts = None
    if saved:
        frontier, known, k = saved
    else:
        nodes, last = seed_nodes(data.supports)
        first = [([*last], data.supports[-1], data.supports[-1], "item", 1)] if last else []
        if root_bounds and nodes:
            nodes, (items, lower, exact), _ = expand(Node((), tuple(range(len(data.labels))), data.n), data.supports, data.minsup, data.labels, "initial", True)
            first.append((sorted(items), lower if exact else None, lower, "counted" if exact else "bounded", 1))
        known = spark.createDataFrame(first, FREQUENT).where(wanted("itemset"))
        frontier, k = as_frontier(spark, nodes), 1
    size = frontier.count()
    while size:
        k += 1
        began = time.time()
        with_full = superset in ("own", "both") and not (k == 2 and pass2 == "pairs")
        counts = stored(count_frontier(rows, frontier, with_full), "counts")
        if keep_counts:
            kept_counts = counts if kept_counts is None else kept_counts.unionByName(counts)
        closed, open_ = split_closed(counts, data.minsup)
        children, found = expand_frame(open_, data.minsup, bounds, order)
        more = closed.select(F.array_sort(F.concat("head", "tail")).alias("itemset"), F.col("full_support").alias("support"), F.col("full_support").alias("support_lb"), F.lit("counted").alias("proof"), F.lit(k).alias("found_pass"))
        hits = found.select("itemset", F.when(F.col("exact"), F.col("support_lb")).alias("support"), "support_lb", F.when(F.col("exact"), "counted").otherwise("bounded").alias("proof"), F.lit(k).alias("found_pass"))
        learnt = stored(known.unionByName(more.unionByName(hits).where(wanted("itemset"))), "learnt")
        nodes = children.withColumn("long", F.concat("head", "tail")).where(wanted("long"))
        if levels:
            least = (learnt.agg(F.max(F.size("itemset"))).first()[0] or 0) - levels + 1
            learnt, nodes = learnt.where(F.size("itemset") >= least), nodes.where(F.size("long") >= least)
        known = stored(maximal_only(learnt), "known")
        nodes = nodes.drop("long")
        frontier = stored(drop_covered(nodes, known) if superset in ("known", "both") else nodes, "frontier")
        if run_dir:
            save_state(run_dir, k, frontier, known, about)
        seen = counts.agg(F.sum(F.size("tail") + int(with_full)).alias("sets")).first()["sets"]
        left = frontier.count()
        log.add("lookahead", nodes_counted=size, itemsets_counted=int(seen or 0), frequent_found=0, physical_scans=1, frontier_rows=left, known_rows=known.count(), seconds=time.time() - began)
        size = left
    if exact_support:
        known = with_supports(rows, known)
    return FrameResult(spark, data, known, log, k, kept_counts)
