"""Support counting of search nodes, in one scan: bitmap kernel over blocks, or a join plan.

The kernel gets the frontier by broadcast, in slices of at most SLICE_BYTES; all slices are counted in the
same scan. Partial counts of a task are vectors of counters; they are added up by a grouping on the vector
number, so the shuffle depends on the frontier and the number of tasks, never on the number of rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Node, TooManyPatterns

SLICE_BYTES, MAX_BROADCAST, VECTOR, SALTS = 64 << 20, 512 << 20, 4096, 256
#: items in heads and tails up to which the join plan sends the frontier to the rows instead of shuffling rows
SENT_ITEMS = 1 << 19


class Flat:
    """A frontier as flat arrays, sorted by head so that shared prefixes follow each other."""

    def __init__(self, nodes: list[tuple[tuple[int, ...], tuple[int, ...]]], with_full: bool):
        self.order = sorted(range(len(nodes)), key=lambda k: nodes[k][0])
        heads, tails = [nodes[k][0] for k in self.order], [nodes[k][1] for k in self.order]
        self.with_full = with_full
        self.head_at = np.cumsum([0] + [len(h) for h in heads])
        self.tail_at = np.cumsum([0] + [len(t) for t in tails])
        self.heads = np.fromiter((x for h in heads for x in h), np.int32, int(self.head_at[-1]))
        self.tails = np.fromiter((x for t in tails for x in t), np.int32, int(self.tail_at[-1]))

    def __len__(self) -> int:
        return len(self.order)

    @property
    def n_counters(self) -> int:
        return int(self.tail_at[-1]) + (len(self) if self.with_full else 0)

    @property
    def n_bytes(self) -> int:
        return 4 * (len(self.heads) + len(self.tails)) + 16 * len(self)

    def count(self, n_rows: int, ids: np.ndarray, bits: np.ndarray, weights: np.ndarray | None, out: np.ndarray) -> None:
        """Adds the counts over one block to `out`: tail counters, then one per node for its long set."""
        place = np.full(int(max(self.heads.max(initial=-1), self.tails.max(initial=-1), ids.max(initial=-1))) + 2, -1)
        place[ids] = np.arange(len(ids))
        words = bits.view(np.uint64).reshape(len(ids), -1) if len(ids) else np.zeros((0, -(-n_rows // 64)), np.uint64)
        planes = _planes(weights, words.shape[1]) if weights is not None else None
        every = np.packbits(np.arange(words.shape[1] * 64) < n_rows, bitorder="little").view(np.uint64)
        masks, path = [every], []
        full = int(self.tail_at[-1])
        for k in range(len(self)):
            head = self.heads[self.head_at[k] : self.head_at[k + 1]].tolist()
            shared = 0
            while shared < min(len(path), len(head)) and path[shared] == head[shared]:
                shared += 1
            del masks[shared + 1 :], path[shared:]
            for x in head[shared:]:
                masks.append(masks[-1] & words[place[x]] if place[x] >= 0 else np.zeros_like(every))
                path.append(x)
            mask = masks[-1]
            live = np.flatnonzero(mask)
            if not len(live):
                continue
            lo, hi = int(self.tail_at[k]), int(self.tail_at[k + 1])
            rows = place[self.tails[lo:hi]]
            known = rows >= 0
            if len(live) * 2 < len(mask):
                part = words[rows[known][:, None], live[None, :]] & mask[live]
                own = None if planes is None else planes[:, live]
            else:
                part, own = words[rows[known]] & mask, planes
            out[np.arange(lo, hi)[known]] += _popcount(part, own)
            if self.with_full and known.all():
                both = np.bitwise_and.reduce(part, axis=0) if len(part) else (mask[live] if part.shape[1:] == live.shape else mask)
                out[full + k] += _popcount(both[None], own)[0]


def _planes(weights: np.ndarray, words: int) -> np.ndarray:
    """Bit k of all weights, as row bitmaps."""
    top = int(weights.max()).bit_length()
    cells = np.zeros((top, words * 64), bool)
    for k in range(top):
        cells[k, : len(weights)] = (weights >> k) & 1
    return np.packbits(cells, axis=1, bitorder="little").view(np.uint64)


def _popcount(part: np.ndarray, planes: np.ndarray | None) -> np.ndarray:
    if planes is None:
        return np.bitwise_count(part).sum(1, dtype=np.int64)
    return sum(np.bitwise_count(part & p).sum(1, dtype=np.int64) << k for k, p in enumerate(planes))


def count_nodes(blocks: DataFrame, nodes: list, with_full: bool = True) -> tuple[np.ndarray, list[np.ndarray]]:
    """(full supports or -1, tail supports) of nodes (head, tail), in one scan of the blocks."""
    if not nodes:
        return np.zeros(0, np.int64), []
    slices, begin, size = [], 0, 0
    for k, (head, tail) in enumerate(nodes):
        size += 4 * (len(head) + len(tail)) + 16
        if size > SLICE_BYTES:
            slices.append(Flat(nodes[begin : k + 1], with_full))
            begin, size = k + 1, 0
    if begin < len(nodes):
        slices.append(Flat(nodes[begin:], with_full))
    if sum(s.n_bytes for s in slices) > MAX_BROADCAST:
        raise TooManyPatterns(f"the frontier of {len(nodes)} nodes is too large to broadcast; use the frames plan")
    spark = blocks.sparkSession
    shared = [spark.sparkContext.broadcast(s) for s in slices]

    def work(batches):
        totals = [np.zeros(s.value.n_counters, np.int64) for s in shared]
        for b in batches:
            for n, ids, bits, weights in zip(*(b.column(k) for k in range(4))):
                ids = np.frombuffer(ids.as_buffer(), "<i4")
                bits = np.frombuffer(bits.as_buffer(), np.uint8)
                weights = np.frombuffer(weights.as_buffer(), "<i8") if len(weights.as_buffer()) else None
                for s, total in zip(shared, totals):
                    s.value.count(n.as_py(), ids, bits, weights, total)
        for k, total in enumerate(totals):
            for at in range(0, len(total), VECTOR):
                own = total[at : at + VECTOR]
                if own.any():
                    yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([at], pa.int64()), pa.array([own], pa.list_(pa.int64()))], ["part", "at", "counts"])

    partial = blocks.mapInArrow(work, "part int, at bigint, counts array<bigint>")
    added = F.aggregate(F.collect_list("counts"), F.array().cast("array<bigint>"), lambda a, x: F.when(F.size(a) == 0, x).otherwise(F.zip_with(a, x, lambda p, q: p + q)))
    # in two levels, so that no group gathers the vectors of all tasks
    some = partial.withColumn("salt", F.pmod(F.spark_partition_id(), F.lit(SALTS))).groupBy("part", "at", "salt").agg(added.alias("counts"))
    rows = some.groupBy("part", "at").agg(added.alias("counts")).collect()  # as large as the frontier
    sums = [np.zeros(s.n_counters, np.int64) for s in slices]
    for r in rows:
        sums[r["part"]][r["at"] : r["at"] + len(r["counts"])] = r["counts"]
    for b in shared:
        b.unpersist()
    full, tails, base = np.full(len(nodes), -1, np.int64), [None] * len(nodes), 0
    for s, total in zip(slices, sums):
        for k, own in enumerate(s.order):
            tails[base + own] = total[s.tail_at[k] : s.tail_at[k + 1]]
            if with_full:
                full[base + own] = total[int(s.tail_at[-1]) + k]
        base += len(s)
    return full, tails


def count_itemsets(blocks: DataFrame, itemsets: list[tuple[int, ...]]) -> np.ndarray:
    """One key per itemset (the ungrouped index): supports of the sets."""
    _, tails = count_nodes(blocks, [(s[:-1], s[-1:]) for s in itemsets], with_full=False)
    return np.array([t[0] for t in tails], np.int64)


def count_pairs(blocks: DataFrame, n_items: int) -> list[np.ndarray]:
    """Second pass: supports of all pairs (i, j), i < j, as one vector per i."""
    _, tails = count_nodes(blocks, [((i,), tuple(range(i + 1, n_items))) for i in range(n_items)], with_full=False)
    return tails


def count_frontier(rows: DataFrame, frontier: DataFrame, with_full: bool = True, salt: int = 8) -> DataFrame:
    """Join plan: rows (items, weight) and a FRONTIER frame -> COUNTS; rows are never broadcast, however small their files.

    A row meets the nodes whose first head item it has. A frontier of at most SENT_ITEMS goes to the rows by
    broadcast; with a larger one both are shuffled. Hot first items are salted then: rows are dealt to
    `salt` copies of the node. Only the part of a row from that item on is needed, since the first item of
    a head is the least of everything below it.
    """
    sent = (frontier.agg(F.sum(F.size("head") + F.size("tail") + 4)).first()[0] or 0) <= SENT_ITEMS
    salt = 1 if sent else salt
    least = frontier.select("head", "tail", "head_support", F.array_min("head").alias("root"))
    nodes = least.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salt - 1))))
    roots = rows.select("items", "weight", F.explode("items").alias("root"), F.pmod(F.xxhash64("items"), F.lit(salt)).cast("int").alias("salt"))
    cut = roots.select("root", "salt", "weight", F.filter("items", lambda x: x >= F.col("root")).alias("items"))
    met = cut.join(F.broadcast(nodes) if sent else nodes.hint("merge"), ["root", "salt"]).where(F.size(F.array_except("head", "items")) == 0)
    hits = met.select("head", "weight", F.explode(F.concat(F.array_intersect("tail", "items"), F.when(F.size(F.array_except("tail", "items")) == 0, F.array(F.lit(-1))).otherwise(F.array().cast("array<int>")))).alias("item"))
    counts = hits.groupBy("head", "item").agg(F.sum("weight").alias("s")).groupBy("head").agg(F.map_from_entries(F.collect_list(F.struct("item", "s"))).alias("m"))
    zero = F.lit(0).cast("bigint")
    looked = F.transform("tail", lambda x: F.coalesce(F.try_element_at("m", x), zero))
    return frontier.join(counts, "head", "left").select("head", "tail", "head_support", F.when(F.col("m").isNull(), F.transform("tail", lambda x: zero)).otherwise(looked).alias("tail_supports"), (F.coalesce(F.try_element_at("m", F.lit(-1)), zero) if with_full else F.lit(None).cast("bigint")).alias("full_support"))


def as_frontier(spark, nodes: list[Node]) -> DataFrame:
    from ..model import FRONTIER

    return spark.createDataFrame([(list(n.head), list(n.tail), n.support) for n in nodes], FRONTIER)
