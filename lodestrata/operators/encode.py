"""From (tid, item) rows to item sets, the ranked dictionary, and bitmap blocks."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import absolute_minsup
from ..sources.tables import stored

MAX_ITEMS = 200_000
BLOCK_ROWS, BLOCK_CELLS = 32_768, 1 << 25


@dataclass
class Encoded:
    """The bitmap blocks of the frequent items, persisted or stored, and the dictionary in rank order."""

    blocks: DataFrame
    labels: list[str]
    supports: list[int]
    n: int
    minsup: int

    def rows(self) -> DataFrame:
        """(items array<int> ascending, weight) for the join plan, unpacked from the blocks; equal sets are one row."""

        def work(batches):
            for b in batches:
                for n, ids, bits, weights in zip(*(b.column(k).to_pylist() for k in range(4))):
                    ids = np.frombuffer(ids, "<i4")
                    cells = np.unpackbits(np.frombuffer(bits, np.uint8).reshape(len(ids), -1), axis=1, bitorder="little")[:, :n] if len(ids) else np.zeros((0, n), np.uint8)
                    row, item = np.nonzero(cells.T)
                    ends = np.cumsum(np.bincount(row, minlength=n))
                    items = pa.ListArray.from_arrays(pa.array(np.append(0, ends), pa.int32()), pa.array(ids[item], pa.int32()))
                    weight = np.frombuffer(weights, "<i8") if weights else np.ones(n, np.int64)
                    yield pa.RecordBatch.from_arrays([items, pa.array(weight)], ["items", "weight"])

        rows = self.blocks.mapInArrow(work, "items array<int>, weight bigint").where(F.size("items") > 0)
        return rows.groupBy("items").agg(F.sum("weight").alias("weight"))

    def release(self) -> None:
        self.blocks.unpersist()


def _ranks(batch: pa.RecordBatch, labels: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Ranks of the frequent items in a batch, and the row of each."""
    column = batch.column(0)
    offsets = column.offsets.to_numpy()
    flat = pc.index_in(column.flatten(), value_set=labels)
    row = np.repeat(np.arange(len(batch)), np.diff(offsets))
    good = pc.is_valid(flat).to_numpy(zero_copy_only=False)
    return pc.fill_null(flat, -1).to_numpy(zero_copy_only=False)[good].astype(np.int64), row[good]


def item_sets(tx: DataFrame, collapse: bool = False) -> DataFrame:
    """(items array<string>, weight): one row per transaction, or per distinct one with collapse.

    tx: (tid, item) rows, or ready sets in a column `items` (no shuffle then; a column marked as sets by
    its itemizer is not made distinct again).
    """
    if "items" in tx.columns:
        items = F.col("items") if tx.schema["items"].metadata.get("sets") else F.filter(F.array_distinct("items"), lambda x: x.isNotNull() & (x != ""))
        sets = tx.select(items.alias("items")).where(F.size("items") > 0)
    else:
        sets = tx.groupBy("tid").agg(F.collect_set("item").alias("items"))
    if collapse:
        return sets.select(F.array_sort("items").alias("items")).groupBy("items").agg(F.count(F.lit(1)).alias("weight"))
    return sets.select("items", F.lit(1).cast("bigint").alias("weight"))


def item_counts(sets: DataFrame) -> DataFrame:
    """(item, support) of every item, and the number of transactions under the null item; one scan."""
    items = F.explode(F.concat("items", F.array(F.lit(None).cast("string"))))
    return sets.select(items.alias("item"), "weight").groupBy("item").agg(F.sum("weight").alias("support"))


def scan_items(sets: DataFrame, minsup: float | int) -> tuple[list[tuple[str, int]], int, int]:
    """Frequent items with their supports, the number of transactions, and the absolute minsup; sets are read once."""
    counts = stored(item_counts(sets), "items")  # a row per item
    n = int(counts.where("item is null").agg(F.sum("support")).first()[0] or 0)
    least = absolute_minsup(minsup, n) if n or not isinstance(minsup, int) else max(1, minsup)
    rows = counts.where("item is not null").where(F.col("support") >= least).limit(MAX_ITEMS + 1).collect()
    if len(rows) > MAX_ITEMS:
        raise ValueError(f"more than {MAX_ITEMS} frequent items; raise minsup")
    return [(r["item"], r["support"]) for r in rows], n, least


def rank_items(items: list[tuple[str, int]], policy: str = "support") -> list[tuple[str, int]]:
    """Rarest first (ties by label), by label, or most frequent first."""
    keys = {"support": lambda x: (x[1], x[0]), "label": lambda x: x[0], "support_desc": lambda x: (-x[1], x[0])}
    return sorted(items, key=keys[policy])


def to_blocks(sets: DataFrame, labels: list[str]) -> DataFrame:
    """Bitmap blocks: per block of rows one bit vector for each item that occurs in it."""
    words = pa.array(labels, pa.string())
    rows_max = int(min(BLOCK_ROWS, max(1024, BLOCK_CELLS // max(1, len(labels)))))

    def pack(batches: list[pa.RecordBatch]) -> pa.RecordBatch:
        t = pa.Table.from_batches(batches).combine_chunks().to_batches()[0]
        rank, row = _ranks(t, words)
        present = np.unique(rank)
        n = len(t)
        cells = np.zeros((len(present), -(-n // 64) * 64), bool)
        cells[np.searchsorted(present, rank), row] = True
        bits = np.packbits(cells, axis=1, bitorder="little")
        weights = t.column(1).to_numpy().astype("<i8")
        weights = b"" if (weights == 1).all() else weights.tobytes()
        columns = [pa.array([n], pa.int32()), pa.array([present.astype("<i4").tobytes()], pa.binary()), pa.array([bits.tobytes()], pa.binary()), pa.array([weights], pa.binary())]
        return pa.RecordBatch.from_arrays(columns, ["n_rows", "item_ids", "bits", "weights"])

    def work(batches):
        held, n = [], 0
        for b in batches:
            at = 0
            while at < len(b):
                own = b.slice(at, rows_max - n)
                held.append(own)
                n, at = n + len(own), at + len(own)
                if n == rows_max:
                    yield pack(held)
                    held, n = [], 0
        if held:
            yield pack(held)

    return sets.select("items", "weight").mapInArrow(work, "n_rows int, item_ids binary, bits binary, weights binary")


def encode(tx: DataFrame, minsup: float | int, order: str = "support", collapse: bool = False, store: str | None = None) -> Encoded:
    """Pass 1. Blocks are persisted (or stored under `store`) for the later passes.

    Ready sets are read twice, for the counts and for the blocks; sets that a shuffle makes are persisted in between.
    """
    sets = item_sets(tx, collapse)
    shuffled = collapse or "items" not in tx.columns
    if shuffled:
        sets = sets.persist(StorageLevel.MEMORY_AND_DISK)
    items, n, least = scan_items(sets, minsup)
    ranked = rank_items(items, order)
    blocks = to_blocks(sets, [x for x, _ in ranked])
    if store:
        blocks.write.mode("overwrite").parquet(f"{store}/blocks")
        blocks = tx.sparkSession.read.parquet(f"{store}/blocks")
    else:
        blocks = blocks.persist(StorageLevel.MEMORY_AND_DISK)
        blocks.count()
    if shuffled:
        sets.unpersist()
    return Encoded(blocks, [x for x, _ in ranked], [s for _, s in ranked], n, least)
