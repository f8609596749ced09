"""Best-fit packing of tokenized documents into sequences of a fixed capacity, in bulk-synchronous rounds.

All pieces of one length, and all sequences with one gap, are interchangeable; so the tables of a round hold
runs: (length, first rank, number of pieces) and (gap, first sequence, number of sequences). A round

* sorts the runs of pieces and gaps by size into ranges, largest first;
* sweeps the ranges side by side: each piece takes its successor, the smallest gap still free that holds it.
  Longer pieces come first, equal ones by rank; a gap that is taken is gone for this round, and the next one
  is the successor of the pieces that come too late. What a range can't match, pieces without a gap and gaps
  without a piece, meets in a second sweep over the ranges' leftovers;
* updates the gaps, which are open for the next round, and opens sequences where no gap holds what is left.

Rounds go through the lengths by octaves, down to half of the longest piece left at a time, so that the result
is close to best-fit decreasing. A sequence takes as many pieces of a length as fit at once. The tables of a
round depend on the number of lengths, at most the capacity, not on the number of documents; ranks are
distributed prefix sums, and pieces look up their place by (length, rank). No document moves for a match.

Null texts are empty documents: one piece with the end id alone. Documents of the same doc_id are packed
as separate ones, those without doc_id too. An empty table gives an empty result. Only documents longer than
the capacity are cut.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import keep, keep_counted, lean, release, slices, texts, utf8_parts
from .tokens import encoder

CAPACITY, END_ID, RANGE_RUNS = 4096, 1, 512
PIECES = "part bigint, doc_id bigint, piece int, start bigint, length int, rank_in_part bigint, ids_crc32 bigint, ids binary"


def tokenizer_path(name: str = "word_bpe_49k.json") -> str:
    from lodestrata import _tokenizer_assets

    return _tokenizer_assets.path(name)


def pieces(docs: DataFrame, path: str, capacity: int = CAPACITY, end_id: int = END_ID, with_ids: bool = True) -> DataFrame:
    """Tokenized pieces of at most `capacity` ids; rank_in_part counts equal lengths within the task."""

    def work(batches):
        part = TaskContext.get().partitionId() if TaskContext.get() else 0
        seen = np.zeros(capacity + 1, np.int64)
        encode, end = encoder(path, "word").encode, np.array([end_id], "<u4").tobytes()
        for batch in batches:
            offsets, _ = utf8_parts(batch.column(1))
            for lo, hi in slices(offsets, 1 << 20):
                ids = batch.column(0)[lo:hi].to_pylist()
                out = []
                for doc, raw in zip(ids, encode(batch.column(1)[lo:hi].to_pylist())):
                    raw += end
                    for k in range(0, len(raw), 4 * capacity):
                        own = raw[k : k + 4 * capacity]
                        n = len(own) // 4
                        out.append((part, doc, k // (4 * capacity), k // 4, n, int(seen[n]), zlib.crc32(own), own if with_ids else None))
                        seen[n] += 1
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.binary()))], ["part", "doc_id", "piece", "start", "length", "rank_in_part", "ids_crc32", "ids"])

    return texts(docs).mapInArrow(lean(work), PIECES)


PIECE, GAP, MATCH, UPDATED = range(4)
#: a run of pieces or gaps, or a match: `n` pieces of the length `size` from rank `first` on go to the sequences from `seq` on, `each` to one, from `offset` on
RUN = "kind int, size int, first bigint, n bigint, seq bigint, each bigint, offset int, range int, place int"
RUN_NAMES = [f.split()[0] for f in RUN.split(", ")]
_RUN_SCHEMA = pa.schema([(f.split()[0], pa.int64() if "bigint" in f else pa.int32()) for f in RUN.split(", ")])


def sweep(runs, capacity: int) -> list[tuple[int, ...]]:
    """Matches runs (kind, size, first, n) that come largest first, gaps before pieces of their size: the free gaps
    are a stack with the successor on top. Returns RUN rows; leftover pieces come before leftover gaps."""
    free, left, out = [], [], []
    for kind, size, first, n in runs:
        if kind == GAP:
            free.append([size, first, n])
            continue
        while n and free:
            gap, seq, count = free[-1]
            each = min(n, gap // size)
            took = min(count, n // each)
            out.append((MATCH, size, first, took * each, seq, each, capacity - gap, 0, 0))
            if gap - each * size:
                out.append((UPDATED, gap - each * size, seq, took, None, None, None, 0, 0))
            first, n = first + took * each, n - took * each
            if took == count:
                free.pop()
            else:
                free[-1] = [gap, seq + took, count - took]
        if n:
            left.append((PIECE, size, first, n))
    left += [(GAP, *g) for g in free]
    return out + [(*r, None, None, None, 0, k) for k, r in enumerate(left)]


def _swept(runs: DataFrame, capacity: int, n: int) -> DataFrame:
    """RUN rows of one round, in n ranges: matches, updated gaps, and what no range nor the leftovers of all could match."""

    def batch_of(rows, at):
        t = pa.Table.from_pylist([dict(zip(RUN_NAMES, r)) for r in rows], _RUN_SCHEMA)
        return t.set_column(7, "range", pa.array(np.full(len(t), at, np.int32))).combine_chunks().to_batches()

    def in_range(batches):
        at = TaskContext.get().partitionId()
        rows = [r for b in batches for r in zip(*(b.column(k).to_pylist() for k in range(4)))]
        if rows:
            yield from batch_of(sweep(rows, capacity), at)

    def over_ranges(batches):
        rows = []
        for b in batches:
            kind = b.column(0).to_numpy()
            if (kind >= MATCH).any():
                yield b.filter(pa.array(kind >= MATCH))
            b = b.filter(pa.array(kind < MATCH))
            rows += zip(*(b.column(k).to_pylist() for k in range(4)))
        if rows:
            yield from batch_of(sweep(rows, capacity), 0)

    order = [F.desc("size"), F.desc("kind"), "first"]
    ranged = runs.select("kind", "size", "first", "n").repartitionByRange(n, *order).sortWithinPartitions(*order)
    swept = ranged.mapInArrow(in_range, RUN)
    # leftovers meet in one task: at most a run for each size; matches stay spread
    met = swept.repartition(n, F.when(F.col("kind") < MATCH, -1).otherwise(F.col("range"))).sortWithinPartitions("range", "place")
    return met.mapInArrow(over_ranges, RUN)


def matches(lengths: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """lengths (length, n) of all pieces -> (size, first, n, seq, each, offset): where which ranks go."""
    spark = lengths.sparkSession
    started = lengths.select(F.lit(PIECE).alias("kind"), F.col("length").cast("int").alias("size"), F.lit(0).cast("bigint").alias("first"), F.col("n").cast("bigint").alias("n"))
    whole = lambda column, where: F.coalesce(F.sum(F.when(where, column)), F.lit(0))
    started, seen = keep_counted(started, "lengths", tokens=whole(F.col("size").cast("decimal(38,0)") * F.col("n"), F.lit(True)), top=F.max("size"), low=F.min("size"), rows=F.count(F.lit(1)))
    most = int(spark.conf.get("spark.sql.shuffle.partitions"))
    if seen["top"] is not None and not 0 < seen["low"] <= seen["top"] <= capacity:
        raise ValueError(f"pieces of {seen['low']} to {seen['top']} ids don't fit {capacity}")
    opened, found, state = 0, None, started
    floor = new = rounds = 0
    if seen["top"] is not None:
        floor, new = seen["top"] // 2, -(-int(seen["tokens"]) // capacity)
    while seen["top"] is not None:
        if new:
            more = spark.createDataFrame([(GAP, capacity, opened, new)], "kind int, size int, first bigint, n bigint")
            state, opened, new = state.unionByName(more), opened + new, 0
        now = (F.col("kind") == GAP) | (F.col("size") > floor)
        later = state.where(~now)
        rows = _swept(state.where(now), capacity, max(2, min(most, seen["rows"] // RANGE_RUNS))).unionByName(later, allowMissingColumns=True)
        is_piece, is_gap = F.col("kind") == PIECE, F.col("kind").isin(GAP, UPDATED)
        stored, seen = keep_counted(rows, "packing-round", top=F.max(F.when(is_piece, F.col("size"))), active=F.max(F.when(is_piece & (F.col("size") > floor), F.col("size"))), gap=F.max(F.when(is_gap, F.col("size"))), rows=F.count(F.lit(1)))
        rounds += 1
        if rounds % 4 == 0:  # shuffle files of many small rounds add up
            release(spark)
        own = stored.where(F.col("kind") == MATCH).select("size", "first", "n", "seq", "each", "offset")
        found = own if found is None else found.unionByName(own)
        state = stored.where(F.col("kind") != MATCH).select(F.when(F.col("kind") == UPDATED, GAP).otherwise(F.col("kind")).alias("kind"), "size", "first", "n")
        if seen["active"] is None:
            floor = (seen["top"] or 0) // 2
        else:
            # what no gap holds needs new sequences
            lost = state.where((F.col("kind") == PIECE) & (F.col("size") > max(floor, seen["gap"] or 0)))
            tokens = lost.agg(F.sum(F.col("size").cast("decimal(38,0)") * F.col("n")).alias("t")).first()["t"] if seen["active"] > (seen["gap"] or 0) else None
            new = -(-int(tokens) // capacity) if tokens else 0
    return found if found is not None else spark.createDataFrame([], "size int, first bigint, n bigint, seq bigint, each bigint, offset int")


def place(cut: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Adds sequence_id and offset to pieces (part, length, rank_in_part, …), which must be stored rows."""
    spark = cut.sparkSession
    by_part = cut.groupBy("part", "length").agg(F.count(F.lit(1)).alias("n"))
    before = F.sum("n").over(Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1))
    bases = by_part.select("part", "length", F.coalesce(before, F.lit(0)).alias("base"))
    # a row per match of two runs: a few for each length and round, whatever the number of documents
    rows = matches(by_part.groupBy("length").agg(F.sum("n").alias("n")), capacity).toArrow()
    size, first, seq, each, offset = (rows.column(name).to_numpy().astype(np.int64) for name in ("size", "first", "seq", "each", "offset"))
    order = np.lexsort((first, size))
    table = spark.sparkContext.broadcast(tuple(x[order] for x in (size * (1 << 44) + first, size, first, seq, each, offset)))
    ranked = cut.join(bases, ["part", "length"]).withColumn("rank", F.col("base") + F.col("rank_in_part")).drop("part", "rank_in_part", "base")

    def look_up(batches):
        keys, size, first, seq, each, offset = table.value
        for b in batches:
            length, rank = b.column("length").to_numpy().astype(np.int64), b.column("rank").to_numpy()
            hit = np.searchsorted(keys, length * (1 << 44) + rank, "right") - 1
            nth, within = np.divmod(rank - first[hit], each[hit])
            own = [b.column(n) for n in b.schema.names if n != "rank"]
            yield pa.RecordBatch.from_arrays([*own, pa.array(seq[hit] + nth), pa.array(offset[hit] + within * length)], names)

    kept = [f for f in ranked.schema.fields if f.name != "rank"]
    names = [f.name for f in kept] + ["sequence_id", "offset"]
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in kept) + ", sequence_id bigint, offset bigint"
    return ranked.mapInArrow(look_up, schema)


def pack(docs: DataFrame, path: str | None = None, capacity: int = CAPACITY, end_id: int = END_ID, with_ids: bool = True) -> DataFrame:
    """Documents to placed pieces: doc_id, piece, start, length, ids_crc32, ids, sequence_id, offset."""
    cut = keep(pieces(docs, path or tokenizer_path(), capacity, end_id, with_ids), "pieces")
    return place(cut, capacity).select("doc_id", "piece", "start", "length", "ids_crc32", "ids", "sequence_id", "offset")


def sequences(placed: DataFrame) -> DataFrame:
    """The packed sequences themselves: sequence_id, n_tokens, ids (binary, in order of offset)."""
    parts = F.transform(F.array_sort(F.collect_list(F.struct("offset", "ids"))), lambda x: x["ids"])
    return placed.groupBy("sequence_id").agg(F.sum("length").alias("n_tokens"), F.aggregate(parts, F.lit(b"").cast("binary"), lambda a, x: F.concat(a, x)).alias("ids"))


def digest(docs: DataFrame) -> DataFrame:
    return pack(docs, with_ids=False).drop("ids")
