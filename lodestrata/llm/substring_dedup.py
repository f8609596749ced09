"""Removal of repeated 100-byte strings, exactly, with suffix arrays over shards of repeated content.

A byte of a text (UTF-8; null: empty) goes when it lies in a 100-byte string that also starts earlier:
in a document of smaller doc_id, or earlier in the same one. Matches never cross documents, and strings
are judged on the input. Rows of equal doc_id and text behave as one document; different texts of one doc_id
are documents of their own, in the order of a hash of the text. Rows without doc_id come after all others.
Empty table: empty result.

Equal 100-byte windows have the same least hash of their 32-byte grams. Runs of windows that share it are
the units that are shuffled. Units whose hash occurs once in the corpus can't repeat and go no further.
Of identical units all but the first repeat as a whole. The rest, different units of one hash, meet in
shards: there a suffix array (induced sorting) and clipped permuted common prefixes find which windows
are equal. Hashes with very many different units are settled window by window by an aggregation instead,
so that no task gathers an unbounded group.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Rolling, bit_filter, keep, lean, mix64, release, slices, texts, utf8_parts, where_maybe
from .suffix_array import prefixes_reach, suffix_array

LENGTH, GRAM = 100, 32
SEGMENT, PLACE = 1 << 18, 1 << 20  # a block is shorter than PLACE
SHARD_BYTES = 1 << 19
HOT_UNITS = 5000
FILTER_BITS = 1 << 26


def units(block: np.ndarray, bounds: np.ndarray, length: int = LENGTH) -> tuple[np.ndarray, ...]:
    """(text number, start in block, windows, key, content hash) of the runs of windows in a block."""
    n = len(block) - length + 1
    if n <= 0:
        return tuple(np.zeros(0, np.int64) for _ in range(5))
    rolling = Rolling(block)
    grams = mix64(rolling.grams(GRAM))
    place = np.uint64(PLACE - 1)
    # the leftmost of the least grams: units of one place, so no window repeats within a unit
    least, reach, span = (grams & ~place) | np.arange(len(grams), dtype=np.uint64), 1, length - GRAM + 1
    while 2 * reach <= span:
        least = np.minimum(least[:-reach], least[reach:])
        reach *= 2
    least = np.minimum(least[:n], least[span - reach : span - reach + n])
    valid = np.ones(n, bool)
    for end in bounds[1:].tolist():
        valid[max(0, end - length + 1) : end] = False
    fresh = np.empty(n, bool)
    fresh[0] = True
    fresh[1:] = (least[1:] != least[:-1]) | ~valid[:-1]
    last = np.empty(n, bool)
    last[-1] = True
    last[:-1] = (least[1:] != least[:-1]) | ~valid[1:]
    start, end = np.flatnonzero(valid & fresh), np.flatnonzero(valid & last) + 1
    content = mix64(rolling.of(start, end + length - 1) + (end - start).astype(np.uint64) * np.uint64(0xA0761D6478BD642F))
    return np.searchsorted(bounds, start, "right") - 1, start, end - start, grams[(least[start] & place).astype(np.int64)].view(np.int64), content.view(np.int64)


def unit_blocks(offsets: np.ndarray, data: np.ndarray, length: int = LENGTH):
    """Yields (first row, shift, block, bounds); long texts come in segments that overlap by a window."""
    for lo, hi in slices(offsets, SEGMENT):
        begin, end = int(offsets[lo]), int(offsets[hi])
        if hi == lo + 1 and end - begin > 2 * SEGMENT:
            for at in range(begin, end, SEGMENT):
                stop = min(end, at + SEGMENT + length - 1)
                yield lo, at - begin, data[at:stop], np.array([0, stop - at])
        else:
            yield lo, 0, data[begin:end], offsets[lo : hi + 1] - begin


def key_counts(docs: DataFrame, length: int) -> DataFrame:
    def work(batches):
        for batch in batches:
            offsets, data = utf8_parts(batch.column(1))
            for _, _, block, bounds in unit_blocks(offsets, data, length):
                key, n = np.unique(units(block, bounds, length)[3], return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(n, pa.int64())], ["key", "n"])

    return docs.mapInArrow(lean(work), "key bigint, n bigint").groupBy("key").agg(F.sum("n").alias("n")).where("n > 1").select("key")


def unit_rows(docs: DataFrame, length: int, packed: np.ndarray) -> DataFrame:
    """Units whose key's hash is in the filter."""
    bitmap = docs.sparkSession.sparkContext.broadcast(packed)

    def work(batches):
        bits = bitmap.value
        for batch in batches:
            offsets, data = utf8_parts(batch.column(1))
            ids = batch.column(0).to_numpy()
            for lo, shift, block, bounds in unit_blocks(offsets, data, length):
                row, start, n, key, content = units(block, bounds, length)
                slot = key_slot(key, len(bits) * 8)
                hit = (bits[slot >> 3] >> (slot & 7).astype(np.uint8)) & 1 == 1
                row, start, n, key, content = row[hit], start[hit], n[hit], key[hit], content[hit]
                arrays = [key, content, ids[lo + row], start - bounds[row] + shift, n]
                yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in arrays], ["key", "content", "doc_id", "start", "n"])

    return docs.mapInArrow(lean(work), "key bigint, content bigint, doc_id bigint, start bigint, n bigint")


def key_slot(key: np.ndarray, bits: int) -> np.ndarray:
    """Keys are least hashes and so not spread evenly: mixed once more."""
    return (mix64(key.view(np.uint64).copy()) % np.uint64(bits)).astype(np.int64)


def key_filter(keys: DataFrame, bits: int = FILTER_BITS) -> np.ndarray:
    """As bit_filter, with the slot computed like key_slot."""

    def work(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array(key_slot(b.column(0).to_numpy(), bits) + 1)], ["s"])

    rows = keys.mapInArrow(lean(work), "s bigint").groupBy(F.bitmap_bucket_number("s").alias("b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("s")).alias("m")).collect()
    out = np.zeros(bits // 8, np.uint8)
    for r in rows:
        out[(r["b"] - 1) * 4096 : r["b"] * 4096] = np.frombuffer(r["m"], np.uint8)
    return out


def with_bytes(wanted: DataFrame, docs: DataFrame, length: int) -> DataFrame:
    """(key, doc_id, start, n) -> the same with the unit's bytes; once for each row of the document."""
    lists = wanted.groupBy("doc_id").agg(F.collect_list(F.struct("key", "start", "n")).alias("own"))
    maybe = where_maybe(docs, "doc_id", bit_filter(wanted, "doc_id"))

    def work(batches):
        for batch in batches:
            offsets, data = utf8_parts(batch.column(1))
            ids = batch.column(0).to_numpy()
            for lo, hi in slices(offsets, SEGMENT):
                own = batch.column(2)[lo:hi]
                sizes, flat = pc.list_value_length(own).to_numpy(), own.flatten()
                key, start, n = (flat.field(k).to_numpy() for k in range(3))
                begin = np.repeat(offsets[lo:hi], sizes) + start
                size = n + length - 1
                ends = np.cumsum(size)
                at = np.arange(int(size.sum())) + np.repeat(begin - ends + size, size)
                cut = pa.Array.from_buffers(pa.binary(), len(n), [None, pa.py_buffer(np.append(0, ends).astype(np.int32)), pa.py_buffer(data[at])])
                yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(np.repeat(ids[lo:hi], sizes)), pa.array(start), pa.array(n), cut], ["key", "doc_id", "start", "n", "raw"])

    return maybe.join(lists, "doc_id").select("doc_id", "text", "own").mapInArrow(lean(work), "key bigint, doc_id bigint, start bigint, n bigint, raw binary")


def later_windows(doc: np.ndarray, start: np.ndarray, n: np.ndarray, raw: list[bytes], length: int = LENGTH) -> tuple[np.ndarray, ...]:
    """Runs (doc_id, start, windows) of the windows in a shard that also start earlier in it; a unit may be given twice."""
    order = np.lexsort((start, doc))
    order = order[np.append(True, (np.diff(doc[order]) != 0) | (np.diff(start[order]) != 0))]
    doc, start, n, raw = doc[order], start[order], n[order], [raw[k] for k in order.tolist()]
    sizes = n + length  # a unit and its end mark
    begin = np.cumsum(sizes) - sizes
    data = np.frombuffer(b"\xff".join(raw) + b"\xff", np.uint8)  # no byte of UTF-8 is 0xff
    array = suffix_array(data)
    group = np.cumsum(~prefixes_reach(data, array, length)) - 1
    valid = np.zeros(len(data), bool)
    at = np.repeat(begin, n) + np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)
    valid[at] = True
    pick = valid[array]
    suffix, group = array[pick], group[pick]
    heads = np.flatnonzero(np.diff(group, prepend=-1))
    first = np.minimum.reduceat(suffix, heads) if len(heads) else suffix
    flagged = np.zeros(len(data) + 1, bool)
    flagged[suffix] = suffix != np.repeat(first, np.diff(np.append(heads, len(suffix))))
    edges = np.flatnonzero(np.diff(flagged.astype(np.int8), prepend=0))
    low, high = edges[::2], edges[1::2]
    unit = np.searchsorted(begin, low, "right") - 1
    return doc[unit], start[unit] + low - begin[unit], high - low


def shard_runs(cut: DataFrame, length: int) -> DataFrame:
    n = int(cut.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def work(batches):
        held, size = [], 0

        def settle(parts):
            t = pa.Table.from_batches(parts).combine_chunks()
            out = later_windows(*(t.column(k).to_numpy() for k in (1, 2, 3)), t.column(4).to_pylist(), length)
            return pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in out], ["doc_id", "start", "n"])

        for batch in batches:
            if not len(batch):
                continue
            key = batch.column(0).to_numpy()
            if held and size > SHARD_BYTES and held[-1].column(0)[-1].as_py() != key[0]:
                yield settle(held)
                held, size = [], 0
            ends = np.append(np.flatnonzero(key[1:] != key[:-1]) + 1, len(batch))
            bytes_ = np.cumsum(batch.column(3).to_numpy() + length)
            begin = 0
            for end in ends.tolist():  # shards end where a key ends
                grown = size + int(bytes_[end - 1] - (bytes_[begin - 1] if begin else 0))
                if grown > SHARD_BYTES and end < len(batch):
                    held.append(batch.slice(begin, end - begin))
                    yield settle(held)
                    held, size, begin = [], 0, end
            if begin < len(batch):
                held.append(batch.slice(begin))
                size += int(bytes_[-1] - (bytes_[begin - 1] if begin else 0))
        if held:
            yield settle(held)

    return cut.repartition(n, "key").sortWithinPartitions("key").mapInArrow(lean(work), "doc_id bigint, start bigint, n bigint")


def window_runs(cut: DataFrame, length: int) -> DataFrame:
    """The same for hot keys: every window by the digest of its bytes, first one by aggregation."""

    def work(batches):
        for batch in batches:
            for lo in range(0, len(batch), 256):
                part = batch.slice(lo, 256)
                ids, begin, n = (part.column(k).to_numpy() for k in (1, 2, 3))
                digests = [hashlib.blake2b(raw[k : k + length], digest_size=16).digest() for raw, m in zip(part.column(4).to_pylist(), n.tolist()) for k in range(m)]
                at = np.repeat(begin, n) + np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)
                yield pa.RecordBatch.from_arrays([pa.array(digests, pa.binary()), pa.array(np.repeat(ids, n)), pa.array(at)], ["digest", "doc_id", "start"])

    windows = cut.mapInArrow(lean(work), "digest binary, doc_id bigint, start bigint")
    firsts = keep(windows.groupBy("digest").agg(F.min(F.struct("doc_id", "start")).alias("first"), F.count(F.lit(1)).alias("c")).where("c > 1").select("digest", "first"), "first-windows")
    return windows.join(firsts, "digest").where("struct(doc_id, start) <> first").select("doc_id", "start", F.lit(1).cast("bigint").alias("n"))


def repeated_runs(docs: DataFrame, length: int = LENGTH) -> DataFrame:
    """(doc_id, start, n): runs of n windows of `length` bytes that also start earlier; docs (doc_id, text)."""
    if length <= GRAM:
        raise ValueError(f"length must be more than {GRAM}")
    spark = docs.sparkSession
    repeated = keep(key_counts(docs, length), "repeated-keys")
    release(spark)
    rows = keep(unit_rows(docs, length, key_filter(repeated)).join(repeated, "key"), "units")
    release(spark)
    same = keep(rows.groupBy("key", "content", "n").agg(F.min(F.struct("doc_id", "start")).alias("first"), F.count(F.lit(1)).alias("c")), "unit-groups")
    copies = rows.join(same.where("c > 1"), ["key", "content", "n"]).where("struct(doc_id, start) <> first").select("doc_id", "start", "n")
    kinds = keep(same.groupBy("key").agg(F.count(F.lit(1)).alias("kinds")).where("kinds > 1"), "mixed-keys")
    mixed = same.join(kinds, "key").select("key", "kinds", F.col("first.doc_id").alias("doc_id"), F.col("first.start").alias("start"), "n")
    copies = keep(copies, "copied-units")
    cold = keep(shard_runs(with_bytes(mixed.where(F.col("kinds") <= HOT_UNITS), docs, length), length), "shard-runs")
    release(spark)
    out = copies.unionByName(cold)
    if not kinds.where(F.col("kinds") > HOT_UNITS).isEmpty():
        out = out.unionByName(keep(window_runs(with_bytes(mixed.where(F.col("kinds") > HOT_UNITS), docs, length), length), "window-runs"))
    release(spark)
    return out


def numbered(docs: DataFrame) -> tuple[DataFrame, DataFrame | None]:
    """docs (doc_id, text) with ids that stand for one text each, in order; and what they stand for (None: themselves)."""
    told = docs.select("doc_id", F.xxhash64("text").alias("h"))
    odd = told.groupBy("doc_id").agg(F.min("h").alias("h0"), F.max("h").alias("h1")).where("doc_id is null or h0 <> h1")
    if odd.isEmpty():
        return docs, None
    n = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    keys = [F.col("doc_id").isNull(), "doc_id", "h"]
    # increasing ids over ranges in order keep the order
    names = keep(told.distinct().repartitionByRange(n, *keys).sortWithinPartitions(*keys).select("doc_id", "h", F.monotonically_increasing_id().alias("number")), "numbers")
    same = docs["doc_id"].eqNullSafe(names["doc_id"]) & (F.xxhash64(docs["text"]) == names["h"])
    return keep(docs.join(names, same).select(names["number"].alias("doc_id"), "text"), "numbered"), names.select("number", F.col("doc_id").alias("named"))


def clean(docs: DataFrame, length: int = LENGTH, with_text: bool = True) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256, spans and (unless with_text is off) the kept bytes."""
    docs, names = numbered(texts(docs))
    runs = repeated_runs(docs, length)
    spans = runs.groupBy("doc_id").agg(F.collect_list(F.struct("start", (F.col("start") + F.col("n") + length - 1).alias("end"))).alias("runs"))

    def work(batches):
        for batch in batches:
            offsets, data = utf8_parts(batch.column(1))
            ids, runs_of, view = batch.column(0).to_pylist(), batch.column(2), memoryview(data)
            for lo, hi in slices(offsets, SEGMENT):
                out = []
                for k in range(lo, hi):
                    own, merged = runs_of[k], []
                    text = view[offsets[k] : offsets[k + 1]]
                    if own.is_valid and len(own):
                        start, end = (own.values.field(i).to_numpy() for i in range(2))
                        order = np.argsort(start, kind="stable")
                        start, reach = start[order], np.maximum.accumulate(end[order])
                        fresh = np.append(0, np.flatnonzero(start[1:] > reach[:-1]) + 1)
                        merged = list(zip(start[fresh].tolist(), reach[np.append(fresh[1:] - 1, len(reach) - 1)].tolist()))
                    at, kept = 0, []
                    for a, b in merged:
                        kept.append(text[at:a])
                        at = b
                    kept.append(text[at:])
                    left, seen = sum(map(len, kept)), hashlib.sha256()
                    for part in kept:
                        seen.update(part)
                    out.append((ids[k], len(text), len(text) - left, len(merged), seen.hexdigest(), [{"start": a, "end": b} for a, b in merged], b"".join(kept) if with_text else None))
                kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())])), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), kinds)], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "spans", "kept"])

    joined = docs.join(spans, "doc_id", "left").select("doc_id", "text", "runs")
    out = joined.mapInArrow(lean(work), "doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string, spans array<struct<start: bigint, end: bigint>>, kept binary")
    return out if names is None else out.join(names, out["doc_id"] == names["number"]).drop("doc_id", "number").select(F.col("named").alias("doc_id"), *out.columns[1:])


def digest(docs: DataFrame) -> DataFrame:
    return clean(docs, with_text=False).drop("spans", "kept")
