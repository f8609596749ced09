"""Token-id files: canonical length-limited Huffman codes from global counts, in independent blocks.

File: magic, then the code lengths of all ids (zlib), then blocks. A block has its documents (id, number of
ids), the number of all ids before it in the corpus, and the bit offset of every 64th id, so that any
stretch of 64 ids can be decoded alone; decoding runs all stretches side by side through one table.
Files are named by the range and position of their first document: their order is that of doc_id.

Null and empty texts are documents with the end id alone. Rows of the same doc_id are kept, next to each
other. Rows without doc_id come last; the files note them as NO_ID, which is no doc_id for others. An empty
table gives no files and an empty result.
"""

from __future__ import annotations

import struct
import uuid
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import get_blob, keep, put_blob, release, shared_path, slices, texts, utf8_parts
from .tokens import encoder

END_ID, EVERY, MAX_BITS, BLOCK_IDS = 0, 64, 18, 1 << 20
MAGIC = b"HUFIDS01"
NO_ID = (1 << 63) - 1


def tokenizer_path(name: str = "byte_bpe_50k.json") -> str:
    from lodestrata import _tokenizer_assets

    return _tokenizer_assets.path(name)


def code_lengths(counts: np.ndarray, limit: int = MAX_BITS) -> np.ndarray:
    """Optimal code lengths of at most `limit` bits (package-merge, vectorised per level); 0 for absent ids."""
    used = np.flatnonzero(counts)
    out = np.zeros(len(counts), np.uint8)
    n = len(used)
    if n <= 1:
        out[used] = 1
        return out
    if n > 1 << limit:
        raise ValueError(f"{n} ids need codes of more than {limit} bits")
    order = used[np.argsort(counts[used], kind="stable")]
    leaf = counts[order].astype(np.float64 if counts.max() > 2**52 else np.int64)
    levels, weights = [], leaf
    for _ in range(limit - 1):
        pairs = weights[: len(weights) // 2 * 2].reshape(-1, 2).sum(1)
        merged = np.concatenate([leaf, pairs])
        rank = np.argsort(merged, kind="stable")
        levels.append(rank < n)  # whether an entry is a leaf
        weights = merged[rank]
    take, depth = 2 * (n - 1), np.zeros(n, np.int64)
    for is_leaf in reversed(levels):
        leaves = int(is_leaf[:take].sum())
        depth[:leaves] += 1
        take = 2 * (take - leaves)
    depth[:take] += 1
    out[order] = depth
    return out


def canonical(lengths: np.ndarray) -> np.ndarray:
    """Codes in order of (length, id)."""
    codes, order = np.zeros(len(lengths), np.uint64), np.lexsort((np.arange(len(lengths)), lengths))
    order = order[lengths[order] > 0]
    if len(order):
        length = lengths[order].astype(np.int64)
        top = int(length.max())
        starts = np.concatenate([[0], np.cumsum(1 << (top - length[:-1]))])
        codes[order] = (starts >> (top - length)).astype(np.uint64)
    return codes


def table_of(lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray, int]:
    """For each value of the next `top` bits: the id and the bits that it takes."""
    top = int(lengths.max()) if len(lengths) else 1
    order = np.lexsort((np.arange(len(lengths)), lengths))
    order = order[lengths[order] > 0]
    spans = 1 << (top - lengths[order].astype(np.int64))
    ids = np.repeat(order.astype(np.uint32), spans)
    bits = np.repeat(lengths[order], spans)
    pad = (1 << top) - len(ids)
    return np.pad(ids, (0, pad)), np.pad(bits, (0, pad), constant_values=1), top


def pack_bits(ids: np.ndarray, lengths: np.ndarray, codes: np.ndarray) -> tuple[bytes, np.ndarray, int]:
    """The bit stream, most significant bit first, and the bit offset of every EVERY-th id."""
    size = lengths[ids]
    ends = np.cumsum(size, dtype=np.int64)
    begins = ends - size
    total = int(ends[-1]) if len(ends) else 0
    words = np.zeros(total // 32 + 3, np.uint64)
    at = begins >> 5
    wide = codes[ids]
    wide <<= (64 - size.astype(np.int64) - (begins & 31)).view(np.uint64)  # a code begins in a word of 32 bits and may reach into the next
    first = np.flatnonzero(np.diff(at, prepend=-1))
    both, at = np.bitwise_or.reduceat(wide, first), at[first]
    words[at] |= both >> np.uint64(32)
    words[at + 1] |= both & np.uint64(0xFFFFFFFF)
    return words.astype(">u4").tobytes()[: (total + 7) // 8], begins[::EVERY], total


def unpack_bits(stream: bytes, marks: np.ndarray, n: int, table: tuple[np.ndarray, np.ndarray, int]) -> np.ndarray:
    """All stretches are decoded side by side, one id of each in a step."""
    ids, bits, top = table
    padded = np.frombuffer(stream + bytes(12), np.uint8).astype(np.uint64)
    word = np.zeros(len(padded) - 4, np.uint64)
    for k in range(5):
        word = (word << np.uint64(8)) | padded[k : k + len(word)]
    out = np.zeros((len(marks), EVERY), np.uint32)
    at = marks.astype(np.int64)
    sizes = np.minimum(EVERY, n - EVERY * np.arange(len(marks)))
    for k in range(min(EVERY, n)):
        live = slice(0, int((sizes > k).sum()))  # only the last stretch is shorter
        own = at[live]
        value = (word[own >> 3] >> (40 - top - (own & 7)).astype(np.uint64)) & np.uint64((1 << top) - 1)
        out[live, k] = ids[value]
        at[live] = own + bits[value]
    return out.reshape(-1)[: n] if n else out.reshape(-1)


def pack_block(docs: list[int], sizes: list[int], ids: np.ndarray, before: int, lengths: np.ndarray, codes: np.ndarray) -> bytes:
    stream, marks, total = pack_bits(ids, lengths, codes)
    head = np.array(docs, "<i8").tobytes() + np.array(sizes, "<i8").tobytes() + np.diff(marks, prepend=0).astype("<u4").tobytes()
    head = zlib.compress(head, 1)
    return struct.pack("<IIqqqq", len(docs), len(head), before, len(ids), total, len(stream)) + head + stream


def read_file(data: bytes):
    """Yields (doc_ids, sizes, ids before the block, all its ids) of each block."""
    if data[:8] != MAGIC:
        raise ValueError("not a token file")
    (n,) = struct.unpack_from("<I", data, 8)
    table = table_of(np.frombuffer(zlib.decompress(data[12 : 12 + n]), np.uint8))
    at = 12 + n
    while at < len(data):
        docs, head, before, count, _, size = struct.unpack_from("<IIqqqq", data, at)
        at += 40
        raw = zlib.decompress(data[at : at + head])
        at += head
        marks = np.cumsum(np.frombuffer(raw, "<u4", offset=16 * docs).astype(np.int64))
        yield np.frombuffer(raw, "<i8", docs), np.frombuffer(raw, "<i8", docs, 8 * docs), before, unpack_bits(data[at : at + size], marks, count, table)
        at += size


def tokenize(docs: DataFrame, path: str, end_id: int = END_ID) -> DataFrame:
    """Stored rows (part, pos, doc_id, n_tokens, ids) in ranges of doc_id; pos: ids before it in its range."""
    spark = docs.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    own = texts(docs).select(F.coalesce("doc_id", F.lit(NO_ID)).alias("doc_id"), "text")
    ranged = own.repartitionByRange(n, "doc_id").sortWithinPartitions("doc_id")

    def work(batches):
        part, pos = TaskContext.get().partitionId(), 0
        encode = encoder(path, "byte").encode_bytes
        for batch in batches:
            offsets, _ = utf8_parts(batch.column(1))
            for lo, hi in slices(offsets, 1 << 23):
                ids, ends = encode(batch.column(1)[lo:hi])
                ids, ends = np.insert(ids, ends, end_id), ends + np.arange(1, hi - lo + 1)
                n, size = np.diff(ends, prepend=0), 2 if ids.max() < 1 << 16 else 4
                buffers = [None, pa.py_buffer(np.append(0, ends * size).astype(np.int32)), pa.py_buffer(ids.astype(f"<u{size}"))]
                columns = [pa.array(np.full(hi - lo, part)), pa.array(pos + ends - n), batch.column(0)[lo:hi], pa.array(n), pa.Array.from_buffers(pa.binary(), hi - lo, buffers)]
                yield pa.RecordBatch.from_arrays(columns, ["part", "pos", "doc_id", "n_tokens", "ids"])
                pos += int(ends[-1])

    return keep(ranged.mapInArrow(work, "part bigint, pos bigint, doc_id bigint, n_tokens bigint, ids binary"), "token-ids")


def ids_of(raw: bytes, n: int) -> np.ndarray:
    return np.frombuffer(raw, "<u2" if len(raw) == 2 * n else "<u4").astype(np.uint32)


def count_ids(stored: DataFrame) -> np.ndarray:
    """Global counts; each task sends one row per id that it has, the driver gets one per id there is."""

    def work(batches):
        total = np.zeros(0, np.int64)
        for b in batches:
            offsets, data = utf8_parts(b.column(0))
            size = np.diff(offsets) // np.maximum(b.column(1).to_numpy(), 1)
            edges = np.flatnonzero(np.diff(size, prepend=0, append=0))  # rows of 2 or of 4 bytes an id in a row
            for lo, hi in zip(edges[:-1], edges[1:]):
                own = np.bincount(data[offsets[lo] : offsets[hi]].view(f"<u{size[lo]}"))
                if len(own) > len(total):
                    own[: len(total)] += total
                    total = own
                else:
                    total[: len(own)] += own
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array(total[at], pa.int64())], ["id", "n"])

    rows = stored.select("ids", "n_tokens").mapInArrow(work, "id bigint, n bigint").groupBy("id").agg(F.sum("n").alias("n")).toPandas()
    out = np.zeros(int(rows["id"].max()) + 1 if len(rows) else 1, np.int64)
    out[rows["id"].to_numpy(np.int64)] = rows["n"].to_numpy(np.int64)
    return out


def write(docs: DataFrame, folder: str | None = None, path: str | None = None, end_id: int = END_ID) -> DataFrame:
    """Writes token files and returns their list: path, part, pos, n_docs, n_tokens, n_bytes."""
    spark = docs.sparkSession
    stored = tokenize(docs, path or tokenizer_path(), end_id)
    release(spark)
    lengths = code_lengths(count_ids(stored))
    of_part = {r["part"]: r["n"] for r in stored.groupBy("part").agg(F.sum("n_tokens").alias("n")).collect()}  # a row per range
    base, total = {}, 0
    for part in sorted(of_part):
        base[part], total = total, total + of_part[part]
    folder = folder or shared_path(spark, "token-files")
    shared = spark.sparkContext.broadcast((lengths, canonical(lengths), base))

    def work(batches):
        lengths, codes, base = shared.value
        packed = zlib.compress(lengths.tobytes(), 6)
        head = MAGIC + struct.pack("<I", len(packed)) + packed
        file, files = None, []

        def flush():
            if file["docs"]:
                file["data"].append(pack_block(file["docs"], file["sizes"], np.concatenate(file["ids"]), base[file["part"]] + file["pos"], lengths, codes))
                file["pos"] += sum(file["sizes"])
                file["n_docs"] += len(file["docs"])
                file["docs"], file["sizes"], file["ids"], file["held"] = [], [], [], 0

        def close():
            flush()
            data = b"".join(file["data"])
            name = f"{folder}/ids-{file['part']:08d}-{file['first']:016d}-{uuid.uuid4().hex[:12]}.hid"
            put_blob(name, data)
            files.append((name, file["part"], file["first"], file["n_docs"], file["pos"] - file["first"], len(data)))

        for b in batches:
            for part, pos, doc, n, raw in zip(*(b.column(k).to_pylist() for k in range(5))):
                if file and (file["part"] != part or file["pos"] + file["held"] != pos or sum(map(len, file["data"])) > 64 << 20):
                    close()
                    file = None
                if not file:
                    file = {"part": part, "first": pos, "pos": pos, "n_docs": 0, "docs": [], "sizes": [], "ids": [], "held": 0, "data": [head]}
                file["docs"].append(doc)
                file["sizes"].append(n)
                file["ids"].append(ids_of(raw, n))
                file["held"] += n
                if file["held"] >= BLOCK_IDS:
                    flush()
        if file:
            close()
        for row in files:
            yield pa.RecordBatch.from_arrays([pa.array([v]) for v in row], ["path", "part", "pos", "n_docs", "n_tokens", "n_bytes"])

    listing = stored.mapInArrow(work, "path string, part bigint, pos bigint, n_docs bigint, n_tokens bigint, n_bytes bigint")
    return keep(listing, "token-list")


def read(listing: DataFrame, with_ids: bool = False) -> DataFrame:
    """Rows (doc_id, start, n_tokens, ids_crc32[, ids]) decoded from the files in a list."""
    n = int(listing.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def work(batches):
        for b in batches:
            for path in b.column(0).to_pylist():
                for docs, sizes, before, ids in read_file(get_blob(path)):
                    ends = np.cumsum(sizes)
                    raw = ids.astype("<u4").tobytes()
                    parts = [raw[4 * (e - s) : 4 * e] for s, e in zip(sizes.tolist(), ends.tolist())]
                    columns = [pa.array(docs, pa.int64(), mask=docs == NO_ID), pa.array(before + ends - sizes, pa.int64()), pa.array(sizes, pa.int64()), pa.array([zlib.crc32(x) for x in parts], pa.int64())]
                    yield pa.RecordBatch.from_arrays(columns + ([pa.array(parts, pa.binary())] if with_ids else []), ["doc_id", "start", "n_tokens", "ids_crc32"] + ["ids"] * with_ids)

    return listing.select("path").repartition(n, "path").mapInArrow(work, "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint" + ", ids binary" * with_ids)


def digest(docs: DataFrame) -> DataFrame:
    return read(write(docs))
