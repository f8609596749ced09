"""Helpers that all training-data operators share."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_OWN_DIR: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """Folder that the driver and all executors see: spark.checkpoint.dir, else (one machine) a temporary one."""
    path = spark.conf.get("spark.checkpoint.dir", None)
    if not path:
        app = spark.sparkContext.applicationId
        path = _OWN_DIR.setdefault(app, "")
        if not path:
            path = _OWN_DIR[app] = "file://" + tempfile.mkdtemp(prefix="shared-")
    return path.rstrip("/")


def shared_path(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"


def keep(df: DataFrame, tag: str) -> DataFrame:
    """Cuts lineage: writes the rows as a table in the shared folder and reads them back."""
    spark = df.sparkSession
    path = shared_path(spark, tag)
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def keep_counted(df: DataFrame, tag: str, **measures: Column) -> tuple[DataFrame, dict]:
    """keep() that also returns aggregates of the stored rows."""
    out = keep(df, tag)
    return out, out.agg(*(c.alias(name) for name, c in measures.items())).first().asDict()


def release(spark: SparkSession) -> None:
    """Lets Spark drop the shuffle files of frames that are no longer referenced."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def ascii_lower(text: Column) -> Column:
    """Lower-cases A-Z only; null is empty. ASCII texts take the fast built-in."""
    text = F.coalesce(text.cast("string"), F.lit(""))
    return F.when(F.length(text) == F.octet_length(text), F.lower(text)).otherwise(F.translate(text, UPPER, LOWER))


def texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Just the id and the text (null: empty), whatever other columns there are."""
    return docs.select(docs[id_col].cast("bigint").alias("doc_id"), F.coalesce(docs[text_col].cast("string"), F.lit("")).alias("text"))


def utf8_parts(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Offsets (n+1) and bytes of a string column, without copies; nulls have no bytes."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    offsets = np.frombuffer(column.buffers()[1], np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1] if len(column) else np.zeros(1, np.int64)
    data = np.frombuffer(column.buffers()[2], np.uint8) if column.buffers()[2] is not None else np.zeros(0, np.uint8)
    return offsets.astype(np.int64), data


def lean(work):
    """The Arrow function, after which the worker gives back the memory that it no longer needs: it stays alive for
    other tasks, beside which its unused memory would count."""

    def run(batches):
        yield from work(batches)
        gc.collect()
        pa.default_memory_pool().release_unused()
        with contextlib.suppress(OSError, AttributeError):  # where the C library has it
            ctypes.CDLL(None).malloc_trim(0)

    return run


def slices(offsets: np.ndarray, limit: int = 1 << 18):
    """Runs of rows [lo, hi) that hold about `limit` bytes, or one longer row."""
    lo, n = 0, len(offsets) - 1
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + limit, "right")) - 1)
        yield lo, min(hi, n)
        lo = min(hi, n)


def mix64(x: np.ndarray) -> np.ndarray:
    """Finalizer of a 64-bit multiply-xorshift hash, in place on uint64."""
    x ^= x >> np.uint64(33)
    x *= np.uint64(0xFF51AFD7ED558CCD)
    x ^= x >> np.uint64(33)
    x *= np.uint64(0xC4CEB9FE1A85EC53)
    x ^= x >> np.uint64(33)
    return x


def powers(base: int, n: int) -> np.ndarray:
    """base ** 0..n-1 modulo 2**64."""
    out = np.empty(max(n, 1), np.uint64)
    out[0] = 1
    out[1:] = base
    return np.multiply.accumulate(out)


class Rolling:
    """Polynomial hashes modulo 2**64 of any substring of a byte block, from prefix sums."""

    BASE = 0x9E3779B97F4A7C15
    INVERSE = pow(BASE, -1, 1 << 64)
    _up = powers(BASE, 1)
    _down = powers(INVERSE, 1)

    def __init__(self, block: np.ndarray):
        n = len(block) + 1
        if len(Rolling._up) < n:
            Rolling._up, Rolling._down = powers(self.BASE, n), powers(self.INVERSE, n)
        self.sums = np.zeros(n, np.uint64)
        np.cumsum((block.astype(np.uint64) + np.uint64(1)) * Rolling._up[: n - 1], out=self.sums[1:])

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return (self.sums[end] - self.sums[start]) * Rolling._down[start]

    def grams(self, k: int) -> np.ndarray:
        """Hash of every k bytes in a row."""
        n = max(0, len(self.sums) - k)
        return (self.sums[k : k + n] - self.sums[:n]) * Rolling._down[:n]


def bit_filter(keys: DataFrame, key: str, bits: int = 1 << 23) -> np.ndarray:
    """A one-hash Bloom filter over all keys as packed bits: `bits`/8 bytes, whatever the number of keys.

    Built by distributed bitmap aggregation; only the fixed-size bitmap reaches the driver. It may let
    other keys through, so an exact join must follow; it never loses one.
    """
    slot = F.pmod(F.xxhash64(key), F.lit(bits)) + 1
    rows = keys.select(slot.alias("s")).groupBy(F.bitmap_bucket_number("s").alias("b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("s")).alias("m")).collect()
    out = np.zeros(bits // 8, np.uint8)
    for r in rows:
        out[(r["b"] - 1) * 4096 : r["b"] * 4096] = np.frombuffer(r["m"], np.uint8)
    return out


def frame_of_filter(spark: SparkSession, packed: np.ndarray) -> DataFrame:
    """The filter as rows (filter_no, filter_bits) of 4 KB each, for broadcast: its size is fixed by `bits`."""
    rows = [(i, bytearray(packed[i * 4096 : (i + 1) * 4096].tobytes())) for i in range(len(packed) // 4096)]
    return spark.createDataFrame(rows, "filter_no bigint, filter_bits binary")


def where_maybe(df: DataFrame, key: str, packed: np.ndarray) -> DataFrame:
    """Rows of df whose key may be in the filter (native: broadcast join on the 4 KB page, then a bit test)."""
    spark, bits = df.sparkSession, len(packed) * 8
    columns = df.columns
    slot = F.pmod(F.xxhash64(key), F.lit(bits))
    at = F.pmod(F.col("filter_slot"), F.lit(32768))
    byte = F.conv(F.hex(F.substring(F.col("filter_bits"), (F.floor(at / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
    out = df.withColumn("filter_slot", slot).withColumn("filter_no", F.floor(F.col("filter_slot") / 32768))
    out = out.join(F.broadcast(frame_of_filter(spark, packed)), "filter_no")
    return out.where(F.getbit(byte, F.pmod(at, F.lit(8)).cast("int")) == 1).select(*columns)


def open_fs(uri: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri)


def put_blob(uri: str, data: bytes) -> None:
    """Writes a whole file under a name of its own, then gives it its final name."""
    where, path = open_fs(uri)
    where.create_dir(path.rsplit("/", 1)[0], recursive=True)
    temporary = f"{path}.{uuid.uuid4().hex}.part"
    with where.open_output_stream(temporary) as out:
        out.write(data)
    where.move(temporary, path)


def get_blob(uri: str) -> bytes:
    where, path = open_fs(uri)
    with where.open_input_file(path) as source:
        return source.read()
