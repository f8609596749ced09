"""Exact dedup by progressive refinement: length, then prefix hash, then full hash.

Native DataFrame code only. Texts are equal when they are identical after lower-casing A-Z; null counts
as empty, so null and empty texts form one group. Of equal texts the row with the largest doc_id stays;
if one doc_id is given several times, its rows share one decision. A row without doc_id gives way to equal rows
that have one; where no equal has one, all stay (keep_id is null). An empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, bit_filter, keep, where_maybe

PREFIX_CHARS = 96
FILTER_BITS = 1 << 23


def refine(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, text_sha256) of the documents that may have an equal: same length, then same prefix.

    Length and prefix hash come from a light scan. Counts are aggregated before the shuffle, so a length
    or prefix that a third of all rows share costs one row per task. The keys that survive both steps are
    put in a bitmap of fixed size; the full content is hashed only for documents whose key is in it.
    """
    raw = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    light = docs.select(F.octet_length(raw).alias("size"), F.xxhash64(ascii_lower(F.substring(raw, 1, PREFIX_CHARS))).alias("prefix"))
    by_prefix = light.groupBy("size", "prefix").agg(F.count(F.lit(1)).alias("n"))
    by_size = by_prefix.groupBy("size").agg(F.sum("n").alias("of_size")).where("of_size > 1")
    alive = by_prefix.where("n > 1").join(by_size, "size", "left_semi").select(F.xxhash64("size", "prefix").alias("key"))
    packed = bit_filter(alive, "key", FILTER_BITS)
    whole = docs.select(
        F.col(id_col).cast("bigint").alias("doc_id"),
        raw.alias("text"),
        F.xxhash64(F.octet_length(raw), F.xxhash64(ascii_lower(F.substring(raw, 1, PREFIX_CHARS)))).alias("key"),
    )
    return where_maybe(whole, "key", packed).select("doc_id", F.sha2(ascii_lower(F.col("text")), 256).alias("text_sha256"))


def groups(hashed: DataFrame) -> DataFrame:
    """(text_sha256, keep_id, group_size) of the hashes that more than one row has."""
    return hashed.groupBy("text_sha256").agg(F.max("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size")).where("group_size > 1")


def exact_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, keep_id, group_size) of every document in a group of equals; other documents are alone."""
    hashed = refine(docs, id_col, text_col)
    return hashed.join(keep(groups(hashed), "equal-groups"), "text_sha256").select("doc_id", "keep_id", "group_size", "text_sha256")


def drop_exact_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents without those that have a later equal, with the columns they came with."""
    found = exact_duplicates(docs, id_col, text_col)
    losers = found.where("doc_id <> keep_id").select(F.col("doc_id").alias("loser_id")).distinct()
    out = docs.join(losers, docs[id_col].cast("bigint") == losers["loser_id"], "left_anti")
    nameless = found.where("doc_id is null and keep_id is not null").select(F.col("text_sha256").alias("loser_sha")).distinct()
    if nameless.isEmpty():
        return out
    sha = F.sha2(ascii_lower(out[text_col]), 256)
    return out.join(nameless, out[id_col].isNull() & (sha == nameless["loser_sha"]), "left_anti")


def digest(docs: DataFrame) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256."""
    every = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.sha2(ascii_lower(F.col("text")), 256).alias("text_sha256"))
    found = keep(groups(refine(docs)), "equal-groups")  # stored, so that a hot group is split in the join
    size = F.coalesce("group_size", F.lit(1).cast("bigint"))
    keep_id = F.coalesce("keep_id", "doc_id")
    return every.join(found, "text_sha256", "left").select("doc_id", keep_id.alias("keep_id"), size.alias("group_size"), F.col("doc_id").eqNullSafe(keep_id).alias("kept"), "text_sha256")
