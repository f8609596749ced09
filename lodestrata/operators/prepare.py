"""Preparation of transactions: filters, bins, shapes, samples for planning."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import absolute_minsup
from ..sources.tables import stored
from .encode import item_counts, item_sets


def n_transactions(tx: DataFrame) -> int:
    return tx.select("tid").distinct().count()


def item_supports(tx: DataFrame) -> DataFrame:
    """(item, support); tx rows are distinct."""
    return tx.groupBy("item").agg(F.count(F.lit(1)).alias("support"))


def pair_supports(tx: DataFrame, minsup: float | int = 1) -> DataFrame:
    """(a, b, support) of item pairs a < b, among frequent items, by joining transactions with themselves on tid."""
    least = absolute_minsup(minsup, n_transactions(tx) if isinstance(minsup, float) else 0)
    often = item_supports(tx).where(F.col("support") >= least).select("item")
    rows = tx.join(often, "item", "left_semi")
    sets = rows.groupBy("tid").agg(F.array_sort(F.collect_list("item")).alias("items"))
    a = sets.select(F.posexplode("items").alias("p", "a"), "items").select("a", F.explode(F.expr("slice(items, p + 2, size(items))")).alias("b"))
    return a.groupBy("a", "b").agg(F.count(F.lit(1)).alias("support")).where(F.col("support") >= least)


def drop_common_items(tx: DataFrame, max_support: float = 0.8) -> DataFrame:
    """Removes items in at least this share of all transactions; tx is (tid, item) rows or sets in `items`.

    Sets are filtered in place: there are at most average width / share such items, so the list is short.
    """
    if "items" in tx.columns:
        counts = stored(item_counts(item_sets(tx)), "items")
        limit = absolute_minsup(max_support, int(counts.where("item is null").agg(F.sum("support")).first()[0] or 0))
        often = F.array(*(F.lit(r["item"]) for r in counts.where("item is not null").where(F.col("support") >= limit).collect())).cast("array<string>")
        return tx.select(*(c for c in tx.columns if c != "items"), F.array_except("items", often).alias("items", metadata={"sets": True}))
    limit = absolute_minsup(max_support, n_transactions(tx))
    common = item_supports(tx).where(F.col("support") >= limit).select("item")  # at most avg width / share items
    return tx.join(F.broadcast(common), "item", "left_anti")


def keep_items(tx: DataFrame, items: list[str]) -> DataFrame:
    return tx.where(F.col("item").isin(items))


def drop_items(tx: DataFrame, items: list[str]) -> DataFrame:
    return tx.where(~F.col("item").isin(items))


def filter_transactions(tx: DataFrame, having: list[str]) -> DataFrame:
    """Transactions that contain all given items."""
    good = tx.where(F.col("item").isin(having)).groupBy("tid").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") == len(set(having))).select("tid")
    return tx.join(good, "tid", "left_semi")


def drop_uninformative(df: DataFrame, cols: list[str], min_distinct: int = 2, max_distinct_ratio: float = 0.5) -> list[str]:
    """Columns that are neither constant nor nearly unique; one approximate pass, for planning."""
    row = df.agg(F.count(F.lit(1)).alias("n"), *(F.approx_count_distinct(c).alias(c) for c in cols)).first()
    return [c for c in cols if row[c] >= min_distinct and row[c] <= max(min_distinct, max_distinct_ratio * row["n"])]


def bin_width(c: Column, width: float) -> Column:
    return F.floor(c / width).cast("bigint")


def bin_edges(c: Column, edges: list[float]) -> Column:
    """Number of edges at or below the value."""
    out = F.lit(0)
    for e in edges:
        out = out + F.when(c >= e, 1).otherwise(0)
    return F.when(c.isNotNull(), out)


def bin_quantile(df: DataFrame, column: str, parts: int, accuracy: int = 10_000) -> Column:
    edges = df.agg(F.percentile_approx(column, [k / parts for k in range(1, parts)], accuracy)).first()[0] or []
    return bin_edges(F.col(column), sorted(set(edges)))


def describe_transactions(tx: DataFrame) -> DataFrame:
    """One row: records, avg_width (2 decimals), max_width, domain."""
    if "items" in tx.columns:
        sets = tx.select("items") if tx.schema["items"].metadata.get("sets") else item_sets(tx).select("items")
        sets = sets.where(F.size("items") > 0)
        shape = sets.agg(F.count(F.lit(1)).alias("records"), F.round(F.avg(F.size("items")), 2).alias("avg_width"), F.max(F.size("items")).cast("bigint").alias("max_width"))
        return shape.crossJoin(sets.select(F.explode("items").alias("item")).distinct().agg(F.count(F.lit(1)).alias("domain")))
    widths = tx.groupBy("tid").agg(F.count(F.lit(1)).alias("w")).agg(F.count(F.lit(1)).alias("records"), F.round(F.avg("w"), 2).alias("avg_width"), F.max("w").alias("max_width"))
    return widths.crossJoin(tx.select("item").distinct().agg(F.count(F.lit(1)).alias("domain")))  # one row each


def sample_transactions(tx: DataFrame, share: float, seed: int = 0) -> DataFrame:
    """A fixed share of transactions, for planning only."""
    return tx.where(F.pmod(F.xxhash64("tid", F.lit(seed)), F.lit(10_000)) < int(share * 10_000))


def weighted_distinct_rows(sets: DataFrame) -> DataFrame:
    return sets.groupBy("items").agg(F.count(F.lit(1)).alias("weight"))
