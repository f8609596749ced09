"""Itemizers: any table to distinct (tid, item) rows without null or empty items."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _clean(df: DataFrame) -> DataFrame:
    return df.select(F.col("tid").cast("bigint").alias("tid"), F.col("item").cast("string").alias("item")).where("tid is not null and item is not null and item <> ''")


def itemize_baskets(df: DataFrame, tid: str, item: str) -> DataFrame:
    return _clean(df.select(F.col(tid).alias("tid"), F.col(item).alias("item"))).distinct()


def itemize_attributes(df: DataFrame, tid: str, cols: dict[str, Column] | list[str], null_policy: str = "skip") -> DataFrame:
    """'name=value' items of one record; null_policy 'skip' leaves nulls out, 'item' makes them 'name=?'."""
    cols = cols if isinstance(cols, dict) else {c: F.col(c) for c in cols}
    items = []
    for name, c in cols.items():
        text = F.concat(F.lit(f"{name}="), c.cast("string"))
        items.append(F.coalesce(text, F.lit(f"{name}=?")) if null_policy == "item" else text)
    return _clean(df.select(F.col(tid).alias("tid"), F.explode(F.array(*items)).alias("item")))


def record_sets(df: DataFrame, cols: dict[str, Column]) -> DataFrame:
    """(items): the 'name=value' items of each record as an array; no row ids and no shuffle. Nulls are left out."""
    return df.select(F.array_compact(F.array(*(F.concat(F.lit(f"{n}="), c.cast("string")) for n, c in cols.items()))).alias("items", metadata={"sets": True}))


def itemize_history(df: DataFrame, owner: str, item: str, when: str | None = None, since=None, until=None) -> DataFrame:
    """What each owner had over a span of time."""
    if when and since is not None:
        df = df.where(F.col(when) >= F.lit(since))
    if when and until is not None:
        df = df.where(F.col(when) < F.lit(until))
    return itemize_baskets(df, owner, item)


def itemize_positions(df: DataFrame, tid: str, text: str, n: int) -> DataFrame:
    """'position=letter' of the first n letters of texts that have as many."""
    rows = df.where(F.length(text) >= n)
    at = F.explode(F.sequence(F.lit(1), F.lit(n)))
    return _clean(rows.select(F.col(tid).alias("tid"), F.col(text).alias("t"), at.alias("p")).select("tid", F.concat(F.col("p").cast("string"), F.lit("="), F.substring("t", F.col("p"), F.lit(1))).alias("item")))


def itemize_tokens(df: DataFrame, tid: str, text: str, sep: str = r"[^\w]+") -> DataFrame:
    tokens = F.explode(F.array_distinct(F.split(F.lower(text), sep)))
    return _clean(df.select(F.col(tid).alias("tid"), tokens.alias("item"))).distinct()


def itemize_tags(df: DataFrame, tid: str, html: str) -> DataFrame:
    tags = F.regexp_extract_all(F.lower(html), F.lit("<([a-z][a-z0-9]*)"), F.lit(1))
    return _clean(df.select(F.col(tid).alias("tid"), F.explode(F.array_distinct(tags)).alias("item"))).distinct()


def itemize_signs(df: DataFrame, tid: str, vector: str) -> DataFrame:
    return _clean(df.select(F.col(tid).alias("tid"), F.posexplode(vector).alias("p", "x")).select("tid", F.concat((F.col("p") + 1).cast("string"), F.when(F.col("x") >= 0, "+").otherwise("-")).alias("item")))


def itemize_json(df: DataFrame, tid: str, text: str) -> DataFrame:
    """'key=value' of flat JSON objects."""
    return itemize_map(df.select(F.col(tid).alias("tid"), F.from_json(text, "map<string,string>").alias("m")), "tid", "m")


def itemize_map(df: DataFrame, tid: str, column: str) -> DataFrame:
    return _clean(df.select(F.col(tid).alias("tid"), F.explode(column).alias("k", "v")).select("tid", F.concat_ws("=", "k", "v").alias("item"))).distinct()


def itemize_array(df: DataFrame, tid: str, column: str) -> DataFrame:
    return _clean(df.select(F.col(tid).alias("tid"), F.explode(column).alias("item"))).distinct()


def attach_last_event(left: DataFrame, right: DataFrame, key: str, ts: str, value: str) -> DataFrame:
    """As-of join: for each left row the last right value of its key at or before its time. One sort, no range join."""
    from pyspark.sql import Window

    cols = left.columns
    a = left.select("*", F.lit(None).cast(right.schema[value].dataType).alias("_value"), F.lit(1).alias("_side"))
    b = right.select(key, ts, F.col(value).alias("_value"), F.lit(0).alias("_side"))
    both = a.unionByName(b, allowMissingColumns=True)
    w = Window.partitionBy(key).orderBy(ts, "_side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("last_value", F.last("_value", ignorenulls=True).over(w)).where("_side = 1").select(*cols, "last_value")


def interval_join(events: DataFrame, spans: DataFrame, key: str, at: str, begin: str, end: str, width: int) -> DataFrame:
    """Events inside [begin, end) of spans with the same key: equi-join on buckets of `width`, then the test."""
    e = events.withColumn("_bucket", F.floor(F.col(at) / width))
    s = spans.withColumn("_bucket", F.explode(F.sequence(F.floor(F.col(begin) / width), F.floor((F.col(end) - 1) / width))))
    return e.join(s, [key, "_bucket"]).where((F.col(at) >= F.col(begin)) & (F.col(at) < F.col(end))).drop("_bucket")
