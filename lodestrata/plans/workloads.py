"""The experiment workloads: for each a frame of transactions and the same relation t(tid, item) in SQL."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import itemize as I
from ..operators.prepare import drop_common_items
from ..sources.tables import load_table


@dataclass(frozen=True)
class Workload:
    name: str
    frame: Callable[[SparkSession, str], DataFrame]
    sql: str


#: census attributes in order: (SQL of both engines where equal, else a pair)
_CENSUS = (
    "l_returnflag", "l_linestatus", "l_linenumber", ("format_string('%.2f', l_discount)", "printf('%.2f', l_discount)"), ("format_string('%.2f', l_tax)", "printf('%.2f', l_tax)"),
    "CAST(floor(l_quantity / 10) AS BIGINT)", "CAST(floor(l_extendedprice / 20000) AS BIGINT)", "year(l_shipdate)", "o_orderstatus", "o_orderpriority", "year(o_orderdate)", "c_mktsegment", "c_nationkey % 5", "p_type", "p_brand",
    "CAST(floor(p_size / 10) AS BIGINT)", "s_nationkey % 5", "s_acctbal < 0", "c_acctbal < 0", "l_discount <= 0.05", "l_quantity > 5",
)


def _wide(spark: SparkSession, d: str) -> DataFrame:
    t = lambda n: load_table(spark, d, n)
    rows = t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(t("customer"), F.col("o_custkey") == F.col("c_custkey"))
    return rows.join(t("part"), F.col("l_partkey") == F.col("p_partkey")).join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey"))


def _census(spark: SparkSession, d: str) -> DataFrame:
    return I.record_sets(_wide(spark, d), {str(k): F.expr(c if isinstance(c, str) else c[0]) for k, c in enumerate(_CENSUS, 1)})


def _census_sql() -> str:
    wide = "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey"
    items = ", ".join(f"'{k}=' || CAST({c if isinstance(c, str) else c[1]} AS VARCHAR)" for k, c in enumerate(_CENSUS, 1))
    return f"SELECT tid, unnest(items) AS item FROM (SELECT row_number() OVER () AS tid, [{items}] AS items FROM {wide})"


def _census_star(spark: SparkSession, d: str) -> DataFrame:
    return drop_common_items(_census(spark, d), 0.8)


_TRAITS = {
    "lang": "lang", "source": "source", "quality": "coalesce(CAST(quality AS {s}), '?')", "toxic": "coalesce(CAST(toxic AS {s}), '?')", "size": "length(bin(n_chars + 1)) - 1", "newline": "position(chr(10) IN text) > 0",
    "at": "position('@' IN text) > 0", "digit": "{digit}", "http": "position('http' IN text) > 0", "license": "position('license' IN lower(text)) > 0",
}


def _traits(spark: SparkSession, d: str) -> DataFrame:
    """Traits of the text come before the join, so no text is shuffled; labels, a row per document, are never broadcast."""
    traits = {k: F.expr(v.format(s="STRING", digit="text rlike '[0-9]'")) for k, v in _TRAITS.items()}
    of_label = ("quality", "toxic")
    docs = load_table(spark, d, "documents").select("doc_id", *(c.alias(k) for k, c in traits.items() if k not in of_label))
    rows = docs.join(load_table(spark, d, "labels").select("doc_id", *of_label).hint("merge"), "doc_id", "left")
    return I.record_sets(rows, {k: c if k in of_label else F.col(k) for k, c in traits.items()})


def _traits_sql() -> str:
    items = ", ".join(f"'{k}=' || CAST({v.format(s='VARCHAR', digit='regexp_matches(text, chr(91) || chr(48) || chr(45) || chr(57) || chr(93))')} AS VARCHAR)" for k, v in _TRAITS.items())
    return f"SELECT doc_id AS tid, unnest([{items}]) AS item FROM documents LEFT JOIN labels USING (doc_id)"


def _baskets(owner: str, item: str) -> Callable[[SparkSession, str], DataFrame]:
    def make(spark: SparkSession, d: str) -> DataFrame:
        rows = load_table(spark, d, "lineitem").select("l_orderkey", "l_partkey")
        if item != "l_partkey":
            rows = rows.join(load_table(spark, d, "part").select("p_partkey", item), F.col("l_partkey") == F.col("p_partkey"))
        if owner == "o_custkey":
            rows = rows.join(load_table(spark, d, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
        return I.itemize_baskets(rows, owner, item)

    return make


def _baskets_sql(owner: str, item: str) -> str:
    joins = ("" if item == "l_partkey" else " JOIN part ON l_partkey = p_partkey") + (" JOIN orders ON l_orderkey = o_orderkey" if owner == "o_custkey" else "")
    return f"SELECT DISTINCT {owner} AS tid, CAST({item} AS VARCHAR) AS item FROM lineitem{joins}"


def planted(length: int = 15, patterns: int = 5) -> Workload:
    """A transaction per part row: one of `patterns` hidden sets, each of its items kept with chance 15/16, and noise."""
    hexed = "CAST(conv(substr(md5({}), 1, 4), 16, 10) AS BIGINT)"
    duck = "CAST(('0x' || substr(md5({}), 1, 4)) AS BIGINT)"

    def frame(spark: SparkSession, d: str) -> DataFrame:
        t = load_table(spark, d, "part").select(F.col("p_partkey").alias("tid"))
        own = t.select("tid", F.expr(hexed.format("concat(tid, ':p')") + f" % {patterns}").alias("p"), F.explode(F.sequence(F.lit(0), F.lit(length - 1))).alias("i"))
        own = own.where(F.expr(hexed.format("concat(tid, ':', i)") + " % 16 <> 0")).selectExpr("tid", f"concat('x', p * {length} + i) as item")
        noise = t.select("tid", F.explode(F.sequence(F.lit(0), F.lit(7))).alias("j")).selectExpr("tid", "concat('n', " + hexed.format("concat(tid, ':n', j)") + " % 100) as item")
        return I.itemize_baskets(own.unionByName(noise), "tid", "item")

    sql = f"""SELECT DISTINCT tid, item FROM (
        SELECT tid, 'x' || (p * {length} + i) AS item FROM (SELECT p_partkey AS tid, {duck.format("p_partkey || ':p'")} % {patterns} AS p, unnest(range({length})) AS i FROM part)
        WHERE {duck.format("tid || ':' || i")} % 16 <> 0
        UNION ALL SELECT tid, 'n' || ({duck.format("tid || ':n' || j")} % 100) FROM (SELECT p_partkey AS tid, unnest(range(8)) AS j FROM part))"""
    return Workload(f"planted_{length}", frame, sql)


WORKLOADS = {
    w.name: w
    for w in (
        Workload("census", _census, _census_sql()),
        Workload("census_star", _census_star, f"SELECT tid, item FROM (SELECT *, count(*) OVER (PARTITION BY item) AS c FROM ({_census_sql()})) WHERE c < ceil(0.8 * (SELECT count(*) FROM lineitem))"),
        Workload("doc_traits", _traits, _traits_sql()),
        Workload("doc_words", lambda s, d: I.itemize_tokens(load_table(s, d, "documents"), "doc_id", "text"), r"SELECT DISTINCT doc_id AS tid, unnest(regexp_split_to_array(lower(text), '[^\w]+')) AS item FROM documents"),
        Workload("conv_words", lambda s, d: I.itemize_tokens(load_table(s, d, "conversations"), "conv_id", "text"), r"SELECT DISTINCT conv_id AS tid, unnest(regexp_split_to_array(lower(text), '[^\w]+')) AS item FROM conversations"),
        Workload("page_tags", lambda s, d: I.itemize_tags(load_table(s, d, "pages"), "page_id", "html"), "SELECT DISTINCT page_id AS tid, unnest(regexp_extract_all(lower(html), '<([a-z][a-z0-9]*)', 1)) AS item FROM pages"),
        Workload("doc_letters", lambda s, d: I.itemize_positions(load_table(s, d, "documents"), "doc_id", "text", 60), "SELECT doc_id AS tid, p || '=' || substr(text, p, 1) AS item FROM (SELECT doc_id, text, unnest(CAST(range(1, 61) AS INTEGER[])) AS p FROM documents WHERE length(text) >= 60)"),
        Workload("cust_brand", _baskets("o_custkey", "p_brand"), _baskets_sql("o_custkey", "p_brand")),
        Workload("cust_pname", _baskets("o_custkey", "p_name"), _baskets_sql("o_custkey", "p_name")),
        Workload("order_brand", _baskets("l_orderkey", "p_brand"), _baskets_sql("l_orderkey", "p_brand")),
        Workload("order_pname", _baskets("l_orderkey", "p_name"), _baskets_sql("l_orderkey", "p_name")),
        Workload("emb_signs", lambda s, d: I.itemize_signs(load_table(s, d, "embeddings"), "vec_id", "embedding"), "SELECT vec_id AS tid, p || CASE WHEN x >= 0 THEN '+' ELSE '-' END AS item FROM (SELECT vec_id, unnest(range(1, 65)) AS p, unnest(embedding) AS x FROM embeddings)"),
        Workload("user_hours", lambda s, d: I.itemize_baskets(load_table(s, d, "events").withColumn("item", F.concat("event_type", F.lit("@"), F.hour("ts").cast("string"))), "user_id", "item"), "SELECT DISTINCT user_id AS tid, event_type || '@' || hour(ts) AS item FROM events"),
        Workload("cust_part", _baskets("o_custkey", "l_partkey"), _baskets_sql("o_custkey", "l_partkey")),
        planted(15),
        planted(8),
    )
}
