"""Registered queries of the mining engine and their DuckDB SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import prepare, rules
from .operators.cliques import maximal_cliques
from .operators.itemize import attach_last_event, interval_join
from .plans import metrics, oracle
from .plans.certify import certify
from .plans.constraints import Exclude, MinLength, MustContain
from .plans.groups import mine_per_group
from .plans.levelwise import mine_levelwise
from .plans.lookahead import mine_longest, mine_maximal
from .plans.twoway import mine_two_way
from .plans.workloads import WORKLOADS
from .sources.tables import load_table, shared_folder
from .streaming import baskets as streams

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}


def _add(name: str, f, sql: str | None = None) -> None:
    QUERIES[name] = f
    if sql:
        ORACLE_SQL[name] = sql


def _mined(workload: str, share: str, miner=mine_maximal, **options):
    return lambda spark, d: miner(WORKLOADS[workload].frame(spark, d), share, **options).to_frame()


def _sql(workload: str) -> str:
    return WORKLOADS[workload].sql


#: (query suffix, workload, minsup)
_SETS = (
    ("census_50", "census", "0.5"), ("census_30", "census", "0.3"), ("census_20", "census", "0.2"), ("census_star_10", "census_star", "0.1"), ("doc_traits_30", "doc_traits", "0.3"), ("doc_traits_10", "doc_traits", "0.1"),
    ("doc_words_40", "doc_words", "0.4"), ("conv_words_60", "conv_words", "0.6"), ("cust_brand_60", "cust_brand", "0.6"), ("cust_pname_30", "cust_pname", "0.3"), ("order_brand_1", "order_brand", "0.01"), ("order_pname_05", "order_pname", "0.005"),
    ("emb_signs_30", "emb_signs", "0.3"), ("user_hours_28", "user_hours", "0.28"), ("doc_letters_10", "doc_letters", "0.1"), ("cust_part_2", "cust_part", "0.02"),
)
for _name, _w, _s in _SETS:
    _add(f"mfi_{_name}", _mined(_w, _s), oracle.patterns(_sql(_w), _s))

# all pages share one tag set: the one maximal set is what all pages have in common
_add("mfi_page_tags", _mined("page_tags", "0.5"), f"""
    WITH t AS ({_sql('page_tags')}), c AS (SELECT item, count(*) AS n FROM t GROUP BY item HAVING count(*) = (SELECT count(DISTINCT tid) FROM t))
    SELECT string_agg(item, ',' ORDER BY item) AS itemset, count(*) AS n_items, max(n) AS support FROM c""")  # fmt: skip

_SWITCHES = {
    "nobounds": {"bounds": False}, "static": {"order": "static"}, "initial": {"order": "initial"}, "fullpass2": {"pass2": "full"}, "ownonly": {"superset": "own"}, "knownonly": {"superset": "known"}, "nosuperset": {"superset": "none"},
    "rootbounds": {"root_bounds": True}, "joinplan": {"state": "frames"}, "collapsed": {"collapse": True},
}
for _switch, _options in _SWITCHES.items():
    for _name, _w, _s in (("doc_traits_10", "doc_traits", "0.1"), ("order_pname_05", "order_pname", "0.005")):
        _add(f"mfi_{_switch}_{_name}", _mined(_w, _s, **_options), ORACLE_SQL[f"mfi_{_name}"])

for _name, _w, _s in (("doc_traits_10", "doc_traits", "0.1"), ("cust_brand_60", "cust_brand", "0.6"), ("census_20", "census", "0.2")):
    _add(f"levelwise_all_{_name}", _mined(_w, _s, mine_levelwise), oracle.patterns(_sql(_w), _s, "sup"))
    _add(f"levelwise_mfi_{_name}", _mined(_w, _s, mine_levelwise, output="maximal"), ORACLE_SQL[f"mfi_{_name}"])
    _add(f"levelwise_grouped_{_name}", _mined(_w, _s, mine_levelwise, output="maximal", grouped_index=True), ORACLE_SQL[f"mfi_{_name}"])
    _add(f"levelwise_lb_mfi_{_name}", _mined(_w, _s, mine_levelwise, output="maximal", bounds=True), ORACLE_SQL[f"mfi_{_name}"])
    _add(f"two_way_mfi_{_name}", _mined(_w, _s, mine_two_way), ORACLE_SQL[f"mfi_{_name}"])
    _add(f"longest_{_name}", _mined(_w, _s, mine_longest), oracle.longest(_sql(_w), _s))
_add("levelwise_frames_all_doc_traits_30", _mined("doc_traits", "0.3", mine_levelwise, state="frames"), oracle.patterns(_sql("doc_traits"), "0.3", "sup"))
_add("levelwise_lb_frames_mfi_doc_traits_30", _mined("doc_traits", "0.3", mine_levelwise, output="maximal", bounds=True, state="frames"), ORACLE_SQL["mfi_doc_traits_30"])
_add("longest_frames_doc_traits_10", _mined("doc_traits", "0.1", mine_longest, state="frames"), oracle.longest(_sql("doc_traits"), "0.1"))
_add("longest_doc_words_40", _mined("doc_words", "0.4", mine_longest), oracle.longest(_sql("doc_words"), "0.4"))

_ALL = oracle.frequent_cte(_sql("doc_traits"), "0.1")
_add(
    "frequent_items_census_10",
    lambda s, d: prepare.item_supports(WORKLOADS["census"].frame(s, d).select(F.explode("items").alias("item"))).where(F.col("support") >= -(-load_table(s, d, "lineitem").count() // 10)),
    f"SELECT item, count(*) AS support FROM ({_sql('census')}) GROUP BY item HAVING count(*) >= ceil((SELECT count(*) FROM lineitem) / 10.0)",
)
_add(
    "frequent_pairs_order_brand_1",
    lambda s, d: prepare.pair_supports(WORKLOADS["order_brand"].frame(s, d), 0.01),
    f"WITH t AS MATERIALIZED ({_sql('order_brand')}) SELECT a.item AS a, b.item AS b, count(*) AS support FROM t a JOIN t b ON a.tid = b.tid AND a.item < b.item GROUP BY 1, 2 HAVING count(*) >= ceil(0.01 * (SELECT count(DISTINCT tid) FROM t))",
)
_add("all_frequent_doc_traits_10", lambda s, d: rules.all_frequent(tx := WORKLOADS["doc_traits"].frame(s, d), mine_maximal(tx, "0.1")), oracle.patterns(_sql("doc_traits"), "0.1", "sup"))


def _rules(s, d):
    tx = WORKLOADS["doc_traits"].frame(s, d)
    return rules.rules_complete(tx, mine_maximal(tx, "0.3"), 0.8).select("antecedent", "consequent", "support", F.round("confidence", 6).alias("confidence"))


_add("rules_complete_doc_traits_30", _rules, oracle.rules(_sql("doc_traits"), "0.3", 0.8))
# the rules of the second pass: from each frequent item to those after it in rank
_add(
    "rules_nodes_frames_doc_traits_30",
    lambda s, d: rules.rules_from_nodes(mine_maximal(WORKLOADS["doc_traits"].frame(s, d), "0.3", keep_counts=True, state="frames"), 0.8).where("not contains(antecedent, ',')").select("antecedent", "consequent", "support"),
    f"""{oracle.frequent_cte(_sql('doc_traits'), '0.3')}, i AS (SELECT itemset AS item, support FROM sup WHERE k = 1)
    SELECT a.item AS antecedent, b.item AS consequent, p.support FROM i a JOIN i b ON a.support < b.support OR a.support = b.support AND a.item < b.item
    JOIN sup p ON p.k = 2 AND p.itemset = least(a.item, b.item) || chr(31) || greatest(a.item, b.item) WHERE p.support >= 0.8 * a.support""",
)
_add("rules_nodes_cust_brand_60", lambda s, d: rules.rules_from_nodes(mine_maximal(WORKLOADS["cust_brand"].frame(s, d), "0.6", keep_counts=True), 0.7).select("antecedent", "consequent", "support", "confidence"))
_add("rules_sampled_doc_traits_30", lambda s, d: rules.rules_sampled(tx := WORKLOADS["doc_traits"].frame(s, d), mine_maximal(tx, "0.3"), 50))


def _membership(s, d):
    """All sets of a language and a source: are they frequent?"""
    docs = load_table(s, d, "documents")
    pairs = docs.select(F.array(F.concat(F.lit("lang="), "lang"), F.concat(F.lit("source="), "source")).alias("itemset")).distinct()
    got = rules.is_frequent(mine_maximal(WORKLOADS["doc_traits"].frame(s, d), "0.02"), pairs)
    return got.select(F.array_join("itemset", ",").alias("itemset"), "frequent")


_add("membership_doc_traits_2", _membership, "SELECT 'lang=' || lang || ',source=' || source AS itemset, count(*) >= ceil(0.02 * (SELECT count(*) FROM documents)) AS frequent FROM documents GROUP BY lang, source")


def _bounds_valid(s, d):
    """Every lower bound that proved a set is at most the set's support and at least minsup."""
    r = mine_maximal(WORKLOADS["doc_words"].frame(s, d), "0.4")
    bad = sum(not r.minsup <= k.lower <= k.support for k in r.sets.values())
    return s.createDataFrame([("lower bound within [minsup, support]", bad == 0, r.passes <= r.longest + 1)], "invariant string, holds boolean, passes_bounded boolean")


_add("bounds_valid_doc_words_40", _bounds_valid, "SELECT 'lower bound within [minsup, support]' AS invariant, true AS holds, true AS passes_bounded")
_add("passlog_doc_words_40", lambda s, d: metrics.pass_log_frame(s, mine_maximal(WORKLOADS["doc_words"].frame(s, d), "0.4")).drop("seconds"))
# what the first two passes count follows from the frequent items alone
_add(
    "passlog_start_doc_words_40",
    lambda s, d: metrics.pass_log_frame(s, mine_maximal(WORKLOADS["doc_words"].frame(s, d), "0.4")).where('method = "lookahead" and pass <= 2').select("pass", "nodes_counted", "itemsets_counted", "physical_scans"),
    f"{oracle.frequent_cte(_sql('doc_words'), '0.4')}, f AS (SELECT count(*) AS n FROM sup WHERE k = 1) SELECT 1 AS pass, 0 AS nodes_counted, n AS itemsets_counted, 1 AS physical_scans FROM f UNION ALL SELECT 2, n - 1, n * (n - 1) // 2, 1 FROM f WHERE n > 1",
)


def _certificates(s, d):
    """Long patterns, where listing all frequent sets is out of reach."""
    rows = []
    for name, share in (("page_tags", "0.5"), ("doc_traits", "0.1"), ("planted_8", "0.08")):
        tx = WORKLOADS[name].frame(s, d)
        c = certify(tx, mine_maximal(tx, share))
        rows.append((name, c["antichain"], c["sound"], c["complete"]))
    return s.createDataFrame(rows, "workload string, antichain boolean, sound boolean, complete boolean")


_add("certificates", _certificates, "SELECT unnest(['page_tags', 'doc_traits', 'planted_8']) AS workload, true AS antichain, true AS sound, true AS complete")
_add("mfi_planted_8", _mined("planted_8", "0.08"), oracle.patterns(_sql("planted_8"), "0.08"))

_SHAPES = ("census", "census_star", "doc_traits", "doc_words", "conv_words", "page_tags", "doc_letters", "cust_brand", "cust_pname", "order_brand", "order_pname", "emb_signs", "user_hours", "cust_part", "planted_8", "planted_15")


def _shapes(s, d):
    out = None
    for name in _SHAPES:
        row = prepare.describe_transactions(WORKLOADS[name].frame(s, d)).select(F.lit(name).alias("workload"), "records", "avg_width", "max_width", "domain")
        out = row if out is None else out.unionByName(row)
    return out


_add(
    "table1_shapes",
    _shapes,
    " UNION ALL ".join(f"SELECT '{n}' AS workload, (SELECT count(DISTINCT tid) FROM t_{n}) AS records, round((SELECT count(*) FROM t_{n}) / (SELECT count(DISTINCT tid) FROM t_{n}), 2) AS avg_width, (SELECT max(c) FROM (SELECT count(*) AS c FROM t_{n} GROUP BY tid)) AS max_width, (SELECT count(DISTINCT item) FROM t_{n}) AS domain" for n in _SHAPES),
)
ORACLE_SQL["table1_shapes"] = "WITH " + ", ".join(f"t_{n} AS MATERIALIZED (SELECT tid, item FROM ({_sql(n)}) WHERE item <> '')" for n in _SHAPES) + " " + ORACLE_SQL["table1_shapes"]

_add("drop_common_census", lambda s, d: prepare.item_supports(WORKLOADS["census_star"].frame(s, d).select(F.explode("items").alias("item"))), f"SELECT item, count(*) AS support FROM ({_sql('census_star')}) GROUP BY item")
_add(
    "discretize_lineitem",
    lambda s, d: load_table(s, d, "lineitem").groupBy(prepare.bin_width(F.col("l_quantity"), 10).alias("width_bin"), prepare.bin_edges(F.col("l_discount"), [0.02, 0.05, 0.08]).cast("bigint").alias("edge_bin")).agg(F.count(F.lit(1)).alias("n")),
    "SELECT CAST(floor(l_quantity / 10) AS BIGINT) AS width_bin, CAST((l_discount >= 0.02)::INT + (l_discount >= 0.05)::INT + (l_discount >= 0.08)::INT AS BIGINT) AS edge_bin, count(*) AS n FROM lineitem GROUP BY 1, 2",
)
_add("constraint_minlen_doc_traits_10", _mined("doc_traits", "0.1", constraints=(MinLength(8),)), oracle.patterns(_sql("doc_traits"), "0.1", where="k >= 8"))
_add("constraint_contains_doc_traits_10", _mined("doc_traits", "0.1", constraints=(MustContain(["quality=1"]),)), oracle.patterns(_sql("doc_traits"), "0.1", where="list_contains(string_split(itemset, chr(31)), 'quality=1')"))
_add("constraint_frames_doc_traits_10", _mined("doc_traits", "0.1", state="frames", constraints=(MinLength(8), MustContain(["quality=1"]))), oracle.patterns(_sql("doc_traits"), "0.1", where="k >= 8 AND list_contains(string_split(itemset, chr(31)), 'quality=1')"))
_add("constraint_exclude_doc_traits_10", _mined("doc_traits", "0.1", constraints=(Exclude(["newline=true", "toxic=0"]),)), oracle.patterns(f"SELECT tid, item FROM ({_sql('doc_traits')}) WHERE item NOT IN ('newline=true', 'toxic=0')", "0.1"))


def _cliques(direction):
    def f(s, d):
        pairs = prepare.pair_supports(WORKLOADS["cust_brand"].frame(s, d), 0.6)
        return maximal_cliques(pairs, direction).select(F.array_join("itemset", ",").alias("itemset"), "n_items")

    return f


_CLIQUES = f"""WITH RECURSIVE t AS MATERIALIZED ({_sql('cust_brand')}), e AS MATERIALIZED (
        SELECT a.item AS a, b.item AS b FROM t a JOIN t b ON a.tid = b.tid AND a.item < b.item GROUP BY 1, 2 HAVING count(*) >= ceil(0.6 * (SELECT count(DISTINCT tid) FROM t))),
    c AS (SELECT [a, b] AS l, 2 AS k FROM e
        UNION ALL SELECT list_append(c.l, x.b), c.k + 1 FROM c JOIN e x ON x.a = c.l[c.k] WHERE (SELECT count(*) FROM e y WHERE y.b = x.b AND list_contains(c.l, y.a)) = c.k),
    less AS (SELECT list_concat(l[1:p - 1], l[p + 1:]) AS r FROM (SELECT l, k, unnest(range(1, k + 1)) AS p FROM c WHERE k > 2))
    SELECT array_to_string(l, ',') AS itemset, CAST(k AS BIGINT) AS n_items FROM c WHERE l NOT IN (SELECT r FROM less)"""
_add("cliques_up_cust_brand_60", _cliques("up"), _CLIQUES)
_add("cliques_down_cust_brand_60", _cliques("down"), _CLIQUES)


def _segments(s, d):
    rows = load_table(s, d, "orders").join(load_table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(load_table(s, d, "lineitem"), F.col("l_orderkey") == F.col("o_orderkey")).join(load_table(s, d, "part"), F.col("l_partkey") == F.col("p_partkey"))
    return mine_per_group(rows.select("c_mktsegment", F.col("o_custkey").alias("tid"), F.col("p_brand").alias("item")).distinct(), "c_mktsegment", 0.7)


def _segment_sql(segment: str) -> str:
    t = f"SELECT DISTINCT o_custkey AS tid, p_brand AS item FROM orders JOIN customer ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey WHERE c_mktsegment = '{segment}'"
    return f"SELECT '{segment}' AS c_mktsegment, * FROM ({oracle.patterns(t, '0.7')})"


#: fixed values: the market segments of the tables
_SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")
_add("per_segment_cust_brand_70", _segments, " UNION ALL ".join(map(_segment_sql, _SEGMENTS)))


def _stats(s, d):
    rows = None
    for name, share in (("doc_traits", "0.3"), ("cust_pname", "0.3")):
        own = mine_maximal(WORKLOADS[name].frame(s, d), share).to_frame().withColumn("workload", F.lit(name))
        rows = own if rows is None else rows.unionByName(own)
    return rules.pattern_stats(rows).select("workload", "n_items", F.col("level").cast("bigint").alias("level"), "patterns", "max_support")


def _as_table(sql: str, name: str) -> str:
    return f"SELECT '{name}' AS workload, n_items, support FROM ({sql})"


_add("rollup_pattern_stats", _stats, f"""SELECT workload, n_items, CAST(grouping(workload, n_items) AS BIGINT) AS level, count(*) AS patterns, max(support) AS max_support FROM (
    {_as_table(ORACLE_SQL['mfi_doc_traits_30'], 'doc_traits')} UNION ALL {_as_table(ORACLE_SQL['mfi_cust_pname_30'], 'cust_pname')}) GROUP BY ROLLUP (workload, n_items)""")  # fmt: skip
_add("topk_patterns_doc_words_40", lambda s, d: rules.top_patterns(mine_maximal(WORKLOADS["doc_words"].frame(s, d), "0.4").to_frame(), 10), f"SELECT * FROM ({ORACLE_SQL['mfi_doc_words_40']}) ORDER BY n_items DESC, itemset LIMIT 10")


def _cover(s, d):
    tx = WORKLOADS["order_brand"].frame(s, d)
    return rules.cover(tx, mine_maximal(tx, "0.01")).groupBy("tid").agg(F.count(F.lit(1)).alias("patterns"))


_add("cover_order_brand_1", _cover, f"""{oracle.frequent_cte(_sql('order_brand'), '0.01')}, m AS (SELECT itemset, k, unnest(string_split(itemset, chr(31))) AS item FROM mfi),
    hit AS (SELECT t.tid, m.itemset FROM t JOIN m ON t.item = m.item GROUP BY 1, 2, m.k HAVING count(*) = m.k) SELECT tid, count(*) AS patterns FROM hit GROUP BY tid""")  # fmt: skip


def _drift(s, d):
    """Product patterns of the orders of one year that are not patterns of the year before."""
    orders = load_table(s, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"))
    rows = load_table(s, d, "lineitem").join(load_table(s, d, "part"), F.col("l_partkey") == F.col("p_partkey")).join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    years = [mine_maximal(rows.where(F.col("y") == y).select(F.col("l_orderkey").alias("tid"), F.col("p_name").alias("item")).distinct(), "0.002").to_frame() for y in (1996, 1997)]
    return rules.pattern_diff(years[1], years[0])


def _year(y: int) -> str:
    return f"SELECT DISTINCT l_orderkey AS tid, p_name AS item FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey WHERE year(o_orderdate) = {y}"


_add("pattern_drift_1997", _drift, f"SELECT * FROM ({oracle.patterns(_year(1997), '0.002')}) WHERE itemset NOT IN (SELECT itemset FROM ({oracle.patterns(_year(1996), '0.002')}))")


def _sessions(s: SparkSession, d: str) -> DataFrame:
    folder = shared_folder(s, "sessions")
    stream = streams.basket_stream(streams.event_stream(s, f"{d}/events.parquet"), "user_id", "event_type", kind="session", size="30 minutes", watermark=None)
    streams.run_to_end(stream, lambda batch, k: batch.write.mode("overwrite").parquet(f"{folder}/out"), f"{folder}/state", "complete")
    return s.read.parquet(f"{folder}/out").select("user_id", F.unix_micros("begin").alias("begin_us"), F.array_join("items", ",").alias("items"), "n_events")


_add("stream_session_baskets", _sessions, """
    WITH e AS (SELECT user_id, event_type, epoch_us(ts) AS us FROM events),
    f AS (SELECT *, CASE WHEN us - lag(us) OVER (PARTITION BY user_id ORDER BY us) <= 1800000000 THEN 0 ELSE 1 END AS fresh FROM e),
    g AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY us ROWS UNBOUNDED PRECEDING) AS nth FROM f)
    SELECT user_id, min(us) AS begin_us, string_agg(DISTINCT event_type, ',' ORDER BY event_type) AS items, count(*) AS n_events FROM g GROUP BY user_id, nth""")  # fmt: skip


def _stream_mining(s: SparkSession, d: str) -> DataFrame:
    folder = shared_folder(s, "stream-mining")
    stream = streams.basket_stream(streams.event_stream(s, f"{d}/events.parquet"), "user_id", "event_type", kind="tumbling", size="1 day", watermark=None)
    streams.run_to_end(stream, streams.mine_each_batch("0.1", f"{folder}/out"), f"{folder}/state", "complete")
    return s.read.parquet(f"{folder}/out").select("itemset", "n_items", "support")


_add("stream_mined_days", _stream_mining, oracle.patterns("SELECT DISTINCT user_id || '@' || CAST(ts AS DATE) AS tid, event_type AS item FROM events", "0.1"))


def _stream_supports(s: SparkSession, d: str) -> DataFrame:
    """Running supports of event types per hour, read as a stream; the last state of each item is its support."""
    folder = shared_folder(s, "stream-supports")
    events = streams.event_stream(s, f"{d}/events.parquet").select(F.col("user_id").alias("tid"), F.concat("event_type", F.lit("@"), F.hour("ts").cast("string")).alias("item")).dropDuplicates(["tid", "item"])
    streams.run_to_end(streams.stream_item_supports(events), lambda batch, k: batch.write.mode("overwrite").parquet(f"{folder}/batch={k}"), f"{folder}/state", "update")
    return s.read.parquet(folder + "/batch=*").groupBy("item").agg(F.max("support").alias("support"))


_add("stream_batch_supports", _stream_supports, f"SELECT item, count(*) AS support FROM ({_sql('user_hours')}) GROUP BY item")


def _asof(s, d):
    e = load_table(s, d, "events")
    left = e.where("event_type = 'purchase'").select("event_id", "user_id", "ts")
    right = e.where("event_type = 'view'").select("user_id", "ts", F.col("event_id").alias("view_id"))
    return attach_last_event(left, right, "user_id", "ts", "view_id").select("event_id", F.col("last_value").alias("last_view"))


_add("asof_last_view", _asof, "SELECT p.event_id, (SELECT v.event_id FROM events v WHERE v.event_type = 'view' AND v.user_id = p.user_id AND v.ts <= p.ts ORDER BY v.ts DESC LIMIT 1) AS last_view FROM events p WHERE p.event_type = 'purchase'")


def _interval(s, d):
    e = load_table(s, d, "events").select("user_id", "event_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    spans = load_table(s, d, "events").where("event_type = 'error'").select("user_id", F.col("event_id").alias("error_id"), F.unix_micros(F.col("ts").cast("timestamp")).alias("lo")).withColumn("hi", F.col("lo") + 86_400_000_000)
    return interval_join(e, spans, "user_id", "us", "lo", "hi", 86_400_000_000).groupBy("error_id").agg(F.count(F.lit(1)).alias("n"))


_add("interval_after_errors", _interval, "SELECT x.event_id AS error_id, count(*) AS n FROM events x JOIN events e ON e.user_id = x.user_id AND epoch_us(e.ts) >= epoch_us(x.ts) AND epoch_us(e.ts) < epoch_us(x.ts) + 86400000000 WHERE x.event_type = 'error' GROUP BY 1")
