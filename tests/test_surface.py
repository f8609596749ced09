"""Itemizers, SQL functions, sources, streams, registry."""

from datetime import datetime

import pytest
from pyspark.sql import functions as F

from lodestrata.functions import itemset as S
from lodestrata.functions.sql import register
from lodestrata.operators import itemize as I
from lodestrata.operators.cliques import maximal_cliques
from lodestrata.sources import tables
from lodestrata.streaming import baskets as B


def items(df):
    return sorted((r["tid"], r["item"]) for r in df.collect())


def test_itemizers(spark):
    df = spark.createDataFrame([(1, "a", None, "Ab-c ab", "<P><b>x</b>", '{"k": 3}', [0.5, -1.0])], "id bigint, x string, y string, t string, h string, j string, v array<double>")
    assert items(I.itemize_attributes(df, "id", ["x", "y"])) == [(1, "x=a")]
    assert items(I.itemize_attributes(df, "id", ["x", "y"], "item")) == [(1, "x=a"), (1, "y=?")]
    assert items(I.itemize_tokens(df, "id", "t")) == [(1, "ab"), (1, "c")]
    assert items(I.itemize_tags(df, "id", "h")) == [(1, "b"), (1, "p")]
    assert items(I.itemize_json(df, "id", "j")) == [(1, "k=3")]
    assert items(I.itemize_signs(df, "id", "v")) == [(1, "1+"), (1, "2-")]
    assert items(I.itemize_positions(df, "id", "t", 2)) == [(1, "1=A"), (1, "2=b")]
    assert items(I.itemize_history(df.withColumn("w", F.lit(5)), "id", "x", "w", 6)) == []


def test_functions(spark):
    register(spark)
    r = spark.sql("SELECT is_subset(array('a'), array('b', 'a')) AS a, set_key(array('b,', 'a')) AS k, itemset_sig(array('a')) & itemset_sig(array('a', 'b')) = itemset_sig(array('a')) AS s").first()
    assert (r["a"], r["k"], r["s"]) == (True, "a,b\\,", True)
    assert spark.sql("SELECT * FROM subsets(array('a', 'b'), 2)").count() == 3
    assert spark.sql("SELECT * FROM rules_of(array('a', 'b'))").count() == 2
    df = spark.createDataFrame([(["b", "a,"], ["a,", "c"])], "x array<string>, y array<string>")
    got = df.select(S.set_key(F.col("x")), S.jaccard("x", "y"), S.last_item("x"), F.size(S.subsets_minus_one("x"))).first()
    assert got[0] == "a\\,,b" and abs(got[1] - 1 / 3) < 1e-9 and got[2] == "a," and got[3] == 2


def test_cliques(spark):
    pairs = spark.createDataFrame([("a", "b"), ("a", "c"), ("b", "c"), ("c", "d"), ("e", "f")], "a string, b string")
    want = [["a", "b", "c"], ["c", "d"], ["e", "f"]]
    for direction in ("up", "down"):
        assert sorted(r["itemset"] for r in maximal_cliques(pairs, direction).collect()) == want


def test_sources(spark, tmp_path):
    (tmp_path / "b.txt").write_text("x y x\n\ny z\n")
    assert sorted(r["item"] for r in tables.read_baskets(spark, str(tmp_path / "b.txt")).collect()) == ["x", "y", "y", "z"]
    (tmp_path / "l.csv").write_text("1,a\n1,b\n")
    assert items(tables.read_long(spark, str(tmp_path / "l.csv"))) == [(1, "a"), (1, "b")]
    front = spark.createDataFrame([([1], [2], 3)], tables.FRONTIER)
    known = spark.createDataFrame([([1], 3, 3, "counted", 1)], tables.FREQUENT)
    tables.save_state(str(tmp_path / "run"), 2, front, known, {"minsup": 3})
    a, b, about = tables.load_state(spark, str(tmp_path / "run"), 2)
    assert (a.count(), b.count(), about) == (1, 1, {"minsup": 3, "pass": 2})


def test_joins_by_time(spark):
    left = spark.createDataFrame([(1, 10), (1, 3)], "k int, at int")
    right = spark.createDataFrame([(1, 5, "x"), (1, 9, "y")], "k int, at int, v string")
    assert sorted((r["at"], r["last_value"]) for r in I.attach_last_event(left, right, "k", "at", "v").collect()) == [(3, None), (10, "y")]
    spans = spark.createDataFrame([(1, 4, 9)], "k int, lo int, hi int")
    assert [r["v"] for r in I.interval_join(right, spans, "k", "at", "lo", "hi", 3).collect()] == ["x"]


def test_streams_equal_batch(spark, tmp_path):
    rows = [(k, datetime(2024, 1, 1, h, m), u, e) for k, (h, m, u, e) in enumerate([(0, 0, 1, "a"), (0, 10, 1, "b"), (2, 0, 1, "a"), (0, 5, 2, "c")])]
    spark.createDataFrame(rows, "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string").coalesce(1).write.parquet(str(tmp_path / "events"))
    batch = B.basket_stream(spark.read.parquet(str(tmp_path / "events")).withColumn("ts", F.col("ts").cast("timestamp")), "user_id", "event_type")
    stream = B.basket_stream(B.event_stream(spark, str(tmp_path / "events")), "user_id", "event_type", watermark=None)
    B.run_to_end(stream, lambda df, k: df.write.mode("overwrite").parquet(str(tmp_path / "out")), str(tmp_path / "state"), "complete")
    key = lambda df: sorted((r["user_id"], r["begin"], r["items"], r["n_events"]) for r in df.collect())
    assert key(batch) == key(spark.read.parquet(str(tmp_path / "out"))) and batch.count() == 3


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    day = lambda d: [(d, datetime(2024, 1, d), 1, "a")]
    schema = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string"
    spark.createDataFrame(day(5), schema).coalesce(1).write.parquet(str(tmp_path / "e"))
    stream = lambda: B.basket_stream(B.event_stream(spark, str(tmp_path / "e")), "user_id", "event_type", kind="tumbling", size="1 hour", watermark="1 hour")
    sink = lambda df, k: df.write.mode("append").parquet(str(tmp_path / "o"))
    B.run_to_end(stream(), sink, str(tmp_path / "s"))
    spark.createDataFrame(day(1), schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "e"))
    q = B.run_to_end(stream(), sink, str(tmp_path / "s"))
    assert B.late_rows(q) == 1


@pytest.mark.parametrize("name", ["mfi_doc_traits_10", "mfi_order_brand_1", "table1_shapes", "stream_session_baskets", "asof_last_view"])
def test_registry_against_sql(spark, sf_dir, name):
    import duckdb
    import pandas as pd

    import __spark_entry__ as E

    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    have, want = E.queries()[name](spark, sf_dir).toPandas(), con.sql(E.oracle_sql()[name]).df()
    columns = sorted(have.columns)
    assert columns == sorted(want.columns)
    norm = lambda df: sorted(tuple(None if pd.isna(v) else (round(float(v), 6) if isinstance(v, (int, float)) else str(v)) for v in r) for r in df[columns].astype(object).itertuples(index=False))
    assert norm(have) == norm(want)
    assert have.shape[0] > 0


def test_entry(spark):
    import __spark_entry__ as E

    assert E.entry(spark).count() == 19
    assert set(E.oracle_sql()) <= set(E.queries())


def test_registry_needs_no_session():
    import subprocess
    import sys
    from pathlib import Path

    root = Path(__file__).resolve().parents[1]
    done = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(len(e.queries()) >= len(e.oracle_sql()) > 50)"], cwd=root, capture_output=True, text=True)
    assert done.stdout.strip() == "True", done.stderr[-500:]
