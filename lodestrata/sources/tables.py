"""Readers and writers: tables, basket files, results, and resumable search state."""

from __future__ import annotations

import json
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import FREQUENT, FRONTIER, TRANSACTIONS_LONG


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


_OWN_DIR: dict[str, str] = {}


def shared_folder(spark: SparkSession, tag: str) -> str:
    """A new folder that the driver and all executors see: under spark.checkpoint.dir; where that is unset, on one machine, a temporary one."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        base = _OWN_DIR.setdefault(spark.sparkContext.applicationId, "") or _OWN_DIR.__setitem__(spark.sparkContext.applicationId, "file://" + tempfile.mkdtemp()) or _OWN_DIR[spark.sparkContext.applicationId]
    return f"{base.rstrip('/')}/{tag}-{uuid.uuid4().hex}"


def stored(df: DataFrame, tag: str) -> DataFrame:
    """Cuts lineage: the rows as a table in the shared folder."""
    path = shared_folder(df.sparkSession, tag)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def read_baskets(spark: SparkSession, path: str, sep: str = r"\s+") -> DataFrame:
    """One transaction per text line -> (tid, item) rows without repeats; empty lines are left out."""
    lines = spark.read.text(path).where(F.trim("value") != "").withColumn("tid", F.monotonically_increasing_id())
    return lines.select("tid", F.array_distinct(F.split(F.trim("value"), sep)).alias("items")).select("tid", F.explode("items").alias("item")).where("item <> ''")


def read_long(spark: SparkSession, path: str, fmt: str = "csv", **options) -> DataFrame:
    """(tid, item) rows from csv, json, orc or parquet, with a fixed schema."""
    return spark.read.schema(TRANSACTIONS_LONG).options(**options).format(fmt).load(path)


def save_result(df: DataFrame, path: str, fmt: str = "parquet", partition_by: list[str] | None = None) -> None:
    writer = df.write.mode("overwrite").format(fmt)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def save_state(run_dir: str, k: int, frontier: DataFrame, known: DataFrame, about: dict) -> None:
    """State after pass k: the frontier and the frequent sets; the data are not part of it."""
    spark = frontier.sparkSession
    frontier.write.mode("overwrite").parquet(f"{run_dir}/pass={k}/frontier")
    known.write.mode("overwrite").parquet(f"{run_dir}/pass={k}/known")
    spark.createDataFrame([(json.dumps(about | {"pass": k}),)], "about string").write.mode("overwrite").text(f"{run_dir}/pass={k}/about")


def load_state(spark: SparkSession, run_dir: str, k: int) -> tuple[DataFrame, DataFrame, dict]:
    about = json.loads(spark.read.text(f"{run_dir}/pass={k}/about").first()[0])
    return spark.read.schema(FRONTIER).parquet(f"{run_dir}/pass={k}/frontier"), spark.read.schema(FREQUENT).parquet(f"{run_dir}/pass={k}/known"), about
