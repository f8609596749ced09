"""Streams of events to baskets, running item supports, and mining per micro-batch."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery


def event_stream(spark: SparkSession, path: str) -> DataFrame:
    """A parquet file or folder as a stream, with `ts` as a timestamp with time zone (watermarks need one)."""
    schema = spark.read.parquet(path).schema
    name = path.rstrip("/").rsplit("/", 1)
    pattern = f"{name[0]}/[{name[1][0]}]{name[1][1:]}"  # a glob: a stream source refuses a plain file
    return spark.readStream.schema(schema).parquet(pattern).withColumn("ts", F.col("ts").cast("timestamp"))


def basket_stream(df: DataFrame, key: str, item: str, ts: str = "ts", kind: str = "session", size: str = "30 minutes", slide: str | None = None, watermark: str | None = "1 hour") -> DataFrame:
    """(key, begin, end, items, n_events) per 'tumbling', 'sliding' or 'session' window (size: the gap)."""
    if watermark and df.isStreaming:
        df = df.withWatermark(ts, watermark)
    w = F.session_window(ts, size) if kind == "session" else F.window(ts, size, slide if kind == "sliding" else None)
    out = df.groupBy(key, w.alias("w")).agg(F.collect_set(item).alias("items"), F.count(F.lit(1)).alias("n_events"))
    return out.select(key, F.col("w.start").alias("begin"), F.col("w.end").alias("end"), F.array_sort("items").alias("items"), "n_events")


def stream_item_supports(baskets: DataFrame) -> DataFrame:
    """Running supports of items over long rows (tid, item) without repeats."""
    return baskets.groupBy("item").agg(F.count(F.lit(1)).alias("support"))


def without_repeats(df: DataFrame, id_col: str = "event_id", ts: str = "ts", watermark: str = "1 hour") -> DataFrame:
    """Events once each; late repeats beyond the watermark are dropped and counted in the query's progress."""
    return df.withWatermark(ts, watermark).dropDuplicatesWithinWatermark([id_col])


def late_rows(query: StreamingQuery) -> int:
    """Rows that state operators dropped for being later than the watermark."""
    return sum(op.get("numRowsDroppedByWatermark", 0) for p in query.recentProgress for op in p["stateOperators"])


def run_to_end(df: DataFrame, sink: Callable[[DataFrame, int], None], checkpoint: str, mode: str = "append") -> StreamingQuery:
    """Processes all there is and stops; each batch goes to `sink`, which must be idempotent by batch id."""
    query = df.writeStream.foreachBatch(sink).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return query


def mine_each_batch(minsup: float | int, folder: str, **options) -> Callable[[DataFrame, int], None]:
    """A sink that mines the closed baskets (items) of each batch and writes patterns under its batch id."""
    from ..plans.lookahead import mine_maximal

    def sink(batch: DataFrame, batch_id: int) -> None:
        rows = batch.select("items").persist()
        if not rows.isEmpty():
            mine_maximal(rows, minsup, **options).to_frame().withColumn("batch_id", F.lit(batch_id).cast("bigint")).write.mode("overwrite").parquet(f"{folder}/batch={batch_id}")
        rows.unpersist()

    return sink
