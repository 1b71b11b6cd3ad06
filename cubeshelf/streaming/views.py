"""Views maintained from a stream of events: windows, sessions, late data, merges, state."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle
from pyspark.sql.types import LongType, StructField, StructType

LATE = "2 hours"


def _shared(spark: SparkSession, tag: str) -> str:
    """A folder that all executors see: the cluster's checkpoint folder where it names one."""
    root = spark.conf.get("spark.checkpoint.dir", None) or tempfile.gettempdir()
    return f"{root.rstrip('/')}/{tag}-{uuid.uuid4().hex[:10]}"


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a file stream; ``ts`` becomes a timestamp, as watermarks ask for."""
    table = spark.read.parquet(f"{sf_dir}/events.parquet")
    return spark.readStream.schema(table.schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))


def _to_table(stream: DataFrame, mode: str, key: list[str] | None = None) -> DataFrame:
    """Run what is there and return the result, from files that hold each batch's rows.

    A batch overwrites its own folder, so a repeated one changes nothing. "complete": the last
    batch is the result; "append": all are; "update": the last row of each ``key``.
    """
    spark, root = stream.sparkSession, _shared(stream.sparkSession, "result")

    def put(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{root}/batch={batch_id}")

    q = stream.writeStream.foreachBatch(put).outputMode(mode).option("checkpointLocation", _shared(spark, "stream")).trigger(availableNow=True).start()
    q.awaitTermination()
    rows = spark.read.schema(StructType([*stream.schema.fields, StructField("batch", LongType())])).parquet(root)
    if mode == "complete":
        rows = rows.join(F.broadcast(rows.agg(F.max("batch").alias("batch"))), "batch", "left_semi")
    elif mode == "update":
        rest = [c for c in stream.columns if c not in key]
        rows = rows.groupBy(*key).agg(F.max_by(F.struct(*rest), "batch").alias("x")).select(*key, "x.*")
    return rows.select(*stream.columns)


def hourly(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = events(spark, sf_dir).withWatermark("ts", LATE)
    g = e.groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count("*").alias("n"), F.sum(F.col("value").cast("decimal(18,4)")).alias("total"))
    return _to_table(g, "complete").select(F.col("window.start").cast("timestamp_ntz").alias("hour"), "event_type", "n", F.col("total").cast("double").alias("total"))


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = events(spark, sf_dir).withWatermark("ts", LATE)
    return _to_table(e.groupBy(F.window("ts", "1 hour", "15 minutes")).agg(F.count("*").alias("n")), "complete").select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n")


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = events(spark, sf_dir).withWatermark("ts", LATE)
    return _to_table(e.groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count("*").alias("n")), "complete").select(F.col("session_window.start").cast("timestamp_ntz").alias("start"), "user_id", "n")


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = events(spark, sf_dir).withWatermark("ts", LATE).dropDuplicatesWithinWatermark(["event_id"])
    return _to_table(e.select("event_id"), "append").agg(F.count("*").alias("n"))


def late_counts(stream: DataFrame) -> DataFrame:
    """Events an hour in append mode: an hour is final once the watermark passes it, and rows
    that come later still are dropped."""
    g = stream.withWatermark("ts", LATE).groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("n"))
    return _to_table(g, "append").select(F.col("window.start").alias("hour"), "n")


def by_type(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Totals an event type in update mode: each batch gives only the rows that changed."""
    g = events(spark, sf_dir).groupBy("event_type").agg(F.count("*").alias("n"), F.sum(F.col("value").cast("decimal(18,4)")).cast("double").alias("total"))
    return _to_table(g, "update", ["event_type"])


def with_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = spark.read.parquet(f"{sf_dir}/customer.parquet").select("c_custkey", "c_mktsegment")
    x = events(spark, sf_dir).join(c, F.col("user_id") == F.col("c_custkey"))
    return _to_table(x.groupBy("c_mktsegment").agg(F.count("*").alias("n")), "complete")


def maintained(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A view by user and type: each batch's partial view is appended under its batch id, which a
    repeated batch overwrites, and reading merges the parts."""
    root = _shared(spark, "view")

    def merge(batch: DataFrame, batch_id: int) -> None:
        part = batch.groupBy("user_id", "event_type").agg(F.count("*").alias("n_rows"), F.sum(F.col("value").cast("decimal(18,4)")).alias("total"))
        part.write.mode("overwrite").parquet(f"{root}/batch={batch_id}")

    q = events(spark, sf_dir).writeStream.foreachBatch(merge).option("checkpointLocation", _shared(spark, "stream")).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(root).groupBy("user_id", "event_type").agg(F.sum("n_rows").alias("n_rows"), F.sum("total").cast("double").alias("total"))


def running_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Size of the view (user, type) per type, kept as state: a member is new once.

    The state's key is the pair itself, so no key's state grows.
    """

    def count_new(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        for _ in batches:
            pass
        new = 0 if state.exists else 1
        state.update((1,))
        yield pd.DataFrame({"event_type": [key[0]], "new": [new]})

    e = events(spark, sf_dir).select("event_type", "user_id")
    s = e.groupBy("event_type", "user_id").applyInPandasWithState(count_new, "event_type string, new long", "seen long", "append", "NoTimeout")
    return _to_table(s, "append").groupBy("event_type").agg(F.sum("new").alias("size"))


class NewMembers(StatefulProcessor):
    """1 for a key's first rows, 0 for later ones; the state is one value a key."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.seen = handle.getValueState("seen", "n long")

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:  # noqa: N802, N803 (Spark's names)
        for _ in rows:
            pass
        new = 0 if self.seen.exists() else 1
        self.seen.update((1,))
        yield pd.DataFrame({"event_type": [key[0]], "new": [new]})

    def close(self) -> None:
        pass


def running_sizes_by_processor(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``running_sizes`` by a state processor, whose state store has to be the one on RocksDB."""
    name, rocks = "spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
    before = spark.conf.get(name)
    spark.conf.set(name, rocks)
    try:
        e = events(spark, sf_dir).select("event_type", "user_id")
        s = e.groupBy("event_type", "user_id").transformWithStateInPandas(NewMembers(), "event_type string, new long", "append", "None")
        rows = _to_table(s, "append")
    finally:
        spark.conf.set(name, before)
    return rows.groupBy("event_type").agg(F.sum("new").alias("size"))
