"""Streams over event files: windows, watermarks, deduplication, joins, state, and an adjacency kept up to date.

``events_stream`` reads a folder's events as a file stream; ``drain`` runs a stream over all that is there and gives the
result as a table, which must equal the batch answer.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle
from pyspark.sql.types import LongType, StructField, StructType

from ..storage import scratch, ship

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def events_stream(spark: SparkSession, sf_dir: str, per_trigger: int = 1) -> DataFrame:
    """The events with ``ts`` as a timestamp, as watermarks need it; a table is one file or a folder of files."""
    reader = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", per_trigger)
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/events.parquet")
    single = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(path).isFile()
    stream = reader.option("pathGlobFilter", "events.parquet").parquet(sf_dir) if single else reader.parquet(f"{sf_dir}/events.parquet")
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def drain(stream: DataFrame, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """All that the stream yields over the files now there; complete and update results go through memory, append ones to files."""
    spark, name = stream.sparkSession, f"s{uuid.uuid4().hex}"
    root = f"{scratch(spark)}/streams/{name}"
    writer = stream.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", checkpoint or f"{root}/state")
    if mode == "append":
        writer.format("parquet").option("path", f"{root}/out").start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{root}/out")
    writer.format("memory").queryName(name).start().awaitTermination()
    return spark.table(name)


def tumbling(events: DataFrame, width: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame, width: str = "2 days", step: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("ts", width, step).alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    return events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def deduplicated(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def view_then_purchase(events: DataFrame, within: str = "1 hour") -> DataFrame:
    """Views followed by a purchase of the same user within some time: a join of two streams, with state bounded by watermarks."""
    v = events.where("event_type = 'view'").select(F.col("event_id").alias("view_id"), F.col("user_id").alias("u"), F.col("ts").alias("vts")).withWatermark("vts", "2 hours")
    p = events.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), F.col("user_id").alias("pu"), F.col("ts").alias("pts")).withWatermark("pts", "2 hours")
    return v.join(p, F.expr(f"u = pu AND pts >= vts AND pts <= vts + INTERVAL {within}")).select("view_id", "purchase_id", F.col("u").alias("user_id"))


class Degree(StatefulProcessor):
    """Events of a user so far, one long for each user in the state store."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.n = handle.getValueState("n", StructType([StructField("n", LongType())]))

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timers) -> Iterator[pd.DataFrame]:
        n = (self.n.get()[0] if self.n.exists() else 0) + sum(len(r) for r in rows)
        self.n.update((n,))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n]})

    def close(self) -> None:
        pass


def degrees(events: DataFrame) -> DataFrame:
    ship(events.sparkSession)
    return events.select("user_id", "event_id").groupBy("user_id").applyInPandasWithState(_count, "user_id long, n long", "n long", "update", "NoTimeout")


def _count(key, parts, state):
    n = (state.get[0] if state.exists else 0) + sum(len(p) for p in parts)
    state.update((n,))
    yield pd.DataFrame({"user_id": [key[0]], "n": [n]})


def keep_adjacency(events: DataFrame) -> DataFrame:
    """User-to-order clusters merged batch by batch: each batch joins only the clusters of its own users."""
    spark = events.sparkSession
    root = f"{scratch(spark)}/streams/{uuid.uuid4().hex}"
    state = {"path": None}

    def merge(batch: DataFrame, number: int) -> None:
        new = batch.select(F.col("user_id").alias("src"), F.floor(F.col("event_id") / 4).cast("long").alias("dst")).groupBy("src").agg(F.collect_list("dst").alias("new"))
        s = batch.sparkSession
        old = s.read.parquet(state["path"]) if state["path"] else s.createDataFrame([], "src long, dst array<long>")
        empty = F.array().cast("array<long>")
        out = f"{root}/{number}"
        old.join(new, "src", "full").select("src", F.sort_array(F.concat(F.coalesce("dst", empty), F.coalesce("new", empty))).alias("dst")).write.mode("overwrite").parquet(out)
        state["path"] = out

    events.writeStream.foreachBatch(merge).trigger(availableNow=True).option("checkpointLocation", f"{root}/state").start().awaitTermination()
    return spark.read.parquet(state["path"])
