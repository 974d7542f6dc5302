"""Structured Streaming forms: windows, the streaming master, stages by micro-batch, stateful replies."""

from __future__ import annotations

import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F

from latentspark.operators.snapshot import shared_dir


def stream_table(spark: SparkSession, sf_dir: str, name: str, files_per_trigger: int | None = None) -> DataFrame:
    """A table's files as a stream; timestamps without zone are cast so that watermarks apply."""
    path = f"{sf_dir}/{name}.parquet"
    batch = spark.read.parquet(path)
    reader = spark.readStream.schema(batch.schema)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    parent, _, leaf = path.rpartition("/")
    s = reader.option("pathGlobFilter", "*.parquet").parquet(path) if _is_dir(spark, path) else reader.option("pathGlobFilter", leaf).parquet(parent)
    return s.select(*[F.col(c).cast("timestamp").alias(c) if t == "timestamp_ntz" else F.col(c) for c, t in batch.dtypes])


def _is_dir(spark: SparkSession, path: str) -> bool:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(p).isDirectory()


def drain(stream: DataFrame, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Run a stream over everything that is there and give its output as a table.

    Output goes to files in the shared folder: appended, or in the other modes one folder for each batch, of which the last
    holds the whole result (a batch that runs again writes its folder again).
    """
    spark = stream.sparkSession
    name = f"s{uuid.uuid4().hex}"
    where = checkpoint or f"{shared_dir(spark)}/stream-{name}"
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{where}/out").option("checkpointLocation", f"{where}/cp").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{where}/out")
    done = []

    def keep(batch: DataFrame, i: int) -> None:
        batch.write.mode("overwrite").parquet(f"{where}/out/{i}")
        done.append(i)

    q = stream.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{where}/cp").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{where}/out/{max(done)}") if done else spark.createDataFrame([], stream.schema)


def arriving(spark: SparkSession, parts: list[DataFrame], run: Callable[[DataFrame], DataFrame | None]) -> DataFrame | None:
    """``run`` over a stream of files, once for each part that arrives; whatever ``run`` checkpoints goes on from part to part."""
    src, out = f"{shared_dir(spark)}/arriving-{uuid.uuid4().hex}", None
    for part in parts:
        part.write.mode("append").parquet(src)
        out = run(spark.readStream.schema(part.schema).parquet(src))
    return out


def tumbling(events: DataFrame, width: str = "1 day", late: str = "1 day") -> DataFrame:
    w = events.withWatermark("ts", late).groupBy(F.window("ts", width), "event_type")
    return w.agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame, width: str = "2 days", step: str = "1 day", late: str = "1 day") -> DataFrame:
    w = events.withWatermark("ts", late).groupBy(F.window("ts", width, step))
    return w.agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total")).select(F.col("window.start").alias("start"), "n", "total")


def sessions(events: DataFrame, gap: str = "6 hours", late: str = "1 day") -> DataFrame:
    w = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id")
    return w.agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "n")


def stream_master(deltas: DataFrame) -> DataFrame:
    """The owner's values under a stream of differences (key, delta)."""
    return deltas.groupBy("key").agg(F.sum("delta").alias("val"), F.count(F.lit(1)).alias("messages"))


def replies(deltas: DataFrame) -> DataFrame:
    """(client, key, new): every message is answered with the value after it; state is one number for each key."""
    def step(key, frames, state):
        val = state.get[0] if state.exists else 0.0
        out = []
        for pdf in frames:
            for client, delta in zip(pdf["client"], pdf["delta"], strict=True):
                val += delta
                out.append((client, key[0], val))
        state.update((val,))
        yield pd.DataFrame(out, columns=["client", "key", "new"])

    return deltas.groupBy("key").applyInPandasWithState(step, "client int, key long, new double", "val double", "append", "NoTimeout")


def stages(stream: DataFrame, fn: Callable[[DataFrame, int], None], checkpoint: str) -> None:
    """One stage for each micro-batch.  ``fn(batch, id)`` must be idempotent by id: it may run again after a failure."""
    q = stream.writeStream.foreachBatch(fn).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()


def annotate(stream: DataFrame, model: DataFrame, on: str) -> DataFrame:
    """Label actions with the model's topic; the model is one row for each action."""
    return stream.join(F.broadcast(model), on)


def click_to_purchase(events: DataFrame, late: str = "2 hours") -> DataFrame:
    """Stream-stream join: purchases within an hour after a click of the same user."""
    a = events.where("event_type = 'click'").select("user_id", F.col("ts").alias("click_ts")).withWatermark("click_ts", late)
    b = events.where("event_type = 'purchase'").select(F.col("user_id").alias("u"), F.col("ts").alias("buy_ts")).withWatermark("buy_ts", late)
    return a.join(b, F.expr("user_id = u AND buy_ts > click_ts AND buy_ts <= click_ts + INTERVAL 1 HOUR")).select("user_id", "click_ts", "buy_ts")


def deduplicated(events: DataFrame, late: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])
