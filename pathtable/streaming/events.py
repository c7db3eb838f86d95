"""Streams of events: incremental shredding, standing path queries, windows and running counts."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathtable.plans.xpath import parse
from pathtable.sources import tables
from pathtable.sources.shred import event_nodes


def shared_folder(spark: SparkSession) -> str:
    """A fresh folder beside the cluster's checkpoints, which driver and executors share."""
    tables.durable(spark.range(1))  # makes sure that a checkpoint folder is set
    return f"{spark.sparkContext.getCheckpointDir()}/stream-{uuid.uuid4().hex}"


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over all that is there now and read its result back. Every batch is one Parquet write, redone whole if it is
    repeated: append and update keep all batches (of update, several rows a key), complete ends in the last one."""
    spark = stream.sparkSession
    folder = shared_folder(spark)

    def put(batch: DataFrame, n: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/out/batch={0 if mode == 'complete' else n}")

    q = stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{folder}/out").select(*stream.columns)


def shred(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nodes of the events as they come; keys hold time and id, so this keeps no state."""
    return event_nodes(tables.stream(spark, sf_dir, "events"))


def match(spark: SparkSession, sf_dir: str, path: str) -> DataFrame:
    """A standing query of one downward fragment that ends in event, with attribute tests."""
    p = parse(path)
    last = p.steps[-1]
    if last.test != "event" or len(p.steps) > 1 and any(s.preds for s in p.steps[:-1]):
        raise ValueError("standing queries end in event and test only its attributes")
    d = shred(spark, sf_dir).where(F.col("path") == "/log/user/event")
    for c in last.preds:
        d = d.where(F.element_at("attrs", c.path.steps[0].test) == c.value)
    return d


def windowed(spark: SparkSession, sf_dir: str, kind: str = "tumbling") -> DataFrame:
    e = tables.stream(spark, sf_dir, "events").withWatermark("ts", "1 day")
    return _windows(e, kind)


def _windows(e: DataFrame, kind: str) -> DataFrame:
    w = {"tumbling": lambda: F.window("ts", "1 day"), "sliding": lambda: F.window("ts", "1 day", "12 hours"), "session": lambda: F.session_window("ts", "10 minutes")}[kind]()
    keys = [w.alias("w"), "event_type"] if kind != "session" else [w.alias("w"), "user_id"]
    g = e.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"))
    return g.select(F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), *(["event_type"] if kind != "session" else ["user_id"]), "n")


def path_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shred(spark, sf_dir).groupBy("path").agg(F.count(F.lit(1)).alias("n"))


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events once each, however often they are sent within the watermark."""
    return tables.stream(spark, sf_dir, "events").withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id", "event_type")


def batch_windowed(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """The same windows over the whole table at once."""
    e = tables.table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return _windows(e, kind)


def user_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(user_id, n, last_id): a running count of each user's events with state kept between batches, an update at each batch; a user
    silent for a day of event time is dropped from the state."""
    from collections.abc import Iterator

    import pandas as pd

    def step(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        n, last = state.get if state.exists else (0, -1)
        top = 0
        for b in batches:
            n += len(b)
            last = max(last, int(b["event_id"].max()))
            top = max(top, int(b["ms"].max()))
        state.update((n, last))
        state.setTimeoutTimestamp(max(top, state.getCurrentWatermarkMs()) + 86_400_000)
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "last_id": [last]})

    e = tables.stream(spark, sf_dir, "events").withWatermark("ts", "1 day").withColumn("ms", F.unix_millis("ts"))
    return e.groupBy("user_id").applyInPandasWithState(step, "user_id long, n long, last_id long", "n long, last_id long", "update", "EventTimeTimeout")
