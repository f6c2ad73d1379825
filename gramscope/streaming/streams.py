"""Identification and training counts over streams; windows, sessions and state over events."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from ..functions.kernel import Scorer, identify
from ..plans.models import ModelSet, byte_counts, merge_counts
from ..session import shared_folder


def run(stream: DataFrame, mode: str = "append", name: str = "stream") -> DataFrame:
    """Run a stream over what is there and return what it has written."""
    spark = stream.sparkSession
    folder = shared_folder(spark, name)
    if mode == "append":
        stream.writeStream.format("parquet").option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start(f"{folder}/out").awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{folder}/out")

    def keep(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/out/{epoch:06d}")

    stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{folder}/out/*")


def identify_stream(texts: DataFrame, models: ModelSet | Scorer, id_cols: list[str]) -> DataFrame:
    """Identification is stateless: the batch kernel on a stream."""
    return identify(texts, models, id_cols)


def windowed(events: DataFrame, width: str, slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """Counts by window and type, windows closed by the watermark."""
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", late).groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def deduplicated(events: DataFrame, keys: list[str], late: str = "10 minutes") -> DataFrame:
    """First event of each key; keys are forgotten once the watermark has passed them."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(keys)


def user_counts(events: DataFrame) -> DataFrame:
    """Running counts by user and type, in state that is kept by user."""

    def update(key: tuple, batches, state):
        total = dict(zip(("a", "b"), state.get)) if state.exists else {"a": 0, "b": 0}
        for pdf in batches:
            total["a"] += len(pdf)
            total["b"] += int((pdf["event_type"] == "purchase").sum())
        state.update((total["a"], total["b"]))
        yield pd.DataFrame({"user_id": [key[0]], "events": [total["a"]], "purchases": [total["b"]]})

    return events.groupBy("user_id").applyInPandasWithState(update, "user_id long, events long, purchases long", "a long, b long", "update", GroupStateTimeout.NoTimeout)


def training_counts(texts: DataFrame, max_n: int = 4) -> Callable[[], DataFrame]:
    """Train from a stream of (pair, bytes): each batch's counts are merged into the table of counts so far.

    Runs over what is there; the call returns a reader of the merged counts. Each epoch writes its own table from the one
    before, so an epoch that runs again gives the same.
    """
    spark = texts.sparkSession
    folder = shared_folder(spark, "counts")

    def merge(batch: DataFrame, epoch: int) -> None:
        new = byte_counts(batch, "pair", max_n)
        if epoch:
            new = merge_counts(spark.read.parquet(f"{folder}/{epoch - 1}"), new)
        new.write.mode("overwrite").parquet(f"{folder}/{epoch}")
        if epoch > 1:  # the one before stays, for an epoch that runs again
            path = spark._jvm.org.apache.hadoop.fs.Path(f"{folder}/{epoch - 2}")
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)

    query = texts.writeStream.foreachBatch(merge).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    done = [p["batchId"] for p in query.recentProgress]

    def read() -> DataFrame:
        return spark.read.parquet(f"{folder}/{max(done)}")

    return read


def append_file(df: DataFrame, folder: str) -> None:
    """Add one file to a folder that a stream reads, with a later modification time than all that are there."""
    spark = df.sparkSession
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    system = path.getFileSystem(spark._jsc.hadoopConfiguration())
    files = lambda: {f.getPath().toString(): f.getModificationTime() for f in system.listStatus(path) if f.getPath().getName().startswith("part-")} if system.exists(path) else {}
    before = files()
    df.coalesce(1).write.mode("append").parquet(folder)
    least = max(before.values(), default=0)
    for name, at in files().items():
        if name not in before and at <= least:
            system.setTimes(spark._jvm.org.apache.hadoop.fs.Path(name), least + 1000, -1)


def split_files(spark: SparkSession, df: DataFrame, files: int) -> str:
    """Write a table as several files, for a stream to read one by one."""
    folder = shared_folder(spark, "source")
    df.repartition(files).write.parquet(folder)
    return folder
