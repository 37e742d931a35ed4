"""Counts of copies in windows of time, over a stream with late rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from copytrail.plans.cut import cut, shared_folder


def counted(copies: DataFrame, window: Column, late: str = "1 hour") -> DataFrame:
    """(start, end, n) of the copies in each window. A stream keeps a window open until ``late`` after its end."""
    rows = copies.withWatermark("at", late) if copies.isStreaming else copies
    return rows.groupBy(window.alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def tumbling(size: str) -> Column:
    return F.window("at", size)


def sliding(size: str, every: str) -> Column:
    return F.window("at", size, every)


def session(gap: str) -> Column:
    """Bursts: copies with less than ``gap`` between neighbours."""
    return F.session_window("at", gap)


def without_replays(stream: DataFrame, late: str = "1 day") -> DataFrame:
    """The stream without copies that were seen before, as far back as ``late``."""
    return stream.withWatermark("at", late).dropDuplicatesWithinWatermark(["src_id", "dst_id"])


def with_source(stream: DataFrame, held: DataFrame) -> DataFrame:
    """Each copy of the stream with the attributes of what was copied, from the stored versions."""
    return stream.join(held.withColumnsRenamed({"peer": "src_peer", "record_id": "src_id"}), ["src_peer", "src_id"])


def streamed(spark: SparkSession, folder: str, schema, window: Column, keys: tuple[str, ...] = (), late: str = "1 hour") -> DataFrame:
    """(*keys, start, end, n) over the files of ``folder``, one file a batch, to its end: the windows as they stand then.

    Windows of bursts need a key; a burst over all keys would be the state of one task."""
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(folder)
    last: list[DataFrame] = []

    def keep(df: DataFrame, batch: int) -> None:
        last[:] = [cut(df).df]

    counts = stream.withWatermark("at", late).groupBy(*keys, window.alias("w")).agg(F.count("*").alias("n")).select(*keys, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")
    counts.writeStream.outputMode("complete").foreachBatch(keep).option("checkpointLocation", shared_folder(spark)).trigger(availableNow=True).start().awaitTermination()
    return last[0]
