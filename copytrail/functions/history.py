"""Versions in time: intervals, joins as of a time, and tables of ends by group."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from copytrail.model import Store


def version_intervals(store: Store) -> DataFrame:
    """(peer, record_id, since, until): when each version began and ended to be visible; ``until`` is null while it is."""
    born = store.edits.where("new_id IS NOT NULL").select("peer", F.col("new_id").alias("record_id"), F.col("at").alias("since"))
    copied = store.transfers.select(F.col("dst_peer").alias("peer"), F.col("dst_id").alias("record_id"), F.col("at").alias("since"))
    ended = store.edits.where("old_id IS NOT NULL").groupBy("peer", F.col("old_id").alias("record_id")).agg(F.min("at").alias("until"))
    return born.union(copied).join(ended, ["peer", "record_id"], "left")


def valid_during(intervals: DataFrame, begin: Column, end: Column) -> DataFrame:
    """The versions that were visible at some time in [begin, end)."""
    return intervals.where((F.col("since") < end) & (F.col("until").isNull() | (F.col("until") > begin)))


def as_of(left: DataFrame, right: DataFrame, keys: list[str], at: str = "at", other_at: str = "at") -> DataFrame:
    """Each row of ``left`` with the latest row of ``right`` that is not later, as the struct ``latest``; null if there is none.

    Rows of both sides go through one window by key and time, so no row meets more than one other."""
    values = [c for c in right.columns if c not in keys]
    a = left.select(*keys, F.col(at).alias("_at"), F.lit(1).alias("_side"), F.struct(*left.columns).alias("_row"), F.lit(None).cast(right.select(F.struct(*values)).schema[0].dataType).alias("_value"))
    b = right.select(*keys, F.col(other_at).alias("_at"), F.lit(0).alias("_side"), F.lit(None).cast(a.schema["_row"].dataType).alias("_row"), F.struct(*values).alias("_value"))
    seen = F.last("_value", True).over(Window.partitionBy(*keys).orderBy("_at", "_side").rowsBetween(Window.unboundedPreceding, 0))
    return a.union(b).withColumn("latest", seen).where("_side = 1").select("_row.*", "latest")


def path_text(path: Column, between: str = " < ") -> Column:
    return F.array_join(path, between)


def numeric_peer(peer: Column) -> Column:
    """The number in a peer's name."""
    return F.regexp_extract(peer, "([0-9]+)", 1).cast("long")
