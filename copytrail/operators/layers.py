"""What a user sees, what a peer keeps, and what the network knows together."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from copytrail.model import TRANSFER_COLUMNS, Store


def hidden(store: Store) -> DataFrame:
    """(peer, record_id) of versions that were replaced or deleted where they are held. An id may be both."""
    return store.edits.where(F.col("old_id").isNotNull()).select("peer", F.col("old_id").alias("record_id"))


def visible(store: Store) -> DataFrame:
    """The rows of ``held`` that users see."""
    return store.held.join(hidden(store), ["peer", "record_id"], "left_anti")


def visibility(store: Store) -> DataFrame:
    """peer, n_visible, n_hidden."""
    marked = store.held.select("peer", "record_id").join(hidden(store).distinct().withColumn("gone", F.lit(True)), ["peer", "record_id"], "left")
    return marked.groupBy("peer").agg(F.count_if(F.col("gone").isNull()).alias("n_visible"), F.count_if("gone").alias("n_hidden"))


def mirror_gaps(received: DataFrame, sent: DataFrame) -> DataFrame:
    """Copies that only one of their ends knows: ``side`` is the relation that lacks the row."""
    r = received.select(F.col("src_peer"), F.col("peer").alias("dst_peer"), "src_id", F.col("record_id").alias("dst_id"), F.lit(1).alias("r"))
    s = sent.select(F.col("peer").alias("src_peer"), "dst_peer", F.col("record_id").alias("src_id"), "dst_id", F.lit(1).alias("s"))
    both = r.join(s, ["src_peer", "dst_peer", "src_id", "dst_id"], "full_outer").where("r IS NULL OR s IS NULL")
    return both.select(F.when(F.col("r").isNull(), "received").otherwise("sent").alias("side"), "src_peer", "dst_peer", "src_id", "dst_id")


def merged_transfers(received: DataFrame, sent: DataFrame) -> DataFrame:
    """The global table of copies: what either end knows."""
    r = received.select(F.col("src_peer"), F.col("peer").alias("dst_peer"), "src_id", F.col("record_id").alias("dst_id"), "at")
    s = sent.select(F.col("peer").alias("src_peer"), "dst_peer", F.col("record_id").alias("src_id"), "dst_id", "at")
    return r.unionByName(s).select(*TRANSFER_COLUMNS).distinct()


def global_views(store: Store, prefix: str = "") -> list[str]:
    """Registers held, edits and transfers as views. Nothing is copied."""
    names = []
    for name in ("held", "edits", "transfers"):
        names.append(f"{prefix}{name}")
        getattr(store, name).createOrReplaceTempView(names[-1])
    return names


def at(store: Store, peer: str) -> dict[str, DataFrame]:
    """The four relations as one peer keeps them."""
    return {name: getattr(store, name).where(F.col("peer") == peer) for name in ("held", "edits", "received", "sent")}
