"""The relations that a network of peers keeps: what was held, what was edited, what was copied.

``peer`` is a column, not a process: a union over all peers costs nothing, and the rows of one peer are a filter.
Both directions of a copy are projections of one fact table, so they cannot disagree unless one of them is lost.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from copytrail.plans.cut import Cut

EDIT_COLUMNS = ("peer", "old_id", "new_id", "at")
END_COLUMNS = {"received": ("peer", "record_id", "src_peer", "src_id", "at"), "sent": ("peer", "record_id", "dst_peer", "dst_id", "at")}
TRANSFER_COLUMNS = ("src_peer", "dst_peer", "src_id", "dst_id", "at")


@dataclass(frozen=True)
class RecordSet:
    """A named set of records with the attributes that every peer agrees on."""

    name: str
    attributes: T.StructType
    id_type: T.DataType = T.LongType()

    @property
    def held_schema(self) -> T.StructType:
        return T.StructType([T.StructField("peer", T.StringType(), False), T.StructField("record_id", self.id_type, False), *self.attributes.fields])

    @property
    def edits_schema(self) -> T.StructType:
        return T.StructType([T.StructField("peer", T.StringType(), False), T.StructField("old_id", self.id_type), T.StructField("new_id", self.id_type), T.StructField("at", T.TimestampType())])

    @property
    def transfers_schema(self) -> T.StructType:
        return T.StructType([T.StructField("src_peer", T.StringType(), False), T.StructField("dst_peer", T.StringType(), False), T.StructField("src_id", self.id_type, False), T.StructField("dst_id", self.id_type, False), T.StructField("at", T.TimestampType())])


@dataclass(frozen=True)
class Store:
    """One record set over all peers. ``forest``: no id was copied or edited from two others, which traces may use."""

    record_set: RecordSet
    held: DataFrame
    edits: DataFrame
    transfers: DataFrame
    forest: bool = True
    #: The mirrors as they are stored, clustered by their own end, and into how many buckets of the record's id; see ``ledger.open_store``.
    mirrors: tuple[DataFrame, DataFrame] | None = None
    buckets: int = 0
    #: The stored table that the relations are made of, if they are not stored themselves.
    source: Cut | None = None

    def __post_init__(self):
        for name, have, want in (("held", self.held, ["peer", "record_id"]), ("edits", self.edits, EDIT_COLUMNS), ("transfers", self.transfers, TRANSFER_COLUMNS)):
            if missing := set(want) - set(have.columns):
                raise ValueError(f"{name} lacks {sorted(missing)}")

    @property
    def spark(self) -> SparkSession:
        return self.held.sparkSession

    @property
    def received(self) -> DataFrame:
        """What each peer knows of the copies that it got."""
        return self.transfers.select(F.col("dst_peer").alias("peer"), F.col("dst_id").alias("record_id"), "src_peer", "src_id", "at")

    @property
    def sent(self) -> DataFrame:
        """What each peer knows of the copies that others took from it."""
        return self.transfers.select(F.col("src_peer").alias("peer"), F.col("src_id").alias("record_id"), "dst_peer", "dst_id", "at")

    def until(self, at) -> Store:
        """The store as it was at a time: edits and copies up to ``at``, and of the held versions those that were not made later."""
        made = self.edits.where("new_id IS NOT NULL").select("peer", F.col("new_id").alias("record_id"), "at")
        later = made.union(self.transfers.select("dst_peer", "dst_id", "at")).groupBy("peer", "record_id").agg(F.min("at").alias("_at")).where(F.col("_at") > F.lit(at))
        held = self.held.join(later, ["peer", "record_id"], "left_anti")
        return replace(self, held=held, edits=self.edits.where(F.col("at") <= F.lit(at)), transfers=self.transfers.where(F.col("at") <= F.lit(at)), mirrors=None, buckets=0)

    def checked(self) -> Store:
        """The store with ``forest`` as its rows have it: whether any id has two sources."""
        sources = self.transfers.select(F.col("dst_id").alias("id")).union(self.edits.where("old_id IS NOT NULL AND new_id IS NOT NULL").select("new_id"))
        return replace(self, forest=sources.groupBy("id").count().where("count > 1").isEmpty())
