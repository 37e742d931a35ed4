"""Changes to a store: create, modify and delete records, and register copies, in batches.

A batch is one plan, and gives new ids to what it makes (``numbered``). Applying gives a new ``Store``; ``save`` makes it readable at once by naming its folder in a manifest.
"""

from __future__ import annotations

import json
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from copytrail.model import RecordSet, Store
from copytrail.operators.layers import visible
from copytrail.operators.trace import bucket_of


#: Groups of peers whose blocks of numbers are put end to end apart from one another.
PEER_GROUPS = 1024


def _offsets(ops: DataFrame) -> DataFrame:
    """(peer, before): the rows of other peers that come first. Peers are ranked inside groups, groups by a table of ``PEER_GROUPS`` rows."""
    counts = ops.groupBy("peer").count().withColumn("_g", F.pmod(F.xxhash64("peer"), F.lit(PEER_GROUPS)))
    before = lambda w: F.coalesce(F.sum("count").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    groups = counts.groupBy("_g").agg(F.sum("count").alias("count")).select("_g", before(Window.orderBy("_g")).alias("_first"))
    inside = counts.withColumn("_in", before(Window.partitionBy("_g").orderBy("peer")))
    # one row a group
    return inside.join(F.broadcast(groups), "_g").select("peer", (F.col("_first") + F.col("_in")).alias("before"))


def numbered(ops: DataFrame, store: Store, order: list[str]) -> DataFrame:
    """``ops`` with ``new_id``, which nobody holds yet.

    Numeric ids go on from the largest of the network, peer by peer. Text ids are a mark, the peer's name and a number that goes on
    from the peer's own largest, so peers need not agree on anything."""
    placed = ops.withColumn("_n", F.row_number().over(Window.partitionBy("peer").orderBy(*order)))
    if isinstance(store.record_set.id_type, T.StringType):
        own = F.regexp_extract("record_id", r"([0-9]+)$", 1).cast("long")
        top = store.held.groupBy("peer").agg(F.max(own).alias("top"))
        return placed.join(top, "peer", "left").withColumn("new_id", F.concat(F.lit("#"), "peer", F.coalesce("top", F.lit(0)) + F.col("_n"))).drop("_n", "top")
    top = store.held.agg(F.coalesce(F.max("record_id"), F.lit(-1)).alias("top"))
    # one row
    spread = placed.join(_offsets(ops), "peer").join(F.broadcast(top))
    return spread.withColumn("new_id", F.col("top") + F.col("before") + F.col("_n")).drop("_n", "before", "top")


def apply(ops: DataFrame, store: Store) -> Store:
    """``ops``: op (create, modify, delete), peer, old_id (null for create), at, and the attributes (null for delete).

    Operations on ids that their peer does not see are refused with an error that counts them."""
    names = store.record_set.attributes.fieldNames()
    changes = ops.where("op <> 'create'")
    seen = visible(store).select("peer", F.col("record_id").alias("old_id"))
    if n := changes.join(seen, ["peer", "old_id"], "left_anti").count():
        raise ValueError(f"{n} operations on records that their peer does not see")
    made = numbered(ops.where("op <> 'delete'"), store, ["at", "op", F.col("old_id").asc_nulls_first(), *names])
    nothing = F.lit(None).cast(store.record_set.id_type)
    gone = ops.where("op = 'delete'").select("peer", "old_id", nothing.alias("new_id"), "at")
    edits = made.select("peer", F.when(F.col("op") == "modify", F.col("old_id")).alias("old_id"), "new_id", "at").unionByName(gone)
    held = made.select("peer", F.col("new_id").alias("record_id"), *names)
    return replace(store, mirrors=None, buckets=0, held=store.held.unionByName(held), edits=store.edits.unionByName(edits))


def register(copies: DataFrame, store: Store) -> Store:
    """``copies``: peer (who takes), src_peer, src_id, at. Both ends are written by one batch or not at all."""
    names = store.record_set.attributes.fieldNames()
    source = visible(store).select(F.col("peer").alias("src_peer"), F.col("record_id").alias("src_id"), *names)
    if n := copies.join(source, ["src_peer", "src_id"], "left_anti").count():
        raise ValueError(f"{n} copies of records that their source does not show")
    made = numbered(copies, store, ["at", "src_peer", "src_id"]).join(source, ["src_peer", "src_id"])
    transfers = made.select("src_peer", F.col("peer").alias("dst_peer"), "src_id", F.col("new_id").alias("dst_id"), "at")
    return replace(store, mirrors=None, buckets=0, held=store.held.unionByName(made.select("peer", F.col("new_id").alias("record_id"), *names)), transfers=store.transfers.unionByName(transfers))


def find(store: Store, predicate, exclude_peer: str) -> DataFrame:
    """Visible records of other peers for which ``predicate`` holds."""
    return visible(store).where(predicate & (F.col("peer") != exclude_peer))


#: Buckets of each relation's key on disk.
BUCKETS = 64


def save(store: Store, path: str, buckets: int = BUCKETS) -> None:
    """Writes a version of the store: copies twice, in buckets by either end. ``trace.walk`` reads upwards from one mirror and downwards
    from the other, and of each only the buckets that a wave's ids fall in. Readers follow the manifest, which is written last."""
    spark = store.spark
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    manifest = jvm.org.apache.hadoop.fs.Path(f"{path}/manifest.json")
    fs = manifest.getFileSystem(conf)
    version = 1 + (_version(spark, path) or 0)
    keys = {"held": "record_id", "edits": "new_id", "received": "record_id", "sent": "record_id"}
    for name, key in keys.items():
        bucketed = getattr(store, name).withColumn("bucket", bucket_of(key, buckets))
        bucketed.repartition(buckets, "bucket").sortWithinPartitions("bucket", key).write.mode("overwrite").partitionBy("bucket").parquet(f"{path}/v{version}/{name}")
    out = fs.create(jvm.org.apache.hadoop.fs.Path(f"{path}/manifest.tmp"), True)
    out.write(json.dumps({"version": version, "buckets": buckets, "record_set": store.record_set.name, "attributes": store.record_set.attributes.jsonValue(), "id": store.record_set.id_type.jsonValue()}).encode())
    out.close()
    fs.delete(manifest, False)
    fs.rename(jvm.org.apache.hadoop.fs.Path(f"{path}/manifest.tmp"), manifest)


def _manifest(spark: SparkSession, path: str) -> dict | None:
    p = spark._jvm.org.apache.hadoop.fs.Path(f"{path}/manifest.json")
    if not p.getFileSystem(spark._jsc.hadoopConfiguration()).exists(p):
        return None
    return json.loads("".join(r.value for r in spark.read.text(f"{path}/manifest.json").collect()))


def _version(spark: SparkSession, path: str) -> int | None:
    return (m := _manifest(spark, path)) and m["version"]


def open_store(spark: SparkSession, path: str) -> Store:
    """The newest whole version under ``path``."""
    if (m := _manifest(spark, path)) is None:
        raise FileNotFoundError(f"no store under {path}")
    rows = RecordSet(m["record_set"], T.StructType.fromJson(m["attributes"]), T._parse_datatype_json_value(m["id"]))
    read = lambda name: spark.read.parquet(f"{path}/v{m['version']}/{name}")
    received, sent = read("received"), read("sent")
    transfers = received.select("src_peer", F.col("peer").alias("dst_peer"), "src_id", F.col("record_id").alias("dst_id"), "at")
    return Store(rows, read("held").drop("bucket"), read("edits").drop("bucket"), transfers, mirrors=(received, sent), buckets=m["buckets"]).checked()
