"""Histories for experiments: a small literal example, and four derived from the given tables.

A record with a parent at another peer is a copy, with a parent at its own peer an edit, without a parent a creation.
"""

from __future__ import annotations

import datetime as dt

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from copytrail.model import RecordSet, Store
from copytrail.plans.cut import cut

TEXT = T.StringType()
NOVEL = RecordSet("novel", T.StructType([T.StructField("title", TEXT), T.StructField("author", TEXT)]), TEXT)
#: The running example. Times are ours, ascending along each copy.
EXAMPLE_HELD = [("A", "#A1", "t1", "a1"), ("A", "#A2", "t2", "a2"), ("A", "#A3", "t2", "a3"), ("B", "#B1", "t1", "a1"), ("B", "#B2", "t4", "a4"), ("C", "#C1", "t1", "a1"), ("C", "#C2", "t5", "a5"), ("D", "#D1", "t1", "a1")]
EXAMPLE_EDITS = [("A", None, "#A2", 4), ("A", "#A2", None, 8), ("A", "#A2", "#A3", 6), ("B", None, "#B2", 2), ("C", None, "#C2", 5), ("C", "#C2", None, 9), ("D", None, "#D1", 1)]
EXAMPLE_TRANSFERS = [("D", "B", "#D1", "#B1", 2), ("B", "A", "#B1", "#A1", 3), ("A", "C", "#A1", "#C1", 7)]
EXAMPLE_LATER = ("C", "E", "#C1", "#E1", 10)


def example(spark: SparkSession, later: bool = False) -> Store:
    """Four peers; ``later`` adds a fifth that copies from the third."""
    at = lambda n: dt.datetime(2000, 1, n)
    held = EXAMPLE_HELD + ([("E", "#E1", "t1", "a1")] if later else [])
    moved = EXAMPLE_TRANSFERS + ([EXAMPLE_LATER] if later else [])
    return Store(NOVEL, spark.createDataFrame(held, NOVEL.held_schema), spark.createDataFrame([(*e[:3], at(e[3])) for e in EXAMPLE_EDITS], NOVEL.edits_schema), spark.createDataFrame([(*t[:4], at(t[4])) for t in moved], NOVEL.transfers_schema))


def derived(rows: DataFrame, record_set: RecordSet, gone: Column | None = None, gone_at: Column | None = None) -> Store:
    """A store from rows (peer, record_id, parent_id, at, attributes): ``gone`` marks what its holder deleted at ``gone_at``."""
    names = record_set.attributes.fieldNames()
    parents = rows.select(F.col("record_id").alias("parent_id"), F.col("peer").alias("_parent"))
    marked = rows.withColumns({"_gone": F.lit(False) if gone is None else gone, "_gone_at": F.col("at") if gone_at is None else gone_at}).join(parents, "parent_id", "left")
    whole = cut(marked)
    known = whole.df
    transfers = known.where(F.col("_parent") != F.col("peer")).select(F.col("_parent").alias("src_peer"), F.col("peer").alias("dst_peer"), F.col("parent_id").alias("src_id"), F.col("record_id").alias("dst_id"), "at")
    edits = known.where(F.col("_parent").isNull() | (F.col("_parent") == F.col("peer"))).select("peer", F.when(F.col("_parent").isNotNull(), F.col("parent_id")).alias("old_id"), F.col("record_id").alias("new_id"), "at")
    deletes = known.where("_gone").select("peer", F.col("record_id").alias("old_id"), F.lit(None).cast("long").alias("new_id"), F.col("_gone_at").alias("at"))
    return Store(record_set, known.select("peer", "record_id", *names), edits.unionByName(deletes), transfers, source=whole)


#: Ids inside a part or a conversation; a group with more rows is an error, not a clash of ids.
STEP = 1_000_000


def numbered_in(group: Column, n: Column) -> Column:
    return F.when(n < STEP, group.cast("long") * STEP + n.cast("long")).otherwise(F.raise_error(F.lit(f"a group has {STEP} rows or more")).cast("long"))


LEDGER = RecordSet("ledger", T.StructType([T.StructField("item", TEXT), T.StructField("maker", TEXT)]))
#: Rank of the parent by the rank n of a record among those of its part.
SHAPES = {"binary": lambda n: F.floor(n / 2), "chain": lambda n: n - 1, "hub": lambda n: F.lit(1)}


def ledger(spark: SparkSession, sf_dir: str, shape: str = "binary") -> Store:
    """Suppliers that pass records of a part on, from ``lineitem`` and ``part``."""
    n = F.row_number().over(Window.partitionBy("l_partkey").orderBy("l_shipdate", "l_orderkey", "l_linenumber", "l_suppkey"))
    lines = spark.read.parquet(f"{sf_dir}/lineitem.parquet").select("l_partkey", "l_suppkey", "l_shipdate", "l_orderkey", "l_linenumber", "l_returnflag", "l_linestatus").withColumn("n", n.cast("long"))
    parent = SHAPES[shape](F.col("n")).cast("long")
    size = F.count("*").over(Window.partitionBy("l_partkey"))
    leaf = {"binary": 2 * F.col("n") > F.col("size"), "chain": F.col("n") == F.col("size"), "hub": F.lit(True)}[shape]
    rows = lines.withColumn("size", size).select(
        F.concat(F.lit("s"), F.col("l_suppkey")).alias("peer"),
        numbered_in(F.col("l_partkey"), F.col("n")).alias("record_id"),
        F.when(F.col("n") > 1, numbered_in(F.col("l_partkey"), parent)).alias("parent_id"),
        F.col("l_shipdate").cast("timestamp").alias("at"),
        "l_partkey",
        (leaf & (F.col("n") > 1) & (F.col("l_returnflag") == "R") & (F.col("l_linestatus") == "F")).alias("gone"),
    )
    parts = spark.read.parquet(f"{sf_dir}/part.parquet").select("p_partkey", F.col("p_name").alias("item"), F.col("p_brand").alias("maker"))
    return derived(rows.join(parts, F.col("l_partkey") == F.col("p_partkey"), "left").drop("l_partkey", "p_partkey"), LEDGER, F.col("gone"), F.col("at") + F.expr("INTERVAL 30 DAYS"))


EVENTS = RecordSet("events", T.StructType([T.StructField("kind", TEXT), T.StructField("amount", T.DoubleType())]))


def event_feed(spark: SparkSession, sf_dir: str) -> Store:
    """Users that copy recent events of one another, in order of time."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", F.col("ts").cast("timestamp").alias("at"), "user_id", "event_type", "value", F.regexp_extract("props", "([0-9]+)", 1).cast("long").alias("j"))
    source = e.select(F.col("event_id").alias("parent_id"), F.col("event_type").alias("_kind"))
    wanted = e.withColumn("parent_id", F.when(F.col("event_type") != "signup", F.col("event_id") - 1 - F.col("j")))
    rows = wanted.join(source, "parent_id", "left").select(
        F.concat(F.lit("u"), F.col("user_id")).alias("peer"), F.col("event_id").alias("record_id"), F.when(F.col("_kind") != "error", F.col("parent_id")).alias("parent_id"), "at", F.col("event_type").alias("kind"), F.col("value").alias("amount")
    )
    return derived(rows, EVENTS, F.col("kind") == "error", F.col("at") + F.expr("INTERVAL 1 SECOND"))


DOCUMENTS = RecordSet("documents", T.StructType([T.StructField("lang", TEXT), T.StructField("n_chars", T.LongType())]))


def document_copies(spark: SparkSession, sf_dir: str) -> Store:
    """Sources that hold the same text: each copied it from the one before it. Texts are equal, not only their hashes."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    earlier = F.lag("doc_id").over(Window.partitionBy("text").orderBy("doc_id"))
    rows = docs.select(F.col("source").alias("peer"), F.col("doc_id").alias("record_id"), earlier.alias("parent_id"), F.timestamp_seconds("doc_id").alias("at"), "lang", "n_chars")
    return derived(rows, DOCUMENTS)


CHATS = RecordSet("chats", T.StructType([T.StructField("conv_id", T.LongType()), T.StructField("turn", T.LongType())]))


def chat_chains(spark: SparkSession, sf_dir: str) -> Store:
    """Turns of conversations, each a copy of the turn before it by the other role."""
    c = spark.read.parquet(f"{sf_dir}/conversations.parquet")
    number = numbered_in(F.col("conv_id"), F.col("turn"))
    rows = c.select(F.col("role").alias("peer"), number.alias("record_id"), F.when(F.col("turn") > 0, number - 1).alias("parent_id"), F.timestamp_seconds(number).alias("at"), "conv_id", "turn")
    return derived(rows, CHATS)


_known: dict[tuple, Store] = {}


def stored(build, spark: SparkSession, sf_dir: str, *args) -> Store:
    """``build``'s store, its relations stored once for the session, as a running network would have them on disk."""
    key = (spark.sparkContext.applicationId, build.__name__, sf_dir, *args)
    if key not in _known:
        s = build(spark, sf_dir, *args)
        _known[key] = Store(s.record_set, cut(s.held, "record_id").df, cut(s.edits).df, cut(s.transfers, "dst_id").df).checked()
        if s.source:
            s.source.drop()
    return _known[key]
