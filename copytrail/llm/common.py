"""Pieces that the text operators share: table loading, local bindings inside a row, the shared folder."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII letters, for folding case without touching other letters.
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = "abcdefghijklmnopqrstuvwxyz"
#: A word is a run of anything but ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def bind(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` over ``value``, which is worked out once for each row.

    The optimizer may copy a column's expression into every place that names it, lambdas included; the
    variable of a lambda over a one-element array is never copied.
    """
    return F.transform(F.array(value), body)[0]


def once(df: DataFrame, name: str, value: Column) -> DataFrame:
    """``df`` with the column ``name``, worked out once for each row even if a filter on it follows.

    Filters move below projections and take the whole expression with them; they stay above a generator.
    """
    return df.select("*", F.explode(F.array(value)).alias(name))


def fold_ascii(word: Column) -> Column:
    """A-Z become a-z and nothing else changes; the slow mapping runs only where ``lower`` changes something."""
    return F.when(F.lower(word) == word, word).otherwise(F.translate(word, UPPER, LOWER))


def shared_folder(spark: SparkSession) -> str:
    """A fresh folder under the checkpoint folder that the session names; a temporary one only in local mode, where none is set."""
    context = spark.sparkContext
    root = spark.conf.get("spark.checkpoint.dir", None) or context.getConf().get("spark.checkpoint.dir")
    if not root:
        held = context._jsc.sc().getCheckpointDir()
        root = held.get() if held.isDefined() else None
    if not root:
        if not context.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        root = tempfile.mkdtemp(prefix="copytrail-")
        atexit.register(shutil.rmtree, root, ignore_errors=True)
        root = f"file://{root}"
        context.setCheckpointDir(root)
    return f"{root.rstrip('/')}/copytrail-{uuid.uuid4().hex}"


@contextmanager
def shuffles_removed(spark: SparkSession) -> Iterator[None]:
    """What is written in here leaves no shuffle files behind; else they stay until the driver collects its garbage."""
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    was = spark.conf.get(key, None)
    spark.conf.set(key, "true")
    try:
        yield
    finally:
        spark.conf.unset(key) if was is None else spark.conf.set(key, was)


def settle(df: DataFrame, sort_within: list[str] | None = None) -> DataFrame:
    """``df`` written to the shared folder and read again: a cut of its lineage that outlives any executor."""
    spark, path = df.sparkSession, shared_folder(df.sparkSession)
    with shuffles_removed(spark):
        (df.sortWithinPartitions(*sort_within) if sort_within else df).write.parquet(path)
    stored = spark.read.schema(df.schema).parquet(path)
    stored._settled = path
    return stored


def discard(*stored: DataFrame | None) -> None:
    """Removes settled tables that nothing reads any more: what was made of them is settled itself."""
    for df in stored:
        if path := getattr(df, "_settled", None):
            jvm = df.sparkSession._jvm.org.apache.hadoop.fs.Path(path)
            jvm.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(jvm, True)


def text_or_empty(column: str = "text") -> Column:
    return F.coalesce(F.col(column), F.lit(""))


#: Rows and stored bytes up to which a side of a join may be broadcast; beyond either the join shuffles both sides.
BROADCAST_ROWS, BROADCAST_BYTES = 200_000, 16 << 20
#: Stored bytes that cannot hold too many rows with distinct keys: these are not counted.
TINY_BYTES = 1 << 20


def stored_bytes(df: DataFrame) -> int:
    """The size of the files that ``df`` reads, by the columns that it takes of them; it is known without a job."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def broadcast_if_small(df: DataFrame, rows: int = BROADCAST_ROWS, size: int = BROADCAST_BYTES) -> DataFrame:
    """``df`` marked for broadcast if its files are no larger than ``size`` and it is counted to have no more than ``rows`` rows.

    Count what is stored, not a plan: joins and aggregates are taken to be larger than they are, and are not broadcast."""
    stored = stored_bytes(df)
    return F.broadcast(df) if stored <= min(size, TINY_BYTES) or (stored <= size and df.limit(rows + 1).count() <= rows) else df


#: Bits by which rows are told apart before a shuffle: ``MAP_ROWS`` rows of as many bits as ``bitmap_construct_agg`` has.
MAP_ROWS, MAP_BITS = 1024, 32768


def _marked(df: DataFrame, keys: DataFrame, key: str) -> DataFrame:
    """``df`` with ``_likely``: false only where no key is equal. The map that says so has the same size whatever the keys are."""
    slot = F.pmod(F.xxhash64(key), F.lit(MAP_ROWS * MAP_BITS))
    placed = keys.select((slot / MAP_BITS).cast("int").alias("_at"), (slot % MAP_BITS).alias("_bit"))
    bits = settle(placed.groupBy("_at").agg(F.bitmap_construct_agg("_bit").alias("_bits")))
    at, bit = (slot / MAP_BITS).cast("int"), slot % MAP_BITS
    byte = F.conv(F.hex(F.substring("_bits", (bit / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    likely = F.coalesce(F.call_function("bit_get", byte, (bit % 8).cast("int")) == 1, F.lit(False))
    return df.withColumn("_at", at).join(F.broadcast(bits), "_at", "left").select(*df.columns, likely.alias("_likely"))


def among(df: DataFrame, keys: DataFrame, key: str) -> DataFrame:
    """The rows of ``df`` whose ``key`` is one of the stored ``keys``. If these are many, rows that are surely none are not shuffled."""
    if (side := broadcast_if_small(keys)) is not keys:
        return df.join(side, key, "left_semi").select(*df.columns)
    return _marked(df, keys, key).where("_likely").select(*df.columns).join(keys, key, "left_semi").select(*df.columns)


def not_among(df: DataFrame, keys: DataFrame, key: str) -> DataFrame:
    """The other rows of ``df``: those that are surely none of ``keys`` stay where they are."""
    if (side := broadcast_if_small(keys)) is not keys:
        return df.join(side, key, "left_anti").select(*df.columns)
    marked = _marked(df, keys, key)
    unsure = marked.where("_likely").select(*df.columns).join(keys, key, "left_anti").select(*df.columns)
    return marked.where("NOT _likely").select(*df.columns).unionByName(unsure)


@contextmanager
def few_rows(spark: SparkSession, rows: int = 1000, size: str = "32m") -> Iterator[None]:
    """Bounds what a worker gets at a time; long texts and sets make large batches otherwise."""
    wanted = {"spark.sql.execution.arrow.maxRecordsPerBatch": str(rows), "spark.sql.execution.arrow.maxBytesPerBatch": size}
    was = {k: spark.conf.get(k) for k in wanted}
    for k, v in wanted.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in was.items():
            spark.conf.set(k, v)
