"""Cuts of lineage that outlive a lost executor: tables in the shared folder that the session names."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from dataclasses import dataclass

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

#: Rows up to which one side of a join may be broadcast. What is broadcast is stored and counted first.
BROADCAST_ROWS = 200_000


def shared_folder(spark: SparkSession) -> str:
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


@dataclass(frozen=True)
class Cut:
    """A stored table and how many rows it has."""

    df: DataFrame
    rows: int
    path: str | None = None

    @property
    def side(self) -> DataFrame:
        """The table as a side of a join: broadcast only if it is known to be small."""
        return F.broadcast(self.df) if self.rows <= BROADCAST_ROWS else self.df

    def drop(self) -> None:
        """Deletes the files; what was made of them is stored itself."""
        if self.path:
            path = self.df.sparkSession._jvm.org.apache.hadoop.fs.Path(self.path)
            path.getFileSystem(self.df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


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


def cut(df: DataFrame, cluster_by: str | None = None, files: int | None = None, path: str | None = None) -> Cut:
    """``df`` written and read again; the same job counts its rows. ``cluster_by`` deals and sorts the rows by a key."""
    spark, path, seen = df.sparkSession, path or shared_folder(df.sparkSession), Observation()
    if cluster_by:
        df = (df.repartition(files, cluster_by) if files else df.repartition(cluster_by)).sortWithinPartitions(cluster_by)
    with shuffles_removed(spark):
        df.observe(seen, F.count(F.lit(1)).alias("n")).write.parquet(path)
    stored = spark.read.schema(df.schema).parquet(path)
    return Cut(stored, observed(seen, stored.count), path)


def observed(seen: Observation, otherwise: Callable[[], int]) -> int:
    """The count that was observed. A plan that shrank to an empty table observes nothing, and an observation can be lost:
    then ``otherwise`` counts, from the footers of what was written."""
    try:
        return seen.get["n"]
    except Py4JJavaError:
        return otherwise()


def broadcast_checked(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """A stored table, marked for broadcast if it is counted to have no more than ``rows`` rows."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df
