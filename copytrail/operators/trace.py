"""Traces of copies over the whole network at once: up to where a record was made, down to where its copies end.

Up and down are one walk with the sides of a copy exchanged. A walk from chosen records goes in waves: what the last
wave reached is small and joined with the copies at the peers it names. A trace of every record goes by pointer
leaping instead, which doubles the distance in each round.
"""

from __future__ import annotations

import math
import uuid
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from copytrail.model import Store
from copytrail.operators.layers import visible
from copytrail.plans.cut import BROADCAST_ROWS, Cut, cut, shared_folder, shuffles_removed
from copytrail.plans.fixpoint import MOST_WAVES


def steps(store: Store, direction: str = "up", through_edits: bool = False) -> DataFrame:
    """(peer, record_id, next_peer, next_id, at, kind): one step of the walk from a record."""
    if store.buckets and not through_edits:
        mirror, other = (store.mirrors[0], "src") if direction == "up" else (store.mirrors[1], "dst")
        return mirror.select("peer", "record_id", F.col(f"{other}_peer").alias("next_peer"), F.col(f"{other}_id").alias("next_id"), "at", F.lit("copy").alias("kind"), "bucket")
    t = store.transfers.select(F.col("dst_peer").alias("a"), F.col("dst_id").alias("x"), F.col("src_peer").alias("b"), F.col("src_id").alias("y"), "at", F.lit("copy").alias("kind"))
    if through_edits:
        e = store.edits.where("old_id IS NOT NULL AND new_id IS NOT NULL")
        t = t.union(e.select("peer", "new_id", "peer", "old_id", "at", F.lit("edit")))
    up = ["a", "x", "b", "y"] if direction == "up" else ["b", "y", "a", "x"]
    return t.select(*[F.col(c).alias(n) for c, n in zip(up, ("peer", "record_id", "next_peer", "next_id"), strict=True)], "at", "kind")


def seeds(store: Store, peer: str, match: Column, visible_only: bool = False) -> DataFrame:
    """The records of ``peer`` that match, hidden versions too unless told otherwise."""
    rows = visible(store) if visible_only else store.held
    return rows.where((F.col("peer") == peer) & match).select("peer", "record_id")


def bucket_of(record_id: str, buckets: int) -> Column:
    return F.pmod(F.xxhash64(record_id), F.lit(buckets)).cast("int")


def pruned(step: DataFrame, now: Cut, buckets: int) -> DataFrame:
    """``step`` in the buckets that a wave names: a list of ``buckets`` numbers at most, which the scan's partitions are chosen by."""
    if not buckets:
        return step
    wanted = [r[0] for r in now.df.select(bucket_of("record_id", buckets)).distinct().collect()]
    return step.where(F.col("bucket").isin(wanted)).drop("bucket")


def walk(start: DataFrame, step: DataFrame, forest: bool = False, carry: dict[str, tuple[Column, Column]] | None = None, buckets: int = 0) -> DataFrame:
    """All (peer, record_id, hops) that ``step`` reaches from ``start`` in one step or more.

    ``carry``: columns of the start that travel along, each as (value at the start, value after a step). Rows that were reached
    before are left out of the next wave unless ``forest`` says that nothing is reached twice.
    """
    carry = carry or {}
    now = cut(start.select("peer", "record_id", *[c[0].alias(k) for k, c in carry.items()], F.lit(0).alias("hops")).distinct())
    found: list[Cut] = []
    schema = now.df.limit(0)
    while now.rows:
        after = [c[1].alias(k) for k, c in carry.items()]
        nxt = now.side.join(pruned(step, now, buckets), ["peer", "record_id"])
        nxt = nxt.select(F.col("next_peer").alias("peer"), F.col("next_id").alias("record_id"), *after, (F.col("hops") + 1).alias("hops"))
        if not forest:
            nxt = nxt.dropDuplicates(["peer", "record_id"])
            if found:
                nxt = nxt.join(reduce(DataFrame.union, [c.df.select("peer", "record_id") for c in found]), ["peer", "record_id"], "left_anti")
        now = cut(nxt)
        if now.rows:
            found.append(now)
        if len(found) > MOST_WAVES:
            raise RuntimeError("the walk does not end; an id descends from itself")
    return reduce(DataFrame.union, [c.df for c in found]) if found else schema


def _ends(reached: DataFrame, step: DataFrame) -> DataFrame:
    return reached.join(step.select("peer", "record_id").distinct(), ["peer", "record_id"], "left_anti")


def trace(store: Store, peer: str, match: Column, direction: str, through_edits: bool = False, include_seed: bool = False, visible_only: bool = False) -> DataFrame:
    """(peer, record_id, hops) of the records at which the walk ends."""
    step = steps(store, direction, through_edits)
    start = seeds(store, peer, match, visible_only)
    reached = walk(start, step, store.forest and direction == "up", buckets=0 if through_edits else store.buckets)
    if include_seed:
        reached = reached.union(start.withColumn("hops", F.lit(0)))
    return _ends(reached, step)


def origin(store: Store, peer: str, match: Column, **options) -> DataFrame:
    """The peers that first made the matching records of ``peer``; empty if it made them itself."""
    return trace(store, peer, match, "up", **options).select("peer").distinct()


def frontier(store: Store, peer: str, match: Column, **options) -> DataFrame:
    """The peers at which copies of the matching records of ``peer`` end; empty if nobody copied them."""
    return trace(store, peer, match, "down", **options).select("peer").distinct()


def editors(store: Store, peer: str, match: Column) -> DataFrame:
    """(peer, n_edits): who changed the matching records on their way, and how often."""
    step = steps(store, "up", True)
    reached = walk(seeds(store, peer, match), step).unionByName(seeds(store, peer, match).withColumn("hops", F.lit(0))).dropDuplicates(["peer", "record_id"])
    return reached.join(step.where("kind = 'edit'"), ["peer", "record_id"]).groupBy("peer").agg(F.count("*").alias("n_edits"))


def paths(store: Store, start: DataFrame, through_edits: bool = False, times: bool = True) -> DataFrame:
    """(record_id, path, times): from each start up to where it was made, as arrays of peers' ids and of times, the latter unless
    ``times`` is false. In a forest the paths of many records are made from the top, each once; else every wave repeats all of a path that it goes on with."""
    step = steps(store, "up", through_edits)
    if store.forest and not start.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS:
        return _paths_from_top(start, step, times)
    first = F.array(F.concat_ws(":", "peer", "record_id"))
    carried = {"seed": (F.col("record_id"), F.col("seed")), "path": (first, F.array_append("path", F.concat_ws(":", "next_peer", "next_id")))}
    if times:
        carried["times"] = (F.array().cast("array<timestamp>"), F.array_append("times", F.col("at")))
    reached = walk(start, step, True, carried)
    alone = start.select("peer", "record_id", F.col("record_id").alias("seed"), *[carried[k][0].alias(k) for k in list(carried)[1:]], F.lit(0).alias("hops"))
    return _ends(reached.union(alone), step).select(F.col("seed").alias("record_id"), *list(carried)[1:])


def _paths_from_top(start: DataFrame, step: DataFrame, times: bool) -> DataFrame:
    """``paths`` in a forest, by waves downwards: a wave holds the paths of the records that are as deep, so each is stored once."""
    end = ["peer", "record_id"]
    wanted = cut(start.select(*end).distinct().withColumn("wanted", F.lit(True)))
    flagged = cut(step.select(*end, "next_peer", "next_id", *["at"][: int(times)]).join(wanted.df, end, "left").withColumn("wanted", F.coalesce("wanted", F.lit(False))))
    tops = wanted.df.unionByName(flagged.df.select(F.col("next_peer").alias("peer"), F.col("next_id").alias("record_id"), F.lit(False).alias("wanted"))).groupBy(*end).agg(F.max("wanted").alias("wanted"))
    own = F.array(F.concat_ws(":", *end))
    carried = {"path": (own, F.concat(F.array(F.concat_ws(":", *end)), "path"))}
    if times:
        carried["times"] = (F.array().cast("array<timestamp>"), F.concat(F.array("at"), "times"))
    now = cut(tops.join(flagged.df.select(*end), end, "left_anti").select(*end, "wanted", *[c[0].alias(k) for k, c in carried.items()]))
    waves = []
    while now.rows:
        waves.append(now.df)
        if len(waves) > MOST_WAVES:
            raise RuntimeError("the walk does not end; an id descends from itself")
        above = now.df.select(F.col("peer").alias("next_peer"), F.col("record_id").alias("next_id"), *carried)
        side = F.broadcast(above) if now.rows <= BROADCAST_ROWS else above
        now = cut(flagged.df.join(side, ["next_peer", "next_id"]).select(*end, "wanted", *[c[1].alias(k) for k, c in carried.items()]))
    found = reduce(DataFrame.union, waves).where("wanted") if waves else start.sparkSession.createDataFrame([], now.df.schema)
    if found.count() != wanted.rows:
        raise RuntimeError("the walk does not end; an id descends from itself")
    flagged.drop()
    wanted.drop()
    return found.select("record_id", *carried)


def leap(edges: DataFrame, weights: tuple[str, ...] = ()) -> tuple[DataFrame, int]:
    """For every id of ``edges`` (id, up, *weights): (id, root, hops, *sums of weights) and the number of rounds.

    Each round replaces an ancestor by that ancestor's ancestor, so distances double. Rows whose ancestor is a root
    leave the rounds; they stay as a table that others leap over. An id with two parents is refused, and so is one that descends
    from itself: no path without a loop is longer than the ids are many, which bounds the rounds.
    """
    if not edges.groupBy("id").count().where("count > 1").isEmpty():
        raise ValueError("an id has several sources; use walk")
    names = ("hops", *weights)
    first = edges.select("id", F.col("up").alias("root"), F.lit(1).cast("long").alias("hops"), *[F.col(w).cast("long").alias(w) for w in weights])
    active, done, rounds = cut(first, "root"), [], 0
    most = math.ceil(math.log2(active.rows + 1)) + 1
    while active.rows:
        rounds += 1
        if rounds > most:
            raise ValueError(f"the id {active.df.first()['id']!r} descends from itself")
        known = reduce(DataFrame.union, [active.df, *[c.df for c in done]])
        above = known.select(F.col("id").alias("root"), F.col("root").alias("_root"), *[F.col(n).alias(f"_{n}") for n in names])
        leaped = cut(active.df.join(above, "root", "left").select("id", F.coalesce("_root", "root").alias("root"), *[(F.col(n) + F.coalesce(f"_{n}", F.lit(0))).alias(n) for n in names], F.col("_root").isNull().alias("_done")))
        finished = leaped.df.where("_done").drop("_done")
        done.append(Cut(finished, leaped.rows))
        rest = leaped.df.where("NOT _done").drop("_done")
        active = Cut(rest, rest.count())
    return reduce(DataFrame.union, [c.df for c in done]) if done else first, rounds


def origin_of_all(store: Store, through_edits: bool = False) -> DataFrame:
    """(record_id, root_id, root_peer, hops, copies, edits) of every held record; its own root if it was made where it is."""
    step = steps(store, "up", through_edits)
    edges = step.select(F.col("record_id").alias("id"), F.col("next_id").alias("up"), (F.col("kind") == "copy").cast("long").alias("copies"))
    found, _ = leap(edges, ("copies",))
    rows = store.held.select("record_id").join(found.withColumnRenamed("id", "record_id"), "record_id", "left")
    filled = rows.select("record_id", F.coalesce("root", "record_id").alias("root_id"), F.coalesce("hops", F.lit(0)).alias("hops"), F.coalesce("copies", F.lit(0)).alias("copies"))
    peers = store.held.select(F.col("record_id").alias("root_id"), F.col("peer").alias("root_peer"))
    return filled.join(peers, "root_id").select("record_id", "root_id", "root_peer", "hops", "copies", (F.col("hops") - F.col("copies")).alias("edits"))


def frontier_of_all(store: Store) -> DataFrame:
    """(root_id, n_ends, n_peers) of every record that was copied from its maker: where its copies end."""
    roots = origin_of_all(store).where("hops > 0")
    last = roots.join(store.transfers.select(F.col("src_id").alias("record_id")).distinct(), "record_id", "left_anti")
    return last.join(store.held.select("record_id", "peer"), "record_id").groupBy("root_id").agg(F.count("*").alias("n_ends"), F.countDistinct("peer").alias("n_peers"))


#: Copies of one bucket of the central store.
CENTRAL_ROWS = 500_000


def origin_by_sql(store: Store, most: int = 1000) -> DataFrame:
    """(record_id, root_id, hops) by one recursive query of Spark SQL, as a central store would do it; forests only.

    The query goes down from where records were made, so it derives each record once. Copies lie in buckets by their source: a
    level deals its own rows to them and moves no copy."""
    spark, table = store.spark, f"central_{uuid.uuid4().hex}"
    ids = cut(store.held.select("record_id").distinct().withColumn("held", F.lit(True)))
    moved = store.transfers.select("src_id", "dst_id")
    edges = cut(moved.join(ids.df.select(F.col("record_id").alias("dst_id"), "held"), "dst_id", "left").select("src_id", "dst_id", F.coalesce("held", F.lit(False)).alias("held")))
    buckets = max(8, math.ceil(edges.rows / CENTRAL_ROWS))
    path = shared_folder(spark)
    with shuffles_removed(spark):
        edges.df.repartition(buckets, "src_id").write.bucketBy(buckets, "src_id").option("path", path).saveAsTable(table)
    points = ids.df.unionByName(edges.df.select(F.col("src_id").alias("record_id"), F.lit(False).alias("held"))).groupBy("record_id").agg(F.max("held").alias("held"))
    tops = cut(points.join(edges.df.select(F.col("dst_id").alias("record_id")), "record_id", "left_anti"))
    tops.df.createOrReplaceTempView(f"{table}_tops")
    was = spark.conf.get("spark.sql.cteRecursionRowLimit", None)
    spark.conf.set("spark.sql.cteRecursionRowLimit", "-1")
    try:
        rows = spark.sql(f"""
            WITH RECURSIVE down(record_id, root_id, hops, held) MAX RECURSION LEVEL {most} AS (
              SELECT record_id, record_id, 0L, held FROM {table}_tops
              UNION ALL SELECT /*+ SHUFFLE_HASH(d) */ t.dst_id, d.root_id, d.hops + 1, t.held FROM down d JOIN {table} t ON t.src_id = d.record_id)
            SELECT record_id, root_id, hops FROM down WHERE held""")
        found = cut(rows)
    finally:
        spark.conf.unset("spark.sql.cteRecursionRowLimit") if was is None else spark.conf.set("spark.sql.cteRecursionRowLimit", was)
        spark.catalog.dropTempView(f"{table}_tops")
        spark.sql(f"DROP TABLE IF EXISTS {table}")
        for stored in (Cut(edges.df, 0, path), edges, tops):
            stored.drop()
    if found.rows != ids.rows:
        raise ValueError(f"{ids.rows} records are held and {found.rows} are reached: an id has several sources or descends from itself")
    ids.drop()
    return found.df


def link_walk(neighbours: DataFrame, peer: str) -> DataFrame:
    """(peer, hops): what a query touches that follows links between neighbouring peers instead of copies."""
    both = neighbours.select("src_peer", "dst_peer").union(neighbours.select("dst_peer", "src_peer")).distinct()
    step = both.select(F.col("src_peer").alias("peer"), F.lit(0).alias("record_id"), F.col("dst_peer").alias("next_peer"), F.lit(0).alias("next_id"))
    start = neighbours.sparkSession.createDataFrame([(peer, 0)], "peer string, record_id int")
    return walk(start, cut(step).df).select("peer", "hops")
