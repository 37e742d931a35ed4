"""Replicas of histories within k hops: shorter traces, recovery of lost peers, and what their upkeep costs.

``near`` holds for each record the ancestors within k steps: (peer, record_id, hops, anc_peer, anc_id). The same table
read the other way holds descendants. It is built by doubling: ancestors within a steps, and those within b steps of the ones at a.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from copytrail.model import Store
from copytrail.operators.trace import seeds, steps
from copytrail.plans.cut import cut


def build(store: Store, k: int, direction: str = "up", through_edits: bool = False) -> DataFrame:
    one = steps(store, direction, through_edits).select("peer", "record_id", F.lit(1).alias("hops"), F.col("next_peer").alias("anc_peer"), F.col("next_id").alias("anc_id"))
    near, radius = cut(one, "record_id").df, 1
    while radius < k:
        more = min(radius, k - radius)
        far = near.where(F.col("hops") == radius).select("peer", "record_id", F.col("anc_peer").alias("_p"), F.col("anc_id").alias("_i"))
        next_ = near.where(F.col("hops") <= more).select(F.col("peer").alias("_p"), F.col("record_id").alias("_i"), F.col("hops").alias("_h"), "anc_peer", "anc_id")
        shifted = far.join(next_, ["_p", "_i"]).select("peer", "record_id", (F.col("_h") + radius).alias("hops"), "anc_peer", "anc_id")
        near, radius = cut(near.union(shifted), "record_id").df, radius + more
    return near


def build_held(store: Store, near: DataFrame) -> DataFrame:
    """What each peer keeps of the versions held within k hops: (peer, record_id, hops) and the ancestor's row."""
    return near.join(store.held.withColumnsRenamed({"peer": "anc_peer", "record_id": "anc_id"}), ["anc_peer", "anc_id"])


def build_edits(store: Store, near: DataFrame) -> DataFrame:
    """What each peer keeps of the edits that made or ended the versions within k hops."""
    touched = store.edits.select(F.col("peer").alias("anc_peer"), F.explode(F.array_distinct(F.array_compact(F.array("old_id", "new_id")))).alias("anc_id"), "old_id", "new_id", "at")
    return near.join(touched, ["anc_peer", "anc_id"])


def define(program, store: Store, k: int) -> DataFrame:
    """A replica by rules: what ``program`` derives within k waves of its recursion."""
    from copytrail.plans.fixpoint import base_relations, evaluate
    from copytrail.plans.rules import recursive, strata

    base, total = base_relations(store), {}
    for group in strata(program):
        rules = [r for r in program.rules if r.head.relation in group]
        look = lambda _, a: total.get(a.relation, base.get(a.relation))
        for _ in range(k if any(recursive(r, group) for r in rules) else 1):
            now: dict[str, list[DataFrame]] = {}
            for r in rules:
                if all(r.body[i].relation in total for i in recursive(r, group)):
                    now.setdefault(r.head.relation, []).append(evaluate(r, look))
            total |= {d: cut(reduce(DataFrame.union, parts).distinct()).df for d, parts in now.items()}
    return total[program.result]


def jumps(near: DataFrame, k: int) -> DataFrame:
    """(peer, record_id, anc_peer, anc_id, hops): from each record to all ancestors at ``k`` hops and to those nearer that have none."""
    has = near.select(F.col("peer").alias("anc_peer"), F.col("record_id").alias("anc_id")).distinct()
    ends = near.where(F.col("hops") < k).join(has, ["anc_peer", "anc_id"], "left_anti")
    return cut(near.where(F.col("hops") == k).unionByName(ends).select("peer", "record_id", "anc_peer", "anc_id", "hops").distinct(), "record_id").df


def origin(store: Store, near: DataFrame, k: int, peer: str, match: Column, confirm: bool = True) -> tuple[DataFrame, int]:
    """(peer) where the matching records were made, and how many other peers' replicas were asked, also where ids have several sources.

    The asking peer jumps to the farthest ancestors that it knows, one on each way; those at k hops are asked next, nearer ones are
    ends. ``confirm``: the ends are asked too, unless a peer's own knowledge already ends there.
    """
    far = jumps(near, k)
    now, ends, contacts = cut(seeds(store, peer, match)), [], 0
    first = True
    while now.rows:
        known = cut(now.side.join(far, ["peer", "record_id"], "left"))
        if not first:
            ends.append(known.df.where("hops IS NULL").select("peer"))
        jump = known.df.where("hops IS NOT NULL").select("anc_peer", "anc_id", "hops").distinct()
        last = jump.where(F.col("hops") < k)
        ends.append(last.select(F.col("anc_peer").alias("peer")))
        now = cut(jump.where(F.col("hops") == k).select(F.col("anc_peer").alias("peer"), F.col("anc_id").alias("record_id")))
        contacts += now.rows + (last.count() if confirm else 0)
        first = False
    none = store.held.select("peer").limit(0)
    return reduce(DataFrame.union, ends, none).distinct(), contacts


def rows_by_peer(near: DataFrame) -> DataFrame:
    """(peer, n_rows): what the replicas cost each peer in storage."""
    return near.groupBy("peer").agg(F.count("*").alias("n_rows"))


def participants(store: Store, k: int) -> DataFrame:
    """(participants, n_updates): how many peers' stores one new copy concerns, the taker's and those of the peers within k hops above
    it. A peer that stands on the way twice is one."""
    near = build(store, k)
    above = near.groupBy("peer", "record_id").agg(F.count_distinct(F.when(F.col("anc_peer") != F.col("peer"), F.col("anc_peer"))).alias("others"))
    taken = store.transfers.select(F.col("dst_peer").alias("peer"), F.col("dst_id").alias("record_id"))
    return taken.join(above, ["peer", "record_id"]).groupBy((F.col("others") + 1).alias("participants")).agg(F.count("*").alias("n_updates"))


def contacts(store: Store, k: int) -> DataFrame:
    """(record_id, root_id, contacts) of every record that was copied: where it was made, and how many replicas are asked on the way.

    Each record leaps to the farthest ancestor that its own replica knows, and on from what that one's replica knows."""
    from copytrail.operators.trace import leap

    far = jumps(build(store, k), k)
    found, _ = leap(far.select(F.col("record_id").alias("id"), F.col("anc_id").alias("up")))
    return found.select(F.col("id").alias("record_id"), F.col("root").alias("root_id"), F.col("hops").alias("contacts"))


def maintain(near: DataFrame, new: DataFrame, k: int) -> DataFrame:
    """``near`` with the copies ``new`` (as ``transfers``): each taker gets the copy and its source's rows, a hop further;
    everything that already descends from a taker gets them too, so copies may arrive before those that they come from."""
    edge = new.select(F.col("dst_peer").alias("peer"), F.col("dst_id").alias("record_id"), F.lit(1).alias("hops"), F.col("src_peer").alias("anc_peer"), F.col("src_id").alias("anc_id"))
    known = near
    todo = cut(edge.join(near.where("hops = 1").select("peer", "record_id", "anc_peer", "anc_id"), ["peer", "record_id", "anc_peer", "anc_id"], "left_anti").select("peer", "record_id", "hops", "anc_peer", "anc_id").distinct())
    while todo.rows:
        all_rows = known.union(todo.df).select("peer", "record_id", "hops", "anc_peer", "anc_id")
        up = all_rows.select(F.col("peer").alias("_p"), F.col("record_id").alias("_i"), F.col("hops").alias("_h"), F.col("anc_peer").alias("_ap"), F.col("anc_id").alias("_ai"))
        lifted = todo.df.join(up, (F.col("anc_peer") == F.col("_p")) & (F.col("anc_id") == F.col("_i"))).select("peer", "record_id", (F.col("hops") + F.col("_h")).alias("hops"), F.col("_ap").alias("anc_peer"), F.col("_ai").alias("anc_id"))
        down = all_rows.select(F.col("peer").alias("_p"), F.col("record_id").alias("_i"), F.col("hops").alias("_h"), F.col("anc_peer").alias("_ap"), F.col("anc_id").alias("_ai"))
        lowered = todo.df.join(down, (F.col("peer") == F.col("_ap")) & (F.col("record_id") == F.col("_ai"))).select(F.col("_p").alias("peer"), F.col("_i").alias("record_id"), (F.col("hops") + F.col("_h")).alias("hops"), "anc_peer", "anc_id")
        fresh = lifted.union(lowered).where(F.col("hops") <= k).distinct()
        known = cut(all_rows).df
        todo = cut(fresh.join(known, fresh.columns, "left_anti"))
    return known


def recover(store: Store, near: DataFrame, lost: list[str]) -> dict[str, DataFrame]:
    """What the others still know of the peers that were ``lost``: their received, sent, held and edits rows.

    Links come from the other end of each copy, and from replicas of peers further down. A record's attributes come
    from a direct copy of it, which was equal when it was taken (``inferred``). Edits are known only through replicas of edits.
    """
    gone = F.col("peer").isin(lost)
    direct = store.received.where(~gone).select(F.col("src_peer"), F.col("peer").alias("dst_peer"), "src_id", F.col("record_id").alias("dst_id"))
    direct = direct.union(store.sent.where(~gone).select(F.col("peer"), "dst_peer", "record_id", "dst_id"))
    mine = near.where(~gone)
    lower = mine.select("peer", "record_id", F.col("hops"), F.col("anc_peer").alias("dst_peer"), F.col("anc_id").alias("dst_id"))
    upper = mine.select("peer", "record_id", (F.col("hops") - 1).alias("hops"), F.col("anc_peer").alias("src_peer"), F.col("anc_id").alias("src_id"))
    known = cut(direct.union(lower.join(upper, ["peer", "record_id", "hops"]).select("src_peer", "dst_peer", "src_id", "dst_id")).distinct()).df
    received = known.where(F.col("dst_peer").isin(lost))
    sent = known.where(F.col("src_peer").isin(lost))
    copies = sent.where(~F.col("dst_peer").isin(lost)).join(store.held.withColumnsRenamed({"peer": "dst_peer", "record_id": "dst_id"}), ["dst_peer", "dst_id"])
    names = store.record_set.attributes.fieldNames()
    replicated = build_held(store, mine).where(F.col("anc_peer").isin(lost)).select(F.col("anc_peer").alias("peer"), F.col("anc_id").alias("record_id"), *names, F.lit(False).alias("inferred"))
    inferred = copies.select(F.col("src_peer").alias("peer"), F.col("src_id").alias("record_id"), *names, F.lit(True).alias("inferred"))
    held = replicated.union(inferred).groupBy("peer", "record_id").agg(F.min_by(F.struct(*names, "inferred"), "inferred").alias("r")).select("peer", "record_id", "r.*")
    edits = build_edits(store, mine).where(F.col("anc_peer").isin(lost)).select(F.col("anc_peer").alias("peer"), "old_id", "new_id", "at").distinct()
    return {"received": received, "sent": sent, "held": held, "edits": edits}


def coverage(store: Store, k: int, lost: list[str]) -> DataFrame:
    """(relation, k, lost, recovered) for the relations of the lost peers."""
    found = recover(store, build(store, k), lost)
    gone = F.col("peer").isin(lost)
    truth = {"received": store.received.where(gone).select("src_peer", F.col("peer").alias("dst_peer"), "src_id", F.col("record_id").alias("dst_id")), "sent": store.sent.where(gone).select(F.col("peer").alias("src_peer"), "dst_peer", F.col("record_id").alias("src_id"), "dst_id"), "held": store.held.where(gone).select("peer", "record_id"), "edits": store.edits.where(gone).select("peer", "old_id", "new_id")}
    parts = []
    for name, rows in truth.items():
        same = reduce(lambda a, b: a & b, [F.col(f"t.{c}").eqNullSafe(F.col(f"f.{c}")) for c in rows.columns])
        hit = rows.alias("t").join(found[name].select(*rows.columns).distinct().alias("f"), same, "left_semi")
        parts.append(rows.agg(F.lit(name).alias("relation"), F.lit(k).alias("k"), F.count("*").alias("lost")).crossJoin(hit.agg(F.count("*").alias("recovered"))))
    return reduce(DataFrame.union, parts)


def advise(store: Store, reads: float, writes: float, most: int = 8, row_cost: float = 0.01) -> DataFrame:
    """(k, read_cost, write_cost, rows, cost) for k = 1..most: contacts of traces against peers and rows of upkeep."""
    from copytrail.operators.trace import origin_of_all

    depths = origin_of_all(store).groupBy("hops").count()
    n = F.sum("count")
    costs = [
        depths.agg(F.lit(k).alias("k"), (F.sum(F.ceil(F.col("hops") / k) * F.col("count")) / n).alias("per_read"), (F.sum(F.when(F.col("hops") > 0, (F.least("hops", F.lit(k)) + 1) * F.col("count"))) / F.sum(F.when(F.col("hops") > 0, F.col("count")))).alias("per_write"), F.sum(F.least("hops", F.lit(k)) * F.col("count")).alias("rows"))
        for k in range(1, most + 1)
    ]
    return reduce(DataFrame.union, costs).withColumn("cost", reads * F.col("per_read") + writes * F.col("per_write") + row_cost * F.col("rows"))
