"""The experiments: each method, variant, baseline and measure on the running example and on derived histories.

``QUERIES`` has a function (spark, sf_dir) for each, ``ORACLES`` the same as SQL over the raw tables, written apart from
the engine: it derives the histories again and walks them by recursive queries.
"""

from __future__ import annotations

import re
from collections.abc import Callable
from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from copytrail.functions.history import as_of, numeric_peer, path_text, valid_during, version_intervals
from copytrail.model import Store
from copytrail.operators import layers, replicas, rollups, trace
from copytrail.plans import fixpoint, magic, placing, rules
from copytrail.plans.network import ask
from copytrail.plans.cut import broadcast_checked, cut, shared_folder
from copytrail.sources import histories as h
from copytrail.streaming import windows
from copytrail.streaming.continual import FOLLOW_VERSIONS, Continual, follow, polling, slices

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    """Registers a query and its SQL, in which the names ``at`` and ``end`` are quoted: they are reserved there."""

    def register(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = re.sub(r"\bat\b", '"at"', re.sub(r"\bAS end\b", 'AS "end"', sql))
        return f

    return register


# --- histories in SQL ---------------------------------------------------------------------------------------------

_value = lambda v: "NULL" if v is None else f"'{v}'" if isinstance(v, str) else f"DATE '2000-01-{v:02d}'"
_rows = lambda rows: ", ".join("(" + ", ".join(map(_value, r)) + ")" for r in rows)
EXAMPLE = f"""WITH RECURSIVE held(peer, record_id, title, author) AS (VALUES {_rows(h.EXAMPLE_HELD)}),
edits(peer, old_id, new_id, at) AS (VALUES {_rows(h.EXAMPLE_EDITS)}),
transfers(src_peer, dst_peer, src_id, dst_id, at) AS (VALUES {_rows(h.EXAMPLE_TRANSFERS)})"""
LATER = EXAMPLE.replace(f"VALUES {_rows(h.EXAMPLE_TRANSFERS)}", f"VALUES {_rows([*h.EXAMPLE_TRANSFERS, h.EXAMPLE_LATER])}")
_STORE = """linked AS (SELECT r.*, q.peer AS parent_peer FROM recs r LEFT JOIN recs q ON r.parent = q.id),
transfers AS (SELECT parent_peer AS src_peer, peer AS dst_peer, parent AS src_id, id AS dst_id, at FROM linked WHERE parent_peer <> peer),
edits AS (SELECT peer, CASE WHEN parent_peer IS NOT NULL THEN parent END AS old_id, id AS new_id, at FROM linked WHERE parent_peer IS NULL OR parent_peer = peer UNION ALL SELECT peer, id, NULL, gone_at FROM linked WHERE gone)"""
_SHAPE = {"binary": ("n // 2", "2 * n > size"), "chain": ("n - 1", "n = size"), "hub": ("1", "TRUE")}


def ledger_sql(shape: str = "binary") -> str:
    parent, leaf = _SHAPE[shape]
    return f"""WITH RECURSIVE ranked AS (
  SELECT l_partkey AS pk, row_number() OVER (PARTITION BY l_partkey ORDER BY l_shipdate, l_orderkey, l_linenumber, l_suppkey) AS n, count(*) OVER (PARTITION BY l_partkey) AS size,
    's' || l_suppkey AS peer, l_shipdate AS at, l_returnflag = 'R' AND l_linestatus = 'F' AS back FROM lineitem),
recs AS (SELECT pk * 1000000 + n AS id, pk, peer, at, CASE WHEN n > 1 THEN pk * 1000000 + {parent} END AS parent, n > 1 AND back AND {leaf} AS gone, at + INTERVAL 30 DAY AS gone_at FROM ranked),
held AS (SELECT peer, id AS record_id, p_name AS item, p_brand AS maker FROM recs LEFT JOIN part ON pk = p_partkey),
{_STORE}"""


FEED = f"""WITH RECURSIVE ev AS (SELECT event_id, ts, user_id, event_type, value, regexp_extract(props, '([0-9]+)', 1)::BIGINT AS j FROM events),
recs AS (SELECT e.event_id AS id, 'u' || e.user_id AS peer, e.ts AS at, CASE WHEN e.event_type <> 'signup' AND p.event_type <> 'error' THEN p.event_id END AS parent,
  e.event_type = 'error' AS gone, e.ts + INTERVAL 1 SECOND AS gone_at FROM ev e LEFT JOIN ev p ON p.event_id = e.event_id - 1 - e.j),
held AS (SELECT peer, id AS record_id FROM recs),
{_STORE}"""
DOCS = f"""WITH RECURSIVE recs AS (SELECT doc_id AS id, source AS peer, to_timestamp(doc_id) AS at, lag(doc_id) OVER (PARTITION BY text ORDER BY doc_id) AS parent, FALSE AS gone, to_timestamp(doc_id) AS gone_at FROM documents),
held AS (SELECT peer, id AS record_id FROM recs),
{_STORE}"""
CHATS = f"""WITH RECURSIVE recs AS (SELECT conv_id * 1000000 + turn AS id, conv_id, turn, role AS peer, to_timestamp(turn) AS at, CASE WHEN turn > 0 THEN conv_id * 1000000 + turn - 1 END AS parent, FALSE AS gone, to_timestamp(turn) AS gone_at FROM conversations),
held AS (SELECT peer, id AS record_id FROM recs),
{_STORE}"""
UP = "up AS (SELECT record_id AS id, record_id AS root, 0::BIGINT AS hops FROM held UNION ALL SELECT u.id, t.src_id, u.hops + 1 FROM up u JOIN transfers t ON t.dst_id = u.root)"
ROOTS = "roots AS (SELECT up.id, up.root, up.hops, k.peer AS root_peer FROM up JOIN held k ON k.record_id = up.root WHERE NOT EXISTS (SELECT 1 FROM transfers t WHERE t.dst_id = up.root))"


def _trace_sql(prefix: str, seed: str, direction: str) -> str:
    a, b = ("dst", "src") if direction == "up" else ("src", "dst")
    return f"""{prefix}, seen AS (SELECT t.{b}_peer AS peer, t.{b}_id AS id FROM transfers t WHERE t.{a}_id IN (SELECT record_id FROM held WHERE {seed})
  UNION SELECT t.{b}_peer, t.{b}_id FROM seen s JOIN transfers t ON t.{a}_id = s.id)
SELECT DISTINCT peer FROM seen s WHERE NOT EXISTS (SELECT 1 FROM transfers t WHERE t.{a}_id = s.id)"""


# --- running example ----------------------------------------------------------------------------------------------

def _match():
    return (F.col("title") == "t1") & (F.col("author") == "a1")


_LEAF, _TOP = 15, 1
_SEED = "(peer, item, maker) IN (SELECT (peer, item, maker) FROM held WHERE record_id = {})"
#: The first record of part 1, its fourth, which came in two steps, and a time by which some copies were made.
_MADE, _COPIED, _EARLY = 1_000_001, 1_000_004, "1998-01-01"
_EXAMPLE_SEED = "peer = 'A' AND title = 't1' AND author = 'a1'"


@query(f"{ledger_sql()} SELECT peer, record_id, item, maker FROM held WHERE NOT EXISTS (SELECT 1 FROM edits e WHERE e.peer = held.peer AND e.old_id = held.record_id)")
def example_visible(spark: SparkSession, sf_dir: str) -> DataFrame:
    return layers.visible(_ledger(spark, sf_dir)).select("peer", "record_id", "item", "maker")


@query(f"{ledger_sql()} SELECT src_peer, dst_peer, src_id, dst_id, strftime(at, '%Y-%m-%d') AS at FROM transfers UNION SELECT src_peer, dst_peer, src_id, dst_id, strftime(at, '%Y-%m-%d') FROM transfers")
def example_global_transfers(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _ledger(spark, sf_dir)
    return layers.merged_transfers(s.received, s.sent).withColumn("at", F.date_format("at", "yyyy-MM-dd"))


@query(_trace_sql(ledger_sql(), _SEED.format(_COPIED), "up"))
def example_origin(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two steps up, by the rule engine."""
    s = _ledger(spark, sf_dir)
    peer, _, values = _asked(s, _COPIED)
    return fixpoint.run(rules.origin(peer, *values), s)[0].toDF("peer")


@query(_trace_sql(ledger_sql().replace("parent_peer <> peer)", f"parent_peer <> peer AND at <= TIMESTAMP '{_EARLY}')"), _SEED.format(_MADE), "down"))
def example_frontier_before(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Where the copies of a record ended at a time, by the rule engine."""
    s = _ledger(spark, sf_dir)
    peer, _, values = _asked(s, _MADE)
    then = replace(s, transfers=s.transfers.where(F.col("at") <= F.lit(_EARLY).cast("timestamp")), mirrors=None, buckets=0)
    return fixpoint.run(rules.frontier(peer, *values), then)[0].toDF("peer")


@query(_trace_sql(ledger_sql(), _SEED.format(_MADE), "down"))
def example_frontier_after(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Where they end after all later copies."""
    s = _ledger(spark, sf_dir)
    peer, _, values = _asked(s, _MADE)
    return fixpoint.run(rules.frontier(peer, *values), s)[0].toDF("peer")


@query("SELECT * FROM (VALUES (1, 2, 'D'), (2, 1, 'D')) AS v(k, contacts, peer)")
def example_k2_jump(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many peers are asked with replicas of radius 1 and 2."""
    s = h.example(spark)
    found = [(k, *replicas.origin(s, replicas.build(s, k), k, "A", _match())) for k in (1, 2)]
    return reduce(DataFrame.union, [df.select(F.lit(k).alias("k"), F.lit(n).alias("contacts"), "peer") for k, df, n in found])


@query("SELECT wave, peer, delta_rows::BIGINT AS delta_rows, iterations FROM (VALUES (0, 'A', 1, 1), (1, 'B', 1, 1), (2, 'D', 0, 2)) AS v(wave, peer, delta_rows, iterations)")
def example_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The calls of the origin question: two forwards, and two iterations at the last peer."""
    return ask(rules.origin("A", "t1", "a1"), h.example(spark), "A").calls.select("wave", "peer", "delta_rows", "iterations")


def _kept(s: Store) -> DataFrame:
    """(relation, peer, n): the rows that each peer keeps."""
    kept = {"held": s.held, "edits": s.edits, "received": s.received, "sent": s.sent}
    return reduce(DataFrame.union, [df.groupBy("peer").agg(F.count("*").alias("n")).select(F.lit(k).alias("relation"), "peer", "n") for k, df in kept.items()])


@query(f"""{ledger_sql()}, read(program, relation, peer) AS (SELECT 'origin', 'received', dst_peer FROM transfers UNION ALL SELECT 'frontier', 'sent', src_peer FROM transfers UNION ALL SELECT p, 'held', peer FROM held, (VALUES ('origin'), ('frontier')) AS v(p))
SELECT program, 'held' || repeat(' ' || max(relation) FILTER (WHERE relation <> 'held'), 3) AS readings, count(DISTINCT peer) AS n_peers, sum(CASE WHEN relation = 'held' THEN 1 ELSE 3 END)::BIGINT AS n_rows FROM read GROUP BY program""")
def example_placement(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Where the executable form of both questions reads its atoms, given the rows of each relation: at how many peers, and how many rows."""
    kept = cut(_kept(_ledger(spark, sf_dir))).df
    rows = {r["relation"]: r["n"] for r in kept.groupBy("relation").agg(F.sum("n").alias("n")).collect()}
    out = []
    for name, program in (("origin", rules.origin("A", "t1", "a1")), ("frontier", rules.frontier("A", "t1", "a1"))):
        read = [a.relation for r in placing.place(program, rows).rules for a in r.body if a.place is not None]
        out.append((name, " ".join(read), kept.where(F.col("relation").isin(read)).select("peer").distinct().count(), sum(rows.get(k, 0) for k in read)))
    return spark.createDataFrame(out, "program string, readings string, n_peers long, n_rows long")


@query(f"{ledger_sql()} SELECT program, 3 AS n_rules, 9 AS n_atoms, (SELECT count(*) FROM held) + 3 * (SELECT count(*) FROM transfers) AS n_rows FROM (VALUES ('origin'), ('frontier')) AS v(program)")
def program_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rules and atoms of both questions, and the rows of the relations that their atoms stand for."""
    kept = _kept(_ledger(spark, sf_dir)).groupBy("relation").agg(F.sum("n").alias("n")).collect()
    rows = {{"received": "transfers"}.get(r["relation"], r["relation"]): r["n"] for r in kept}
    out = []
    for name, program in (("origin", rules.origin("A", "t1", "a1")), ("frontier", rules.frontier("A", "t1", "a1"))):
        size, stored = program.size(), [a.relation for r in program.rules for a in r.positive + r.negative if a.relation not in program.derived]
        out.append((name, size["rules"], size["atoms"], sum(rows.get(k, 0) for k in stored)))
    return spark.createDataFrame(out, "program string, n_rules int, n_atoms int, n_rows long")


# --- ledger of parts ----------------------------------------------------------------------------------------------


def _ledger(spark: SparkSession, sf_dir: str, shape: str = "binary") -> Store:
    return h.stored(h.ledger, spark, sf_dir, shape)


def _asked(store: Store, record_id: int):
    """Who asks, and for which attributes: those of one held record."""
    r = store.held.where(F.col("record_id") == record_id).first()
    return r["peer"], (F.col("item") == r["item"]) & (F.col("maker") == r["maker"]), (r["item"], r["maker"])


@query(f"{ledger_sql()} SELECT peer, count(*) FILTER (WHERE NOT gone) AS n_visible, count(*) FILTER (WHERE gone) AS n_hidden FROM (SELECT peer, EXISTS (SELECT 1 FROM edits e WHERE e.peer = held.peer AND e.old_id = held.record_id) AS gone FROM held) GROUP BY peer")
def ledger_visible(spark: SparkSession, sf_dir: str) -> DataFrame:
    return layers.visibility(_ledger(spark, sf_dir))


@query(f"{ledger_sql()}, r AS (SELECT * FROM transfers WHERE dst_id % 97 <> 0), s AS (SELECT * FROM transfers WHERE src_id % 101 <> 0) SELECT CASE WHEN r.dst_id IS NULL THEN 'received' ELSE 'sent' END AS side, coalesce(r.src_id, s.src_id) AS src_id, coalesce(r.dst_id, s.dst_id) AS dst_id FROM r FULL JOIN s USING (src_id, dst_id) WHERE r.src_peer IS NULL OR s.src_peer IS NULL".replace("r.dst_id IS NULL", "r.src_peer IS NULL"))
def ledger_mirror_gaps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Some rows of either mirror are taken away first."""
    s = _ledger(spark, sf_dir)
    return layers.mirror_gaps(s.received.where("record_id % 97 <> 0"), s.sent.where("record_id % 101 <> 0")).select("side", "src_id", "dst_id")


@query(_trace_sql(ledger_sql(), _SEED.format(_LEAF), "up"))
def ledger_origin(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _ledger(spark, sf_dir)
    peer, match, _ = _asked(s, _LEAF)
    return trace.origin(s, peer, match)


@query(_trace_sql(ledger_sql(), _SEED.format(_TOP), "down"))
def ledger_frontier(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _ledger(spark, sf_dir)
    peer, match, _ = _asked(s, _TOP)
    return trace.frontier(s, peer, match)


@query(_trace_sql(ledger_sql(), _SEED.format(_LEAF), "up"))
def ledger_origin_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The origin by the rule engine."""
    s = _ledger(spark, sf_dir)
    peer, _, values = _asked(s, _LEAF)
    return fixpoint.run(rules.origin(peer, *values), s)[0].toDF("peer")


@query(f"{ledger_sql()}, {UP}, {ROOTS} SELECT id AS record_id, root AS root_id, root_peer, hops FROM roots")
def ledger_origin_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    return trace.origin_of_all(_ledger(spark, sf_dir)).select("record_id", "root_id", "root_peer", "hops")


@query(f"{ledger_sql()}, steps AS (SELECT dst_id AS id, src_id AS up, 1 AS copy FROM transfers UNION ALL SELECT new_id, old_id, 0 FROM edits WHERE old_id IS NOT NULL AND new_id IS NOT NULL), climb AS (SELECT record_id AS id, record_id AS root, 0::BIGINT AS copies, 0::BIGINT AS edits FROM held UNION ALL SELECT c.id, s.up, c.copies + s.copy, c.edits + 1 - s.copy FROM climb c JOIN steps s ON s.id = c.root) SELECT c.id AS record_id, root AS creator_id, peer AS creator_peer, copies, edits FROM climb c JOIN held ON held.record_id = root WHERE NOT EXISTS (SELECT 1 FROM steps s WHERE s.id = root)")
def ledger_origin_edits_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    return trace.origin_of_all(_ledger(spark, sf_dir), True).withColumnsRenamed({"root_id": "creator_id", "root_peer": "creator_peer"}).drop("hops")


@query(f"{ledger_sql()}, climb AS (SELECT record_id AS id, record_id AS root, peer || ':' || record_id AS path FROM held UNION ALL SELECT c.id, t.src_id, c.path || ' < ' || t.src_peer || ':' || t.src_id FROM climb c JOIN transfers t ON t.dst_id = c.root) SELECT id AS record_id, path FROM climb WHERE NOT EXISTS (SELECT 1 FROM transfers t WHERE t.dst_id = root)")
def ledger_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How each held record came to be where it is."""
    s = _ledger(spark, sf_dir)
    return trace.paths(s, s.held.select("peer", "record_id"), times=False).select("record_id", path_text(F.col("path")).alias("path"))


@query(f"{ledger_sql()}, {UP}, {ROOTS} SELECT root AS root_id, count(*) AS n_ends, count(DISTINCT peer) AS n_peers FROM roots JOIN held ON record_id = id WHERE hops > 0 AND NOT EXISTS (SELECT 1 FROM transfers t WHERE t.src_id = id) GROUP BY root")
def ledger_frontier_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    return trace.frontier_of_all(_ledger(spark, sf_dir))


@query(f"{ledger_sql('chain')}, {UP}, {ROOTS} SELECT id AS record_id, root_peer, hops FROM roots")
def ledger_chain_origin(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Deep chains by pointer leaping."""
    return trace.origin_of_all(_ledger(spark, sf_dir, "chain")).select("record_id", "root_peer", "hops")


@query(f"{ledger_sql('chain')}, {UP}, {ROOTS} SELECT id AS record_id, root AS root_id, hops FROM roots")
def ledger_chain_central(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same by one recursive query over a central store."""
    return trace.origin_by_sql(_ledger(spark, sf_dir, "chain"))


@query(f"{ledger_sql('hub')}, {UP}, {ROOTS} SELECT root AS root_id, any_value(root_peer) AS root_peer, count(*) AS n_ends FROM roots WHERE hops > 0 AND NOT EXISTS (SELECT 1 FROM transfers t WHERE t.src_id = id) GROUP BY root")
def ledger_hub_frontier(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _ledger(spark, sf_dir, "hub")
    return trace.frontier_of_all(s).join(s.held.select(F.col("record_id").alias("root_id"), F.col("peer").alias("root_peer")), "root_id").select("root_id", "root_peer", "n_ends")


_STRATEGIES = ("seminaive", "naive", "magic", "waves", "leaping", "central", "accounted", "replicas")


@query(f"SELECT s.strategy, count(*) AS n_rows, sum(substr(peer, 2)::BIGINT)::BIGINT AS checksum FROM ({_trace_sql(ledger_sql(), _SEED.format(_LEAF), 'up')}), (VALUES {', '.join(f'({chr(39)}{x}{chr(39)})' for x in _STRATEGIES)}) AS s(strategy) GROUP BY s.strategy")
def strategy_agreement(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One question by every way of answering it."""
    s = _ledger(spark, sf_dir)
    peer, match, values = _asked(s, _LEAF)
    program = rules.origin(peer, *values)
    near = replicas.build(s, 2)
    mine = trace.seeds(s, peer, match).select("record_id")
    all_roots = trace.origin_of_all(s).join(F.broadcast(mine), "record_id").where("hops > 0").select(F.col("root_peer").alias("peer"))
    central = trace.origin_by_sql(s).join(F.broadcast(mine), "record_id").where("hops > 0").join(s.held.select(F.col("record_id").alias("root_id"), "peer"), "root_id").select("peer")
    found = {
        "seminaive": fixpoint.run(program, s)[0].toDF("peer"),
        "naive": fixpoint.run(program, s, "naive")[0].toDF("peer"),
        "magic": fixpoint.run(magic.rewrite(program), s)[0].toDF("peer"),
        "waves": trace.origin(s, peer, match),
        "leaping": all_roots,
        "central": central,
        "accounted": ask(program, s, peer).answer.toDF("peer"),
        "replicas": replicas.origin(s, near, 2, peer, match)[0],
    }
    return reduce(DataFrame.union, [df.distinct().select(F.lit(k).alias("strategy"), "peer") for k, df in found.items()]).groupBy("strategy").agg(F.count("*").alias("n_rows"), F.sum(numeric_peer(F.col("peer"))).alias("checksum"))


CLOSURE = """
older(?d, ?a) if transfers(*, *, ?a, ?d, *)
older(?d, ?a) if older(?d, ?b), transfers(*, *, ?a, ?b, *)
answer(?a) if older({record}, ?a)
"""


@query(f"{ledger_sql()}, {UP} SELECT 'seminaive' AS strategy, count(*) FILTER (WHERE hops > 0) AS derived_rows, count(*) FILTER (WHERE hops > 0 AND id = {_LEAF}) AS n_rows FROM up UNION ALL SELECT m, count(*) FILTER (WHERE hops > 0), count(*) FILTER (WHERE hops > 0) FROM up, (VALUES ('magic'), ('magic, supplementary')) AS v(m) WHERE id = {_LEAF} GROUP BY m")
def magic_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A question that names its record only at the end: rows of the recursive relation with and without rewriting."""
    s = _ledger(spark, sf_dir)
    plain = rules.parse(CLOSURE.format(record=_LEAF))
    out = []
    for name, program in (("seminaive", plain), ("magic", magic.rewrite(plain)), ("magic, supplementary", magic.rewrite(plain, True))):
        df, report = fixpoint.run(program, s)
        out.append((name, sum(w[3] for w in report.waves if w[0].startswith("older")), df.count()))
    return spark.createDataFrame(out, "strategy string, derived_rows long, n_rows long")


@query(f"""{ledger_sql()}, reached AS (SELECT 0 AS wave, peer, record_id AS id FROM held WHERE {_SEED.format(_TOP)} UNION ALL SELECT wave + 1, t.dst_peer, t.dst_id FROM reached s JOIN transfers t ON t.src_id = s.id), seen AS (SELECT * FROM reached QUALIFY row_number() OVER (PARTITION BY id, wave > 0 ORDER BY wave) = 1)
SELECT a.wave, count(DISTINCT a.peer) AS peers, any_value((SELECT count(*) FROM seen b WHERE b.wave = a.wave + 1)) AS delta_rows, CASE WHEN a.wave > 0 THEN count(*) ELSE 0 END AS received_rows FROM seen a GROUP BY a.wave""")
def trace_cost_waves(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What a downward question costs, wave by wave."""
    s = _ledger(spark, sf_dir)
    peer, _, values = _asked(s, _TOP)
    calls = ask(rules.frontier(peer, *values), s, peer).calls
    return calls.groupBy("wave").agg(F.countDistinct("peer").alias("peers"), F.sum("delta_rows").alias("delta_rows"), F.sum("received_rows").alias("received_rows"))


@query(f"""{ledger_sql()}, reached AS (SELECT 0 AS wave, peer, 'c:' || peer AS call, record_id AS id FROM held WHERE {_SEED.format(_TOP)} UNION ALL SELECT wave + 1, t.dst_peer, s.call || '/' || t.dst_peer, t.dst_id FROM reached s JOIN transfers t ON t.src_id = s.id), seen AS (SELECT * FROM reached QUALIFY row_number() OVER (PARTITION BY id, wave > 0 ORDER BY wave) = 1),
ends AS (SELECT peer, min(wave) AS wave FROM seen s WHERE wave > 0 AND NOT EXISTS (SELECT 1 FROM transfers t WHERE t.src_id = s.id) GROUP BY peer),
c AS (SELECT count(DISTINCT call) - 1 AS forwards, count(DISTINCT peer) AS peers, max(wave)::BIGINT AS waves, count(*) FILTER (WHERE wave > 0) AS delta, count(DISTINCT call) + (SELECT count(*) FROM ends) AS iterations FROM seen)
SELECT 'forwards' AS measure, forwards AS value FROM c UNION ALL SELECT 'returns', forwards FROM c UNION ALL SELECT 'peers', peers FROM c UNION ALL SELECT 'waves', waves FROM c UNION ALL SELECT 'rows_shipped', delta FROM c
UNION ALL SELECT 'iterations', iterations FROM c UNION ALL SELECT 'rows_returned', sum(wave)::BIGINT FROM ends""")
def trace_measures(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The measures of that question, with only new rows shipped. All are counted from the run.

    Each call has a round, and one more where its peer finds itself to be an end for the first time; that answer goes back wave by wave."""
    s = _ledger(spark, sf_dir)
    peer, _, values = _asked(s, _TOP)
    return ask(rules.frontier(peer, *values), s, peer).measures("delta").withColumn("value", F.col("value").cast("long"))


@query(_trace_sql(ledger_sql(), _SEED.format(_LEAF), "up"))
def adhoc_origin(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The origin question, placed and sent from peer to peer."""
    s = _ledger(spark, sf_dir)
    peer, _, values = _asked(s, _LEAF)
    return ask(rules.origin(peer, *values), s, peer).answer.toDF("peer")


@query(_trace_sql(ledger_sql(), _SEED.format(_TOP), "down"))
def adhoc_frontier(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _ledger(spark, sf_dir)
    peer, _, values = _asked(s, _TOP)
    return ask(rules.frontier(peer, *values), s, peer).answer.toDF("peer")


EDITORS = """
way({peer}, ?i) if held({peer}, ?i, *, *)
way(?q, ?j) if way(?p, ?i), transfers(?q, ?p, ?j, ?i, *)
way(?p, ?j) if way(?p, ?i), edits(?p, ?j, ?i, *)
changed(?p, ?j, ?i) if way(?p, ?i), edits(?p, ?j, ?i, *)
"""


@query(f"""{ledger_sql()}, steps AS (SELECT dst_id AS id, src_id AS up FROM transfers UNION ALL SELECT new_id, old_id FROM edits WHERE old_id IS NOT NULL AND new_id IS NOT NULL),
way AS (SELECT record_id AS id FROM held WHERE peer = 's1' UNION SELECT s.up FROM way w JOIN steps s ON s.id = w.id) SELECT peer, old_id, new_id FROM edits JOIN way ON id = new_id WHERE old_id IS NOT NULL""")
def adhoc_edits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Who changed what a supplier holds on its way there: steps that stay at a peer and steps that leave it."""
    return ask(rules.parse(EDITORS.format(peer="'s1'")), _ledger(spark, sf_dir), "s1").answer.toDF("peer", "old_id", "new_id")


KIN = """
up({peer}, ?i) if held({peer}, ?i, {match})
up(?q, ?j) if up(?p, ?i), transfers(?q, ?p, ?j, ?i, *)
top(?p, ?i) if up(?p, ?i), not transfers(*, ?p, *, ?i, *)
down(?p, ?i) if top(?p, ?i)
down(?q, ?j) if down(?p, ?i), transfers(?p, ?q, ?i, ?j, *)
kin(?p, ?i) if down(?p, ?i)
"""


@query(f"""{ledger_sql()}, up AS (SELECT record_id AS id FROM held WHERE {_SEED.format(_LEAF)} UNION SELECT t.src_id FROM up u JOIN transfers t ON t.dst_id = u.id),
down AS (SELECT id FROM up WHERE NOT EXISTS (SELECT 1 FROM transfers t WHERE t.dst_id = id) UNION SELECT t.dst_id FROM down d JOIN transfers t ON t.src_id = d.id) SELECT peer, record_id FROM held JOIN down ON id = record_id""")
def adhoc_kin(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A custom program: all copies anywhere that go back to where a supplier's record was made, up first and then down."""
    s = _ledger(spark, sf_dir)
    peer, _, values = _asked(s, _LEAF)
    program = rules.parse(KIN.format(peer=rules.quoted(peer), match=", ".join(map(rules.quoted, values))))
    return ask(program, s, peer).answer.toDF("peer", "record_id")


@query(f"""{ledger_sql()}, net AS (SELECT DISTINCT src_peer AS a, dst_peer AS b FROM transfers UNION SELECT dst_peer, src_peer FROM transfers), links AS (SELECT peer FROM held WHERE record_id = {_LEAF} UNION SELECT b FROM links JOIN net ON a = peer),
seen AS (SELECT t.src_peer AS peer, t.src_id AS id FROM transfers t WHERE t.dst_id IN (SELECT record_id FROM held WHERE {_SEED.format(_LEAF)}) UNION SELECT t.src_peer, t.src_id FROM seen s JOIN transfers t ON t.dst_id = s.id)
SELECT 'links' AS strategy, count(*) AS peers FROM links UNION ALL SELECT 'content', count(DISTINCT peer) FROM seen""")
def link_walk_peers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Peers that a question touches if it follows links between neighbours, and if it follows copies."""
    s = _ledger(spark, sf_dir)
    peer, match, _ = _asked(s, _LEAF)
    links = trace.link_walk(s.transfers, peer).select("peer").union(spark.createDataFrame([(peer,)], "peer string")).distinct()
    content = trace.walk(trace.seeds(s, peer, match), trace.steps(s), True).select("peer").distinct()
    return links.agg(F.lit("links").alias("strategy"), F.count("*").alias("peers")).union(content.agg(F.lit("content"), F.count("*")))


# --- replicas -----------------------------------------------------------------------------------------------------


def _per_k(prefix: str, value: str, most: int = 4) -> str:
    return f"{prefix}, {UP}, {ROOTS} SELECT k, {value} FROM roots, (SELECT unnest(range(1, {most + 1}))::INTEGER AS k) GROUP BY k"


@query(_per_k(ledger_sql(), "sum(least(hops, k))::BIGINT AS n_rows"))
def replica_rows_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    near = replicas.build(_ledger(spark, sf_dir), 4)
    return reduce(DataFrame.union, [near.where(F.col("hops") <= k).agg(F.lit(k).alias("k"), F.count("*").alias("n_rows")) for k in range(1, 5)])


@query(_per_k(ledger_sql("chain"), "sum(ceil(hops / k))::BIGINT AS contacts"))
def replica_contacts_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Replicas asked on the way of every record to where it was made, counted by going there."""
    s = _ledger(spark, sf_dir, "chain")
    return reduce(DataFrame.union, [replicas.contacts(s, k).agg(F.lit(k).alias("k"), F.sum("contacts").alias("contacts")) for k in range(1, 5)])


@query(_per_k(FEED, "sum(least(hops, k))::BIGINT AS n_rows"))
def replica_rows_feed(spark: SparkSession, sf_dir: str) -> DataFrame:
    near = replicas.build(_feed(spark, sf_dir), 4)
    return reduce(DataFrame.union, [near.where(F.col("hops") <= k).agg(F.lit(k).alias("k"), F.count("*").alias("n_rows")) for k in range(1, 5)])


@query(f"""{FEED}, above AS (SELECT dst_id AS id, src_id AS a, src_peer AS p, 1 AS hops FROM transfers UNION ALL SELECT x.id, t.src_id, t.src_peer, x.hops + 1 FROM above x JOIN transfers t ON t.dst_id = x.a WHERE x.hops < 3),
concerned AS (SELECT id, p, hops FROM above UNION ALL SELECT dst_id, dst_peer, 0 FROM transfers), ks AS (SELECT unnest(range(1, 4))::INTEGER AS k)
SELECT k, participants::INTEGER AS participants, count(*) AS n_updates FROM (SELECT k, id, count(DISTINCT p) AS participants FROM concerned, ks WHERE hops <= k GROUP BY k, id) GROUP BY ALL""")
def replica_update_peers(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _feed(spark, sf_dir)
    return reduce(DataFrame.union, [replicas.participants(s, k).select(F.lit(k).alias("k"), F.col("participants").cast("int").alias("participants"), "n_updates") for k in (1, 2, 3)])


_LOST = "(substr({}, 2)::BIGINT % 10 = 0)"


@query(f"""{ledger_sql()}, below AS (SELECT src_id AS id, dst_id AS d, 1 AS hops FROM transfers UNION ALL SELECT b.id, t.dst_id, b.hops + 1 FROM below b JOIN transfers t ON t.src_id = b.d WHERE b.hops < 3),
alive AS (SELECT id, min(hops) AS hops FROM below JOIN held ON record_id = d WHERE NOT {_LOST.format('peer')} GROUP BY id), ks AS (SELECT unnest(range(1, 4))::INTEGER AS k),
links AS (SELECT t.*, {_LOST.format('src_peer')} AS src_lost, {_LOST.format('dst_peer')} AS dst_lost, a.hops FROM transfers t LEFT JOIN alive a ON a.id = t.dst_id),
known AS (SELECT k, l.*, NOT src_lost OR NOT dst_lost OR coalesce(hops + 1 <= k, FALSE) AS ok FROM links l, ks)
SELECT 'received' AS relation, k, count(*) AS lost, count(*) FILTER (WHERE ok) AS recovered FROM known WHERE dst_lost GROUP BY k
UNION ALL SELECT 'sent', k, count(*), count(*) FILTER (WHERE ok) FROM known WHERE src_lost GROUP BY k
UNION ALL SELECT 'held', k, count(*), count(*) FILTER (WHERE hops <= k) FROM held LEFT JOIN alive ON id = record_id, ks WHERE {_LOST.format('peer')} GROUP BY k
UNION ALL SELECT 'edits', k, count(*), count(*) FILTER (WHERE a.hops <= k OR b.hops <= k) FROM edits LEFT JOIN alive a ON a.id = old_id LEFT JOIN alive b ON b.id = new_id, ks WHERE {_LOST.format('peer')} GROUP BY k""")
def replica_recovery(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What can be known again of a tenth of the peers, by the others' mirrors and replicas."""
    s = _ledger(spark, sf_dir)
    lost = [r[0] for r in s.held.where(numeric_peer(F.col("peer")) % 10 == 0).select("peer").distinct().collect()]
    return reduce(DataFrame.union, [replicas.coverage(s, k, lost) for k in (1, 2, 3)])


@query(f"{_per_k(ledger_sql(), 'round(avg(ceil(hops / k)), 6) AS per_read, round(avg(CASE WHEN hops > 0 THEN least(hops, k) + 1 END), 6) AS per_write, sum(least(hops, k))::BIGINT AS n_rows')}")
def replica_tradeoff(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What a radius saves for each trace and costs for each update."""
    costs = replicas.advise(_ledger(spark, sf_dir), 1.0, 1.0, 4)
    return costs.select("k", F.round("per_read", 6).alias("per_read"), F.round("per_write", 6).alias("per_write"), F.col("rows").alias("n_rows"))


# --- streams ------------------------------------------------------------------------------------------------------

_ASKERS = ("u1", "u2", "u3")
_SLICES = "(day(at) - 1) // 6"
_DOWN = f"""{FEED}, cuts AS (SELECT unnest(range(0, 5))::INTEGER AS slice), sliced AS (SELECT *, {_SLICES} AS s FROM transfers),
seen AS (SELECT slice, h.peer AS query_id, t.dst_peer AS peer, t.dst_id AS id FROM cuts, held h JOIN sliced t ON t.src_id = h.record_id WHERE h.peer IN ('u1', 'u2', 'u3') AND t.s <= slice
  UNION SELECT slice, query_id, t.dst_peer, t.dst_id FROM seen JOIN sliced t ON t.src_id = id WHERE t.s <= slice),
ends AS (SELECT DISTINCT slice, query_id, peer FROM seen WHERE NOT EXISTS (SELECT 1 FROM sliced t WHERE t.src_id = id AND t.s <= slice) AND NOT EXISTS (SELECT 1 FROM held x WHERE x.record_id = id AND x.peer = query_id))"""


def _slice():
    return F.floor((F.dayofmonth("at") - 1) / 6).cast("int")


def _feed(spark: SparkSession, sf_dir: str) -> Store:
    return h.stored(h.event_feed, spark, sf_dir)


def _questions(s: Store) -> DataFrame:
    return s.held.where(F.col("peer").isin(*_ASKERS)).select(F.col("peer").alias("query_id"), "peer", "record_id")


def _nothing_yet(s: Store) -> Store:
    return Store(s.record_set, s.held, s.edits.limit(0), s.transfers.limit(0))


def _standing(spark: SparkSession, sf_dir: str) -> tuple[Continual, list[DataFrame]]:
    """Three questions that stand while the feed of copies comes in, in five slices of time."""
    s = _feed(spark, sf_dir)
    folder = shared_folder(spark)
    slices(s.transfers, _slice(), folder)
    standing = Continual(follow(), _nothing_yet(s))
    standing.ask(_questions(s))
    found: list[DataFrame] = []
    stream = spark.readStream.schema(s.transfers.schema).option("maxFilesPerTrigger", 1).parquet(folder)
    take = lambda df, batch: found.append(df.select(F.lit(batch).cast("int").alias("slice"), "op", F.col("c0").alias("query_id"), F.col("c1").alias("peer")))
    standing.follow(stream, shared_folder(spark), take).awaitTermination()
    return standing, found


@query(f"{_DOWN} SELECT query_id, peer FROM ends WHERE slice = 4")
def stream_frontier_final(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _standing(spark, sf_dir)[0].snapshot().toDF("query_id", "peer")


@query(f"{_DOWN} SELECT slice, '+' AS op, query_id, peer FROM ends a WHERE NOT EXISTS (SELECT 1 FROM ends b WHERE b.slice = a.slice - 1 AND b.query_id = a.query_id AND b.peer = a.peer) UNION ALL SELECT slice + 1, '-', query_id, peer FROM ends a WHERE slice < 4 AND NOT EXISTS (SELECT 1 FROM ends b WHERE b.slice = a.slice + 1 AND b.query_id = a.query_id AND b.peer = a.peer)")
def stream_frontier_changes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reduce(DataFrame.union, _standing(spark, sf_dir)[1])


def _batches(s: Store) -> list[DataFrame]:
    return [s.transfers.where(k == _slice()) for k in range(5)]


@query(f"""{_DOWN} SELECT slice AS batch, 'polling' AS mode, count(*) AS walked FROM seen GROUP BY slice UNION ALL
SELECT slice, 'standing', count(*) - coalesce((SELECT count(*) FROM seen b WHERE b.slice = a.slice - 1), 0) FROM seen a GROUP BY slice""")
def stream_vs_polling(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows derived for each batch by standing questions and by asking again."""
    s = _feed(spark, sf_dir)
    standing = Continual(follow(), _nothing_yet(s))
    standing.ask(_questions(s))
    for k, b in enumerate(_batches(s)):
        standing.on_batch(k, transfers=b)
    rows = [(w.batch, "standing", w.walked) for w in standing.work if w.batch >= 0] + [(w.batch, "polling", w.walked) for w in polling(follow(), s, _batches(s), _questions(s))]
    return spark.createDataFrame(rows, "batch int, mode string, walked long")


@query(f"""{_DOWN}, open AS (SELECT slice, count(*) AS n FROM seen WHERE peer <> query_id AND NOT EXISTS (SELECT 1 FROM sliced t WHERE t.src_id = id AND t.s <= slice) GROUP BY slice)
SELECT slice AS batch, count(*) + (SELECT n FROM open o WHERE o.slice = a.slice) + (SELECT count(*) FROM held WHERE peer IN ('u1', 'u2', 'u3')) AS n_rows FROM seen a GROUP BY slice""")
def standing_state_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of state after each batch: the questions, what they reached, and the ends that hold."""
    s = _feed(spark, sf_dir)
    standing = Continual(follow(), _nothing_yet(s))
    standing.ask(_questions(s))
    for k, b in enumerate(_batches(s)):
        standing.on_batch(k, transfers=b)
    return spark.createDataFrame([(w.batch, w.state) for w in standing.work if w.batch >= 0], "batch int, n_rows long")


@query(f"""{FEED}, t AS (SELECT src_id AS a, dst_id AS b, dst_peer AS p FROM transfers WHERE {_SLICES} <= 4 UNION ALL SELECT old_id, new_id, peer FROM edits WHERE old_id IS NOT NULL AND new_id IS NOT NULL AND {_SLICES} <= 4),
over AS (SELECT a FROM t UNION SELECT old_id FROM edits WHERE old_id IS NOT NULL AND {_SLICES} <= 4),
seen AS (SELECT h.peer AS query_id, t.p AS peer, t.b AS id FROM held h JOIN t ON t.a = h.record_id WHERE h.peer IN ('u1', 'u2', 'u3') UNION SELECT query_id, t.p, t.b FROM seen JOIN t ON t.a = id)
SELECT DISTINCT query_id, peer FROM seen WHERE peer <> query_id AND id NOT IN (SELECT a FROM over)""")
def stream_versions_final(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A standing program that follows copies and new versions, while both come in; deleted copies are no ends."""
    s = _feed(spark, sf_dir)
    standing = Continual(follow(FOLLOW_VERSIONS), _nothing_yet(s))
    standing.ask(_questions(s))
    for k, b in enumerate(_batches(s)):
        standing.on_batch(k, transfers=b, edits=s.edits.where(k == _slice()))
    return standing.snapshot().toDF("query_id", "peer")


@query("SELECT * FROM (VALUES ('+', 'E'), ('-', 'C')) AS v(op, peer)")
def example_continual(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the standing question of the example reports when a fifth peer copies the record."""
    s, after = h.example(spark), h.example(spark, True)
    standing = Continual(rules.frontier("A", "t1", "a1"), s)
    return standing.on_batch(0, transfers=after.transfers.where("dst_peer = 'E'")).select("op", F.col("c0").alias("peer"))


@query(f"{FEED} SELECT s::INTEGER AS slice, 0::BIGINT AS n_changes FROM (SELECT unnest(range(1, 5)) AS s)")
def stream_origin_static(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Answers about the past: how many of those known after one slice are different after the next."""
    s = _feed(spark, sf_dir)
    until = [trace.origin_of_all(Store(s.record_set, s.held, s.edits, s.transfers.where(k >= _slice()))).join(s.transfers.where(k >= _slice()).select(F.col("dst_id").alias("record_id")), "record_id").select("record_id", "root_peer") for k in range(5)]
    return reduce(DataFrame.union, [a.exceptAll(b).agg(F.lit(k + 1).alias("slice"), F.count("*").alias("n_changes")) for k, (a, b) in enumerate(zip(until, until[1:], strict=False))])


def _windowed(spark: SparkSession, sf_dir: str, window, *keys: str) -> DataFrame:
    s = _feed(spark, sf_dir)
    folder = shared_folder(spark)
    slices(s.transfers, _slice(), folder)
    found = windows.streamed(spark, folder, s.transfers.schema, window, keys)
    return found.select(*keys, F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), F.date_format("end", "yyyy-MM-dd HH:mm:ss").alias("end"), "n")


_TIME = "strftime({}, '%Y-%m-%d %H:%M:%S')"


@query(f"{FEED} SELECT {_TIME.format('w')} AS start, {_TIME.format('w + INTERVAL 1 HOUR')} AS end, n FROM (SELECT date_trunc('hour', at) AS w, count(*) AS n FROM transfers GROUP BY 1)")
def copies_per_hour(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _windowed(spark, sf_dir, windows.tumbling("1 hour"))


@query(f"{FEED} SELECT {_TIME.format('w')} AS start, {_TIME.format('w + INTERVAL 6 HOUR')} AS end, count(*) AS n FROM (SELECT time_bucket(INTERVAL 3 HOUR, at) - INTERVAL (3 * i) HOUR AS w FROM transfers, (VALUES (0), (1)) AS v(i)) GROUP BY w")
def copies_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _windowed(spark, sf_dir, windows.sliding("6 hours", "3 hours"))


@query(f"{FEED}, gaps AS (SELECT dst_peer, at, CASE WHEN at - lag(at) OVER (PARTITION BY dst_peer ORDER BY at) <= INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM transfers), grouped AS (SELECT dst_peer, at, sum(fresh) OVER (PARTITION BY dst_peer ORDER BY at ROWS UNBOUNDED PRECEDING) AS g FROM gaps) SELECT dst_peer, {_TIME.format('min(at)')} AS start, {_TIME.format('max(at) + INTERVAL 6 HOUR')} AS end, count(*) AS n FROM grouped GROUP BY dst_peer, g")
def copy_bursts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bursts of copies that each peer takes."""
    return _windowed(spark, sf_dir, windows.session("6 hours"), "dst_peer")


# --- documents and conversations ----------------------------------------------------------------------------------


@query(f"{DOCS}, {UP}, {ROOTS} SELECT id AS doc_id, root AS root_doc, root_peer AS root_source, hops FROM roots")
def docs_origin(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = trace.origin_of_all(h.stored(h.document_copies, spark, sf_dir))
    return found.select(F.col("record_id").alias("doc_id"), F.col("root_id").alias("root_doc"), F.col("root_peer").alias("root_source"), "hops")


@query(f"{DOCS}, {UP}, {ROOTS} SELECT root_peer AS root_source, count(*) AS n_records, count(*) FILTER (WHERE hops > 0) AS n_copies, count(quality) AS n_labelled, coalesce(sum(quality), 0)::BIGINT AS n_good FROM roots LEFT JOIN labels ON doc_id = id GROUP BY root_peer")
def docs_origin_trust(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select(F.col("doc_id").alias("record_id"), "quality")
    return rollups.trust(h.stored(h.document_copies, spark, sf_dir), labels).withColumnRenamed("root_peer", "root_source")


@query(f"{CHATS}, {UP}, {ROOTS} SELECT (root // 1000000)::BIGINT AS conv_id, arg_max(root_peer, id) AS first_role, arg_max(hops, id) AS hops FROM roots GROUP BY 1")
def chat_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Where the last turn of each conversation goes back to."""
    found = trace.origin_of_all(h.stored(h.chat_chains, spark, sf_dir))
    return found.groupBy(F.floor(F.col("root_id") / h.STEP).alias("conv_id")).agg(F.max_by("root_peer", "record_id").alias("first_role"), F.max_by("hops", "record_id").alias("hops"))


@query("SELECT item_id, doc_id, source FROM benchmark JOIN documents ON contains(documents.text, benchmark.text)")
def docs_from_benchmark(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark passage word for word."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "source", "text")
    return rollups.holding(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


# --- time, place and rank -----------------------------------------------------------------------------------------

_THEN = "1995-06-01"


@query(f"{ledger_sql().replace('transfers AS (', 'all_transfers AS (')}, transfers AS (SELECT * FROM all_transfers WHERE at <= DATE '{_THEN}'), {UP}, {ROOTS} SELECT id AS record_id, root_peer FROM roots WHERE hops > 0")
def asof_origin(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Origins as they were known at a time."""
    s = _ledger(spark, sf_dir).until(F.lit(_THEN).cast("timestamp"))
    return trace.origin_of_all(s).where("hops > 0").select("record_id", "root_peer")


_PLACES = "places AS (SELECT 's' || s_suppkey AS peer, n_name AS nation, r_name AS region FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"


def _places(spark: SparkSession, sf_dir: str) -> DataFrame:
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    s = read("supplier").join(read("nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(read("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return s.select(F.concat(F.lit("s"), F.col("s_suppkey")).alias("peer"), F.col("n_name").alias("nation"), F.col("r_name").alias("region"))


@query(f"{ledger_sql()}, {_PLACES} SELECT region, nation, count(*) AS n FROM transfers t JOIN places ON peer = dst_peer WHERE NOT EXISTS (SELECT 1 FROM transfers u WHERE u.src_id = t.dst_id) GROUP BY GROUPING SETS ((region, nation), (region), ())")
def peer_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ends of copies by nation and region, with totals."""
    s = _ledger(spark, sf_dir)
    ends = s.transfers.select(F.col("dst_peer").alias("peer"), F.col("dst_id").alias("record_id")).join(s.transfers.select(F.col("src_id").alias("record_id")).distinct(), "record_id", "left_anti")
    return rollups.ends_by_place(ends, _places(spark, sf_dir))


@query(f"{ledger_sql()}, c AS (SELECT src_peer AS peer, count(*) AS n FROM transfers GROUP BY 1 ORDER BY n DESC, peer LIMIT 20) SELECT peer, n, rank() OVER (ORDER BY n DESC)::INTEGER AS rnk FROM c")
def top_spreaders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rollups.top_spreaders(_ledger(spark, sf_dir), 20)


@query(f"{ledger_sql()}, {_PLACES} SELECT a.region AS src, b.region AS dst, count(*) AS n FROM transfers JOIN places a ON a.peer = src_peer JOIN places b ON b.peer = dst_peer GROUP BY 1, 2")
def flow_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rollups.flow_matrix(_ledger(spark, sf_dir), _places(spark, sf_dir))


@query(f"{ledger_sql()} SELECT record_id FROM held EXCEPT SELECT src_id FROM transfers")
def never_copied(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rollups.never_copied(_ledger(spark, sf_dir))


@query(f"{ledger_sql()} SELECT dst_id AS record_id FROM transfers INTERSECT SELECT src_id FROM transfers")
def passed_on(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rollups.passed_on(_ledger(spark, sf_dir))


@query(f"{ledger_sql()} SELECT peer, count(*) AS n FROM (SELECT dst_peer AS peer, dst_id AS id, at FROM transfers UNION ALL SELECT peer, new_id, at FROM edits WHERE new_id IS NOT NULL) b LEFT JOIN (SELECT old_id, min(at) AS until FROM edits WHERE old_id IS NOT NULL GROUP BY old_id) e ON e.old_id = b.id WHERE b.at < TIMESTAMP '1995-07-01' AND (until IS NULL OR until > TIMESTAMP '{_THEN}') GROUP BY peer")
def versions_in_period(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Versions that each peer showed at some time of a month."""
    seen = valid_during(version_intervals(_ledger(spark, sf_dir)), F.lit(_THEN).cast("timestamp"), F.lit("1995-07-01").cast("timestamp"))
    return seen.groupBy("peer").agg(F.count("*").alias("n"))


@query(f"{FEED}, d AS (SELECT peer, old_id AS record_id, at FROM edits WHERE new_id IS NULL) SELECT d.peer, d.record_id, t.dst_id AS last_received FROM d ASOF LEFT JOIN (SELECT dst_peer, dst_id, at FROM transfers) t ON d.peer = t.dst_peer AND d.at >= t.at")
def last_received_before_delete(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each deletion the copy that its peer got last before it."""
    s = _feed(spark, sf_dir)
    deletes = s.edits.where("new_id IS NULL").select("peer", F.col("old_id").alias("record_id"), "at")
    return as_of(deletes, s.received.select("peer", F.col("record_id").alias("got"), "at"), ["peer"]).select("peer", "record_id", F.col("latest.got").alias("last_received"))


@query(f"{ledger_sql()}, e AS (SELECT peer, new_id AS id FROM edits WHERE old_id IS NOT NULL AND new_id IS NOT NULL) SELECT peer, count(*) AS n_edits FROM e GROUP BY peer")
def edits_by_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A custom program: who changed versions of its own, counted after the fixpoint."""
    program = rules.parse("changed(?p, ?n) if edits(?p, ?o, ?n, *), held(?p, ?o, *, *), held(?p, ?n, *, *)")
    return fixpoint.run(program, _ledger(spark, sf_dir))[0].toDF("peer", "id").groupBy("peer").agg(F.count("*").alias("n_edits"))
