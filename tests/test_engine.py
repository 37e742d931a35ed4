"""The running example by every engine, brute force on random histories, and the edges of the semantics."""

import datetime as dt
import random

import pytest
from pyspark.sql import functions as F
from pyspark.sql import types as T

from copytrail.model import RecordSet, Store
from copytrail.operators import layers, replicas, trace
from copytrail.plans import fixpoint, magic, rules
from copytrail.plans.network import ask
from copytrail.plans.placing import NotExecutable
from copytrail.sources import histories as h

ITEM = RecordSet("item", T.StructType([T.StructField("name", T.StringType())]))
DAY = dt.datetime(2000, 1, 1)


def store(spark, held, transfers, edits=(), forest=True):
    return Store(
        ITEM,
        spark.createDataFrame(held, "peer string, record_id long, name string"),
        spark.createDataFrame([(*e, DAY) for e in edits], "peer string, old_id long, new_id long, at timestamp"),
        spark.createDataFrame([(*t, DAY + dt.timedelta(k)) for k, t in enumerate(transfers)], "src_peer string, dst_peer string, src_id long, dst_id long, at timestamp"),
        forest,
    )


def names(df):
    return sorted(r[0] for r in df.collect())


def match():
    return (F.col("title") == "t1") & (F.col("author") == "a1")


def test_example_layers(spark):
    s = h.example(spark)
    assert {tuple(r) for r in layers.visibility(s).collect()} == {("A", 2, 1), ("B", 2, 0), ("C", 1, 1), ("D", 1, 0)}
    assert layers.mirror_gaps(s.received, s.sent).isEmpty()
    assert layers.at(s, "A")["received"].count() == 1 and layers.at(s, "A")["sent"].count() == 1
    assert layers.global_views(s, "x_") == ["x_held", "x_edits", "x_transfers"]


def test_example_by_every_engine(spark):
    before, after = h.example(spark), h.example(spark, True)
    up, down = rules.origin("A", "t1", "a1"), rules.frontier("A", "t1", "a1")
    for strategy in ("seminaive", "naive"):
        assert names(fixpoint.run(up, after, strategy)[0]) == ["D"]
        assert names(fixpoint.run(down, before, strategy)[0]) == ["C"]
    assert names(fixpoint.run(magic.rewrite(down), after)[0]) == ["E"]
    assert names(trace.origin(before, "A", match())) == ["D"]
    assert names(trace.frontier(after, "A", match())) == ["E"]
    paid = ask(up, before, "A")
    assert names(paid.answer) == ["D"]
    calls = {r["peer"]: r for r in paid.calls.collect()}
    assert [calls[p]["wave"] for p in "ABD"] == [0, 1, 2] and [calls[p]["iterations"] for p in "ABD"] == [1, 1, 2]
    measures = {r["measure"]: r["value"] for r in paid.measures().collect()}
    assert measures["forwards"] == measures["returns"] == 2 and measures["peers"] == 3
    assert [replicas.origin(before, replicas.build(before, k), k, "A", match())[1] for k in (1, 2)] == [2, 1]


def test_two_recursive_atoms_use_each_pair_once(spark):
    chain = store(spark, [("p", k, "x") for k in range(9)], [(f"p{k}", f"p{k + 1}", k, k + 1) for k in range(8)])
    p = rules.parse("far(?a, ?b) if transfers(*, *, ?a, ?b, *)\nfar(?a, ?c) if far(?a, ?b), far(?b, ?c)")
    found, report = fixpoint.run(p, chain)
    assert found.count() == 36
    assert report.derived < fixpoint.run(p, chain, "naive")[1].derived


def _brute(transfers, start, up):
    seen, todo = set(), [start]
    while todo:
        peer, i = todo.pop()
        for a, b, x, y in transfers:
            here, there = ((b, y), (a, x)) if up else ((a, x), (b, y))
            if here == (peer, i) and there not in seen:
                seen.add(there)
                todo.append(there)
    return {p for p, i in seen if not any(((b, y) if up else (a, x)) == (p, i) for a, b, x, y in transfers)}


@pytest.mark.parametrize("seed", [1, 2])
def test_engines_agree_with_brute_force_on_random_dags(spark, seed):
    rng = random.Random(seed)
    peer = {k: f"p{rng.randrange(4)}" for k in range(30)}
    transfers = [(peer[rng.randrange(k)], peer[k], 0, k) for k in range(1, 30)]
    transfers = [(peer[j], peer[k], j, k) for _, _, _, k in transfers for j in {rng.randrange(k) for _ in range(2)}]
    s = store(spark, [(peer[k], k, f"n{k}") for k in peer], transfers, forest=False)
    for i, up in ((25, True), (3, False)):
        want = sorted(_brute(transfers, (peer[i], i), up))
        program = (rules.origin if up else rules.frontier)(peer[i], f"n{i}")
        assert names(fixpoint.run(program, s)[0]) == want
        assert names((trace.origin if up else trace.frontier)(s, peer[i], F.col("name") == f"n{i}")) == want
        if seed == 1:
            assert names(ask(program, s, peer[i]).answer) == want
    with pytest.raises(ValueError, match="several sources"):
        trace.origin_of_all(s)


def test_edges(spark):
    s = store(spark, [("a", 1, "x"), ("a", 2, "y"), ("b", 3, "y")], [("a", "b", 2, 3)], [("a", None, 1), ("a", 1, 2)])
    assert names(trace.origin(s, "a", F.col("name") == "x")) == []
    assert names(trace.origin(s, "a", F.col("name") == "x", include_seed=True)) == ["a"]
    assert names(trace.frontier(s, "a", F.col("name") == "x")) == []
    assert names(trace.frontier(s, "a", F.col("name") == "x", through_edits=True)) == ["b"]
    assert names(trace.frontier(s, "a", F.col("name") == "x", through_edits=True, visible_only=True)) == []
    whole = {r["record_id"]: r for r in trace.origin_of_all(s, True).collect()}
    assert (whole[3]["root_id"], whole[3]["copies"], whole[3]["edits"]) == (1, 1, 1)
    assert {tuple(r) for r in trace.editors(s, "b", F.col("name") == "y").collect()} == {("a", 1)}
    loop = store(spark, [("a", 1, "x"), ("b", 2, "x"), ("a", 3, "x")], [("a", "b", 1, 2), ("b", "a", 2, 3), ("b", "a", 2, 3), ("c", "c", 9, 9)], forest=False)
    assert names(trace.frontier(loop, "a", F.col("record_id") == 1)) == ["a"]
    assert names(trace.origin(loop, "a", F.col("record_id") == 3)) == ["a"]
    none = store(spark, [], [])
    assert trace.origin(none, "a", F.col("name") == "x").isEmpty() and trace.origin_of_all(none).isEmpty() and ask(rules.origin("a", "x"), none, "a").answer.isEmpty()


def test_edits_are_local_rounds_of_a_call(spark):
    s = store(spark, [("a", 1, "x"), ("b", 2, "x"), ("b", 3, "y"), ("c", 4, "y")], [("a", "b", 1, 2), ("b", "c", 3, 4)], [("b", 2, 3)])
    program = rules.parse("""
way('c', ?i) if held('c', ?i, 'y')
way(?q, ?j) if way(?p, ?i), transfers(?q, ?p, ?j, ?i, *)
way(?p, ?j) if way(?p, ?i), edits(?p, ?j, ?i, *)
changed(?p, ?j, ?i) if way(?p, ?i), edits(?p, ?j, ?i, *)""")
    paid = ask(program, s, "c")
    assert [tuple(r) for r in paid.answer.collect()] == [("b", 2, 3)]
    assert {r["peer"]: r["iterations"] for r in paid.calls.collect()}["b"] >= 2


def test_joins_of_derived_relations_are_not_forwarded(spark):
    p = rules.parse("far(?a, ?b, ?p) if held('a', ?a, *), transfers('a', ?p, ?a, ?b, *)\nfar(?a, ?c, ?q) if far(?a, ?b, ?p), far(?b, ?c, ?q)")
    with pytest.raises(NotExecutable):
        ask(p, store(spark, [], []), "a")


def test_a_loop_of_ids_ends_with_an_error(spark):
    loop = spark.createDataFrame([(1, 2), (2, 1), (5, 1)], "id long, up long")
    with pytest.raises(ValueError, match="descends from itself"):
        trace.leap(loop)


def test_a_store_as_it_was_holds_what_was_made_by_then(spark):
    s = h.example(spark)
    assert s.until(F.lit("1999-01-01").cast("timestamp")).held.isEmpty()
    then = s.until(F.lit("2000-01-04").cast("timestamp"))
    assert names(layers.visible(then).select("record_id")) == ["#A1", "#A2", "#B1", "#B2", "#D1"]
    assert s.checked().forest and not store(spark, [], [("a", "b", 1, 3), ("a", "b", 2, 3)]).checked().forest
