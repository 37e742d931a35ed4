import datetime as dt

import pytest
from pyspark.sql import functions as F

from copytrail.functions.history import as_of
from copytrail.operators import layers, ledger, replicas, trace
from copytrail.plans import rules
from copytrail.sources import histories as h
from copytrail.streaming.continual import Continual, HistoryOnly, admit, can_change, follow
from tests.test_engine import DAY, names, store


def test_changes_and_copies_make_one_birth_for_each_id(spark):
    s = store(spark, [("a", 1, "x"), ("b", 2, "y")], [], [("a", None, 1), ("b", None, 2)])
    ops = spark.createDataFrame([("create", "a", None, DAY, "n"), ("modify", "a", 1, DAY, "x2"), ("delete", "b", 2, DAY, None)], "op string, peer string, old_id long, at timestamp, name string")
    s2 = ledger.apply(ops, s)
    assert sorted((r["peer"], r["name"]) for r in layers.visible(s2).collect()) == [("a", "n"), ("a", "x2")]
    assert s2.held.count() == s2.held.select("record_id").distinct().count() == 4
    copies = spark.createDataFrame([("b", "a", r["record_id"], DAY) for r in layers.visible(s2).collect()], "peer string, src_peer string, src_id long, at timestamp")
    s3 = ledger.register(copies, s2)
    assert layers.mirror_gaps(s3.received, s3.sent).isEmpty() and s3.transfers.count() == 2
    assert sorted(r["name"] for r in layers.visible(s3).where("peer = 'b'").collect()) == ["n", "x2"]
    assert ledger.find(s3, F.col("name") == "n", "b").count() == 1
    for bad in (lambda: ledger.apply(spark.createDataFrame([("delete", "b", 99, DAY, None)], ops.schema), s3), lambda: ledger.register(spark.createDataFrame([("b", "a", 1, DAY)], copies.schema), s3)):
        with pytest.raises(ValueError):
            bad()


def test_saved_stores_open_as_the_newest_whole_version(spark, tmp_path):
    s = store(spark, [("a", 1, "x"), ("b", 2, "x")], [("a", "b", 1, 2)], [("a", None, 1)])
    for _ in range(2):
        ledger.save(s, f"file://{tmp_path}/s", 4)
    again = ledger.open_store(spark, f"file://{tmp_path}/s")
    assert again.record_set == s.record_set
    for name in ("held", "edits", "transfers"):
        assert sorted(map(str, getattr(again, name).select(*getattr(s, name).columns).collect())) == sorted(map(str, getattr(s, name).collect()))
    assert names(trace.origin(again, "b", F.col("name") == "x")) == ["a"]


def test_upkeep_of_replicas_in_any_order_equals_building_them(spark):
    transfers = [(f"p{k // 2}", f"p{k}", k // 2, k) for k in range(2, 16)]
    s = store(spark, [(f"p{k}", k, "x") for k in range(1, 16)], transfers)
    rows = lambda df: sorted(tuple(r) for r in df.select("record_id", "hops", "anc_id").collect())
    for k in (1, 3):
        near = replicas.build(s, k).limit(0)
        for part in ("dst_id >= 8", "dst_id < 4", "dst_id between 4 and 7", "dst_id between 4 and 7"):
            near = replicas.maintain(near, s.transfers.where(part), k)
        assert rows(near) == rows(replicas.build(s, k))
    up = rules.parse("near(?d, ?a) if transfers(*, *, ?a, ?d, *)\nnear(?d, ?a) if near(?d, ?b), transfers(*, *, ?a, ?b, *)")
    assert sorted(map(tuple, replicas.define(up, s, 2).collect())) == sorted((r[0], r[2]) for r in rows(replicas.build(s, 2)))
    assert [names(replicas.origin(s, replicas.build(s, k), k, "p15", F.col("record_id") == 15)[0]) for k in (1, 2, 5)] == [["p1"]] * 3
    assert [replicas.origin(s, replicas.build(s, k), k, "p15", F.col("record_id") == 15)[1] for k in (1, 2, 5)] == [3, 2, 1]
    lost = ["p2", "p4"]
    covered = [{r["relation"]: r["recovered"] for r in replicas.coverage(s, k, lost).collect()} for k in (1, 2, 3)]
    assert all(a[x] <= b[x] for a, b in zip(covered, covered[1:], strict=False) for x in a)
    assert covered[0]["sent"] == 3 and covered[1]["sent"] == 4


def test_standing_answers_equal_asking_again(spark, tmp_path, monkeypatch):
    s = store(spark, [(f"p{k}", k, "x") for k in range(1, 12)], [])
    schema = "src_peer string, dst_peer string, src_id long, dst_id long, at timestamp"
    copy = lambda *pairs: spark.createDataFrame([(f"p{a}", f"p{b}", a, b, DAY) for a, b in pairs], schema)
    st = Continual(follow(), s, f"file://{tmp_path}/state", compact=2)
    st.ask(spark.createDataFrame([("q", "p1", 1), ("r", "p3", 3)], "query_id string, peer string, record_id long"))
    # a child before its parent, a batch twice, and a copy that takes an end back
    batches = [copy((3, 4)), copy((1, 2)), copy((2, 3)), copy((4, 5), (4, 6)), copy((4, 5))]
    answers = [{"r": ["p4"]}, {"q": ["p2"], "r": ["p4"]}, {"q": ["p4"], "r": ["p4"]}, {"q": ["p5", "p6"], "r": ["p5", "p6"]}]
    for k, b in enumerate(batches[:4]):
        if k == 2:
            # a batch that fails midway has no effect, and is taken in when it comes again
            with monkeypatch.context() as m:
                m.setattr(Continual, "_compact", lambda self, attempt, tables: 1 / 0)
                with pytest.raises(ZeroDivisionError):
                    st.on_batch(k, transfers=b)
        st.on_batch(k, transfers=b)
        got: dict = {}
        for r in sorted(map(tuple, st.snapshot().collect())):
            got.setdefault(r[0], []).append(r[1])
        assert got == answers[k]
    assert st.on_batch(3, transfers=batches[3]) is None
    again = Continual(follow(), s, f"file://{tmp_path}/state")
    assert again.last == 3 and again.on_batch(4, transfers=batches[4]).isEmpty()
    again.cancel("r")
    assert {r[0] for r in again.snapshot().collect()} == {"q"}
    again.purge()
    assert {r[0] for r in again._state("below", {}).collect()} == {"q"}


def test_the_example_is_edited_and_registered_with_its_own_ids(spark):
    s = h.example(spark)
    copied = ledger.register(spark.createDataFrame([("E", "C", "#C1", DAY)], "peer string, src_peer string, src_id string, at timestamp"), s)
    assert {r["dst_id"] for r in copied.transfers.where("dst_peer = 'E'").collect()} == {"#E1"}
    ops = spark.createDataFrame([("create", "A", None, DAY, "t9", "a9"), ("delete", "B", "#B2", DAY, None, None)], "op string, peer string, old_id string, at timestamp, title string, author string")
    after = ledger.apply(ops, copied)
    assert after.held.where("record_id = '#A4' AND title = 't9'").count() == 1
    assert trace.frontier(copied, "A", F.col("title") == "t1").collect()[0][0] == "E"


def test_questions_about_the_past_do_not_stand():
    assert can_change(rules.frontier("A", "t1", "a1")) and not can_change(rules.origin("A", "t1", "a1"))
    with pytest.raises(HistoryOnly):
        admit(rules.origin("A", "t1", "a1"))
    assert admit(rules.origin("A", "t1", "a1"), "once") is False


def test_join_as_of_a_time(spark):
    at = lambda d: dt.datetime(2000, 1, d)
    left = spark.createDataFrame([("a", at(3), 1), ("a", at(1), 2), ("b", at(9), 3)], "k string, at timestamp, n int")
    right = spark.createDataFrame([("a", at(2), "x"), ("a", at(3), "y"), ("c", at(1), "z")], "k string, at timestamp, v string")
    got = {r["n"]: r["latest"] and r["latest"]["v"] for r in as_of(left, right, ["k"]).collect()}
    assert got == {1: "y", 2: None, 3: None}


def test_example_history_is_derived_alike(spark):
    s = h.ledger(spark, "/root/testdata/sf0.001")
    assert s.transfers.count() == 5237 and s.edits.where("old_id IS NULL").count() == 200
    assert s.edits.where("new_id IS NULL").count() == 483 and s.edits.where("old_id IS NOT NULL AND new_id IS NOT NULL").count() == 563
