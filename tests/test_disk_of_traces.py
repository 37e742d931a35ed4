"""Traces of all records that store each record once, against those that store every prefix or level."""

import pytest
from pyspark.sql import functions as F

from copytrail.operators import trace
from copytrail.plans import cut as cuts
from tests.test_engine import store


@pytest.fixture
def forest(spark):
    # two trees, a record of its own, a source that nobody holds (90), and an edit
    held = [(f"p{k}", k, "x") for k in (1, 2, 3, 4, 5, 6, 7, 8)]
    moved = [("p1", "p2", 1, 2), ("p2", "p3", 2, 3), ("p3", "p4", 3, 4), ("p2", "p5", 2, 5), ("p9", "p6", 90, 6), ("p6", "p7", 6, 7)]
    return store(spark, held, moved)


def _rows(df):
    return sorted(map(repr, df.collect()))


@pytest.mark.parametrize("times", [True, False])
def test_paths_from_the_top_equal_paths_upwards_and_are_stored_once(spark, forest, monkeypatch, times):
    some, everything = forest.held.where("record_id IN (4, 6, 8)").select("peer", "record_id"), forest.held.select("peer", "record_id")
    want = [_rows(trace.paths(forest, s, times=times)) for s in (some, everything)]
    written = []
    monkeypatch.setattr(trace, "BROADCAST_ROWS", 0)
    monkeypatch.setattr(trace, "cut", lambda df, *a, **b: written.append(cuts.cut(df, *a, **b)) or written[-1])
    assert [_rows(trace.paths(forest, s, times=times)) for s in (some, everything)] == want
    # each of the nine records has its path in one wave of either call
    assert sum(c.rows for c in written if "path" in c.df.columns) == 2 * 9


def test_paths_from_the_top_refuse_a_loop(spark, monkeypatch):
    loop = store(spark, [("a", 1, "x"), ("b", 2, "x"), ("a", 3, "x")], [("a", "b", 1, 2), ("b", "a", 2, 1)])
    monkeypatch.setattr(trace, "BROADCAST_ROWS", 0)
    with pytest.raises(RuntimeError, match="descends from itself"):
        trace.paths(loop, loop.held.select("peer", "record_id"))


def test_the_central_query_derives_each_record_once(spark, forest):
    got = {r["record_id"]: (r["root_id"], r["hops"]) for r in trace.origin_by_sql(forest).collect()}
    assert got == {1: (1, 0), 2: (1, 1), 3: (1, 2), 4: (1, 3), 5: (1, 2), 6: (90, 1), 7: (90, 2), 8: (8, 0)}
    assert not [t.name for t in spark.catalog.listTables() if t.name.startswith("central_")]
    twice = store(spark, [("a", 1, "x"), ("b", 2, "x"), ("c", 3, "x")], [("a", "c", 1, 3), ("b", "c", 2, 3)])
    with pytest.raises(ValueError, match="several sources"):
        trace.origin_by_sql(twice)


def test_writing_leaves_the_setting_for_shuffle_files_as_it_was(spark):
    df = spark.range(5000).groupBy((F.col("id") % 100).alias("k")).count()
    cuts.cut(df)
    assert spark.conf.get("spark.sql.classic.shuffleDependency.fileCleanup.enabled", "false") == "false"
