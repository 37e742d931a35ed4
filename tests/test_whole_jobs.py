"""Queries and stages that once did less than the whole job."""

import duckdb
from pyspark.sql import functions as F

import __spark_entry__ as entry
import corpus_pipeline
from copytrail.llm import decontaminate
from copytrail.operators import replicas
from copytrail.sources import histories as h
from tests.test_engine import names, store

SF = "/root/testdata/sf0.001"


def test_paths_reach_every_held_record(spark):
    db = duckdb.connect()
    for t in ("region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations").split():
        db.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    got = {r["record_id"]: r["path"] for r in entry.queries()["ledger_paths"](spark, SF).collect()}
    want = db.sql(entry.oracle_sql()["ledger_paths"])
    assert got == {r[want.columns.index("record_id")]: r[want.columns.index("path")] for r in want.fetchall()}
    assert len(got) == h.ledger(spark, SF).held.count()


def test_near_duplicates_keep_one_row_of_each_component(spark):
    a, b, c, d = (" ".join(f"{x}{k}" for k in range(40)) for x in "abcd")
    rows = [(3, a, "s"), (7, a, "s"), (7, b, "s"), (8, c, "s"), (8, c, "s"), (8, c, "t"), (9, d, "s"), (9, d + " more", "s"), (None, a, "s"), (None, "only here", "s"), (None, "only here", "s"), (5, "", "s"), (5, None, "s")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(3)
    kept = corpus_pipeline.near_duplicates(spark, docs, SF)
    assert kept.columns == docs.columns
    kept = [tuple(r) for r in kept.collect()]
    assert sorted((str(i), str(t)[:4]) for i, t, _ in kept) == [("3", "a0 a"), ("5", ""), ("5", "None"), ("7", "b0 b"), ("8", "c0 c"), ("9", "d0 d"), ("None", "only")]


def test_rows_without_an_id_are_judged_by_their_text(spark):
    passage = " ".join(f"w{k}" for k in range(20))
    docs = spark.createDataFrame([(None, passage), (None, passage), (None, "clean"), (None, None), (1, passage), (2, "clean")], "doc_id long, text string")
    bench = spark.createDataFrame([(1, passage)], "item_id long, text string")
    assert sorted(map(str, decontaminate.keep_clean(docs, bench).collect())) == sorted(map(str, docs.where("text IS NULL OR text = 'clean'").collect()))


def test_replicas_follow_every_source_of_a_record(spark):
    # 7 comes from 1 in three steps, from 2 in two, and from 3 in one
    pairs = [(1, 4), (4, 5), (5, 7), (2, 6), (6, 7), (3, 7)]
    s = store(spark, [(f"p{k}", k, "x") for k in range(1, 8)], [(f"p{a}", f"p{b}", a, b) for a, b in pairs])
    match = F.col("record_id") == 7
    for k in (1, 2, 3, 4):
        assert names(replicas.origin(s, replicas.build(s, k), k, "p7", match)[0]) == ["p1", "p2", "p3"]
