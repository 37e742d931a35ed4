"""What the near-duplicate search leaves on disk, and that rows are told apart before a shuffle without losing any."""

import time

import numpy as np

import corpus_pipeline
from copytrail.llm import common, jaccard_join, queries
from tests.llm.test_text_operators import HARD, _components, _near_copies, rows

SF = "/root/testdata/sf0.001"


def _shuffle_files(spark):
    disk = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()
    return sum(str(f.getName()).endswith(".data") for f in spark.sparkContext._jvm.scala.jdk.javaapi.CollectionConverters.asJava(disk.getAllFiles()))


def test_settled_tables_leave_no_shuffle_files(spark):
    before = _shuffle_files(spark)
    stored = common.settle(spark.range(5000).groupBy((common.F.col("id") % 100).alias("k")).count())
    for _ in range(50):
        if _shuffle_files(spark) <= before:
            break
        time.sleep(0.1)
    assert _shuffle_files(spark) <= before and stored.count() == 100


def test_rows_are_told_apart_as_by_a_join(spark, monkeypatch):
    df, keys = spark.range(-3000, 3000).selectExpr("id AS k", "id * 2 AS v"), common.settle(spark.range(-900, 900).selectExpr("id * 7 AS k"))
    want = {r["k"] for r in keys.collect()}
    for large in (False, True):
        if large:
            monkeypatch.setattr(common, "broadcast_if_small", lambda df: df)
        inside, outside = common.among(df, keys, "k"), common.not_among(df, keys, "k")
        assert inside.columns == outside.columns == ["k", "v"]
        assert sorted(r["k"] for r in inside.collect()) == [k for k in range(-3000, 3000) if k in want]
        assert sorted(r["k"] for r in outside.collect()) == [k for k in range(-3000, 3000) if k not in want]


def test_search_without_broadcasts_equals_brute_force_and_drops_its_sets(spark, monkeypatch):
    for m in (common, jaccard_join, corpus_pipeline):
        monkeypatch.setattr(m, "broadcast_if_small", lambda df: df)
    dropped, discard = [], jaccard_join.discard
    monkeypatch.setattr(jaccard_join, "discard", lambda *dfs: dropped.extend(c for df in dfs for c in df.columns) or discard(*dfs))
    texts = [*_near_copies(np.random.default_rng(3), 30, 60), *HARD]
    docs = rows(spark, [*texts, *texts[:10]]).repartition(3)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_join.join(docs).collect()}
    assert got == _components(dict(enumerate([*texts, *texts[:10]]))) and "shingles" in dropped
    twice = docs.union(docs.limit(5))
    kept = sorted(str(r["text"]) for r in corpus_pipeline.near_duplicates(spark, twice, SF).collect())
    monkeypatch.undo()
    assert kept == sorted(str(r["text"]) for r in corpus_pipeline.near_duplicates(spark, twice, SF).collect())


def test_the_query_has_the_columns_of_its_sql(spark):
    assert queries.op3_jaccard_join(spark, SF).columns == ["doc_id", "n_shingles", "component_id"]
