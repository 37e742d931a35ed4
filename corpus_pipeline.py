"""From raw documents to token files: five stages, each on all that the one before it kept.

Every stage but the last returns the columns of ``documents``; the last returns one row for each document in the
files it wrote. ``run`` writes each result as Parquet in the shared folder and reads it for the next stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from copytrail.llm import decontaminate, jaccard_join, quality_rules, queries, source_mix, token_orc
from copytrail.llm.common import among, broadcast_if_small, load, not_among, settle

#: Words of a shingle and percent of similarity for near duplicates.
NEAR_WIDTH, NEAR_PERCENT = 5, 80


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base rule or the learned list rejects go, those without text among them; without labels the base rule alone decides."""
    return quality_rules.keep_good(docs, quality_rules.learn(docs, load(spark, sf_dir, "labels")))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component of documents linked by shingles of five words, at 0.8 or more, one row stays: the first by id, then by a
    hash of id and text, rows without an id last.

    Rows are judged by their own text, also where ids repeat or are null. Rows without words are alone and stay. Rows with the same
    id and text are in one component whatever else they hold; of those the first by a hash of all columns stays."""
    found = settle(jaccard_join.join(docs, NEAR_PERCENT, NEAR_WIDTH).where("root IS NOT NULL").select("doc_id", "rid", "root"))
    first = F.min(F.struct(F.col("doc_id").isNull().alias("_last"), "doc_id", "rid"))
    groups = found.groupBy("root").agg(first.alias("_first"), F.count("*").alias("_n")).where("_n > 1")
    kept = settle(groups.select("root", F.col("_first.rid").alias("_kept")))
    members = settle(found.join(broadcast_if_small(kept), "root").groupBy("rid", "_kept").agg(F.count("*").alias("copies")))
    gone = settle(members.where("rid <> _kept").select(F.col("rid").alias("_rid")))
    rest = not_among(docs.select(jaccard_join.row_key().alias("_rid"), F.struct(*docs.columns).alias("_row")), gone, "_rid")
    repeated = settle(members.where("rid = _kept AND copies > 1").select(F.col("rid").alias("_rid")))
    if repeated.isEmpty():
        return rest.select("_row.*")
    one = among(rest, repeated, "_rid").groupBy("_rid").agg(F.min_by("_row", F.xxhash64("_row")).alias("_row"))
    return not_among(rest, repeated, "_rid").select("_row").union(one.select("_row")).select("_row.*")


def benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Contaminated documents go, rows without an id by their text like all others; without items all stay."""
    return decontaminate.keep_clean(docs, load(spark, sf_dir, "benchmark"))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents are drawn by the probabilities that bring sources, languages and forms to their shares.

    Rows of one id are drawn alike, and so are all rows without one; a null source or language is one of its own."""
    return source_mix.sample(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents as token ids in ORC files, and what the files say of each. A null text holds the end id alone; rows without
    an id come first."""
    return token_orc.round_trip(docs, queries.tokenizer_file())


STAGES = [("quality_rules", quality), ("jaccard_join", near_duplicates), ("decontaminate", benchmark), ("source_mix", mix), ("token_orc", tokens)]
#: The learned list, the draw and the tokenizer cannot be written in SQL; tests/llm/test_pipeline.py judges the stages.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    for _, stage in STAGES:
        docs = settle(stage(spark, docs, sf_dir))
    return docs
