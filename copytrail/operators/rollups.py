"""Reports over traces: by place, by rank, and as sets of records and peers."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from copytrail.model import Store
from copytrail.operators.trace import origin_of_all
from copytrail.plans.cut import cut


def ends_by_place(ends: DataFrame, places: DataFrame) -> DataFrame:
    """(region, nation, n) of ends (peer) over places (peer, region, nation), with totals by region and over all."""
    joined = ends.join(places, "peer")
    sets = joined.groupingSets([[F.col("region"), F.col("nation")], [F.col("region")], []], "region", "nation")
    return sets.agg(F.count("*").alias("n"))


def top_spreaders(store: Store, k: int) -> DataFrame:
    """(peer, n, rnk) of the ``k`` peers whose records were copied most; equal counts share a rank, names break ties."""
    sent = store.transfers.groupBy(F.col("src_peer").alias("peer")).agg(F.count("*").alias("n"))
    # the k rows that the report asks for are ranked in one partition
    return sent.orderBy(F.desc("n"), "peer").limit(k).withColumn("rnk", F.rank().over(Window.orderBy(F.desc("n"))))


def flow_matrix(store: Store, places: DataFrame) -> DataFrame:
    """(src, dst, n): copies from region to region."""
    src = places.select(F.col("peer").alias("src_peer"), F.col("region").alias("src"))
    dst = places.select(F.col("peer").alias("dst_peer"), F.col("region").alias("dst"))
    return store.transfers.groupBy("src_peer", "dst_peer").count().join(src, "src_peer").join(dst, "dst_peer").groupBy("src", "dst").agg(F.sum("count").alias("n"))


def never_copied(store: Store) -> DataFrame:
    """(record_id) held by someone and sent by nobody."""
    return store.held.select("record_id").exceptAll(store.transfers.select(F.col("src_id").alias("record_id")).distinct()).distinct()


def passed_on(store: Store) -> DataFrame:
    """(record_id) that were received and sent again."""
    return store.transfers.select(F.col("dst_id").alias("record_id")).intersect(store.transfers.select("src_id"))


def trust(store: Store, labels: DataFrame) -> DataFrame:
    """(root_peer, n_copies, n_labelled, quality): what is known of an origin by labels (record_id, quality) of its copies."""
    roots = origin_of_all(store).join(labels, "record_id", "left")
    return roots.groupBy("root_peer").agg(F.count("*").alias("n_records"), F.count_if(F.col("hops") > 0).alias("n_copies"), F.count("quality").alias("n_labelled"), F.coalesce(F.sum("quality"), F.lit(0)).cast("long").alias("n_good"))


def holding(docs: DataFrame, passages: DataFrame) -> DataFrame:
    """(item_id, doc_id, source) of the documents whose text holds a passage character by character.

    A whole word inside a passage must be a whole word of the document, so documents meet passages at the one that fewest documents
    have; a passage without such a word meets all documents. ``docs``: doc_id, source, text; ``passages``: item_id, text."""
    words = lambda c: F.array_distinct(F.regexp_extract_all(c, F.lit(r"[A-Za-z0-9]+"), F.lit(0)))
    # the first and the last word of a passage may be parts of longer ones in a document
    inner = F.regexp_replace("text", r"^[A-Za-z0-9]+|[A-Za-z0-9]+$", " ")
    asked = cut(passages.where("text IS NOT NULL").select("item_id", F.col("text").alias("passage"), words(inner).alias("words"))).df
    terms = cut(asked.select(F.explode("words").alias("word")).distinct())
    spread = docs.select("doc_id", F.explode(words(F.col("text"))).alias("word")).join(terms.side, "word")
    counts = spread.groupBy("word").agg(F.count("*").alias("n"))
    by_word = asked.select("item_id", "passage", F.explode("words").alias("word")).join(counts, "word", "left")
    rarest = cut(by_word.groupBy("item_id", "passage").agg(F.min_by("word", F.struct(F.coalesce("n", F.lit(0)), "word")).alias("word"))).df
    met = cut(spread.join(rarest, "word").select("doc_id", "item_id", "passage").distinct())
    found = docs.join(met.side, "doc_id").where(F.col("text").contains(F.col("passage"))).select("item_id", "doc_id", "source")
    bare = cut(asked.where(F.size("words") == 0).select("item_id", "passage"))
    if not bare.rows:
        return found
    return found.union(docs.join(bare.side, F.col("text").contains(F.col("passage"))).select("item_id", "doc_id", "source"))
