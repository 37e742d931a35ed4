"""Benchmark decontamination with a positional inverted index over the training documents.

A posting is (term, doc_id, pos). Only terms that the test items name can help, so the index is built for those:
one pass counts them over the whole corpus, the next stores the postings of the rarest ``ANCHORS`` terms of each
window of an item. A posting minus its offset in the item is the diagonal on which the item would lie; diagonals
on which the lists of the rarest terms meet are candidates, and only those are compared with the text itself.

Defined results. A null text has no words. An item without words is in no document. Items of fewer words than a
window are one window. Documents are judged row by row, also where ids repeat; item ids that repeat are judged as
items of their own and reported once. Rows without an id are judged by their text like all others: a hash of it stands for the
id when candidates are looked for. Where two keys are equal, by chance or as ids repeat, a row only gets more candidates, which are
compared with its own text. An empty benchmark leaves every document without hits. Other columns of either table are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from copytrail.llm.common import bind, broadcast_if_small, fold_ascii, once, settle, text_or_empty

WINDOW = 13
#: Rarest terms of a window whose lists are intersected before the text is looked at.
ANCHORS = 2
#: The words of the contract before A-Z are folded; folding changes no border between words.
RAW_WORD = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"


def raw_words(text: Column) -> Column:
    return F.regexp_extract_all(text, F.lit(RAW_WORD), F.lit(0))


def words(text: Column) -> Column:
    return F.transform(raw_words(text), fold_ascii)


def postings(docs: DataFrame, terms: DataFrame) -> DataFrame:
    """(term, doc_id, pos) of every occurrence of one of ``terms``."""
    placed = docs.select("doc_id", F.posexplode(raw_words(F.col("text"))).alias("pos", "raw"))
    return placed.select("doc_id", "pos", fold_ascii(F.col("raw")).alias("term")).join(terms, "term", "left_semi")


def frequencies(docs: DataFrame, terms: DataFrame) -> DataFrame:
    """How often each of ``terms`` occurs in all documents; terms that do not are left out."""
    found = docs.select(F.explode(raw_words(F.col("text"))).alias("raw")).select(fold_ascii(F.col("raw")).alias("term"))
    return found.join(terms, "term", "left_semi").groupBy("term").agg(F.count("*").alias("n"))


class Phrases:
    """Items cut into windows of ``window`` words (``item``: number, ``item_id``, ``words``, ``span``)."""

    def __init__(self, items: DataFrame, window: int = WINDOW, anchors: int = ANCHORS):
        worded = once(items.where(F.col("text").isNotNull()), "_words", words(F.col("text"))).where(F.size("_words") > 0)
        self.items = settle(
            worded.groupBy("item_id", F.col("_words").alias("words"))
            .agg(F.lit(1))
            .select(F.sha2(F.concat_ws("\x1f", F.coalesce(F.col("item_id").cast("string"), F.lit("")), "words"), 256).alias("item"), "item_id", "words", F.least(F.size("words"), F.lit(window)).alias("span"))
        )
        self.anchors = anchors
        self.terms = broadcast_if_small(settle(self.items.select(F.explode("words").alias("term")).distinct()))

    def anchor_terms(self, counts: DataFrame) -> DataFrame:
        """(item, offset, term): the rarest terms of each window, of windows whose terms all occur."""
        starts = self.items.select("item", "words", "span", F.explode(F.sequence(F.lit(0), F.size("words") - F.col("span"))).alias("start"))
        parts = starts.select("item", "start", "span", F.posexplode(F.slice("words", F.col("start") + 1, F.col("span"))).alias("at", "term")).join(counts, "term", "left")
        window = Window.partitionBy("item", "start")
        ranked = parts.select("item", "term", (F.col("start") + F.col("at")).alias("offset"), F.count("n").over(window).alias("found"), "span", F.row_number().over(window.orderBy(F.col("n"), "at")).alias("rank"), F.least("span", F.lit(self.anchors)).alias("needed"))
        return ranked.where((F.col("found") == F.col("span")) & (F.col("rank") <= self.anchors)).groupBy("item", "offset", "term").agg(F.min("needed").alias("needed"))

    def candidates(self, docs: DataFrame) -> DataFrame:
        """(doc_id, item, diagonal) where the lists of the rarest terms meet."""
        counts = broadcast_if_small(settle(frequencies(docs, self.terms)))
        anchors = settle(self.anchor_terms(counts))
        index = postings(docs, broadcast_if_small(settle(anchors.select("term").distinct())))
        met = index.join(broadcast_if_small(anchors), "term").select("doc_id", "item", (F.col("pos") - F.col("offset")).alias("diagonal"), "needed")
        return met.groupBy("doc_id", "item", "diagonal").agg(F.count("*").alias("n"), F.min("needed").alias("needed")).where(F.col("n") >= F.col("needed")).select("doc_id", "item", "diagonal")

    def occurrences(self, docs: DataFrame, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
        """``keep``, n_words and ``found``: an array of (item_id, start, span) of the windows that the row has."""
        docs = docs.withColumn("_key", F.coalesce(F.col("doc_id").cast("string"), F.concat(F.lit("t"), F.xxhash64("text"))))
        keys = docs.select(F.col("_key").alias("doc_id"), "text")
        met = self.candidates(keys).groupBy(F.col("doc_id").alias("_key"), "item").agg(F.collect_list("diagonal").alias("diagonals"))
        tried = settle(met)
        # only keys are broadcast: what an item says travels to the few rows that are compared with it
        named = broadcast_if_small(settle(tried.select("_key").distinct()))
        items = tried.join(broadcast_if_small(self.items), "item").groupBy("_key").agg(F.collect_list(F.struct("item_id", "diagonals", "words", "span")).alias("_tried"))
        rows = docs.select("_key", *keep, text_or_empty().alias("_text"))
        some = rows.join(named, "_key", "left_semi").join(items, "_key")
        none = rows.join(named, "_key", "left_anti")

        def starts(w: Column, c: Column, diagonal: Column) -> Column:
            equal = F.filter(F.sequence(F.lit(0), F.size(c["words"]) - 1), lambda i: F.get(w, diagonal + i) == F.get(c["words"], i))
            whole = bind(equal, lambda m: F.filter(m, lambda v, k: F.get(m, k + c["span"] - 1) == v + c["span"] - 1))
            return F.transform(whole, lambda v: F.struct(c["item_id"].alias("item_id"), (v + diagonal).alias("start"), c["span"].alias("span")))

        def of_item(w: Column, c: Column) -> Column:
            return F.flatten(F.transform(c["diagonals"], lambda d: starts(w, c, d)))

        seen = bind(F.transform(F.col("_raw"), fold_ascii), lambda w: F.flatten(F.transform("_tried", lambda c: of_item(w, c))))
        compared = once(some, "_raw", raw_words(F.col("_text"))).select(*keep, F.size("_raw").cast("long").alias("n_words"), seen.alias("found"))
        empty = F.lit(None).cast(compared.schema["found"].dataType)
        return compared.unionByName(none.select(*keep, F.regexp_count("_text", F.lit(RAW_WORD)).cast("long").alias("n_words"), empty.alias("found")))


def near(docs: DataFrame, queries: DataFrame, span: int) -> DataFrame:
    """(query_id, doc_id) of the documents with all words of a query's text inside some ``span`` words, in any order."""
    asked = settle(queries.select("query_id", F.array_distinct(words(text_or_empty())).alias("terms")).where(F.size("terms") > 0))
    counts = frequencies(docs, broadcast_if_small(asked.select(F.explode("terms").alias("term")).distinct()))
    by_term = asked.select("query_id", "terms", F.explode("terms").alias("term")).join(counts, "term", "left")
    rare = by_term.groupBy("query_id", "terms").agg(F.min_by("term", F.struct("n", "term")).alias("term"), F.count("n").alias("found")).where(F.col("found") == F.size("terms"))
    rare = settle(rare)
    places = postings(docs, broadcast_if_small(rare.select("term").distinct())).join(rare, "term")
    tried = settle(places.groupBy("doc_id").agg(F.collect_list(F.struct("query_id", "terms", "pos")).alias("_tried")))
    rows = docs.select("doc_id", "text").join(broadcast_if_small(tried), "doc_id")

    def inside(w: Column, c: Column) -> Column:
        return F.exists(F.sequence(F.greatest(c["pos"] - span + 1, F.lit(0)), c["pos"]), lambda s: F.size(F.array_except(c["terms"], F.slice(w, s + 1, F.lit(span)))) == 0)

    hits = bind(words(F.col("text")), lambda w: F.transform(F.filter("_tried", lambda c: inside(w, c)), lambda c: c["query_id"]))
    return rows.select("doc_id", F.explode(F.array_distinct(hits)).alias("query_id")).distinct()


def judge(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """``keep``, n_words, n_hit, n_items, items_sha256 and contaminated for every row of ``docs``."""
    rows = Phrases(benchmark, window).occurrences(docs, keep)
    spans = F.array_distinct(F.transform("found", lambda f: F.struct(f["start"], f["span"])))
    places = F.array_distinct(F.flatten(F.transform(spans, lambda s: F.sequence(s["start"], s["start"] + s["span"] - 1))))
    items = F.array_sort(F.array_distinct(F.transform("found", lambda f: f["item_id"].cast("string"))))
    judged = F.when(F.col("found").isNull(), F.struct(F.lit(0).alias("hit"), F.lit(0).alias("n"), F.lit("").alias("ids"))).otherwise(F.struct(F.size(places).alias("hit"), F.size(items).alias("n"), F.array_join(items, ",").alias("ids")))
    out = once(rows, "_j", judged)
    hit = F.col("_j.hit").cast("long")
    return out.select(*keep, "n_words", hit.alias("n_hit"), F.col("_j.n").cast("long").alias("n_items"), F.sha2("_j.ids", 256).alias("items_sha256"), ((hit > 0) & (20 * hit >= F.col("n_words"))).alias("contaminated"))


def keep_clean(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """The rows of ``docs``, all columns, that are not contaminated. The passages' words count by row, also where ids repeat."""
    whole = docs.select("doc_id", "text", F.struct(*docs.columns).alias("_row"))
    return judge(whole, benchmark, window, keep=("_row",)).where(~F.col("contaminated")).select("_row.*")


#: The same in DuckDB.
SQL = r"""
WITH w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS words FROM documents
), b AS (
  SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS words FROM benchmark
), bw AS (
  SELECT DISTINCT item_id, least(len(words), 13) AS span, array_to_string(words[i:i + least(len(words), 13) - 1], ' ') AS phrase
  FROM (SELECT item_id, words, unnest(range(1, greatest(len(words) - 12, 1) + 1)) AS i FROM b WHERE len(words) > 0)
), dw AS (
  SELECT doc_id, i, span, array_to_string(words[i:i + span - 1], ' ') AS phrase
  FROM (SELECT doc_id, words, span, unnest(range(1, len(words) - span + 2)) AS i FROM w, (SELECT DISTINCT span FROM bw) WHERE len(words) >= span)
), hit AS (
  SELECT doc_id, i, span, item_id FROM dw JOIN bw USING (span, phrase)
), covered AS (
  SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + span)) AS p FROM hit) GROUP BY doc_id
), items AS (
  SELECT doc_id, count(*) AS n_items, string_agg(item_id, ',' ORDER BY item_id) AS ids FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS item_id FROM hit) GROUP BY doc_id
)
SELECT w.doc_id, len(words)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
  sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(words) AS contaminated
FROM w LEFT JOIN covered USING (doc_id) LEFT JOIN items USING (doc_id)
"""
