"""Quality rules: an ordered list of threshold conjunctions, learned from labelled statistics.

``text_statistics`` gives each document its statistics inside one row: nothing is exploded and nothing is
shuffled, whatever the length of a text. ``learn`` grows a rule literal by literal for the largest gain in
information, prunes it on rows that growing did not see, removes what it covers and goes on; ``as_column``
turns the list into one conditional expression, which Spark evaluates in order.

Defined results. A null or empty text has no words, all counts 0, and fails the base rule. Rows with the same
id are judged each on its own. With no usable label the list is empty and the base rule alone decides. Where a
document has several labels the lowest quality counts. Columns of the input besides doc_id and text are not read.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from copytrail.llm.common import WORD, bind, once, text_or_empty

COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
#: Labelled rows that the list is learned from, at most: those with the lowest hash of their id.
MAX_LABELLED = 10_000
FEATURES = {
    "words": lambda c: c["n_words"].cast("double"),
    "mean_word": lambda c: c["word_chars"] / F.greatest(c["n_words"], F.lit(1)),
    "symbols_a_word": lambda c: c["n_symbols"] / F.greatest(c["n_words"], F.lit(1)),
    "repeated_lines": lambda c: c["n_dup_lines"] / F.greatest(c["n_lines"], F.lit(1)),
    "repeated_words": lambda c: c["n_repeat_words"] / F.greatest(c["n_words"], F.lit(1)),
    "shouts_a_word": lambda c: c["n_shouts"] / F.greatest(c["n_words"], F.lit(1)),
    "capitals": lambda c: c["n_capitals"] / F.greatest(c["word_chars"], F.lit(1)),
}


def repeated_words(words: Column, width: int = 3) -> Column:
    """How many words stand in a window of ``width`` words that the text has twice or more.

    Each window becomes one long: high bits of its hash, then its position. Sorted, equal windows are
    neighbours; neighbours count as equal only if their words are, so a clash of hashes is never counted.
    """

    none = F.lit(0).cast("long")

    def over(w: Column, low: Column) -> Column:
        high = F.bitwise_not(low)

        def one(x: Column, i: Column) -> Column:
            return F.xxhash64(x, *[F.get(w, i + k) for k in range(1, width)]).bitwiseAND(high).bitwiseOR(i.cast("long"))

        def counted(s: Column) -> Column:
            def place(k: Column) -> Column:
                return F.get(s, k).bitwiseAND(low)

            def pair(k: Column) -> Column:
                a, b = place(k).cast("int"), place(k + 1).cast("int")
                same = F.get(w, a) == F.get(w, b)
                for j in range(1, width):
                    same = same & (F.get(w, a + j) == F.get(w, b + j))
                return F.when(same, F.array(place(k), place(k + 1)))

            near = F.filter(F.transform(s, lambda v, k: F.when(v.bitwiseXOR(F.get(s, k + 1)).bitwiseAND(high) == 0, k)), lambda k: k.isNotNull())
            places = F.sort_array(F.array_distinct(F.flatten(F.array_compact(F.transform(near, pair)))))
            most = F.lit(width).cast("long")
            return bind(places, lambda p: F.aggregate(F.transform(p, lambda v, k: F.coalesce(F.least(F.get(p, k + 1) - v, most), most)), none, lambda total, x: total + x))

        return bind(F.sort_array(F.transform(F.slice(w, F.lit(1), F.size(w) - (width - 1)), one)), counted)

    return bind(words, lambda w: F.when(F.size(w) > width, bind(F.pow(F.lit(2.0), F.length(F.bin(F.size(w)))).cast("long") - 1, lambda low: over(w, low))).otherwise(none))


def text_statistics(docs: DataFrame, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The columns ``keep`` with the counts of the contract and those that only the learned list reads."""
    lines = bind(F.filter(F.split("_text", "\n", -1), lambda x: x.rlike(r"[^\x20\x09-\x0D]")), lambda x: F.struct(F.size(x).alias("all"), F.size(F.array_distinct(x)).alias("different")))
    worded = bind(
        F.regexp_extract_all(F.col("_text"), F.lit(WORD), F.lit(0)),
        lambda w: F.struct(F.size(w).alias("n"), F.length(F.array_join(w, "")).alias("chars"), repeated_words(w).alias("repeated")),
    )
    found = once(docs.select(*keep, text_or_empty(text).alias("_text")), "_s", F.struct(worded.alias("w"), lines.alias("l")))
    return found.select(
        *keep,
        F.col("_s.w.n").cast("long").alias("n_words"),
        F.col("_s.w.chars").cast("long").alias("word_chars"),
        F.regexp_count("_text", F.lit("[#*$%&|<>]")).cast("long").alias("n_symbols"),
        (F.col("_s.l.all") - F.col("_s.l.different")).cast("long").alias("n_dup_lines"),
        F.col("_s.w.repeated").alias("n_repeat_words"),
        F.col("_s.l.all").alias("n_lines"),
        F.regexp_count("_text", F.lit("!")).alias("n_shouts"),
        F.regexp_count("_text", F.lit("[A-Z]")).alias("n_capitals"),
    )


def features(stats: DataFrame) -> dict[str, Column]:
    return {k: f(stats) for k, f in FEATURES.items()}


@dataclass(frozen=True)
class Literal:
    feature: str
    above: bool
    threshold: float

    def holds(self, x: np.ndarray, names: list[str]) -> np.ndarray:
        v = x[:, names.index(self.feature)]
        return v > self.threshold if self.above else v <= self.threshold

    def column(self, features: dict[str, Column]) -> Column:
        v, t = features[self.feature], F.lit(self.threshold)
        return v > t if self.above else v <= t


@dataclass(frozen=True)
class Rule:
    """If all literals hold, the document is rejected; ``right`` of ``covered`` labelled rows were bad ones."""

    literals: tuple[Literal, ...]
    right: int
    covered: int

    def holds(self, x: np.ndarray, names: list[str]) -> np.ndarray:
        return np.logical_and.reduce([t.holds(x, names) for t in self.literals])


class DecisionList:
    """Sequential covering. ``precision`` is asked of every rule on the rows kept for pruning."""

    def __init__(self, rules: list[Rule], names: list[str]):
        self.rules, self.names = rules, names

    @classmethod
    def learn(cls, x: np.ndarray, bad: np.ndarray, names: list[str], max_rules: int = 12, max_literals: int = 4, cuts: int = 32, precision: float = 0.95, least: int = 4, folds: np.ndarray | None = None) -> DecisionList:
        fold = np.arange(len(bad)) % 3 if folds is None else folds
        grow, left, rules = fold > 0, np.ones(len(bad), bool), []
        while len(rules) < max_rules and (bad & left & grow).sum() >= least:
            literals = cls._grown(x[left & grow], bad[left & grow], names, max_literals, cuts)
            if not literals:
                break
            literals = cls._pruned(literals, x[left & ~grow], bad[left & ~grow], names)
            hit = np.logical_and.reduce([t.holds(x, names) for t in literals]) & left
            right, covered = int((hit & bad).sum()), int(hit.sum())
            if right < least or right < precision * covered:
                break
            rules.append(Rule(tuple(literals), right, covered))
            left &= ~hit
        return cls(rules, names)

    @staticmethod
    def _grown(x: np.ndarray, bad: np.ndarray, names: list[str], most: int, cuts: int) -> list[Literal]:
        inside, out = np.ones(len(bad), bool), []
        while len(out) < most and bad[inside].any() and not bad[inside].all():
            p0, n0 = int(bad[inside].sum()), int(inside.sum())
            best = (1e-9, None, None)
            for name, v in zip(names, x.T, strict=True):
                # midway between neighbouring values, at the quantiles of either class
                steps = np.unique(np.concatenate([np.quantile(v[inside & c], np.linspace(0, 1, cuts), method="nearest") for c in (bad, ~bad)]))
                for t in (steps[:-1] + steps[1:]) / 2:
                    for above in (True, False):
                        hit = inside & (v > t if above else v <= t)
                        if (p1 := int(bad[hit].sum())) and (gain := p1 * (math.log2(p1 / hit.sum()) - math.log2(p0 / n0))) > best[0]:
                            best = (gain, Literal(name, above, float(t)), hit)
            if best[1] is None:
                break
            out.append(best[1])
            inside = best[2]
        return out

    @staticmethod
    def _pruned(literals: list[Literal], x: np.ndarray, bad: np.ndarray, names: list[str]) -> list[Literal]:
        def worth(some: list[Literal]) -> float:
            hit = np.logical_and.reduce([t.holds(x, names) for t in some])
            return (2 * bad[hit].sum() - hit.sum()) / max(1, hit.sum())

        return max((literals[:k] for k in range(1, len(literals) + 1)), key=lambda some: (worth(some), -len(some)))

    def rejects(self, x: np.ndarray) -> np.ndarray:
        return np.logical_or.reduce([r.holds(x, self.names) for r in self.rules]) if self.rules else np.zeros(len(x), bool)

    def as_column(self, features: dict[str, Column]) -> Column:
        """1, 2, ... for the first rule that holds, 0 for none."""
        out = None
        for k, rule in enumerate(self.rules, 1):
            both = rule.literals[0].column(features)
            for t in rule.literals[1:]:
                both = both & t.column(features)
            out = (F.when if out is None else out.when)(both, F.lit(k))
        return F.lit(0) if out is None else out.otherwise(F.lit(0))

    def describe(self) -> list[str]:
        return [" and ".join(f"{t.feature} {'>' if t.above else '<='} {t.threshold:.6g}" for t in r.literals) + f" -> reject ({r.right} of {r.covered})" for r in self.rules]


def base_failed(stats: DataFrame) -> Column:
    return (stats["n_words"] < 50) | (100 * stats["n_repeat_words"] > 50 * stats["n_words"])


def learn(docs: DataFrame, labels: DataFrame, max_labelled: int = MAX_LABELLED, **options) -> DecisionList:
    """The list for documents that the base rule passes. Reads ``max_labelled`` labelled rows at most, which bounds
    both what is broadcast (ids and labels) and what comes to the driver (seven numbers a row)."""
    labelled = labels.where(F.col("quality").isNotNull() & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.min("quality").alias("quality"))
    some = labelled.orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_labelled)
    stats = text_statistics(docs.select("doc_id", "text").join(F.broadcast(some.select("doc_id")), "doc_id", "left_semi"))
    rows = (
        stats.select("doc_id", base_failed(stats).alias("base_failed"), *[c.alias(k) for k, c in features(stats).items()])
        .where(~F.col("base_failed"))
        .join(F.broadcast(some), "doc_id")
        .orderBy(F.xxhash64("doc_id"), *FEATURES)
        .collect()
    )
    names = list(FEATURES)
    x = np.array([[r[k] for k in names] for r in rows], float).reshape(len(rows), len(names))
    return DecisionList.learn(x, np.array([r["quality"] == 0 for r in rows], bool), names, **options)


def judge(docs: DataFrame, rules: DecisionList, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The columns ``keep``, the counts, base_failed, kept, and the number of the rule that rejected (0: none)."""
    stats = text_statistics(docs, keep=keep)
    seen = stats.select(*keep, *COUNTS, base_failed(stats).alias("base_failed"), rules.as_column(features(stats)).alias("rule"))
    return seen.select(*keep, *COUNTS, "base_failed", (~F.col("base_failed") & (F.col("rule") == 0)).alias("kept"), "rule")


def keep_good(docs: DataFrame, rules: DecisionList) -> DataFrame:
    """The rows of ``docs``, all columns, that the base rule and the list keep."""
    whole = docs.select("doc_id", F.struct(*docs.columns).alias("_row"), "text")
    return judge(whole, rules, keep=("_row",)).where("kept").select("_row.*")
