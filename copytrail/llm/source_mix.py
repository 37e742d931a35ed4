"""Mixing sources to target weights by iterative proportional fitting.

One pass adds up the tokens of every cell (source, language, topic). The table of cells is raked until its sums
along each dimension agree with the targets; the ratio of raked to observed tokens is a cell's weight. Probabilities
are weights times one factor, cut at 1, with the factor set so that the expected tokens are the budget asked for. A
document is drawn if the uniform number that its id hashes to is below its cell's probability, so the draw is the
same on every run and after a lost executor.

The table of cells goes to the driver: it has as many rows as combinations of declared category values, not of
documents, and ``MAX_CELLS`` is checked before anything is fetched.

Defined results. A null category is the category ``?``. A null or empty text has no tokens; such documents are drawn with
their cell's probability. Equal ids are drawn alike. A null id counts as the empty string. An empty table gives
an empty result. Other columns are not read.
"""

from __future__ import annotations

import warnings
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from copytrail.llm.common import WORD, once, settle, text_or_empty

DIMENSIONS = ("source", "lang", "topic")
MAX_CELLS = 1_000_000
#: Without targets of its own a dimension gets its observed shares to this power.
TEMPERATURE = {"source": 0.5, "lang": 0.5, "topic": 0.7}
#: A share this far from its target after all rounds is reported: no weights of the cells that occur give it.
INFEASIBLE = 1e-3
#: Expected tokens of the drawn documents, as a part of all.
BUDGET = 0.8


def topic_of(text: Column) -> Column:
    """What kind of text it is by its form: a table of cells, short lines, or prose."""
    size = F.greatest(F.octet_length(text), F.lit(1))
    part = lambda mark: (F.octet_length(text) - F.octet_length(F.replace(text, F.lit(mark), F.lit("")))) / size
    return F.when(part("|") > 0.02, F.lit("table")).when(part("\n") > 0.01, F.lit("lines")).otherwise(F.lit("prose"))


def described(docs: DataFrame, keep: tuple[str, ...] = ("doc_id",), topic: Column | None = None) -> DataFrame:
    text = text_or_empty()
    known = once(docs, "_d", F.struct(F.regexp_count(text, F.lit(WORD)).cast("long").alias("n_tokens"), (topic_of(text) if topic is None else topic).alias("topic")))
    return known.select(*keep, *[F.coalesce(F.col(c), F.lit("?")).alias(c) for c in ("source", "lang")], F.coalesce("_d.topic", F.lit("?")).alias("topic"), F.col("_d.n_tokens").alias("n_tokens"))


@dataclass
class Raked:
    """``cells``: category values; ``observed`` and ``wanted``: their tokens."""

    cells: list[tuple[str, ...]]
    observed: np.ndarray
    wanted: np.ndarray
    error: float
    rounds: int

    def probabilities(self, budget: float = BUDGET) -> np.ndarray:
        """min(1, factor * wanted / observed), with the expected tokens at ``budget`` of all tokens."""
        if not len(self.cells):
            return np.zeros(0)
        ratio = np.divide(self.wanted, self.observed, out=np.ones_like(self.wanted), where=self.observed > 0)
        low, high = 0.0, 1 / max(ratio[ratio > 0].min(initial=1.0), 1e-300)
        for _ in range(200):
            mid = (low + high) / 2
            low, high = (mid, high) if (self.observed * np.minimum(1, mid * ratio)).sum() < budget * self.observed.sum() else (low, mid)
        return np.minimum(1, high * ratio)


def rake(cells: list[tuple[str, ...]], observed: np.ndarray, targets: dict[str, dict[str, float]] | None = None, temperature: dict[str, float] = TEMPERATURE, tolerance: float = 1e-9, most: int = 1000) -> Raked:
    """Scales ``observed`` until each dimension's shares are its targets; stops at ``tolerance`` or after ``most`` rounds.

    Targets that the cells cannot meet are warned of, and ``error`` says by how much they are missed."""
    observed = np.asarray(observed, float)
    wanted, total = observed.copy(), max(observed.sum(), 1e-300)
    margins = []
    for d, name in enumerate(DIMENSIONS):
        values = sorted({c[d] for c in cells})
        index = np.array([values.index(c[d]) for c in cells], int)
        seen = np.bincount(index, observed, len(values)) / total if cells else np.zeros(0)
        share = np.array([(targets or {}).get(name, {}).get(v, 0.0) for v in values]) if name in (targets or {}) else np.where(seen > 0, seen ** temperature[name], 0)
        margins.append((index, share / max(share.sum(), 1e-300)))
    error, rounds = 1.0, 0
    while cells and error > tolerance and rounds < most:
        for index, share in margins:
            now = np.bincount(index, wanted, len(share)) / total
            wanted = wanted * np.divide(share, now, out=np.zeros_like(share), where=now > 0)[index]
        error = max(float(np.abs(np.bincount(i, wanted, len(s)) / total - s).max()) for i, s in margins)
        rounds += 1
    if cells and error > INFEASIBLE:
        warnings.warn(f"after {rounds} rounds a share is still {error:.2g} from its target: the cells that occur cannot meet all targets", stacklevel=2)
    return Raked(cells, observed, wanted, error, rounds)


def uniform(doc_id: Column, seed: int = 0) -> Column:
    """A number in [0, 1) from 52 bits of the id's hash."""
    return F.conv(F.substring(F.sha2(F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.lit(""))), 256), 1, 13), 16, 10).cast("double") / 2.0**52


def fit(stats: DataFrame, targets: dict[str, dict[str, float]] | None = None) -> Raked:
    totals = settle(stats.groupBy(*DIMENSIONS).agg(F.sum("n_tokens").alias("n")))
    if (n := totals.limit(MAX_CELLS + 1).count()) > MAX_CELLS:
        raise ValueError(f"more than {MAX_CELLS} cells; put rare sources together first ({n})")
    rows = totals.orderBy(*DIMENSIONS).collect()
    return rake([tuple(r[d] for d in DIMENSIONS) for r in rows], np.array([r["n"] for r in rows], float), targets)


def probability_table(spark, raked: Raked, budget: float = BUDGET) -> DataFrame:
    weights = np.divide(raked.wanted, raked.observed, out=np.ones_like(raked.wanted), where=raked.observed > 0)
    rows = [(*c, float(w), float(p)) for c, w, p in zip(raked.cells, weights, raked.probabilities(budget), strict=True)]
    return spark.createDataFrame(rows, "source string, lang string, topic string, weight double, probability double")


def drawn(stats: DataFrame, raked: Raked, budget: float = BUDGET, seed: int = 0) -> DataFrame:
    """``stats`` with weight, probability and kept. The cells are broadcast: ``MAX_CELLS`` bounds them."""
    table = F.broadcast(probability_table(stats.sparkSession, raked, budget))
    return stats.join(table, list(DIMENSIONS)).withColumn("kept", uniform(F.col("doc_id"), seed) < F.col("probability"))


def mix(docs: DataFrame, targets: dict[str, dict[str, float]] | None = None, budget: float = BUDGET, seed: int = 0) -> DataFrame:
    """doc_id, source, lang, topic, n_tokens, weight, probability, kept of every document."""
    stats = settle(described(docs))
    return drawn(stats, fit(stats, targets), budget, seed).select("doc_id", *DIMENSIONS, "n_tokens", "weight", "probability", "kept")


def sample(docs: DataFrame, targets: dict[str, dict[str, float]] | None = None, budget: float = BUDGET, seed: int = 0) -> DataFrame:
    """The rows of ``docs``, all columns, that are drawn."""
    raked = fit(described(docs, ()), targets)
    whole = docs.select("doc_id", "source", "lang", "text", F.struct(*docs.columns).alias("_row"))
    topics = once(whole, "topic", topic_of(text_or_empty())).select("doc_id", "_row", *[F.coalesce(c, F.lit("?")).alias(c) for c in DIMENSIONS])
    return drawn(topics, raked, budget, seed).where("kept").select("_row.*")
