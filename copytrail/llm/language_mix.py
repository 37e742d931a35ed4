"""Language identification by inference of a mixture.

Each language is a distribution over hashed byte trigrams, learned from labelled documents. A text's trigrams are
taken as drawn from a mixture of languages; expectation-maximisation finds its proportions. Starting from the single
best language, the language with the next largest proportion joins as long as the likelihood, less a penalty for each
language, grows. The languages left, with their proportions, are the text's; the largest is the prediction and its
proportion the score.

Training reads ``MAX_TRAINING`` documents of each language at most in expectation: those with the lowest hashes of their
id, by the share that the count of all labelled documents gives. The model has 2^``BITS`` numbers a language.

Defined results. A text that is null or has no letter is ``und`` with score 0, and so is every text if nothing was learned.
More than ``MAX_LANGUAGES`` different
labels are an error, not cut. Rows are predicted one by one. Equal proportions: the language first in the alphabet. Other columns are not read.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from copytrail.llm.common import settle

BITS = 15
MAX_TRAINING = 1500
#: The model has a column for each language, and the driver and every worker hold it.
MAX_LANGUAGES = 400
ROUNDS = 12
#: What a language more must gain in log-likelihood: this many times log(trigrams). Trigrams overlap, so they are worth less than free draws.
PENALTY = 12.0
LETTER = re.compile(r"[^\W\d_]")


def trigrams(text: str) -> np.ndarray:
    """Buckets of the byte trigrams of the text, folded to lower case, between two spaces."""
    b = np.frombuffer(f" {text.lower()} ".encode(), np.uint8).astype(np.uint32)
    code = b[:-2] << np.uint32(16) | b[1:-1] << np.uint32(8) | b[2:]
    return (code * np.uint32(2654435761)) >> np.uint32(32 - BITS)


@dataclass
class Model:
    languages: list[str]
    #: A row for each bucket, a column for each language.
    chance: np.ndarray

    def _fitted(self, p: np.ndarray, c: np.ndarray, start: np.ndarray, rounds: int) -> tuple[np.ndarray, float]:
        share = start / start.sum()
        for _ in range(rounds):
            each = p @ share
            share = share * ((c / each) @ p) / c.sum()
        return share, float(c @ np.log(p @ share))

    def proportions(self, text: str) -> dict[str, float]:
        """The languages of ``text`` and their proportions, largest first."""
        counts = np.bincount(trigrams(text), minlength=1 << BITS)
        at = np.flatnonzero(counts)
        p, c = self.chance[at], counts[at].astype(float)
        single = c @ np.log(p)
        first = int(np.argmax(single))
        share, _ = self._fitted(p, c, np.full(len(self.languages), 1.0), ROUNDS)
        order = [first, *[k for k in np.argsort(-share, kind="stable") if k != first]]
        best, chosen, found = float(single[first]), [first], np.ones(1)
        for n in range(2, len(order) + 1):
            some = order[:n]
            now, fit = self._fitted(p[:, some], c, np.maximum(share[some], 1e-3), ROUNDS)
            if fit - best <= PENALTY * math.log(c.sum() + 1):
                break
            best, chosen, found = fit, some, now
        return dict(sorted(((self.languages[k], float(x)) for k, x in zip(chosen, found, strict=True)), key=lambda kv: (-kv[1], kv[0])))


def held_out(doc_id="doc_id"):
    return F.crc32(F.col(doc_id).cast("string").cast("binary")) % 5 == 0


def learn(docs: DataFrame, max_training: int = MAX_TRAINING) -> Model:
    """From text and lang of the documents that are not held out."""
    labelled = docs.where(F.col("doc_id").isNotNull() & F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out())
    shares = settle(labelled.groupBy("lang").agg(F.least(F.lit(1.0), max_training / F.count("*")).alias("share")))
    if shares.limit(MAX_LANGUAGES + 1).count() > MAX_LANGUAGES:
        raise ValueError(f"more than {MAX_LANGUAGES} languages: is lang a code?")
    some = labelled.join(F.broadcast(shares), "lang").where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < F.col("share") * (1 << 30)).select("lang", "text")

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}
        for batch in batches:
            for lang, text in zip(batch.column("lang").to_pylist(), batch.column("text"), strict=True):
                sums.setdefault(lang, np.zeros(1 << BITS, np.int64))
                sums[lang] += np.bincount(trigrams(text.as_py()), minlength=1 << BITS)
        for lang, n in sums.items():
            at = np.flatnonzero(n)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(at)), pa.array(at, pa.int64()), pa.array(n[at], pa.int64())], ["lang", "bucket", "n"])

    totals = settle(some.mapInArrow(counted, "lang string, bucket long, n long").groupBy("lang", "bucket").agg(F.sum("n").alias("n")))
    rows = totals.groupBy("lang").agg(F.collect_list(F.struct("bucket", "n")).alias("l")).orderBy("lang").collect()
    counts = np.full((1 << BITS, len(rows)), 0.05)
    for k, r in enumerate(rows):
        counts[[x["bucket"] for x in r["l"]], k] += [x["n"] for x in r["l"]]
    return Model([r["lang"] for r in rows], counts / counts.sum(axis=0))


def predict(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, held_out, lang_pred, score, and ``languages``: those of the mixture with their proportions."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def guess(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in batches:
            found = []
            for t in batch.column("text"):
                text = t.as_py()
                found.append(m.proportions(text) if text and m.languages and LETTER.search(text) else {})
            best = [next(iter(f.items()), ("und", 0.0)) for f in found]
            mixture = [",".join(f"{k}:{x:.3f}" for k, x in f.items()) for f in found]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("held_out"), pa.array([b[0] for b in best], pa.string()), pa.array([min(1.0, b[1]) for b in best], pa.float64()), pa.array(mixture, pa.string())], ["doc_id", "held_out", "lang_pred", "score", "languages"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(held_out(), F.lit(False)).alias("held_out"), "text")
    return rows.mapInArrow(guess, "doc_id long, held_out boolean, lang_pred string, score double, languages string")


def identify(docs: DataFrame) -> DataFrame:
    return predict(docs, learn(docs))
