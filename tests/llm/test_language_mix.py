import itertools
import math
import random
from collections import Counter
from zlib import crc32

import numpy as np
import pytest

from copytrail.llm import language_mix as m


def test_held_out_accuracy_and_contract(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    truth = {r["doc_id"]: r["lang"] for r in docs.collect()}
    got = m.identify(docs).collect()
    assert len(got) == len(truth)
    assert all(r["held_out"] == (crc32(str(r["doc_id"]).encode()) % 5 == 0) for r in got)
    held = [r for r in got if r["held_out"]]
    assert sum(r["lang_pred"] == truth[r["doc_id"]] for r in held) >= 0.97 * len(held)
    assert all(0 <= r["score"] <= 1 for r in got)


def test_two_languages_in_one_text(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = m.learn(docs)
    texts = {r["lang"]: r["text"] for r in docs.where("n_chars between 3000 and 6000 and text not like '%|%'").orderBy("doc_id").collect()}
    found = model.proportions(texts["de"][:2000] + " " + texts["es"][:1000])
    assert list(found)[:2] == ["de", "es"] and 0.5 < found["de"] < 0.8
    assert list(model.proportions(texts["fr"])) == ["fr"]


def test_nulls_empty_tables_and_long_texts(spark):
    schema = "doc_id long, text string, lang string, languages string"
    rows = [(1, "the cat", "en", ""), (2, None, "en", ""), (3, "", "en", ""), (4, "12 .. 3", "en", ""), (5, "word " * 200_000, None, ""), (None, "the", "en", ""), (1, "the cat", "en", ""), (7, "le chat est", "fr", "")]
    got = m.identify(spark.createDataFrame(rows, schema)).collect()
    assert sorted(r["lang_pred"] for r in got if r["doc_id"] in (2, 3, 4)) == ["und"] * 3
    assert len(got) == len(rows)
    assert m.identify(spark.createDataFrame([], schema)).count() == 0
    assert {r["lang_pred"] for r in m.identify(spark.createDataFrame([(1, "abc", None, "")], schema)).collect()} == {"und"}


def _buckets(text):
    raw = f" {text.lower()} ".encode()
    return Counter((int.from_bytes(raw[i : i + 3], "big") * 2654435761) % 2**32 >> (32 - m.BITS) for i in range(len(raw) - 2))


def _fit(count, chance, some, start, rounds):
    share = [x / sum(start) for x in start]
    for _ in range(rounds):
        more = [0.0] * len(some)
        for b, n in count.items():
            parts = [s * chance[b][k] for s, k in zip(share, some, strict=True)]
            for j, x in enumerate(parts):
                more[j] += n * x / sum(parts)
        share = [x / sum(count.values()) for x in more]
    return share, sum(n * math.log(sum(s * chance[b][k] for s, k in zip(share, some, strict=True))) for b, n in count.items())


def test_mixtures_equal_expectation_maximisation_by_hand(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = [r for r in docs.collect() if r["lang"] and r["text"] and crc32(str(r["doc_id"]).encode()) % 5]
    model = m.learn(docs)
    # counts of the training documents, all of which are below the bound here
    langs = sorted({r["lang"] for r in rows})
    assert langs == model.languages and max(Counter(r["lang"] for r in rows).values()) <= m.MAX_TRAINING
    counts = {la: Counter() for la in langs}
    for r in rows:
        counts[r["lang"]].update(_buckets(r["text"]))
    sums = {la: sum(c.values()) + 0.05 * 2**m.BITS for la, c in counts.items()}
    chance = [[(counts[la][b] + 0.05) / sums[la] for la in langs] for b in range(2**m.BITS)]
    assert np.allclose(model.chance, chance, rtol=1e-9, atol=0)
    rng = random.Random(3)
    texts = [r["text"][:300] for r in rng.sample(rows, 12)]
    for text in texts + [a + " " + b for a, b in itertools.pairwise(texts)]:
        count, every = _buckets(text), list(range(len(langs)))
        single = [sum(n * math.log(chance[b][k]) for b, n in count.items()) for k in every]
        first = single.index(max(single))
        share, _ = _fit(count, chance, every, [1.0] * len(langs), m.ROUNDS)
        order = [first, *sorted((k for k in every if k != first), key=lambda k: -share[k])]
        best, found = single[first], {langs[first]: 1.0}
        for n in range(2, len(order) + 1):
            now, fit = _fit(count, chance, order[:n], [max(share[k], 1e-3) for k in order[:n]], m.ROUNDS)
            if fit - best <= m.PENALTY * math.log(sum(count.values()) + 1):
                break
            best, found = fit, {langs[k]: x for k, x in zip(order[:n], now, strict=True)}
        got = model.proportions(text)
        assert got.keys() == found.keys() and all(abs(got[k] - x) < 1e-6 for k, x in found.items())


def test_ties_and_too_many_languages(spark, monkeypatch):
    flat = m.Model(["aa", "bb"], np.full((1 << m.BITS, 2), 2.0**-m.BITS))
    assert flat.proportions("any text") == {"aa": 1.0}
    monkeypatch.setattr(m, "MAX_LANGUAGES", 2)
    docs = spark.createDataFrame([(k, "abc", f"l{k}") for k in range(20)], "doc_id long, text string, lang string")
    with pytest.raises(ValueError, match="languages"):
        m.learn(docs)
