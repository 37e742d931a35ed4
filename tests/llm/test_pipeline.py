"""Each stage, on hard rows, against plain Python over the stage's own input."""

import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline as p
from copytrail.llm import quality_rules
from copytrail.llm.common import load, settle
from tests.llm.test_text_operators import _components, _drawn, _judged
from tests.llm.test_token_orc import expected

SF = "/root/testdata/sf0.001"
#: Names that the operators use inside.
CLASHING = ("_row", "_rid", "rid", "root", "_key", "_text", "topic", "kept", "words", "ids", "row")


def hard_documents(spark):
    """The given documents and planted ones, with columns whose names the operators use too."""
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    long = [r for r in docs.orderBy("doc_id").collect() if len((r["text"] or "").split()) > 80]
    item = max((r["text"] for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect() if r["text"]), key=lambda t: len(t.split()))
    a, b, c, d = (r["text"] for r in long[:4])
    planted = [
        (90_001, a), (90_002, a + " one more"), (None, a), (None, b), (90_003, b + "\n"),
        (90_004, " ".join(c.split()[:60]) + " " + item), (None, item + " " + " ".join(d.split()[:60])),
        (90_005, None), (None, None), (90_006, ""), (90_007, " \n"), (90_008, "same words " * 80), (90_009, "w " + c * 300),
        (long[4]["doc_id"], d), (90_010, d + " tail"), (90_010, d + " tail"),
    ]
    new = [tuple(i if k == "doc_id" else t if k == "text" else None for k in docs.columns) for i, t in planted]
    every = docs.unionByName(spark.createDataFrame(new, docs.schema))
    return every.withColumns({k: F.lit("clash") for k in CLASHING}).repartition(5)


def rows(df):
    return sorted(df.collect(), key=repr)


def python_quality(docs, learned):
    words = [re.findall(r"[^\x20\x09-\x0D]+", d["text"] or "") for d in docs]
    out = []
    for d, w in zip(docs, words, strict=True):
        text, n = d["text"] or "", max(len(w), 1)
        windows = Counter(zip(w, w[1:], w[2:], strict=False))
        again = len({i + k for i in range(len(w) - 2) for k in range(3) if windows[tuple(w[i : i + 3])] > 1})
        lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        chars = sum(map(len, w))
        seen = {
            "words": len(w), "mean_word": chars / n, "symbols_a_word": len(re.findall(r"[#*$%&|<>]", text)) / n, "repeated_lines": (len(lines) - len(set(lines))) / max(len(lines), 1),
            "repeated_words": again / n, "shouts_a_word": text.count("!") / n, "capitals": len(re.findall("[A-Z]", text)) / max(chars, 1),
        }
        failed = len(w) < 50 or 100 * again > 50 * len(w)
        if not failed and not learned.rejects(np.array([[seen[k] for k in learned.names]]) if learned.rules else np.zeros((1, 0)))[0]:
            out.append(d)
    return out


def test_stages_equal_plain_python(spark):
    docs = settle(hard_documents(spark))
    columns, (quality, near, clean, mix, tokens) = docs.columns, [stage for _, stage in p.STAGES]
    given = rows(docs)

    docs = settle(quality(spark, docs, SF))
    kept = rows(docs)
    assert docs.columns == columns
    assert kept == python_quality(given, quality_rules.learn(settle(hard_documents(spark)), load(spark, SF, "labels")))

    docs = settle(near(spark, docs, SF))
    alone = rows(docs)
    assert docs.columns == columns and not Counter(map(repr, alone)) - Counter(map(repr, kept))
    of = _components({k: r["text"] for k, r in enumerate(kept)}, 80, 5)
    groups, left = {}, Counter(map(repr, alone))
    for k, r in enumerate(kept):
        groups.setdefault(of[k][1], []).append(r)
    assert any(len(g) > 2 for g in groups.values()) and len(alone) == len(groups)
    for group in groups.values():
        stays = [r for r in {repr(r): r for r in group}.values() if left[repr(r)]]
        least = min((r["doc_id"] for r in group if r["doc_id"] is not None), default=None)
        assert [r["doc_id"] for r in stays] == [least]

    docs = settle(clean(spark, docs, SF))
    items = [(r["item_id"], r["text"]) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    assert docs.columns == columns
    assert rows(docs) == [r for r in alone if not _judged(r["text"], items)[-1]] and docs.count() < len(alone)

    before = rows(docs)
    docs = settle(mix(spark, docs, SF))
    # the column topic of the table is not the operator's
    drawn = Counter(x[0] for x in _drawn(before) if x[-1])
    assert docs.columns == columns and Counter(str(r["doc_id"]) for r in docs.collect()) == drawn

    got = sorted(((r["doc_id"], r["start"], r["n_tokens"], r["ids_crc32"]) for r in tokens(spark, docs, SF).collect()), key=lambda r: r[1])
    assert got == expected([(r["doc_id"], r["text"]) for r in docs.collect()])


@pytest.mark.parametrize("empty", [("documents", "labels", "benchmark"), ("labels", "benchmark")])
def test_whole_run_with_empty_tables(spark, tmp_path, empty):
    for name in ("documents", "labels", "benchmark"):
        table = spark.read.parquet(f"{SF}/{name}.parquet")
        (table.limit(0) if name in empty else table).write.parquet(f"{tmp_path}/{name}.parquet")
    got = p.run(spark, str(tmp_path))
    assert {"doc_id", "start", "n_tokens", "ids_crc32"} <= set(got.columns)
    assert (got.count() == 0) == ("documents" in empty)
