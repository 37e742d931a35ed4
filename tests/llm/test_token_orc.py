import itertools
import zlib

import numpy as np
from copytrail import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from copytrail.llm import token_orc as t

FILE = _tokenizer_assets.path("byte_bpe_50k.json")
HARD = ["a  b", " a", "a ", "a\n\nb", "a \n b", "tab\there", "x<|endoftext|>y z", "it's we'll\nit's", " no break", "word " * 3000, "\n", " ", "é" * 500 + " ü", "a\r\nb", "x\x1cy z", "你好 世界\n123 456", "  z", "a​ b"]


def expected(rows):
    tokenizer, start, out = Tokenizer.from_file(FILE), 0, []
    for doc_id, text in sorted(rows):
        ids = [*tokenizer.encode(text or "", add_special_tokens=False).ids, 0]
        out.append((doc_id, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    return out


def test_given_table_and_hard_texts(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text", "lang")
    hard = spark.createDataFrame([(10_000 + k, x, "ids") for k, x in enumerate([None, "", *HARD])], "doc_id long, text string, ids string")
    rows = docs.withColumnRenamed("lang", "ids").unionByName(hard).repartition(5)
    got = sorted(tuple(r) for r in t.round_trip(rows, FILE).select("doc_id", "start", "n_tokens", "ids_crc32").collect())
    assert got == expected([(r["doc_id"], r["text"]) for r in rows.collect()])


@pytest.mark.parametrize("text", HARD)
def test_pieces_are_encoded_as_the_whole(text):
    encoder = t.Encoder(FILE)
    ids = encoder.tokenizer.encode(text, add_special_tokens=False).ids
    assert encoder(text) == np.array(ids, np.int32).tobytes() == encoder(text)


def test_reading_some_documents_skips_the_rest(spark, tmp_path):
    docs = spark.range(5000).selectExpr("id AS doc_id", "repeat('a b ', 3) AS text")
    t.write(docs, f"file://{tmp_path}/orc", FILE)
    some = t.read(spark, f"file://{tmp_path}/orc", [7, 4711])
    assert sorted(r["doc_id"] for r in some.collect()) == [7, 4711]
    assert "PushedFilters: [In(doc_id" in some._jdf.queryExecution().toString()


def test_empty_table_and_repeated_ids(spark):
    assert t.round_trip(spark.createDataFrame([], "doc_id long, text string"), FILE).count() == 0
    twice = spark.createDataFrame([(1, "b"), (1, "b"), (None, "a"), (0, None)], "doc_id long, text string")
    rows = t.round_trip(twice, FILE).orderBy("start").collect()
    assert [r["doc_id"] for r in rows] == [None, 0, 1, 1]
    assert [r["start"] for r in rows] == [0, *itertools.accumulate(r["n_tokens"] for r in rows)][:-1]
