"""Token ids in ORC files, in order of document id.

Documents are dealt into ranges of their id and sorted, then encoded and written; integers are run-length encoded by
ORC, every stripe has row indexes, and a Bloom filter on doc_id sits beside the minimum and maximum, so a reader of few
documents skips whole files, stripes and row groups. Stripes are read in parallel. ``read_back`` takes lengths and
checksums from the files alone and adds up where each document begins: totals of files first, then rows inside each.

The tokenizer's result is the same for a word wherever it stands between single spaces, so each worker keeps the
ids of up to ``CACHE`` such pieces that it met more than once, and gives the tokenizer's model words and punctuation directly. Texts with other runs of white space, or with a special token's text, are encoded whole, and so are
all texts if the vocabulary's file names a normalizer or any splitting but the byte-level one.

Defined results. A null text is empty and holds the end id only. Rows with equal ids are ordered by hash and text; null ids come
first. An empty table gives files without rows and an empty result. Other columns are not read.
"""

from __future__ import annotations

import itertools
import json
import re
import sys
import types
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from copytrail.llm.common import few_rows, settle, shared_folder, text_or_empty

#: Pieces and runs of punctuation whose ids a worker remembers, the longest of them, and the marks for pieces met once.
CACHE, MARKS, LONGEST, SEEN = 200_000, 1_000, 48, 1 << 20
#: White space that is neither a space nor a line feed.
OTHER_SPACE = re.compile("[" + "".join(c for c in map(chr, range(0x3001)) if c.isspace() and c not in " \n") + "]")
STRIPE_BYTES, INDEX_STRIDE, BLOOM_FPP = 16 << 20, 1000, 0.01


#: A Latin word with punctuation after it: two units of the tokenizer's own splitting. Apostrophes are left to that.
SIMPLE = re.compile(r"([A-Za-z\u00C0-\u00D6\u00D8-\u00F6\u00F8-\u024F]+)([-.,!?;:#$%&*|]*)")


def byte_letters() -> dict[int, str]:
    """The characters that byte-level vocabularies write bytes with: printable ones as they are, others from 256 on."""
    kept = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in kept]
    return {b: chr(b) for b in kept} | {b: chr(256 + k) for k, b in enumerate(rest)}


def packed(ids: list[int]) -> bytes:
    return array("i", ids).tobytes()


class Pieces(dict):
    """Ids (32-bit numbers as bytes) of what stands between two spaces, with ``before`` in front.

    A piece is kept when it is asked for again soon after it was first worked out: words that occur once would fill the room
    otherwise. ``seen`` marks pieces by their hash and is wiped when a quarter is marked; a clash keeps a piece too early, no more."""

    def __init__(self, tokenizer, before: str, most: int = CACHE):
        super().__init__()
        self.tokenizer, self.model, self.before, self.most = tokenizer, tokenizer.model, before, most
        self.letters = byte_letters()
        self.start = before.translate(self.letters)
        self.marks: dict[str, bytes] = {}
        self.seen, self.marked = bytearray(SEEN), 0

    def __missing__(self, piece: str) -> bytes:
        word = SIMPLE.fullmatch(piece)
        if word is None:
            ids = packed(self.tokenizer.encode(self.before + piece, add_special_tokens=False).ids)
        elif run := word[2]:
            ids = self[word[1]] + (self.marks.get(run) or self._mark(run))
        else:
            ids = self._unit(self.start, piece)
        if len(self) < self.most and len(piece) <= LONGEST and self._again(piece):
            self[piece] = ids
        return ids

    def _again(self, piece: str) -> bool:
        place = hash(piece) % SEEN
        if self.seen[place]:
            return True
        self.seen[place], self.marked = 1, self.marked + 1
        if self.marked > SEEN // 4:
            self.seen, self.marked = bytearray(SEEN), 0
        return False

    def _unit(self, start: str, unit: str) -> bytes:
        """Ids of one word or one run of punctuation, by the tokenizer's model alone. Printable ASCII is written as it is."""
        written = unit if unit.isascii() else unit.encode().decode("latin-1").translate(self.letters)
        return packed([t.id for t in self.model.tokenize(start + written)])

    def _mark(self, run: str) -> bytes:
        ids = self._unit("", run)
        if len(self.marks) < MARKS and len(run) <= LONGEST:
            self.marks[run] = ids
        return ids


class Encoder:
    """Ids of whole texts by the tokenizers library, with what it says of pieces kept.

    Between single spaces and line feeds the tokenizer never joins anything, so pieces can be encoded apart."""

    def __init__(self, tokenizer_file: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(tokenizer_file)
        described = json.loads(self.tokenizer.to_str())
        splitting = described.get("pre_tokenizer") or {}
        self.apart = not described.get("normalizer") and splitting.get("type") == "ByteLevel" and splitting.get("use_regex", True) and not splitting.get("add_prefix_space")
        #: Texts that hold one of these are encoded whole: runs of spaces, and what stands for a special token.
        self.runs = ("  ", "\n\n", " \n", "\n ", *[t.content for t in self.tokenizer.get_added_tokens_decoder().values()])
        self.first, self.spaced = Pieces(self.tokenizer, ""), Pieces(self.tokenizer, " ")
        self.line_end = packed(self.tokenizer.encode("\n", add_special_tokens=False).ids)

    def __call__(self, text: str) -> bytes:
        if not text:
            return b""
        if not self.apart or text[0].isspace() or text[-1].isspace() or any(map(text.__contains__, self.runs)) or OTHER_SPACE.search(text):
            return packed(self.tokenizer.encode(text, add_special_tokens=False).ids)
        return self.line_end.join([self._line(line) for line in text.split("\n")])

    def _line(self, line: str) -> bytes:
        first, *rest = line.split(" ")
        return self.first[first] + b"".join(map(self.spaced.__getitem__, rest))


def encoder(tokenizer_file: str) -> Encoder:
    """The one of this worker process: what it remembers serves all tasks that run here."""
    kept = sys.modules.setdefault("copytrail_worker", types.ModuleType("copytrail_worker")).__dict__.setdefault("encoders", {})
    return kept[tokenizer_file] if tokenizer_file in kept else kept.setdefault(tokenizer_file, Encoder(tokenizer_file))


def encoded(docs: DataFrame, tokenizer_file: str, end_id: int = 0) -> DataFrame:
    """(doc_id, row, ids) in order of doc_id: ranges by partition, rows numbered inside each."""
    ordered = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text"), F.xxhash64("text").alias("_h")).repartitionByRange("doc_id", "_h").sortWithinPartitions("doc_id", "_h", "text")

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids_of, row, end = encoder(tokenizer_file), 0, packed([end_id])
        for batch in batches:
            texts = batch.column("text")
            for begin in range(0, batch.num_rows, 256):
                ids = [ids_of(text.as_py()) + end for text in texts.slice(begin, 256)]
                n, ends = len(ids), np.cumsum([0, *map(len, ids)], dtype=np.int64) // 4
                lists = pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(np.frombuffer(b"".join(ids), np.int32)))
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(begin, n), pa.array(range(row, row + n), pa.int64()), lists], ["doc_id", "row", "ids"])
                row += n

    return ordered.select("doc_id", "text").mapInArrow(encode, "doc_id long, row long, ids array<int>")


def write(docs: DataFrame, path: str, tokenizer_file: str, end_id: int = 0) -> None:
    rows = encoded(docs, tokenizer_file, end_id)
    options = {"orc.compress": "ZSTD", "orc.stripe.size": STRIPE_BYTES, "orc.create.index": "true", "orc.row.index.stride": INDEX_STRIDE, "orc.bloom.filter.columns": "doc_id", "orc.bloom.filter.fpp": BLOOM_FPP}
    with few_rows(docs.sparkSession, size="8m"):
        rows.write.options(**options).orc(path)


def read(spark: SparkSession, path: str, doc_ids: list[int] | None = None) -> DataFrame:
    """(doc_id, row, ids); with ``doc_ids`` only those, by the files' minima, maxima and Bloom filters."""
    rows = spark.read.schema("doc_id long, row long, ids array<int>").orc(path)
    return rows if doc_ids is None else rows.where(F.col("doc_id").isin(doc_ids))


def read_back(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of each document in the files."""

    def digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column("ids")
            ends, values = np.asarray(lists.offsets), np.ascontiguousarray(np.asarray(lists.values), "<u4")
            sums = [zlib.crc32(values[a:b]) for a, b in itertools.pairwise(ends)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("file"), batch.column("row"), pa.array(np.diff(ends), pa.int64()), pa.array(sums, pa.int64())], ["doc_id", "file", "row", "n_tokens", "ids_crc32"])

    number = F.regexp_extract("_metadata.file_name", r"part-(\d+)", 1).cast("long")
    rows = read(spark, path).select("doc_id", number.alias("file"), "row", "ids")
    known = settle(rows.mapInArrow(digest, "doc_id long, file long, row long, n_tokens long, ids_crc32 long"))
    files = known.groupBy("file").agg(F.sum("n_tokens").alias("n"))
    before = files.select("file", F.coalesce(F.sum("n").over(Window.orderBy("file").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    inside = Window.partitionBy("file").orderBy("row").rowsBetween(Window.unboundedPreceding, -1)
    placed = known.withColumn("_in", F.coalesce(F.sum("n_tokens").over(inside), F.lit(0)))
    # a row for each file written
    return placed.join(F.broadcast(before), "file").select("doc_id", (F.col("before") + F.col("_in")).alias("start"), "n_tokens", "ids_crc32")


def round_trip(docs: DataFrame, tokenizer_file: str, end_id: int = 0, path: str | None = None) -> DataFrame:
    spark, path = docs.sparkSession, path or shared_folder(docs.sparkSession)
    write(docs, path, tokenizer_file, end_id)
    return read_back(spark, path)
