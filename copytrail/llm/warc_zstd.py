"""WARC archives with a Zstandard dictionary of their own.

Each task writes one archive, or several of up to ``ARCHIVE_BYTES``. It holds back the first records until it has
``SAMPLE_BYTES`` of them, trains a dictionary on those, writes the dictionary in a leading skippable frame and then
each record as a frame of its own, so any record can be read alone. A file gets its name only once it is whole,
and the name depends on the partition, so a task that runs again replaces what it wrote.

Of records with equal payloads of at least ``LEAST_REVISIT`` bytes the one with the largest page id is the response
and the others are revisits of it, without payload; their HTTP header still says the length.

Defined results. A null html is an empty payload, a null url leaves the target header out. Rows whose page id is the largest
of their group are all responses; a null page id is below all others, and where a group has no other, all are responses. An empty table
writes no archive and gives an empty result. Other columns are not read.
"""

from __future__ import annotations

import base64
import re
import struct
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from copytrail.llm.common import broadcast_if_small, settle, shared_folder

LEAST_REVISIT = 1000
SAMPLE_BYTES, DICTIONARY_BYTES, ARCHIVE_BYTES, LEVEL = 4 << 20, 64 << 10, 64 << 20, 3
#: Fixed values of the file formats.
SKIPPABLE, PROFILE, DATE = 0x184D2A5D, "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", "1970-01-01T00:00:00Z"


def with_roles(pages: DataFrame, least: int = LEAST_REVISIT) -> DataFrame:
    """page_id, url, payload, sha1, bytes, refers_to."""
    rows = pages.select("page_id", "url", F.encode(F.coalesce("html", F.lit("")), "UTF-8").alias("payload"))
    keyed = rows.withColumns({"sha1": F.sha1("payload"), "bytes": F.octet_length("payload").cast("long")})
    groups = keyed.where(F.col("bytes") >= least).groupBy("sha1", "bytes").agg(F.max("page_id").alias("keeper"), F.count("*").alias("n")).where("n > 1 AND keeper IS NOT NULL")
    keepers = broadcast_if_small(settle(groups.select(F.col("sha1").alias("_at"), F.col("bytes").alias("_size"), "keeper")))
    # payloads too small to be revisited, the empty one first, match nothing: where the join shuffles they are spread by their page
    at = F.when(F.col("bytes") >= least, F.col("sha1")).otherwise(F.concat(F.lit("-"), F.coalesce(F.col("page_id").cast("string"), F.xxhash64("url").cast("string"))))
    both = keyed.join(keepers, (at == F.col("_at")) & (F.col("bytes") == F.col("_size")), "left")
    refers = F.when(~F.col("keeper").eqNullSafe(F.col("page_id")), F.col("keeper"))
    return both.select("page_id", "url", F.when(refers.isNull(), F.col("payload")).alias("payload"), "sha1", "bytes", refers.alias("refers_to"))


def record(page_id, url: str | None, payload: bytes | None, sha1: str, length: int, refers_to) -> bytes:
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {length}\r\n\r\n".encode()
    block = http + (payload or b"")
    head = ["WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: <urn:page:{'' if page_id is None else page_id}>", f"WARC-Date: {DATE}"]
    if url is not None:
        head.append("WARC-Target-URI: " + re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", url))
    head.append("WARC-Payload-Digest: sha1:" + base64.b32encode(bytes.fromhex(sha1)).decode())
    if refers_to is not None:
        head += [f"WARC-Refers-To: <urn:page:{refers_to}>", f"WARC-Profile: {PROFILE}"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parsed(raw: bytes) -> tuple[dict[str, str], dict[str, str], bytes]:
    """The WARC header, the HTTP header and the payload of one record."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    fields = lambda x: {k: v for k, _, v in (line.partition(": ") for line in x.decode().split("\r\n")[1:])}
    warc = fields(head)
    http, _, payload = rest[: int(warc["Content-Length"])].partition(b"\r\n\r\n")
    return warc, fields(http), payload


def folder(path: str):
    """The file system of a URI, and the path in it."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(re.sub(r"^file:/+", "file:///", path) if ":" in path else f"file://{path}")


def dictionary(samples: list[bytes]):
    import zstandard

    try:
        return zstandard.train_dictionary(DICTIONARY_BYTES, samples)
    except zstandard.ZstdError:  # too few or too small samples to train on
        return zstandard.ZstdCompressionDict(b"".join(samples)[:DICTIONARY_BYTES])


class Archive:
    """One file: the dictionary frame, then a frame for each record."""

    def __init__(self, where, name: str, temporary: str, samples: list[bytes]):
        import zstandard

        (self.fs, self.at), self.name, self.temporary = where, name, temporary
        self.out = self.fs.open_output_stream(f"{self.at}/{temporary}")
        d = dictionary(samples)
        self.out.write(struct.pack("<II", SKIPPABLE, len(d.as_bytes())) + d.as_bytes())
        self.compressor = zstandard.ZstdCompressor(level=LEVEL, dict_data=d, write_content_size=True, write_checksum=True)
        self.bytes = self.records = 0
        for r in samples:
            self.add(r)

    def add(self, raw: bytes) -> None:
        frame = self.compressor.compress(raw)
        self.out.write(frame)
        self.bytes += len(frame)
        self.records += 1

    def close(self) -> tuple[str, int, int]:
        self.out.close()
        self.fs.move(f"{self.at}/{self.temporary}", f"{self.at}/{self.name}")
        return self.name, self.records, self.bytes


def write(pages: DataFrame, path: str, least: int = LEAST_REVISIT) -> DataFrame:
    """Writes the archives; the table of them (file, records, bytes) is stored beside."""
    where_fs, where_path = folder(path)
    where_fs.create_dir(where_path, recursive=True)

    def archive(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        task, where = TaskContext.get(), folder(path)
        number, held, size, current, done = 0, [], 0, None, []

        def opened() -> Archive:
            name = f"pages-{task.partitionId():06d}-{number:04d}.warc.zst"
            return Archive(where, name, f".{name}.{task.taskAttemptId()}", held)

        for batch in batches:
            for row in zip(*[batch.column(c) for c in ("page_id", "url", "payload", "sha1", "bytes", "refers_to")], strict=True):
                raw = record(*[x.as_py() for x in row])
                if current:
                    current.add(raw)
                    if current.bytes >= ARCHIVE_BYTES:
                        done.append(current.close())
                        current, number = None, number + 1
                else:
                    held.append(raw)
                    size += len(raw)
                    if size >= SAMPLE_BYTES:
                        current, held, size = opened(), [], 0
        if held:
            current = opened()
        if current:
            done.append(current.close())
        yield pa.RecordBatch.from_arrays([pa.array([d[k] for d in done], t) for k, t in enumerate((pa.string(), pa.int64(), pa.int64()))], ["file", "records", "bytes"])

    return settle(with_roles(pages, least).mapInArrow(archive, "file string, records long, bytes long"))


def frame_end(data, at: int) -> int:
    """Where the Zstandard frame that begins at ``at`` ends, from its header and those of its blocks."""
    import zstandard

    checksum = data[at + 4] >> 2 & 1
    at += zstandard.frame_header_size(bytes(data[at : at + 18]))
    last = 0
    while not last:
        head = int.from_bytes(data[at : at + 3], "little")
        last, kind, size = head & 1, head >> 1 & 3, head >> 3
        at += 3 + (1 if kind == 1 else size)
    return at + 4 * checksum


def records(path: str) -> Iterator[bytes]:
    """The records of one archive, one after the other."""
    import zstandard

    fs, at = folder(path)
    with fs.open_input_file(at) as f:
        data = memoryview(f.read())
    magic, size = struct.unpack("<II", data[:8])
    assert magic == SKIPPABLE, f"{path} does not begin with a dictionary"
    reader = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(bytes(data[8 : 8 + size])))
    begin = 8 + size
    while begin < len(data):
        end = frame_end(data, begin)
        yield reader.decompress(data[begin:end])
        begin = end


def read_back(spark: SparkSession, path: str) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to and url of every record in the archives of ``path``."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import hashlib

        number = lambda urn: int(x) if (x := urn[len("<urn:page:") : -1]) else None
        for batch in batches:
            for file in batch.column("path"):
                found = []
                for raw in records(file.as_py()):
                    warc, http, payload = parsed(raw)
                    digest = base64.b32decode(warc["WARC-Payload-Digest"].partition(":")[2]).hex()
                    length, revisit = int(http["Content-Length"]), warc["WARC-Type"] == "revisit"
                    if not revisit and (len(payload) != length or hashlib.sha1(payload).hexdigest() != digest):
                        raise ValueError(f"{file}: {warc['WARC-Record-ID']} does not have its digest")
                    found.append((number(warc["WARC-Record-ID"]), length, digest, warc["WARC-Type"], number(warc["WARC-Refers-To"]) if revisit else None, warc.get("WARC-Target-URI")))
                types = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string())
                names = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "url"]
                yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in found], t) for k, t in enumerate(types)], names)

    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.warc.zst").load(path).select("path")
    return files.mapInArrow(rows, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, url string")


def round_trip(pages: DataFrame, path: str | None = None, least: int = LEAST_REVISIT) -> DataFrame:
    path = path or shared_folder(pages.sparkSession)
    write(pages, path, least)
    return read_back(pages.sparkSession, path)


#: The same in DuckDB.
SQL = """
WITH p AS (SELECT page_id, url, coalesce(html, '') AS html, octet_length(encode(coalesce(html, '')))::BIGINT AS payload_bytes FROM pages),
g AS (SELECT *, CASE WHEN payload_bytes >= 1000 THEN max(page_id) OVER (PARTITION BY html) ELSE page_id END AS keeper FROM p)
SELECT page_id, payload_bytes, sha1(html) AS payload_digest, CASE WHEN keeper = page_id THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN keeper <> page_id THEN keeper END AS refers_to, url FROM g
"""
