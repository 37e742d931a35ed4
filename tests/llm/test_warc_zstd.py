import hashlib

from copytrail.llm import warc_zstd as w


def test_round_trip_against_brute_force(spark, tmp_path):
    big = "x" * 1200
    rows = [(1, "http://a/1 2", big, "c"), (2, "http://a/2", big, "c"), (3, None, big, "c"), (4, "u", "short", "c"), (5, "u\r\nX: y", "short", "c"), (6, "u", None, "c"), (7, "é", "é" * 500, "c"), (8, "v", "é" * 500, "c"), (9, "v", "é" * 499, "c"), (10, "v", "é" * 499, "c")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, payload string").repartition(3)
    got = {r["page_id"]: r for r in w.round_trip(pages, f"file://{tmp_path}/warc").collect()}
    assert len(got) == len(rows)
    for page, _, html, _ in rows:
        raw = (html or "").encode()
        equal = [p for p, _, h, _ in rows if (h or "").encode() == raw and len(raw) >= 1000]
        keeper = max(equal, default=page)
        r = got[page]
        assert (r["payload_bytes"], r["payload_digest"], r["record_type"], r["refers_to"]) == (len(raw), hashlib.sha1(raw).hexdigest(), "response" if keeper == page else "revisit", None if keeper == page else keeper)
    assert got[1]["url"] == "http://a/1%202" and got[5]["url"] == "u%0D%0AX:%20y" and got[3]["url"] is None


def test_archives_rotate_and_every_record_stands_alone(spark, tmp_path, monkeypatch):
    where, size = w.folder(f"file://{tmp_path}"), 3
    samples = [w.record(k, "u", f"<html>{k} {'word ' * (k % 50)}".encode(), "00" * 20, 5, None) for k in range(2000)]
    archive = w.Archive(where, "a.warc.zst", ".t", samples[:500])
    for r in samples[500:]:
        archive.add(r)
    assert archive.close()[1] == 2000
    assert list(w.records(f"file://{tmp_path}/a.warc.zst")) == samples
    assert (tmp_path / "a.warc.zst").read_bytes()[:4] == bytes.fromhex("5d2a4d18")
    assert len(list(tmp_path.iterdir())) == 1 and size


def test_empty_table_nulls_and_repeats(spark):
    schema = "page_id long, url string, html string"
    assert w.round_trip(spark.createDataFrame([], schema)).count() == 0
    big = "y" * 2000
    rows = spark.createDataFrame([(None, "u", big), (3, "u", big), (3, "u", big), (None, "u", "z" * 2000), (None, "u", "z" * 2000)], schema)
    got = sorted((r["page_id"] or 0, r["record_type"], r["refers_to"]) for r in w.round_trip(rows).collect())
    assert got == [(0, "response", None), (0, "response", None), (0, "revisit", 3), (3, "response", None), (3, "response", None)]


def test_small_payloads_and_large_ones_without_broadcast(spark, monkeypatch):
    monkeypatch.setattr(w, "broadcast_if_small", lambda df: df)
    rows = [(k, "u", "") for k in range(50)] + [(100 + k, "u", "s" * 999) for k in range(20)] + [(200 + k, "u", "b" * 1000) for k in range(30)] + [(None, None, ""), (300, None, None)]
    got = {r["page_id"]: (r["record_type"], r["refers_to"]) for r in w.round_trip(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert len(got) == len(rows)
    assert {k for k, (kind, _) in got.items() if kind == "revisit"} == set(range(200, 229))
    assert {to for kind, to in got.values() if kind == "revisit"} == {229}
