import hashlib

import pytest

from boundsketch.llm import warc


def frame(spark, rows):
    return spark.createDataFrame([(*r, "k", 1) for r in rows], "page_id long, url string, html string, key string, size int")


BIG, OTHER = "é" * 600, "y" * 1000
ROWS = [(1, "http://a/é b\r\nX: y", BIG), (2, "http://b/", BIG), (3, None, "small"), (4, "u", "small"), (5, "u", None), (6, "u", OTHER), (7, "u", "z" * 300_000), (7, "u", "z" * 300_000), (8, "u", "z" * 300_000), (None, "u", BIG)]


def test_round_trip(spark):
    folder = warc.archive_folder(spark)
    manifest = warc.write_archives(frame(spark, ROWS), folder)
    got = warc.read_archives(manifest, folder).collect()
    assert len(got) == len(ROWS)
    firsts = {hashlib.sha1(BIG.encode()).hexdigest(): 2, hashlib.sha1(("z" * 300_000).encode()).hexdigest(): 8}
    texts = {k: t or "" for k, _, t in ROWS}
    for r in got:
        text = texts[r["page_id"]].encode()
        digest = hashlib.sha1(text).hexdigest()
        assert (r["payload_bytes"], r["payload_digest"]) == (len(text), digest)
        first = firsts.get(digest)
        revisit = first is not None and r["page_id"] != first
        assert r["record_type"] == ("revisit" if revisit else "response") and r["refers_to"] == (first if revisit else None)
        assert (r["payload"] is None) == revisit and (revisit or bytes(r["payload"]) == text)
    assert sum(r["records"] for r in manifest.collect()) == len(ROWS)


def test_damage_is_noticed(spark, tmp_path):
    data = warc.member(warc.page_record(1, "u", b"hello" * 300, None, False, "2024-01-01T00:00:00Z").replace(b"hellohello", b"hallohello", 1), 6)
    (tmp_path / "x").write_bytes(data)
    with pytest.raises(ValueError, match="digest"):
        list(warc.ArchiveReader(open(tmp_path / "x", "rb")))
    (tmp_path / "y").write_bytes(warc.member(warc.page_record(1, "u", b"hello", None, False, "d"), 6)[:-9])
    with pytest.raises(ValueError):
        list(warc.ArchiveReader(open(tmp_path / "y", "rb")))


def test_one_member_per_record(tmp_path):
    import gzip

    one, two = (warc.member(warc.page_record(k, "u", b"p", None, False, "d"), 6) for k in (1, 2))
    (tmp_path / "x").write_bytes(one + two)
    assert gzip.decompress(one).startswith(b"WARC/1.1\r\n")
    assert [r["head"]["warc-record-id"] for r in warc.ArchiveReader(open(tmp_path / "x", "rb"))] == ["<urn:page:1>", "<urn:page:2>"]


def test_empty_table(spark):
    folder = warc.archive_folder(spark)
    assert warc.read_archives(warc.write_archives(frame(spark, []), folder), folder).count() == 0


def foreign(kind, head, block):
    fields = [("WARC-Type", kind), ("WARC-Record-ID", "<urn:uuid:0e1b>"), ("WARC-Date", "d"), ("WARC-Target-URI", "http://x/"), *head]
    return warc.member(warc.record_bytes(fields, block), 6)


def test_archives_of_other_writers(tmp_path):
    http, body = b"HTTP/1.1 200 OK\r\nX: y\r\n\r\n", b"hello"
    page = ("Content-Type", "application/http; msgtype=response")
    hexed, long = "sha1:" + hashlib.sha1(body).hexdigest(), "sha-256:" + hashlib.sha256(body).hexdigest()
    chunked = b"HTTP/1.1 200 OK\r\nTransfer-Encoding: chunked\r\n\r\n5\r\nhello\r\n0\r\n\r\n"
    members = [
        foreign("response", [page, ("WARC-Payload-Digest", hexed)], http + body),
        foreign("response", [page, ("WARC-Payload-Digest", long), ("WARC-Block-Digest", "crc32:00")], http + body),
        foreign("response", [page], http + body),
        foreign("response", [page, ("WARC-Payload-Digest", hexed)], chunked),
        foreign("resource", [("Content-Type", "text/plain")], b"plain"),
        foreign("metadata", [], b""),
        foreign("revisit", [page, ("WARC-Payload-Digest", warc.sha1_label(body))], http),
        foreign("request", [("Content-Type", "application/http; msgtype=request")], b"GET / HTTP/1.1\r\n\r\n"),
    ]
    (tmp_path / "x").write_bytes(b"".join(members))
    got = list(warc.ArchiveReader(open(tmp_path / "x", "rb")))
    assert [r["type"] for r in got] == ["response"] * 4 + ["resource", "metadata", "revisit", "request"]
    assert [r["payload"] for r in got[:3]] == [body] * 3 and [r["size"] for r in got[:3]] == [5] * 3
    assert all(r["digest"] == hashlib.sha1(body).hexdigest() for r in (*got[:3], got[6])) and got[6]["size"] is None
    assert got[4]["payload"] == b"plain" and warc._key("<urn:uuid:0e1b>") is None and warc._key("<urn:page:-7>") == -7
    bad = foreign("response", [page, ("WARC-Payload-Digest", "sha1:" + hashlib.sha1(b"other").hexdigest())], http + body)
    (tmp_path / "y").write_bytes(bad)
    with pytest.raises(ValueError, match="payload"):
        list(warc.ArchiveReader(open(tmp_path / "y", "rb")))


def test_file_systems_by_the_names_that_spark_uses(tmp_path):
    assert warc.filesystem(f"file://{tmp_path}")[1] == warc.filesystem(str(tmp_path))[1] == str(tmp_path)
    store, path = warc.filesystem("s3a://bucket/folder?region=us-east-1")
    assert store.type_name == "s3" and path == "bucket/folder"
