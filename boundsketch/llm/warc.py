"""Web archives: one gzip member per record, written and read in sequence.

Writing: each task streams its records into one archive in the shared folder, under a name of
its attempt that is moved into place when complete, so a repeated task leaves one whole file. Of records with
equal payloads the one with the largest id is a response, the others refer to it.

Reading: each archive is read front to back in small pieces. A member is inflated incrementally, the
record head parsed, the block taken by its Content-Length, and block and payload digests verified. Archives of other writers are read as well:
digests in base32 or hex of any algorithm that hashlib knows, HTTP blocks without a length of their own, and ids of other forms
(their page_id is null). Of a block in transfer chunks only the block digest is verified; unknown algorithms are passed over.

Defined cases: a null payload is empty; payloads below the minimum are never revisits; rows that share
the largest id of their payload are all responses; a row without id refers to the response, or is one if no
equal payload has an id; a null url gives an empty target; empty tables give no archive; other columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import os
import re
import uuid
import zlib
from collections.abc import Iterator
from urllib.parse import quote

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, shared_dir, small_batches, small_slices, text_of

REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
PIECE = 1 << 16
HEAD_LIMIT = 1 << 20
#: Schemes that Spark's file systems use, and Arrow's names for the same stores.
ALSO_KNOWN_AS = {"s3a": "s3", "s3n": "s3", "wasb": "abfs", "wasbs": "abfss"}


def filesystem(uri: str):
    """(Arrow filesystem, path) of a folder that Spark knows by URI."""
    from pyarrow import fs

    if "://" not in uri:
        uri = "file://" + os.path.abspath(uri.removeprefix("file:"))
    scheme, _, rest = uri.partition("://")
    return fs.FileSystem.from_uri(f"{ALSO_KNOWN_AS.get(scheme, scheme)}://{rest}")


def sha1_label(data: bytes) -> str:
    return "sha1:" + base64.b32encode(hashlib.sha1(data).digest()).decode()


def record_bytes(head: list[tuple[str, str]], block: bytes) -> bytes:
    lines = ["WARC/1.1", *(f"{k}: {v}" for k, v in head), f"Content-Length: {len(block)}"]
    return "\r\n".join(lines).encode("utf-8") + b"\r\n\r\n" + block + b"\r\n\r\n"


def member(data: bytes, level: int) -> bytes:
    pack = zlib.compressobj(level, zlib.DEFLATED, 31)
    return pack.compress(data) + pack.flush()


def record_id(key) -> str:
    return f"<urn:page:{'' if key is None else key}>"


def page_record(key, url: str | None, payload: bytes, refers_to, revisit: bool, date: str) -> bytes:
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if revisit else http + payload
    head = [("WARC-Type", "revisit" if revisit else "response"), ("WARC-Record-ID", record_id(key)), ("WARC-Date", date)]
    head.append(("WARC-Target-URI", quote(url or "", safe="!#$%&'()*+,/:;=?@[]~")))
    head += [("Content-Type", "application/http; msgtype=response"), ("WARC-Payload-Digest", sha1_label(payload)), ("WARC-Block-Digest", sha1_label(block))]
    if revisit:
        head += [("WARC-Profile", REVISIT_PROFILE), ("WARC-Refers-To", record_id(refers_to))]
    return record_bytes(head, block)


def plan_revisits(pages: DataFrame, key: str, url: str, payload: str, revisit_bytes: int) -> DataFrame:
    """Each row with the id of the response that holds its payload, null if it is one itself.

    Payload groups are summed up before the join, which sees only payloads that occur twice
    or more; its large side may be split by the engine, so a hot payload meets in no single task.
    """
    rows = pages.select(F.col(key).alias("key"), F.col(url).cast("string").alias("url"), text_of(payload).cast("binary").alias("payload"))
    rows = rows.withColumn("digest", F.sha1("payload")).withColumn("size", F.octet_length("payload"))
    shared = rows.filter(F.col("size") >= revisit_bytes).groupBy("digest", "size").agg(F.max("key").alias("first"), F.count("*").alias("n")).filter("n > 1").select("digest", "size", "first")
    held = rows.join(shared, ["digest", "size"], "left")
    return held.select("key", "url", "payload", F.when(~F.col("key").eqNullSafe(F.col("first")), F.col("first")).alias("refers_to"))


def write_archives(pages: DataFrame, folder: str, key: str = "page_id", url: str = "url", payload: str = "html", revisit_bytes: int = 1000, date: str = "2024-01-01T00:00:00Z", level: int = 6) -> DataFrame:
    """Write all rows; the manifest (path, records, bytes) is a written table, one row per archive."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        files, root = filesystem(folder)
        task = TaskContext.get()
        name = f"part-{task.partitionId():06d}.warc.gz"
        draft, final = f"{root}/attempt-{uuid.uuid4().hex}-{name}", f"{root}/{name}"
        out, records, written = None, 0, 0
        for batch in small_slices(batches, 64):
            for k, u, p, r in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if out is None:
                    files.create_dir(root, recursive=True)
                    out = files.open_output_stream(draft, compression=None)
                    info = member(record_bytes([("WARC-Type", "warcinfo"), ("WARC-Record-ID", f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, final)}>"), ("WARC-Date", date), ("Content-Type", "application/warc-fields")], b"format: WARC File Format 1.1\r\n"), level)
                    out.write(info)
                    written += len(info)
                data = member(page_record(k, u, p, r, r is not None, date), level)
                out.write(data)
                records, written = records + 1, written + len(data)
        if out is not None:
            out.close()
            files.move(draft, final)
            yield pa.RecordBatch.from_pydict({"path": [final], "records": [records], "bytes": [written]})

    with small_batches(pages.sparkSession):
        return cut(plan_revisits(pages, key, url, payload, revisit_bytes).mapInArrow(run, "path string, records long, bytes long"))


class ArchiveReader:
    """Records of one archive, front to back; holds one block at a time, or none if payloads aren't kept."""

    def __init__(self, stream, keep_payload: bool = True):
        self.stream, self.keep = stream, keep_payload
        self.raw = b""

    def _members(self) -> Iterator[Iterator[bytes]]:
        while self.raw or self._fill():
            inflate = zlib.decompressobj(31)
            yield self._inflated(inflate)
            if not inflate.eof:
                raise ValueError("a member was not read to its end")
            self.raw = inflate.unused_data

    def _fill(self) -> bool:
        self.raw = self.stream.read(PIECE)
        return bool(self.raw)

    def _inflated(self, inflate) -> Iterator[bytes]:
        while not inflate.eof:
            if not self.raw and not self._fill():
                raise ValueError("the archive ends inside a member")
            piece = inflate.decompress(self.raw, PIECE)
            self.raw = inflate.unconsumed_tail
            if piece:
                yield piece

    def __iter__(self) -> Iterator[dict]:
        for pieces in self._members():
            yield self._record(pieces)

    def _record(self, pieces: Iterator[bytes]) -> dict:
        held = bytearray()
        while (at := held.find(b"\r\n\r\n")) < 0:
            if len(held) > HEAD_LIMIT:
                raise ValueError("a record head is too long")
            held += self._next(pieces)
        first, *lines = bytes(held[:at]).decode("utf-8").split("\r\n")
        if not first.startswith("WARC/"):
            raise ValueError("not a record")
        head = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines)}
        left = int(head["content-length"])
        held = held[at + 4 :]
        is_http = head.get("content-type", "").startswith("application/http")
        told, told_block = (digest_of(head.get(f"warc-{x}-digest")) for x in ("payload", "block"))
        block_sum, payload_sum, own_sum = new_sum(told_block), new_sum(told), hashlib.sha1()
        payload, size, http, http_held = bytearray(), 0, None if is_http else {}, bytearray()
        while left:
            if not held:
                held += self._next(pieces)
            piece, held = held[:left], held[left:]
            left -= len(piece)
            block_sum.update(piece)
            if http is None:
                http_held += piece
                if (at := http_held.find(b"\r\n\r\n")) < 0:
                    if len(http_held) > HEAD_LIMIT:
                        raise ValueError("an HTTP head is too long")
                    continue
                http = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in bytes(http_held[:at]).decode("latin-1").split("\r\n")[1:])}
                piece = http_held[at + 4 :]
            payload_sum.update(piece)
            own_sum.update(piece)
            size += len(piece)
            if self.keep:
                payload += piece
        for piece in pieces:
            held += piece
        if bytes(held) != b"\r\n\r\n":
            raise ValueError("a record does not end where its length says")
        kind, http = head.get("warc-type", ""), http or {}
        if told_block and told_block[1] != block_sum.digest():
            raise ValueError("block digest differs")
        length = int(http["content-length"]) if http.get("content-length", "").isdigit() else None
        if kind == "response" and "transfer-encoding" not in http and (told and told[1] != payload_sum.digest() or length not in (None, size)):
            raise ValueError("payload digest or length differs")
        own = own_sum.hexdigest() if kind != "revisit" else told[1].hex() if told and told[0] == "sha1" else None
        return {"head": head, "type": kind, "payload": bytes(payload), "digest": own, "size": length if kind == "revisit" else size}

    @staticmethod
    def _next(pieces: Iterator[bytes]) -> bytes:
        piece = next(pieces, None)
        if piece is None:
            raise ValueError("a record ends early")
        return piece


def digest_of(label: str | None) -> tuple[str, bytes] | None:
    """(algorithm, digest) of ``algorithm:value`` in hex or base32; None for unknown algorithms and malformed values."""
    name, _, value = (label or "").partition(":")
    name = name.strip().lower().replace("-", "")
    if name not in hashlib.algorithms_guaranteed or not (size := hashlib.new(name).digest_size):
        return None
    try:
        if len(value) == 2 * size:
            return name, bytes.fromhex(value)
        found = base64.b32decode(value.upper() + "=" * (-len(value) % 8))
    except ValueError:
        return None
    return (name, found) if len(found) == size else None


def new_sum(told: tuple[str, bytes] | None):
    return hashlib.new(told[0]) if told else hashlib.sha1()


def _key(urn: str | None) -> int | None:
    digits = (urn or "").removeprefix("<urn:page:").removesuffix(">")
    return int(digits) if re.fullmatch("-?[0-9]{1,18}", digits) else None


def read_archives(manifest: DataFrame, folder: str, keep_payload: bool = True) -> DataFrame:
    """page_id, target_uri, payload_bytes, payload_digest, record_type, refers_to and, if kept, the payload of responses."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        files, _ = filesystem(folder)
        for batch in batches:
            for path in batch.column(0).to_pylist():
                rows: list[tuple] = []
                with files.open_input_stream(path, compression=None) as stream:
                    for r in ArchiveReader(stream, keep_payload):
                        if r["type"] in ("response", "revisit"):
                            rows.append((_key(r["head"].get("warc-record-id")), r["head"].get("warc-target-uri"), r["size"], r["digest"], r["type"], _key(r["head"].get("warc-refers-to")), r["payload"] if keep_payload and r["type"] == "response" else None))
                        if len(rows) >= 256:
                            yield _rows(rows, keep_payload)
                            rows = []
                if rows:
                    yield _rows(rows, keep_payload)

    schema = "page_id long, target_uri string, payload_bytes long, payload_digest string, record_type string, refers_to long" + ", payload binary" * keep_payload
    return manifest.select("path").mapInArrow(run, schema)


def _rows(rows: list[tuple], keep_payload: bool) -> pa.RecordBatch:
    names = ["page_id", "target_uri", "payload_bytes", "payload_digest", "record_type", "refers_to", "payload"]
    types = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.binary()]
    n = 7 if keep_payload else 6
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(list(zip(*rows, strict=True))[:n], types[:n], strict=True)], names=names[:n])


def archive_folder(spark) -> str:
    return f"{shared_dir(spark).rstrip('/')}/archives-{uuid.uuid4().hex}"
