"""WARC archives as seekable Zstandard bundles with an index from page to frame and offset."""

from __future__ import annotations

import base64
import hashlib
import struct
import uuid
from collections.abc import Iterable, Iterator

import pyarrow as pa
import zstandard
from pyarrow import fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from llm.common import materialise, new_path, partitions, slices

#: Payloads from this size on are stored once.
REVISIT_BYTES = 1000
#: Bytes of records in a frame, and of a bundle, about.
FRAME_BYTES, BUNDLE_BYTES = 1 << 18, 1 << 26
# The seekable format's magic numbers, and the record date.
SKIPPABLE, SEEKABLE = 0x184D2A5E, 0x8F92EAB1
DATE = "2020-01-01T00:00:00Z"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
INDEX = "page_id long, path string, frame int, frame_at long, frame_bytes long, record_at long, record_bytes long"
RECORDS = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long"


def record_id(page_id: int | None) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_OID, f'page:{page_id}')}>"


def record(page_id: int | None, url: str | None, payload: bytes, sha1: bytes, refers_to: int | None) -> bytes:
    lines = ["WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: {record_id(page_id)}", f"WARC-Date: {DATE}", f"WARC-Target-URI: {'%20'.join((url or '').split())}", f"WARC-Payload-Digest: sha1:{base64.b32encode(sha1).decode()}", f"X-Page-Id: {'' if page_id is None else page_id}", f"X-Payload-Length: {len(payload)}"]
    body = b""
    if refers_to is None:
        body = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload) + payload
        lines += ["Content-Type: application/http; msgtype=response"]
    else:
        lines += [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To: {record_id(refers_to)}", f"X-Refers-To-Page: {refers_to}"]
    return "\r\n".join([*lines, f"Content-Length: {len(body)}", "", ""]).encode() + body + b"\r\n\r\n"


def parse(data: bytes, at: int = 0) -> tuple[dict[str, str], bytes, int]:
    """Header fields, payload and end of the record at ``at``."""
    stop = data.index(b"\r\n\r\n", at)
    head = dict(line.split(": ", 1) for line in data[at:stop].decode().split("\r\n")[1:])
    begin, size = stop + 4, int(head["Content-Length"])
    block = data[begin : begin + size]
    return head, block[block.index(b"\r\n\r\n") + 4 :] if block else b"", begin + size + 4


def seek_table(frames: list[tuple[int, int]]) -> bytes:
    entries = b"".join(struct.pack("<II", *f) for f in frames)
    return struct.pack("<II", SKIPPABLE, len(entries) + 9) + entries + struct.pack("<IBI", len(frames), 0, SEEKABLE)


def read_seek_table(f) -> list[tuple[int, int, int]]:
    """``(offset, compressed, plain)`` bytes of each frame of an open bundle."""
    size = f.size()
    f.seek(size - 9)
    n, flags, magic = struct.unpack("<IBI", f.read(9))
    if magic != SEEKABLE or flags:
        raise ValueError("no seek table")
    f.seek(size - 9 - 8 * n)
    table, at, out = f.read(8 * n), 0, []
    for packed, plain in struct.iter_unpack("<II", table):
        out.append((at, packed, plain))
        at += packed
    return out


class Bundle:
    """One bundle file while it is written; ``index`` rows are complete after ``close``."""

    def __init__(self, folder: str):
        self.path = f"{folder}/{uuid.uuid4().hex}.warc.zst"
        system, where = fs.FileSystem.from_uri(self.path)
        system.create_dir(where.rpartition("/")[0], recursive=True)
        self.out = system.open_output_stream(where, compression=None)
        self.frames, self.buffer, self.held, self.at, self.size, self.index = [], [], [], 0, 0, []
        self.pack = zstandard.ZstdCompressor(level=3, write_content_size=True, write_checksum=True)

    def add(self, page_id: int | None, data: bytes) -> None:
        self.held.append((page_id, self.size, len(data)))
        self.buffer.append(data)
        self.size += len(data)
        if self.size >= FRAME_BYTES:
            self.flush()

    def flush(self) -> None:
        if self.buffer:
            packed = self.pack.compress(b"".join(self.buffer))
            self.out.write(packed)
            self.index += [(p, self.path, len(self.frames), self.at, len(packed), a, n) for p, a, n in self.held]
            self.frames.append((len(packed), self.size))
            self.at += len(packed)
            self.buffer, self.held, self.size = [], [], 0

    def close(self) -> list[tuple]:
        self.flush()
        self.out.write(seek_table(self.frames))
        self.out.close()
        return self.index


def _rows(rows: list[tuple], schema: str) -> pa.RecordBatch:
    kinds = {"long": pa.int64(), "int": pa.int32(), "string": pa.string()}
    names, types = zip(*[x.split() for x in schema.split(", ")])
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], kinds[t]) for i, t in enumerate(types)], list(names))


def archive(pages: DataFrame, folder: str, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """Write one record per page into bundles below ``folder`` and return their index, itself a written table.

    Null html is an empty payload. Of equal payloads of at least 1000 bytes, the page of the largest id is a response and the others
    refer to it; rows that repeat that page are responses too. Null ids never are the largest. A task that runs again
    writes bundles of new names; the index names only those of tasks that counted.
    """
    payload = F.encode(F.coalesce(pages[html_col], F.lit("")), "UTF-8")
    own = pages.select(pages[id_col].cast("long").alias("page_id"), pages[url_col].alias("url"), payload.alias("payload")).withColumn("digest", F.sha1("payload"))
    large = F.octet_length("payload") >= REVISIT_BYTES
    copies = materialise(own.where(large).groupBy("digest").agg(F.max("page_id").alias("kept"), F.count("*").alias("n")).where("n > 1 and kept is not null").select("digest", "kept"), "copies")
    told = own.join(copies, "digest", "left").select("page_id", "url", "payload", "digest", F.when(F.col("page_id").eqNullSafe(F.col("kept")), None).otherwise(F.col("kept")).alias("refers_to"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bundle = None
        for part in slices(batches, 64):
            for page_id, url, body, digest, refers_to in zip(*(part.column(c).to_pylist() for c in ("page_id", "url", "payload", "digest", "refers_to"))):
                bundle = bundle or Bundle(folder)
                bundle.add(page_id, record(page_id, url, body, bytes.fromhex(digest), refers_to))
                if bundle.at >= BUNDLE_BYTES:
                    yield _rows(bundle.close(), INDEX)
                    bundle = None
        if bundle:
            yield _rows(bundle.close(), INDEX)

    return materialise(told.mapInArrow(run, INDEX), "warc-index")


def _described(head: dict[str, str], payload: bytes) -> tuple:
    digest = base64.b32decode(head["WARC-Payload-Digest"].removeprefix("sha1:")).hex()
    page = lambda x: int(x) if x else None
    if head["WARC-Type"] == "response" and (hashlib.sha1(payload).hexdigest() != digest or len(payload) != int(head["X-Payload-Length"])):
        raise ValueError(f"damaged record of page {head['X-Page-Id']}")
    return page(head["X-Page-Id"]), int(head["X-Payload-Length"]), digest, head["WARC-Type"], page(head.get("X-Refers-To-Page"))


def read_archive(index: DataFrame) -> DataFrame:
    """Every record of the bundles that ``index`` names, read from the files frame by frame, payloads checked against their digests."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unpack = zstandard.ZstdDecompressor()
        for batch in batches:
            for path in batch.column("path").to_pylist():
                system, where = fs.FileSystem.from_uri(path)
                with system.open_input_file(where) as f:
                    for at, packed, _ in read_seek_table(f):
                        f.seek(at)
                        data, begin, rows = unpack.decompressobj().decompress(f.read(packed)), 0, []
                        while begin < len(data):
                            head, payload, begin = parse(data, begin)
                            rows.append(_described(head, payload))
                        yield _rows(rows, RECORDS)

    paths = index.select("path").distinct()
    return paths.repartition(2 * partitions(index.sparkSession), "path").mapInArrow(run, RECORDS)


def fetch(index: DataFrame) -> DataFrame:
    """``(page_id, payload)`` of the index rows given, each read by its frame and offset alone; revisits have empty payloads."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unpack = zstandard.ZstdDecompressor()
        for part in slices(batches, 64):
            bodies = []
            for path, at, packed, begin in zip(*(part.column(c).to_pylist() for c in ("path", "frame_at", "frame_bytes", "record_at"))):
                system, where = fs.FileSystem.from_uri(path)
                with system.open_input_file(where) as f:
                    f.seek(at)
                    bodies.append(parse(unpack.decompressobj().decompress(f.read(packed)), begin)[1])
            yield pa.RecordBatch.from_arrays([part.column("page_id"), pa.array(bodies, pa.binary())], ["page_id", "payload"])

    return index.mapInArrow(run, "page_id long, payload binary")


def query(spark, sf_dir: str) -> DataFrame:
    return read_archive(archive(spark.read.parquet(f"{sf_dir}/pages.parquet"), new_path(spark, "warc")))


ORACLE = """
with p as (select page_id, octet_length(encode(coalesce(html, ''))) as n, sha1(coalesce(html, '')) as d from pages),
     k as (select d, max(page_id) as top from p where n >= 1000 group by d)
select p.page_id, p.n as payload_bytes, p.d as payload_digest,
       case when k.top is not null and k.top <> p.page_id then 'revisit' else 'response' end as record_type,
       case when k.top <> p.page_id then k.top end as refers_to
from p left join k on p.d = k.d and p.n >= 1000
"""
