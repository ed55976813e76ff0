"""WARC records in seekable Zstandard bundles.

A bundle is a run of independent Zstandard frames and a footer: a skippable frame with the seek table of the
public seekable format. Each frame holds a group of records, so a record is reached by its frame and its offset
in the frame's content. Bundles are rows of a Parquet table in the shared folder, which any cluster can write and
any executor can read again; ``export`` writes them as files.
"""

from __future__ import annotations

import hashlib
import struct
from collections.abc import Iterator
from pathlib import Path

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from undertow.llm.shared import materialise, spread

#: Fixed values of the public seekable format.
SKIPPABLE_MAGIC = 0x184D2A5E
SEEKABLE_MAGIC = 0x8F92EAB1

FRAME_BYTES = 256 * 1024
BUNDLE_BYTES = 16 * 1024 * 1024
LEAST_REVISIT = 1000
_EPOCH = "1970-01-01T00:00:00Z"
_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


def record(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None) -> bytes:
    """One record: a response with its payload, or a revisit with the HTTP head alone."""
    revisit = refers_to is not None
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if revisit else http + payload
    uri = "".join(c for c in url or "about:blank" if c not in "\r\n")
    head = [
        "WARC/1.1", f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Record-ID: <urn:page:{'' if page_id is None else page_id}>",
        f"WARC-Date: {_EPOCH}", f"WARC-Target-URI: {uri}", f"WARC-Payload-Digest: sha1:{digest}", "Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}",
    ]
    if revisit:
        head[2:2] = [f"WARC-Profile: {_PROFILE}", f"WARC-Refers-To: <urn:page:{refers_to}>"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def _number(urn: str | None) -> int | None:
    text = (urn or "").removeprefix("<urn:page:").removesuffix(">")
    return int(text) if text else None


def records(content: bytes) -> Iterator[dict]:
    """The records of a frame's content: headers, payload, and ``offset``, ``size`` in the content."""
    at = 0
    while at < len(content):
        end = content.index(b"\r\n\r\n", at)
        lines = content[at:end].decode().split("\r\n")
        if lines[0] != "WARC/1.1":
            raise ValueError(f"no WARC record at {at}")
        head = dict(line.split(": ", 1) for line in lines[1:])
        start, size = end + 4, int(head["Content-Length"])
        block = content[start : start + size]
        if len(block) != size or content[start + size : start + size + 4] != b"\r\n\r\n":
            raise ValueError(f"the record at {at} is cut short")
        http_end = block.index(b"\r\n\r\n") + 4
        http = dict(line.split(": ", 1) for line in block[:http_end].decode().strip().split("\r\n")[1:])
        yield {"head": head, "payload": block[http_end:], "declared": int(http["Content-Length"]), "offset": at, "size": start + size + 4 - at}
        at = start + size + 4


def seek_table(frames: list[tuple[int, int]]) -> bytes:
    """The footer for (compressed, decompressed) frame sizes."""
    body = b"".join(struct.pack("<II", c, d) for c, d in frames) + struct.pack("<IBI", len(frames), 0, SEEKABLE_MAGIC)
    return struct.pack("<II", SKIPPABLE_MAGIC, len(body)) + body


def read_seek_table(bundle: bytes) -> list[tuple[int, int, int]]:
    """(offset, compressed, decompressed) for each frame."""
    n, flags, magic = struct.unpack("<IBI", bundle[-9:])
    if magic != SEEKABLE_MAGIC:
        raise ValueError("no seek table")
    width = 12 if flags & 128 else 8
    at, out, base = 0, [], len(bundle) - 9 - n * width
    for i in range(n):
        c, d = struct.unpack_from("<II", bundle, base + i * width)
        out.append((at, c, d))
        at += c
    return out


def read_record(bundle: bytes, frame: int, offset: int, size: int) -> dict:
    """One record by its frame and its place in the frame's content; only that frame is decompressed."""
    at, packed, plain = read_seek_table(bundle)[frame]
    content = zstandard.ZstdDecompressor().decompress(bundle[at : at + packed], max_output_size=plain)
    return next(records(content[offset : offset + size]))


def classified(pages: DataFrame, least: int = LEAST_REVISIT) -> DataFrame:
    """``pages (page_id, url, html)`` with ``refers_to``: the largest page_id among the payloads equal to its own,
    if that is another and the payload has ``least`` bytes or more.

    Only digests travel to find equal payloads, and only groups of two or more are kept and written, so the join
    back can be split where one payload fills many pages.
    """
    table = pages.select(F.col("page_id").cast("bigint").alias("page_id"), "url", F.coalesce("html", F.lit("")).alias("html"))
    light = table.where(F.octet_length("html") >= least).select("page_id", F.sha1(F.encode("html", "UTF-8")).alias("digest"))
    groups = materialise(light.groupBy("digest").agg(F.max("page_id").alias("top"), F.min("page_id").alias("low")).where("top > low"), "payloads")
    revisits = materialise(light.join(groups, "digest").where("page_id < top").select(F.col("page_id").alias("id"), F.col("digest").alias("d"), F.col("top").alias("refers_to")).distinct(), "revisits")
    keyed = table.withColumn("digest", F.sha1(F.encode("html", "UTF-8")))
    return keyed.join(revisits, (F.col("page_id") == F.col("id")) & (F.col("digest") == F.col("d")), "left").select("page_id", "url", "html", "digest", "refers_to")


def write_bundles(pages: DataFrame, frame_bytes: int = FRAME_BYTES, bundle_bytes: int = BUNDLE_BYTES, least: int = LEAST_REVISIT) -> DataFrame:
    """``pages (page_id, url, html, ...)`` -> a written table with a row for each bundle: ``bundle`` (its bytes) and
    ``records``, an array of (page_id, frame, offset, size) in the order written.

    Null html is the empty payload, null url ``about:blank``; a null page_id is written without a number and is
    nobody's original. Repeated rows are written each. Memory is bounded by a bundle and the longest page.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        press = zstandard.ZstdCompressor(level=3, write_content_size=True)
        frames: list[tuple[int, int]] = []
        packed, waiting, places = [], [], []
        held, total = 0, 0

        def close_frame() -> None:
            nonlocal held, total
            content = b"".join(waiting)
            out = press.compress(content)
            frames.append((len(out), len(content)))
            packed.append(out)
            total += len(out)
            waiting.clear()
            held = 0

        def close_bundle() -> pa.RecordBatch:
            nonlocal total
            bundle = b"".join(packed) + seek_table(frames)
            kind = pa.list_(pa.struct([("page_id", pa.int64()), ("frame", pa.int32()), ("offset", pa.int64()), ("size", pa.int64())]))
            out = pa.RecordBatch.from_arrays([pa.array([bundle], pa.binary()), pa.array([list(places)], kind)], ["bundle", "records"])
            for x in (packed, frames, places):
                x.clear()
            total = 0
            return out

        for batch in batches:
            for i in range(batch.num_rows):
                page, url, html, digest, refers = (batch[k][i].as_py() for k in ("page_id", "url", "html", "digest", "refers_to"))
                data = record(page, url, html.encode(), digest, refers)
                places.append({"page_id": page, "frame": len(frames), "offset": held, "size": len(data)})
                waiting.append(data)
                held += len(data)
                if held >= frame_bytes:
                    close_frame()
                    if total >= bundle_bytes:
                        yield close_bundle()
        if waiting:
            close_frame()
        if frames:
            yield close_bundle()

    schema = "bundle binary, records array<struct<page_id:bigint,frame:int,offset:bigint,size:bigint>>"
    return materialise(classified(pages, least).mapInArrow(run, schema), "warc")


def read_bundles(bundles: DataFrame) -> DataFrame:
    """``bundles`` -> a row for each record, read from the archives: ``page_id, url, payload_bytes, payload_digest,
    record_type, refers_to, payload`` (null for revisits). A response's digest and length are taken from the
    payload itself and must agree with its headers; a revisit's are those that it declares."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "payload"]
        kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.binary()]
        open_ = zstandard.ZstdDecompressor()
        for batch in batches:
            for i in range(batch.num_rows):
                bundle = batch["bundle"][i].as_py()
                for at, packed, plain in read_seek_table(bundle):
                    rows = []
                    for r in records(open_.decompress(bundle[at : at + packed], max_output_size=plain)):
                        head, payload = r["head"], r["payload"]
                        kind, digest = head["WARC-Type"], head["WARC-Payload-Digest"].removeprefix("sha1:")
                        if kind == "response" and (hashlib.sha1(payload).hexdigest() != digest or len(payload) != r["declared"]):
                            raise ValueError("a payload does not agree with its headers")
                        rows.append((_number(head["WARC-Record-ID"]), head["WARC-Target-URI"], r["declared"], digest, kind, _number(head.get("WARC-Refers-To")), payload if kind == "response" else None))
                    if rows:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names)

    return bundles.select("bundle").mapInArrow(run, "page_id bigint, url string, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint, payload binary")


def lookup(bundles: DataFrame, ids: list[int]) -> DataFrame:
    """The records of a stated list of page ids, each from its own frame alone: ``page_id, record_type, payload``."""
    places = bundles.select("bundle", F.explode("records").alias("r")).where(F.col("r.page_id").isin(ids)).select("bundle", "r.*")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            got = [read_record(*(b[k][i].as_py() for k in ("bundle", "frame", "offset", "size"))) for i in range(b.num_rows)]
            yield pa.RecordBatch.from_arrays([b["page_id"], pa.array([r["head"]["WARC-Type"] for r in got], pa.string()), pa.array([r["payload"] for r in got], pa.binary())], ["page_id", "record_type", "payload"])

    return places.mapInArrow(run, "page_id bigint, record_type string, payload binary")


def export(bundles: DataFrame, folder: str) -> int:
    """Writes each bundle as ``<n>.warc.zst`` to a folder of this machine, one at a time; returns how many."""
    Path(folder).mkdir(parents=True, exist_ok=True)
    n = 0
    for row in bundles.select("bundle").toLocalIterator():
        Path(folder, f"{n:06d}.warc.zst").write_bytes(bytes(row[0]))
        n += 1
    return n
