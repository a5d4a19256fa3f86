"""WARC archives: write with an index of offset, length, URL and digest; read selected records by merged byte ranges."""

from __future__ import annotations

import base64
import hashlib
import re
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scanspark.cluster import shared_dir, shuffle_partitions, written
from scanspark.llm.common import map_stream

INDEX = "file string, offset long, length long, url string, digest string, record_type string, page_id long"
#: Neighbouring records are read together while the gap and the range stay below these bytes.
GAP, RANGE = 64 << 10, 8 << 20
#: Fixed value: the profile of the format's revisit records.
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
_BAD = re.compile(r"[\x00-\x20\x7f]")


def digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def _name(page_id: int | None) -> str:
    return f"<urn:page:{'none' if page_id is None else page_id}>"


def record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None, is_revisit: bool) -> bytes:
    """One record of WARC/1.1. A revisit keeps the HTTP head, which tells the payload's length, and no payload."""
    block = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    head = [
        "WARC/1.1", f"WARC-Type: {'revisit' if is_revisit else 'response'}", f"WARC-Record-ID: {_name(page_id)}", "WARC-Date: 2024-01-01T00:00:00Z",
        "WARC-Target-URI: " + _BAD.sub(lambda m: f"%{ord(m[0]):02X}", url or "about:blank"), f"WARC-Payload-Digest: sha1:{digest(payload)}",
    ]
    if is_revisit:
        head += [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To: {_name(refers_to)}"]
    else:
        block += payload
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def member(data: bytes, level: int = 3) -> bytes:
    """A record as its own gzip member, so that a byte range can be opened alone."""
    z = zlib.compressobj(level, zlib.DEFLATED, 31)
    return z.compress(data) + z.flush()


def parse(data: bytes) -> dict:
    """Headers and payload of one uncompressed record; raises ValueError if it is damaged."""
    head, found, rest = data.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    if not found or not lines[0].startswith("WARC/"):
        raise ValueError("no WARC record")
    fields = dict(x.split(": ", 1) for x in lines[1:])
    block = rest[: int(fields["Content-Length"])]
    if rest[len(block) :] != b"\r\n\r\n":
        raise ValueError("record length differs")
    http, _, payload = block.partition(b"\r\n\r\n")
    told = int(re.search(rb"(?im)^content-length: (\d+)\r?$", http)[1])
    ident = lambda x: None if x is None or x == "<urn:page:none>" else int(x[10:-1])
    kind = fields["WARC-Type"]
    return {
        "page_id": ident(fields["WARC-Record-ID"]), "url": fields["WARC-Target-URI"], "record_type": kind, "payload": payload if kind == "response" else None,
        "payload_bytes": told, "payload_digest": fields["WARC-Payload-Digest"].removeprefix("sha1:"), "refers_to": ident(fields.get("WARC-Refers-To")),
    }


def _store(uri: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("file:") else f"file://{uri}")


def write(pages: DataFrame, folder: str, least_bytes: int = 0) -> DataFrame:
    """Write every page as a record into gzip archives below ``folder``; the index of what was written.

    Of pages with equal payloads of at least ``least_bytes`` the one with the largest page_id is the
    response and the others revisit it; rows that repeat that page_id are responses too. Null html is an
    empty payload; null page_ids come last. The payloads are shuffled once by digest; a hot payload is split
    by the adaptive skew join. File names are unique per attempt, and the index is a written table,
    so a repeated task leaves an unused file and never a wrong index.
    """
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce("html", F.lit("")).alias("html"))
    rows = rows.withColumn("d", F.sha1(F.encode("html", "UTF-8"))).withColumn("n", F.octet_length("html"))
    groups = rows.where(F.col("n") >= least_bytes).groupBy("d", "n").agg(F.max("page_id").alias("best"), F.count("*").alias("same")).where("same > 1")
    typed = rows.join(groups, ["d", "n"], "left").select("page_id", "url", "html", "best", (F.col("same").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("best"))).alias("revisit"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        store, path = _store(folder)
        name, out, offset = None, None, 0
        try:
            for b in batches:
                index = {n: [] for n in ("file", "offset", "length", "url", "digest", "record_type", "page_id")}
                for page_id, url, html, best, revisit in zip(*(c.to_pylist() for c in b.columns)):
                    if out is None:
                        name = f"{uuid.uuid4().hex}.warc.gz"
                        out = store.open_output_stream(f"{path}/{name}", compression=None)
                    payload = html.encode()
                    data = member(record(page_id, url, payload, best, revisit))
                    out.write(data)
                    for k, v in zip(index, (name, offset, len(data), url, digest(payload), "revisit" if revisit else "response", page_id)):
                        index[k].append(v)
                    offset += len(data)
                yield index
        finally:
            if out is not None:
                out.close()

    store, path = _store(folder)
    store.create_dir(path, recursive=True)
    return written(map_stream(typed, run, INDEX), "warc-index")


def ranges(spans: list[tuple[int, int]], gap: int = GAP, most: int = RANGE) -> list[tuple[int, int, int]]:
    """Merge (offset, length) sorted by offset into (start, end, records)."""
    out: list[list[int]] = []
    for a, n in spans:
        if out and a - out[-1][1] <= gap and a + n - out[-1][0] <= most:
            out[-1][1] = max(out[-1][1], a + n)
            out[-1][2] += 1
        else:
            out.append([a, a + n, 1])
    return [tuple(x) for x in out]


def read(index: DataFrame, folder: str, payloads: bool = False) -> DataFrame:
    """Records that ``index`` selects, by sorted and merged byte-range reads; digests of payloads are verified.

    The index is dealt in ranges of (file, offset), so a task reads neighbouring records of few files.
    """
    picked = index.select("file", "offset", "length").repartitionByRange(shuffle_partitions(index.sparkSession), "file", "offset").sortWithinPartitions("file", "offset")
    names = ("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", *(("url", "payload") if payloads else ()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        store, path = _store(folder)
        opened, file = None, None
        try:
            for b in batches:
                files, offsets, lengths = (c.to_pylist() for c in b.columns)
                at = 0
                while at < len(files):
                    end = at
                    while end < len(files) and files[end] == files[at]:
                        end += 1
                    if opened != files[at]:
                        if file is not None:
                            file.close()
                        opened, file = files[at], store.open_input_file(f"{path}/{files[at]}")
                    k = at
                    for start, stop, n in ranges(list(zip(offsets[at:end], lengths[at:end]))):
                        data = file.read_at(stop - start, start)
                        out = {x: [] for x in names}
                        for i in range(k, k + n):
                            raw = zlib.decompress(data[offsets[i] - start : offsets[i] - start + lengths[i]], 31)
                            found = parse(raw)
                            if found["payload"] is not None and digest(found["payload"]) != found["payload_digest"]:
                                raise ValueError(f"digest differs in {files[i]} at {offsets[i]}")
                            for x in names:
                                out[x].append(found[x])
                        k += n
                        yield out
                    at = end
        finally:
            if file is not None:
                file.close()

    schema = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long" + (", url string, payload binary" if payloads else "")
    return map_stream(picked, run, schema)


def query(pages: DataFrame) -> DataFrame:
    """Write all pages, then read every record back from the archives. An empty table writes nothing and returns no rows."""
    folder = f"{shared_dir(pages.sparkSession)}/warc-{uuid.uuid4().hex}"
    return read(write(pages, folder), folder)
