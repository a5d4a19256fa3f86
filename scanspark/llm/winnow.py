"""Document fingerprints by winnowing: rolling k-gram hashes, least hash of each window, rightmost of ties."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scanspark.cluster import shuffle_partitions
from scanspark.llm.common import map_rows, map_stream, sha256, texts

GRAM = 24
WINDOW = 40
#: Any copied run of at least GRAM + WINDOW - 1 code points shares a selected hash.
GUARANTEE = GRAM + WINDOW - 1
_LOW = np.uint64(0xFFFFFFFF)
_BASE = 0x9E3779B97F4A7C15


@dataclass(frozen=True)
class Fingerprint:
    hashes: np.ndarray
    positions: np.ndarray

    def text(self) -> str:
        return ",".join([f"{h:016x}.{p:x}" for h, p in zip(self.hashes.tolist(), self.positions.tolist())])

    def likeness(self, other: Fingerprint) -> float:
        """Jaccard likeness of the hash sets; two empty fingerprints are alike."""
        a, b = np.unique(self.hashes), np.unique(other.hashes)
        both = len(np.intersect1d(a, b, assume_unique=True))
        return both / (len(a) + len(b) - both) if len(a) or len(b) else 1.0


def _mix(x: np.ndarray) -> np.ndarray:
    """The 64-bit finaliser of a public hash function."""
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


def gram_hashes(codes: np.ndarray, k: int) -> np.ndarray:
    """Polynomial hash modulo 2^64 of every k consecutive codes, put together from doubled lengths."""
    power = lambda n: np.uint64(pow(_BASE, n, 1 << 64))
    part, size, whole, done = codes.astype(np.uint64), 1, None, 0
    while True:
        if k & size:
            if whole is None:
                whole, done = part, size
            else:
                n = min(len(part), len(whole) - size) if len(whole) > size else 0
                whole = part[:n] * power(done) + whole[size : size + n]
                done += size
        if size * 2 > k:
            break
        part = part[:-size] * power(size) + part[size:]
        size *= 2
    return _mix(whole[: len(codes) - k + 1])


def fingerprint(text: str, k: int = GRAM, w: int = WINDOW) -> Fingerprint:
    """Selected hashes with their positions (code points).

    Texts shorter than k give the hash of the whole text at position 0; empty text gives nothing;
    fewer than w hashes form one window. Equal texts give equal fingerprints.
    """
    codes = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype="<u4")
    if not len(codes):
        return Fingerprint(np.zeros(0, np.uint64), np.zeros(0, np.int64))
    hashes = gram_hashes(codes, min(k, len(codes)))
    n = len(hashes)
    w = min(w, n)
    at = np.arange(n)  # place of the least hash of each window, grown by doubling; equal hashes leave the later one
    size = 1
    while size < w:
        step = min(size, w - size)
        early, late = at[:-step], at[step:]
        at = np.where(hashes[late] <= hashes[early], late, early)
        size += step
    at = at[np.concatenate([[True], at[1:] != at[:-1]])]
    return Fingerprint(hashes[at], at)


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, hashes array<long>, positions array<int> of every row; map-only."""

    def make():
        def work(c: dict) -> dict:
            found = [fingerprint(t) for t in texts(c["text"])]
            return {"doc_id": c["doc_id"], "hashes": [x.hashes.view(np.int64) for x in found], "positions": [x.positions.astype(np.int32) for x in found]}

        return work

    return map_rows(docs.select(F.col("doc_id").cast("long"), "text"), make, "doc_id long, hashes array<long>, positions array<int>")


_LEAST = -(1 << 63)


def with_next(docs: DataFrame) -> DataFrame:
    """Rows dealt into key ranges so that each row stands beside the next one in descending doc_id.

    Columns: bucket, ghost, key, h, doc_id, text. A ghost row is the first row of the following range
    (for the last range: of the first). Range limits are quantiles over all ids; their number is
    bounded by 4096, so is what reaches the driver. Null ids sort last; rows that repeat an id sort by content hash.
    """
    spark = docs.sparkSession
    base = docs.select(F.col("doc_id").cast("long"), F.coalesce("text", F.lit("")).alias("text")).withColumn("key", F.coalesce("doc_id", F.lit(_LEAST)))
    levels = min(12, max(2, (4 * shuffle_partitions(spark)).bit_length()))
    slots = 1 << levels
    cuts = base.agg(F.percentile_approx("key", [i / slots for i in range(1, slots)], 100 * slots).alias("q")).first()["q"] or []
    cuts = sorted(set(cuts))
    cuts += [(1 << 63) - 1] * (slots - len(cuts))
    limits = F.array(*[F.lit(x).cast("long") for x in cuts])
    steps = F.array(*[F.lit(1 << i) for i in reversed(range(levels))])
    place = F.aggregate(steps, F.lit(0), lambda lo, step: F.when(F.element_at(limits, lo + step) <= F.col("key"), lo + step).otherwise(lo))
    base = base.withColumn("bucket", place)
    tops = {r["bucket"]: r["m"] for r in base.groupBy("bucket").agg(F.max("key").alias("m")).collect()}
    order = sorted(tops, reverse=True)
    ghosts = [(tops[b], order[i - 1]) for i, b in enumerate(order)] or [(0, -1)]
    small = spark.createDataFrame(ghosts, "key long, before int")
    dealt = base.join(F.broadcast(small), "key", "left").select(
        "key", "doc_id", "text", F.xxhash64("text").alias("h"),
        F.explode(F.when(F.col("before").isNull(), F.array(F.struct("bucket", F.lit(0).alias("ghost")))).otherwise(F.array(F.struct("bucket", F.lit(0).alias("ghost")), F.struct(F.col("before").alias("bucket"), F.lit(1).alias("ghost"))))).alias("to"),
    )
    return dealt.select("to.bucket", "to.ghost", "key", "h", "doc_id", "text").repartition(shuffle_partitions(spark), "bucket").sortWithinPartitions("bucket", "ghost", F.desc("key"), "h")


def edited(text: str, following: str) -> str:
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def query(docs: DataFrame) -> DataFrame:
    """Fingerprint of every row and of its edited text (see ``edited``), with likenesses.

    One shuffle of the texts, no shuffle of fingerprints. Null texts count as empty; one row alone is its own next.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        names = ("doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next")
        held = None  # (bucket, doc_id, text, fingerprint)
        for b in batches:
            out = {n: [] for n in names}
            for bucket, ghost, doc_id, text in zip(*(b.column(n).to_pylist() for n in ("bucket", "ghost", "doc_id", "text"))):
                if ghost and (held is None or held[0] != bucket):
                    continue
                own = fingerprint(text)
                if held is not None and held[0] == bucket:
                    _, k, t, f = held
                    other = edited(t, text)
                    changed = fingerprint(other)
                    for n, v in zip(names, (k, len(t), sha256(other), f.text(), changed.text(), f.likeness(changed), f.likeness(own))):
                        out[n].append(v)
                held = None if ghost else (bucket, doc_id, text, own)
            yield out

    schema = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
    return map_stream(with_next(docs), run, schema)
