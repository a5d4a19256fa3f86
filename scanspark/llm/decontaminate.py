"""Benchmark decontamination: prefix-filtered set join of item windows with documents.

A window occurs in a document only if its rarest word does, so one prefix word per window is enough
to find every candidate. Rarity is counted over all documents. A candidate must fit the document's length and position, and is then
compared word by word.
"""

from __future__ import annotations

from collections import Counter, defaultdict
from collections.abc import Iterator, Mapping

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scanspark.llm.common import alnum_words, claim, fresh, map_rows, map_stream, row_key, sha256, texts

WINDOW = 13
#: Bytes of benchmark text in one broadcast block; its index takes about 65 times that in every worker.
BLOCK_BYTES = 2 << 20


def item_windows(text: str, size: int = WINDOW) -> list[tuple[bytes, ...]]:
    words = alnum_words(text)
    if not words:
        return []
    return [tuple(words[i : i + size]) for i in range(max(1, len(words) - size + 1))]


def build_index(items: list[tuple[str, str]], size: int = WINDOW, seen: Mapping[bytes, int] | None = None) -> dict[bytes, list]:
    """prefix word -> [(offset, length, {window: item ids})], the word being the rarest of each window.

    ``seen`` counts words over the documents; words that are as rare there are ordered by the windows that have them.
    """
    seen = seen or {}
    owners: dict[tuple, set] = defaultdict(set)
    for item_id, text in items:
        for w in item_windows(text, size):
            owners[w].add(item_id)
    often = Counter(x for w in owners for x in set(w))
    index: dict[bytes, dict] = defaultdict(lambda: defaultdict(dict))
    for w, ids in owners.items():
        token = min(w, key=lambda x: (seen.get(x, 0), often[x], -len(x), x))
        index[token][(w.index(token), len(w))][w] = tuple(sorted(ids))
    return {t: [(off, n, windows) for (off, n), windows in sorted(by.items())] for t, by in index.items()}


def document_counts(docs: DataFrame, items: list[tuple[str, str]]) -> dict[bytes, int]:
    """How often each word of the items (bounded by their block) occurs over all rows of ``docs`` (column text)."""
    shared = docs.sparkSession.sparkContext.broadcast({w for _, text in items for w in alnum_words(text)})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        claim("decontaminate")
        known, counts = shared.value, Counter()
        for b in batches:
            for t in texts(b.column("text")):
                counts.update(filter(known.__contains__, alnum_words(t)))
        yield {"word": list(counts), "n": list(counts.values())}

    rows = map_stream(docs.select("text"), run, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n"))
    return {bytes(r["word"]): r["n"] for r in rows.collect()}


def match(words: list[bytes], index: dict[bytes, list]) -> tuple[list[tuple[int, int]], set[str]]:
    """Word ranges of occurring windows, and the items they belong to."""
    spans, items = [], set()
    if index.keys().isdisjoint(words):
        return spans, items
    total = len(words)
    for i, word in enumerate(words):
        if word in index:
            for off, n, windows in index[word]:
                start = i - off
                if start < 0 or start + n > total:
                    continue
                ids = windows.get(tuple(words[start : start + n]))
                if ids:
                    spans.append((start, start + n))
                    items.update(ids)
    return spans, items


def covered(spans: list[tuple[int, int]]) -> int:
    hit, end = 0, 0
    for a, b in sorted(spans):
        hit += max(0, b - max(a, end))
        end = max(end, b)
    return hit


def _blocks(benchmark: DataFrame, block_bytes: int) -> list[list[tuple[str, str]]]:
    """Benchmark items in blocks of bounded bytes, read block by block."""
    items = benchmark.select(F.coalesce(F.col("item_id").cast("string"), F.lit("")).alias("i"), F.coalesce("text", F.lit("")).alias("t"))
    size = items.agg(F.sum(F.octet_length("t"))).first()[0] or 0
    parts = max(1, -(-size // block_bytes))
    for k in range(parts):
        part = items if parts == 1 else items.where(F.pmod(F.xxhash64("i", "t"), F.lit(parts)) == k)
        yield [(r["i"], r["t"]) for r in part.distinct().collect()]


def contamination(docs: DataFrame, benchmark: DataFrame, size: int = WINDOW, block_bytes: int = BLOCK_BYTES, keep_key: bool = False) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated per row of ``docs``.

    Map-only while the benchmark fits one block; a larger one is taken in blocks, all rows against each,
    and the word ranges are united per row. Null or wordless texts have no hit; wordless items never occur;
    items of fewer words than the window are one window; repeated items count once per id.
    """
    spark = docs.sparkSession
    blocks = _blocks(benchmark, block_bytes)

    def one(items: list, final: bool) -> DataFrame:
        index = spark.sparkContext.broadcast(build_index(items, size, document_counts(rows, items)))

        def make():
            claim("decontaminate")
            table = index.value

            def work(c: dict) -> dict:
                out = defaultdict(list)
                for text in texts(c["text"]):
                    words = alnum_words(text)
                    spans, ids = match(words, table)
                    out["n_words"].append(len(words))
                    if final:
                        hit = covered(spans)
                        out["n_hit"].append(hit)
                        out["n_items"].append(len(ids))
                        out["items_sha256"].append(sha256(",".join(sorted(ids))))
                        out["contaminated"].append(hit > 0 and 20 * hit >= len(words))
                    else:
                        out["spans"].append([{"a": a, "b": b} for a, b in spans])
                        out["items"].append(sorted(ids))
                return {"doc_id": c["doc_id"], "n": c["n"]} | dict(out)

            return work

        tail = "n_hit long, n_items long, items_sha256 string, contaminated boolean" if final else "spans array<struct<a:int,b:int>>, items array<string>"
        return map_rows(rows, make, "doc_id long, n long, n_words long, " + tail)

    rows = docs.select(F.col("doc_id").cast("long"), "text", row_key(docs, "doc_id", "text").alias("n"))
    first = next(blocks)
    second = next(blocks, None)
    if second is None:
        return one(first, True) if keep_key else one(first, True).drop("n")
    parts = one(first, False).unionByName(one(second, False))
    for block in blocks:
        parts = parts.unionByName(one(block, False))
    copies = rows.groupBy("doc_id", "n").agg(F.count("*").alias("copies"))
    # The blocks of a row meet by its key: one short record per block, whatever the row's copies.
    united = parts.dropDuplicates(["doc_id", "n", "spans", "items"]).groupBy("doc_id", "n").agg(
        F.max("n_words").alias("n_words"), F.flatten(F.collect_list("spans")).alias("spans"), F.array_distinct(F.flatten(F.collect_list("items"))).alias("items"))
    united = united.join(copies, (united.doc_id.eqNullSafe(copies.doc_id)) & (united.n == copies.n)).select(united.doc_id, united.n, "n_words", "spans", "items", "copies")

    def make():
        def work(c: dict) -> dict:
            out = defaultdict(list)
            for n, spans, ids in zip(c["n_words"].to_pylist(), c["spans"].to_pylist(), c["items"].to_pylist()):
                hit = covered([(s["a"], s["b"]) for s in spans])
                out["n_hit"].append(hit)
                out["n_items"].append(len(ids))
                out["items_sha256"].append(sha256(",".join(sorted(ids))))
                out["contaminated"].append(hit > 0 and 20 * hit >= n)
            return {"doc_id": c["doc_id"], "n": c["n"], "n_words": c["n_words"], "copies": c["copies"]} | dict(out)

        return work

    counted = map_rows(united, make, "doc_id long, n long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean, copies long")
    every = counted.withColumn("copy", F.explode(F.sequence(F.lit(1).cast("long"), "copies"))).drop("copies", "copy")
    return every if keep_key else every.drop("n")


def keep_clean(docs: DataFrame, benchmark: DataFrame, size: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """Rows of ``docs`` that are not contaminated, with all their columns.

    Map-only while the benchmark fits one block; else contaminated rows leave by an anti-join on id and content.
    Null, empty and wordless texts stay; equal rows are judged alike; an empty table or benchmark changes nothing.
    """
    spark = docs.sparkSession
    blocks = _blocks(benchmark, block_bytes)
    first = next(blocks)
    if next(blocks, None) is not None:
        key, name = row_key(docs, "doc_id", "text"), fresh("bad", docs.columns)
        bad = contamination(docs, benchmark, size, block_bytes, keep_key=True).where("contaminated").select(F.col("n").alias(name)).distinct()
        return docs.join(bad, key == F.col(name), "left_anti")
    index = spark.sparkContext.broadcast(build_index(first, size, document_counts(docs, first)))

    def make():
        claim("decontaminate")
        table = index.value

        def clean(text: str) -> bool:
            words = alnum_words(text)
            hit = covered(match(words, table)[0])
            return not (hit > 0 and 20 * hit >= len(words))

        def work(c: dict) -> dict:
            keep = pa.array([clean(t) for t in texts(c["text"])], pa.bool_())
            return {n: v.filter(keep) for n, v in c.items()}

        return work

    return map_rows(docs, make, docs.schema)


def query(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    return contamination(docs, benchmark)
