"""Removal of repeated passages with suffix automata of reference shards.

Two uses. ``against_reference`` broadcasts the automata of a reference corpus, a bounded number of shards at a
time, and streams documents through them. ``self_dedup`` makes the corpus its own reference: since that has no size
bound, the reference is sharded by content instead of broadcast. A shard is an anchor, the winnowed
least 6-gram of a 13-word window: equal windows have equal anchors, so a window needs only the shard
of its anchor. Only anchors that occur under two ids travel with their words; each shard's task builds an
automaton over the passages of smaller ids and streams the later ones through it.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from scanspark.cluster import cut, discard, ship, shuffle_partitions
from scanspark.llm.common import claim, map_rows, map_stream, sha256, space_words, texts
from scanspark.llm.winnow import _LOW, gram_hashes
from scanspark.llm.words import Words, pieces

WINDOW = 13
GRAM = 6
#: Bytes of text that one bucket of documents has, about.
BUCKET_BYTES = 4 << 20
#: Bytes of reference text that are broadcast at a time; their automata take about 60 times that in every worker.
ROUND_BYTES = 4 << 20
#: Occurrences over the corpus beyond which an anchor is hot: its passages are dealt window by window.
HOT = 4096


class SuffixAutomaton:
    """Generalised suffix automaton over words; each state knows the first owner that was added with its words."""

    def __init__(self):
        self.next: list[dict] = [{}]
        self.link, self.size, self.first = [-1], [0], [None]

    def _new(self, size: int, link: int, first, moves: dict) -> int:
        self.next.append(moves)
        self.size.append(size)
        self.link.append(link)
        self.first.append(first)
        return len(self.size) - 1

    def _split(self, p: int, word, q: int) -> int:
        """State of exactly the words that end through (p, word): q itself, or a copy of the right length."""
        if self.size[p] + 1 == self.size[q]:
            return q
        copy = self._new(self.size[p] + 1, self.link[q], self.first[q], dict(self.next[q]))
        self.link[q] = copy
        while p >= 0 and self.next[p].get(word) == q:
            self.next[p][word] = copy
            p = self.link[p]
        return copy

    def add(self, words: list, owner) -> None:
        last = 0
        for word in words:
            if word in self.next[last]:
                last = self._split(last, word, self.next[last][word])
                continue
            state = self._new(self.size[last] + 1, 0, owner, {})
            p = last
            while p >= 0 and word not in self.next[p]:
                self.next[p][word] = state
                p = self.link[p]
            if p >= 0:
                self.link[state] = self._split(p, word, self.next[p][word])
            last = state

    def windows(self, words: list, least: int) -> Iterator[tuple[int, object]]:
        """(start, first owner) of every window of ``least`` words that occurs, by matching statistics."""
        state, length = 0, 0
        for i, word in enumerate(words):
            while state and word not in self.next[state]:
                state = self.link[state]
                length = self.size[state]
            if word in self.next[state]:
                state = self.next[state][word]
                length += 1
            if length >= least:
                while self.size[self.link[state]] >= least:
                    state = self.link[state]
                    length = self.size[state]
                yield i - least + 1, self.first[state]


def against_reference(docs: DataFrame, reference: DataFrame, least: int = WINDOW, shard_bytes: int = 1 << 20, round_bytes: int = ROUND_BYTES) -> DataFrame:
    """doc_id, n_words, n_removed, kept text: words in windows that occur in ``reference`` (column text) go.

    The reference is cut into shards of bounded bytes, one suffix automaton each. As many as make ``round_bytes`` are
    broadcast at a time and all documents are streamed through them; a larger reference takes more rounds, between
    which the words found so far are kept as bits of the row. Null texts have no words, null reference texts and
    repeated ones count for nothing; an empty reference removes nothing.
    """
    texts_of = reference.where("text is not null").select("text").distinct()
    size = texts_of.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    rounds = max(1, -(-size // round_bytes))
    state = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.lit(None).cast("binary").alias("gone"))
    spark = docs.sparkSession
    for k in range(rounds):
        shards, held = [SuffixAutomaton()], 0
        for r in texts_of.where(F.pmod(F.xxhash64("text"), F.lit(rounds)) == k).toLocalIterator():
            shards[-1].add(space_words(r["text"].encode()), True)
            held += len(r["text"])
            if held > shard_bytes:
                shards.append(SuffixAutomaton())
                held = 0
        shared = spark.sparkContext.broadcast(shards)

        def make(shared=shared):
            claim("substring")

            def work(c: dict) -> dict:
                masks = []
                for t, before in zip(texts(c["text"]), c["gone"].to_pylist()):
                    words = space_words(t.encode())
                    gone = np.zeros(len(words), bool) if before is None else np.unpackbits(np.frombuffer(before, np.uint8), count=len(words)).astype(bool)
                    for a in shared.value:
                        for start, _ in a.windows(words, least):
                            gone[start : start + least] = True
                    masks.append(np.packbits(gone).tobytes())
                return {"doc_id": c["doc_id"], "text": c["text"], "gone": masks}

            return work

        step = map_rows(state, make, "doc_id long, text string, gone binary")
        after = cut(step) if rounds > 1 else step
        discard(state)
        state = after

    def make_rows():
        def work(c: dict) -> dict:
            out = {"doc_id": c["doc_id"], "n_words": [], "n_removed": [], "kept": []}
            for t, mask in zip(texts(c["text"]), c["gone"].to_pylist()):
                words = space_words(t.encode())
                gone = np.unpackbits(np.frombuffer(mask, np.uint8), count=len(words)).astype(bool)
                out["n_words"].append(len(words))
                out["n_removed"].append(int(gone.sum()))
                out["kept"].append(b" ".join(w for w, g in zip(words, gone) if not g).decode())
            return out

        return work

    return map_rows(state, make_rows, "doc_id long, n_words long, n_removed long, kept string")


def anchors(w: Words, window: int = WINDOW, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Anchor hash, first window, number of windows and row of each run of windows of a row with one anchor."""
    n = len(w)
    if n < window:
        return tuple(np.zeros(0, np.int64) for _ in range(4))
    hashes = gram_hashes(w.hashes(), gram)
    span, size = window - gram + 1, 1
    least = (hashes & ~_LOW) | (_LOW - np.arange(len(hashes), dtype=np.uint64))
    while size * 2 <= span:
        least = np.minimum(least[:-size], least[size:])
        size *= 2
    if size < span:
        m = len(hashes) - span + 1
        least = np.minimum(least[:m], least[span - size : span - size + m])
    row = np.repeat(np.arange(len(w.first) - 1), np.diff(w.first))
    whole = np.flatnonzero(row[: n - window + 1] == row[window - 1 :])  # windows of one row
    least = least[whole]
    head = np.flatnonzero(np.concatenate([[True], least[1:] != least[:-1]])) if len(least) else np.zeros(0, np.int64)
    at, first = (_LOW - (least[head] & _LOW)).astype(np.int64), whole[head]
    return hashes[at].view(np.int64), first, np.diff(np.concatenate([head, [len(least)]])), row[first]


def _ids(t: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """Ids of a bucket's rows, 0 for null, and which are not null."""
    ids = t.column("doc_id").combine_chunks()
    return np.asarray(ids.fill_null(0)), np.asarray(ids.is_valid())


def _seen(bucket_rows: pa.Table) -> pa.Table:
    """Distinct anchors of a bucket with the least id, how far the greatest lies above it, and how often they occur."""
    claim("substring")
    ids, valid = _ids(bucket_rows)
    found, owners = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    for low, _, w in pieces(bucket_rows.column("text")):
        a, _, _, row = anchors(w)
        known = valid[low + row]
        found.append(a[known])
        owners.append(ids[low + row[known]])
    a, d = np.concatenate(found), np.concatenate(owners)
    order = np.argsort(a)
    a, d = a[order], d[order]
    start = np.flatnonzero(np.concatenate([[True], a[1:] != a[:-1]])) if len(a) else np.zeros(0, np.int64)
    least, most = (f.reduceat(d, start) if len(a) else d for f in (np.minimum, np.maximum))
    return pa.table({"a": a[start], "low": least, "more": most - least, "times": np.diff(np.concatenate([start, [len(a)]])).astype(np.int32)})


def _occurrences(w: Words, valid: np.ndarray, flagged: np.ndarray, hot: np.ndarray) -> Iterator[tuple]:
    """(row, anchor, first window, windows, passage) of the anchors in ``flagged`` (ascending), of hot ones window by window; rows that are not ``valid`` have none."""
    if not len(flagged):
        return
    a, first, count, row = anchors(w)
    at = np.minimum(np.searchsorted(flagged, a), len(flagged) - 1)
    k = np.flatnonzero((flagged[at] == a) & valid[row])
    last = first[k] + count[k] + WINDOW - 2
    data = w.data
    for r, anchor, s, c, low, high, is_hot in zip(row[k].tolist(), a[k].tolist(), first[k].tolist(), count[k].tolist(), w.starts[first[k]].tolist(), w.ends[last].tolist(), hot[at[k]].tolist()):
        if is_hot:
            for i in range(s, s + c):
                yield r, anchor, i, 1, w.joined(i, i + WINDOW)
        else:
            yield r, anchor, s, c, data[low:high]


def _ident(anchor: int, passage: bytes) -> int:
    return xxhash.xxh64_intdigest(passage, anchor & 0xFFFFFFFFFFFFFFFF) - (1 << 63)


def _flags(table: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """Ascending anchors and whether each is hot."""
    a, at = np.unique(np.asarray(table.column("a")), return_index=True)
    return a, np.asarray(table.column("hot"))[at] if len(a) else np.zeros(0, bool)


def _passages(bucket_rows: pa.Table, flagged: pa.Table) -> pa.Table:
    """Distinct passages of flagged anchors in a bucket with the least id and how far the greatest lies above it.

    ``deal`` brings equal windows together: the anchor, or for a hot one the window itself.
    """
    claim("substring")
    found: dict[tuple, list] = {}
    names, hot = _flags(flagged)
    ids, valid = _ids(bucket_rows)
    for low, high, w in pieces(bucket_rows.column("text")):
        owners = ids[low:high].tolist()
        for r, a, _, _, passage in _occurrences(w, valid[low:high], names, hot):
            doc_id = owners[r]
            bounds = found.get((a, passage))
            if bounds is None:
                found[(a, passage)] = [doc_id, doc_id]
            elif doc_id < bounds[0]:
                bounds[0] = doc_id
            elif doc_id > bounds[1]:
                bounds[1] = doc_id
    a = np.array([k[0] for k in found], np.int64)
    is_hot = hot[np.searchsorted(names, a)] if len(a) else np.zeros(0, bool)
    return pa.table({
        "deal": pa.array([_ident(*k) if h else k[0] for k, h in zip(found, is_hot.tolist())], pa.int64()), "a": pa.array(np.where(is_hot, a, 0), pa.int64(), mask=~is_hot),
        "passage": pa.array([k[1] for k in found], pa.binary()), "low": pa.array([v[0] for v in found.values()], pa.int64()), "more": pa.array([v[1] - v[0] for v in found.values()], pa.int64()),
    })


class _Shard:
    """Passages of one anchor in ascending order of their least id."""

    def __init__(self):
        self.seen: dict[bytes, int] = {}
        self.automaton: SuffixAutomaton | None = None

    def judge(self, passage: bytes, low: int) -> tuple[int, list[int]]:
        """Least id with this passage, and the windows of it that smaller ids have in other passages."""
        if passage in self.seen:
            return self.seen[passage], []
        words, earlier = passage.split(b" "), []
        if self.seen:
            if self.automaton is None:
                self.automaton = SuffixAutomaton()
                for other, owner in self.seen.items():
                    self.automaton.add(other.split(b" "), owner)
            earlier = [s for s, owner in self.automaton.windows(words, WINDOW) if owner < low]
            self.automaton.add(words, low)
        self.seen[passage] = low
        return low, earlier


def _judged(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
    current, shard = None, None
    for b in batches:
        out = {n: [] for n in ("at", "a", "hot", "ident", "low", "windows")}
        for deal, hot, low, passage, more in zip(*(b.column(n).to_pylist() for n in ("deal", "a", "low", "passage", "more"))):
            if deal != current:
                current, shard = deal, _Shard()
            least, windows = shard.judge(passage, low)
            if low + more > least or windows:
                a = deal if hot is None else hot
                for n, v in zip(out, (low, a, hot is not None, _ident(a, passage), least, windows)):
                    out[n].append(v)
        yield out


def _kept(w: Words, keep: np.ndarray) -> Iterator[bytes]:
    """The words of each row that ``keep`` tells, joined by one space."""
    edge = np.zeros(len(w) + 1, bool)  # where a row or a run begins
    edge[w.first] = True
    edge[1:-1] |= keep[1:] != keep[:-1]
    bounds = np.flatnonzero(edge)
    low = bounds[:-1][keep[bounds[:-1]]]
    high = bounds[1:][keep[bounds[:-1]]]
    runs, data = np.searchsorted(low, w.first).tolist(), w.data
    parts = [data[s:e] for s, e in zip(w.starts[low].tolist(), w.ends[high - 1].tolist())]
    for a, b in zip(runs, runs[1:]):
        yield parts[a] if b - a == 1 else b" ".join(parts[a:b])


def _removed(bucket_rows: pa.Table, verdicts: pa.Table, keep_text: bool) -> pa.Table:
    claim("substring")
    known = {i: (low, w) for i, low, w in zip(*(verdicts.column(n).to_pylist() for n in ("ident", "low", "windows")))}
    names, hot = _flags(verdicts)
    ids, valid = _ids(bucket_rows)
    out = {"doc_id": bucket_rows.column("doc_id"), "n_words": [], "n_removed": [], "kept_sha256": [], "kept": []}
    for at, end, w in pieces(bucket_rows.column("text")):
        gone, owners = np.zeros(len(w), bool), ids[at:end].tolist()
        for r, a, s, c, passage in _occurrences(w, valid[at:end], names, hot):
            verdict = known.get(_ident(a, passage))
            if verdict is None:
                continue
            low, windows = verdict
            if owners[r] > low:
                gone[s : s + c + WINDOW - 1] = True
            else:
                for k in windows:
                    gone[s + k : s + k + WINDOW] = True
        before = np.concatenate([[0], np.cumsum(gone)])[w.first]
        out["n_words"] += np.diff(w.first).tolist()
        out["n_removed"] += np.diff(before).tolist()
        for kept in _kept(w, ~gone):
            out["kept_sha256"].append(sha256(kept))
            out["kept"].append(kept.decode() if keep_text else None)
    if not keep_text:
        out.pop("kept")
    kinds = {"doc_id": pa.int64(), "n_words": pa.int64(), "n_removed": pa.int64(), "kept_sha256": pa.string(), "kept": pa.string()}
    return pa.table({n: v if isinstance(v, pa.ChunkedArray) else pa.array(v, kinds[n]) for n, v in out.items()})


def self_dedup(docs: DataFrame, keep_text: bool = False) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 (and kept text) per row.

    A window of 13 words goes if it also starts under a smaller doc_id; windows are judged on the input.
    Rows that repeat an id do not affect each other. Null texts have no words; rows with null ids are kept
    whole and remove nothing. Documents are dealt once into buckets; what travels otherwise is one record
    per bucket and distinct anchor or passage, so a passage in a third of all documents is one record a bucket. An
    anchor that occurs very often, such as a line of a third of all documents, would gather all that stands around it
    in one task; its windows are dealt each by itself, so that only equal ones meet.
    """
    spark = docs.sparkSession
    ship(spark)
    parts = shuffle_partitions(spark)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    size = rows.agg(F.sum(F.octet_length("text").cast("long"))).first()[0] or 0
    buckets = max(2 * parts, size // BUCKET_BYTES)
    # Rows that repeat an id share its bucket; null ids are dealt by content.
    # A record needs no bucket of its own: its least id tells it.
    bucket = lambda c: F.pmod(F.xxhash64(c), F.lit(buckets))
    dealt = rows.withColumn("bucket", F.when(F.col("doc_id").isNull(), bucket("text")).otherwise(bucket("doc_id")))
    dealt = dealt.repartition(parts, "bucket")
    seen = dealt.groupBy("bucket").applyInArrow(_seen, "a long, low long, more long, times int")
    by_anchor = Window.partitionBy("a")
    flagged = seen.withColumn("least", F.min("low").over(by_anchor)).withColumn("most", F.max(F.col("low") + F.col("more")).over(by_anchor)).withColumn("hot", F.sum("times").over(by_anchor) > HOT)
    flagged = flagged.where("least < most").select(bucket("low").alias("bucket"), "a", "hot")
    passages = dealt.groupBy("bucket").cogroup(flagged.groupBy("bucket")).applyInArrow(_passages, "deal long, a long, passage binary, low long, more long")
    sorted_passages = passages.repartition(parts, "deal").sortWithinPartitions("deal", "low", "passage")
    judged = map_stream(sorted_passages, _judged, "at long, a long, hot boolean, ident long, low long, windows array<int>").select(bucket("at").alias("bucket"), "a", "hot", "ident", "low", "windows")
    schema = "doc_id long, n_words long, n_removed long, kept_sha256 string" + (", kept string" if keep_text else "")
    return dealt.groupBy("bucket").cogroup(judged.groupBy("bucket")).applyInArrow(lambda left, right: _removed(left, right, keep_text), schema)


def query(docs: DataFrame) -> DataFrame:
    return self_dedup(docs)
