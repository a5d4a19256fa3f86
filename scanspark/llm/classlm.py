"""Brown class-based bigram model: P(w | v) = P(class(w) | class(v)) * P(w | class(w)).

Classes come from exchange clustering of the whole training vocabulary. The most frequent words are exchanged one by
one on the matrix of their bigrams, which gives the classes a shape; then sweeps over all training tokens, on the
cluster, exchange every word that occurs: each goes to the class that is likeliest beside the classes of its
neighbours, all words of a sweep at a time, and a sweep that does not raise the likelihood is undone. The class of a word is a byte
in a table by the word's hash, which grows with the vocabulary up to a fixed size.

Words outside the most frequent ones emit from a rare twin of their class, so that any word has one class and the
probabilities of all words after a word sum to one. Counts are over all training documents; what the driver holds is
bounded by the table, the tier and the class numbers.
"""

from __future__ import annotations

from collections import Counter, defaultdict
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from math import log10

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from scanspark.cluster import discard, shuffle_partitions, written
from scanspark.llm.bpe import _Cache
from scanspark.llm.common import claim, keeps, map_rows, map_stream, space_words, texts
from scanspark.llm.words import Words, listed_words, pieces

END = b""  #: the end token; words are never empty
#: Entries of the class table: a power of two, four for each distinct word or more, between these.
LEAST_SLOTS, MOST_SLOTS = 1 << 12, 1 << 26
#: Bytes of word hashes that a pass takes at a time.
SLICE_BYTES = 4 << 20
NONE = 255  #: table entry of a slot without a word


@dataclass(frozen=True)
class Settings:
    exchanged: int = 1024  #: words exchanged one by one, on the driver; all words are exchanged by the sweeps
    placed: int = 65_536  #: words whose emissions are broadcast; the others' are joined
    classes: int = 40
    rounds: int = 12  #: over the words exchanged one by one
    sweeps: int = 2  #: over all words
    alpha: float = 0.1  #: additive smoothing of rare emissions and of the base model
    weight: float = 50.0  #: pseudo-counts of the class unigram in a transition row


def held_out(doc_id: Column) -> Column:
    """Remainder 0 of crc32 of the id as text; a null id counts as empty text, which is held out."""
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), F.lit(10)) == 0


def words_of(text: str) -> list[bytes]:
    return space_words(text.encode().lower())


def word_counts(train: DataFrame) -> DataFrame:
    """(word binary, n) over all rows of ``train``, the end token included; combined before the shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        for b in batches:
            seen: Counter = Counter()
            for t in texts(b.column(0)):
                seen.update(words_of(t))
            seen[END] += b.num_rows
            yield {"word": list(seen), "n": list(seen.values())}

    return map_stream(train.select("text"), run, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n"))


def _xlogx(x: np.ndarray) -> np.ndarray:
    return x * np.log(np.maximum(x, 1))


def exchange(bigrams: np.ndarray, fixed: int, classes: int, sweeps: int) -> np.ndarray:
    """Classes of the rows of a word bigram matrix that raise the class bigram likelihood, word by word.

    The last ``fixed`` symbols keep classes of their own, numbered after the ``classes`` others.
    """
    n = len(bigrams)
    free = n - fixed
    of = np.concatenate([np.arange(free) % classes, classes + np.arange(fixed)])
    total = classes + fixed
    member = np.zeros((n, total))
    member[np.arange(n), of] = 1
    by_right, by_left = bigrams @ member, bigrams.T @ member  # counts of (word, next class) and (word, previous class)
    table = member.T @ by_right
    left_total, right_total = table.sum(1), table.sum(0)
    word_right, word_left = bigrams.sum(1), bigrams.sum(0)
    for _ in range(sweeps):
        moved = 0
        for w in range(free):
            a, own = of[w], bigrams[w, w]
            r, l = by_right[w].copy(), by_left[w].copy()
            r[a] -= own
            l[a] -= own
            table[a] -= r
            table[:, a] -= l
            table[a, a] -= own
            left_total[a] -= word_right[w]
            right_total[a] -= word_left[w]
            rows, cols = _xlogx(table + r[None, :]) - _xlogx(table), _xlogx(table + l[:, None]) - _xlogx(table)
            d = np.arange(total)
            gain = rows.sum(1) - rows[d, d] + cols.sum(0) - cols[d, d]
            gain += _xlogx(table[d, d] + r + l + own) - _xlogx(table[d, d])
            gain -= _xlogx(left_total + word_right[w]) - _xlogx(left_total) + _xlogx(right_total + word_left[w]) - _xlogx(right_total)
            k = int(np.argmax(gain[:classes]))
            if gain[k] <= gain[a] + 1e-9:
                k = a
            table[k] += r
            table[:, k] += l
            table[k, k] += own
            left_total[k] += word_right[w]
            right_total[k] += word_left[w]
            if k != a:
                moved += 1
                of[w] = k
                by_right[:, a] -= bigrams[:, w]
                by_right[:, k] += bigrams[:, w]
                by_left[:, a] -= bigrams[w]
                by_left[:, k] += bigrams[w]
        if not moved:
            break
    return of


def _short(hashes: np.ndarray) -> np.ndarray:
    """32 bits of the words' hashes: their places in the class table."""
    return hashes.astype(np.uint32)


def _hashes(words: list[bytes]) -> np.ndarray:
    return _short(listed_words(words).hashes())


_HASH = _Cache(lambda w: int(_hashes([w])[0]), 300_000)
keeps("classlm", _HASH.clear)


def _encode(column: pa.Array) -> pa.Array:
    """The word hashes of every text in a row, 32 bits each, as bytes."""
    out = [pa.array([], pa.binary())]
    for low, high, w in pieces(column, lower=True):
        ids = _short(w.hashes())
        out.append(pa.Array.from_buffers(pa.binary(), high - low, [None, pa.py_buffer((4 * w.first).astype(np.int32)), pa.py_buffer(ids)]))
    return pa.concat_arrays(out)


def encoded(train: DataFrame) -> DataFrame:
    """(ids binary): the word hashes of every row, 32 bits each, so that later passes read no text."""

    def make():
        claim("classlm")
        return lambda c: {"ids": _encode(c["text"])}

    return map_rows(train.select("text"), make, "ids binary")


class Tier:
    """Places of given words in their list, for many words at a time. Found by hash, compared by their bytes."""

    def __init__(self, words: list[bytes]):
        self.place = {w: k for k, w in enumerate(words)}
        self.words = words
        w = listed_words(words)
        self.hashes, self.key = w.hashes(), _ends_of(w, slice(None))
        size = 1 << max(4, (4 * len(words)).bit_length())
        self.table, self.mask = np.full(size, -1, np.int32), np.uint64(size - 1)
        slot, left = (self.hashes & self.mask).astype(np.int64), np.arange(len(words))
        left = left[np.sort(np.unique(self.hashes, return_index=True)[1])]  # one of equal hashes is enough: bytes decide
        while len(left):
            free = left[self.table[slot[left]] < 0]
            self.table[slot[free]] = free
            left = left[self.table[slot[left]] != left]
            slot[left] = (slot[left] + 1) & (size - 1)

    def find(self, w: Words, hashes: np.ndarray) -> np.ndarray:
        """Place of each word, -1 where it is not in the list."""
        out, left = np.full(len(hashes), -1, np.int64), np.arange(len(hashes))
        if not len(self.words):
            return out
        slot = (hashes & self.mask).astype(np.int64)
        while len(left):
            at = self.table[slot]
            hit = (at >= 0) & (self.hashes[at] == hashes[left])
            out[left[hit]] = at[hit]
            on = (at >= 0) & ~hit
            left, slot = left[on], (slot[on] + 1) & int(self.mask)
        met = np.flatnonzero(out >= 0)
        size, head, tail = _ends_of(w, met)
        at = out[met]
        sure = (self.key[0][at] == size) & (self.key[1][at] == head) & (self.key[2][at] == tail) & (size <= 16)
        rest = met[~sure]
        out[rest] = [self.place.get(x, -1) for x in w.listed(rest)]
        return out


def _ends_of(w: Words, at) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Length, first and last eight bytes (of shorter words: all, and 0): these tell words of up to 16 bytes apart."""
    data = w.data + bytes(8)
    loaded = np.ndarray((len(data) - 7,), "<u8", data, strides=(1,))
    starts, ends = w.starts[at], w.ends[at]
    size = ends - starts
    head = loaded[starts] & _LOWEST[np.minimum(size, 8)]
    return size, head, np.where(size > 8, loaded[np.maximum(ends - 8, 0)], 0).astype(np.uint64)


_LOWEST = np.array([(1 << 8 * n) - 1 for n in range(9)], np.uint64)


def _kinds(column: pa.Array, kind_of, end: int) -> np.ndarray:
    """Class numbers of the words of all rows of a column in a row, each text led and closed by the end token."""
    offsets, words = _places(column), column.buffers()[2]
    words = np.frombuffer(words, np.uint8)[offsets[0] : offsets[-1]].view(np.uint32) if offsets[-1] > offsets[0] else np.zeros(0, np.uint32)
    out = np.full(len(words) + len(offsets), end, np.int64)
    inside = np.ones(len(out), bool)
    inside[(offsets - offsets[0]) // 4 + np.arange(len(offsets))] = False
    out[inside] = kind_of(words)
    return out


def _places(column: pa.Array) -> np.ndarray:
    return np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)


def _slices(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Array]:
    """Columns of encoded rows, of about ``SLICE_BYTES`` each: what is made of them takes up to 25 times that."""
    for b in batches:
        column, low = b.column(0), 0
        places = _places(column) if len(column) else np.zeros(1, np.int64)
        while low < len(column):
            high = max(low + 1, int(np.searchsorted(places, places[low] + SLICE_BYTES, "right")) - 1)
            yield column.slice(low, high - low)
            low = high


def _pairs_of(tokens: DataFrame, kind_of, size: int, end: int) -> np.ndarray:
    """Counts of adjacent numbers, ``kind_of()`` giving those of word hashes; ``size`` is bounded, so is the matrix."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        claim("classlm")
        numbers, counts = kind_of(), np.zeros(size * size, np.int64)
        for rows in _slices(batches):
            seq = _kinds(rows, numbers, end)
            counts += np.bincount(seq[:-1] * size + seq[1:], minlength=size * size)
        at = np.flatnonzero(counts)
        yield {"pair": at, "n": counts[at]}

    rows = map_stream(tokens, run, "pair long, n long").groupBy("pair").agg(F.sum("n").alias("n")).toArrow()
    table = np.zeros(size * size)
    table[rows.column("pair").to_numpy()] = rows.column("n").to_numpy()
    return table.reshape(size, size)


def _looked_up(sorted_hashes: np.ndarray, other: int):
    """Numbers of the hashes of a sorted array by their place in it; ``other`` for the rest."""

    def numbers(words: np.ndarray) -> np.ndarray:
        at = np.minimum(np.searchsorted(sorted_hashes, words), len(sorted_hashes) - 1)
        return np.where(sorted_hashes[at] == words, at, other) if len(sorted_hashes) else np.full(len(words), other)

    return numbers


def log_likelihood(table: np.ndarray) -> float:
    """Of the class bigrams, but for the part that no exchange changes."""
    return float(_xlogx(table).sum() - _xlogx(table.sum(0)).sum() - _xlogx(table.sum(1)).sum())


def sweep(tokens: DataFrame, table: np.ndarray, bigrams: np.ndarray, classes: int) -> np.ndarray:
    """A new class table: every slot goes to the class that is likeliest beside the classes of its neighbours.

    ``bigrams`` counts adjacent classes under ``table``: the classes, words without one, the end. Counts of (slot,
    neighbour class) are summed in the tasks first, so a frequent word is a few records a task; the table comes back in
    blocks of bytes.
    """
    spark = tokens.sparkSession
    shared = spark.sparkContext.broadcast(table)
    slots, side = len(table), classes + 2
    block = max(1, slots >> 12)
    end = classes + 1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        claim("classlm")
        kinds, held, size = shared.value, [], 0
        mask = np.uint32(slots - 1)

        def summed() -> dict:
            cell, n = (np.concatenate([h[k] for h in held]) for k in (0, 1))
            held.clear()
            order = np.argsort(cell)
            cell, n = cell[order], n[order]
            head = np.flatnonzero(np.concatenate([[True], cell[1:] != cell[:-1]])[: len(cell)])
            cell, n = cell[head], np.add.reduceat(n, head) if len(head) else n
            return {"block": (cell // (2 * side) // block).astype(np.int32), "cell": cell, "n": n}

        for rows in _slices(batches):
            slot = _kinds(rows, lambda w: (w & mask).astype(np.int64), -1)
            kind = _kinds(rows, lambda w: np.minimum(kinds[w & mask], classes).astype(np.int64), end)
            at = np.flatnonzero(slot >= 0)
            row = slot[at] * (2 * side)
            cell, n = np.unique(np.concatenate([row + kind[at - 1], row + side + kind[at + 1]]), return_counts=True)
            held.append((cell, n))
            size += len(cell)
            if size > 3 << 20:
                merged = summed()
                if len(merged["cell"]) > 1 << 20:
                    yield merged
                    size = 0
                else:
                    held.append((merged["cell"], merged["n"]))
                    size = len(merged["cell"])
                del merged
        if held:
            yield summed()

    size_of = bigrams.sum(1)[:classes] + 1
    score = np.concatenate([np.log((bigrams[:, :classes] + 0.5) / size_of[None, :]), np.log((bigrams[:classes, :].T + 0.5) / size_of[None, :])])

    def choose(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        claim("classlm")
        rest = None
        for b in _closed(batches):
            if b is not None:
                now = (np.asarray(b.column("cell")), np.asarray(b.column("n")))
                rest = now if rest is None else tuple(np.concatenate(x) for x in zip(rest, now))
            if rest is None or not len(rest[0]):
                continue
            blocks = rest[0] // (2 * side) // block
            stop = len(blocks) if b is None else int(np.searchsorted(blocks, blocks[-1]))
            out = {"block": [], "kinds": []}
            for k in np.unique(blocks[:stop]).tolist():
                span = slice(int(np.searchsorted(blocks, k)), int(np.searchsorted(blocks, k, "right")))
                slot = rest[0][span] // (2 * side)
                names, row = np.unique(slot, return_inverse=True)
                best = np.zeros(len(names), np.uint8)
                for low in range(0, len(names), 4096):
                    part = (row >= low) & (row < low + 4096) if len(names) > 4096 else slice(None)
                    counts = np.zeros((min(4096, len(names) - low), 2 * side))
                    np.add.at(counts, (row[part] - low, (rest[0][span] % (2 * side))[part]), rest[1][span][part])
                    best[low : low + 4096] = np.argmax(counts @ score, axis=1)
                kinds = np.full(block, NONE, np.uint8)
                kinds[names - k * block] = best
                out["block"].append(k)
                out["kinds"].append(kinds.tobytes())
            if out["block"]:
                yield out
            rest = tuple(x[stop:] for x in rest)

    cells = map_stream(tokens, run, "block int, cell long, n long").repartition(shuffle_partitions(spark), "block").sortWithinPartitions("block", "cell")
    made = np.full(slots, NONE, np.uint8)
    got = map_stream(cells, choose, "block int, kinds binary").toArrow()  # the bytes of one table
    for k, kinds in zip(got.column("block").to_pylist(), got.column("kinds").to_pylist()):
        made[k * block : (k + 1) * block] = np.frombuffer(kinds, np.uint8)
    return made


def _closed(batches: Iterator) -> Iterator:
    yield from batches
    yield None


def most_frequent(counts: DataFrame, k: int) -> list[tuple[bytes, int]]:
    """The k words of greatest count, ties by word. A histogram of counts (a few hundred records) gives a
    threshold first, so that about k records reach the driver in all, not k from every task."""
    level = F.floor(16 * F.log2("n")).cast("int")
    bins = counts.groupBy(level.alias("level")).agg(F.min("n").alias("least"), F.count("*").alias("words")).orderBy(F.desc("level")).collect()
    held, least = 0, 0
    for b in bins:
        held, least = held + b["words"], b["least"]
        if held >= k:
            break
    cut = counts.where(F.col("n") >= least).select("word", "n")
    rows = cut.collect() if held <= 4 * k else cut.orderBy(F.desc("n"), "word").limit(k).collect()
    return sorted(((bytes(r["word"]), r["n"]) for r in rows), key=lambda x: (-x[1], x[0]))[:k]


@dataclass(frozen=True)
class Model:
    settings: Settings
    words: dict  #: word -> (class, log10 emission, log10 base) of the most frequent words that occur, the end included
    table: np.ndarray  #: class by word hash
    endings: dict  #: ending -> class, for words that do not occur
    usual: int
    transition: np.ndarray  #: log10 P(next class | class): classes, their rare twins, the end
    rare_size: np.ndarray  #: tokens of each rare twin
    rare_kinds: np.ndarray  #: distinct words of each rare twin
    tokens: int
    kinds: int


def rare_class(word: bytes, table: np.ndarray, endings: dict, usual: int, classes: int) -> int:
    """Rare twin of a word outside the tier: by its own contexts, or by its longest known ending if it has none."""
    if (k := int(table[_HASH[word] & (len(table) - 1)])) != NONE:
        return classes + k
    for n in (3, 2, 1):
        if (k := endings.get(word[-n:])) is not None:
            return classes + k
    return classes + usual


def class_table(train: DataFrame, top: list[tuple[bytes, int]], kinds: int, settings: Settings) -> tuple[np.ndarray, DataFrame]:
    """Class by word hash, from exchange of the words ``top`` and sweeps over all; and the encoded training rows."""
    s = settings
    tokens = written(encoded(train), "lm-tokens")
    slots = min(MOST_SLOTS, max(LEAST_SLOTS, 1 << max(0, 4 * kinds - 1).bit_length()))
    inner = np.unique(_hashes([w for w, _ in top[: s.exchanged]]))
    m = len(inner)
    bigrams = _pairs_of(tokens, lambda: _looked_up(inner, m), m + 2, m + 1)
    of = exchange(bigrams, 2, s.classes, s.rounds)
    table = np.full(slots, NONE, np.uint8)
    table[inner[::-1] & np.uint32(slots - 1)] = of[:m][::-1].astype(np.uint8)
    member = np.zeros((m + 2, s.classes + 2))
    member[np.arange(m + 2), of] = 1
    counts = member.T @ bigrams @ member
    best = None
    for _ in range(s.sweeps if m else 0):
        new = sweep(tokens, table, counts, s.classes)
        shared = train.sparkSession.sparkContext.broadcast(new)

        def kind_of(shared=shared):
            kinds_here = shared.value
            return lambda w: np.minimum(kinds_here[w & np.uint32(slots - 1)], s.classes).astype(np.int64)

        now = _pairs_of(tokens, kind_of, s.classes + 2, s.classes + 1)
        if best is not None and log_likelihood(now) <= best:
            break
        table, counts, best = new, now, log_likelihood(now)
    return table, tokens


def train_model(train: DataFrame, counts: DataFrame, settings: Settings = Settings()) -> Model:
    """Fit on all rows of ``train``; ``counts`` are their word counts. One pass over the texts, the others over their hashes.

    Without training rows all counts are 0, the end's included.
    """
    s = settings
    row = counts.agg(F.sum("n").alias("t"), F.count("*").alias("v")).first()
    tokens, kinds = row["t"] or 0, row["v"] or 0
    ends = counts.where(F.length("word") == 0).agg(F.sum("n")).first()[0] or 0
    top = most_frequent(counts.where(F.length("word") > 0), s.placed)
    table, ids = class_table(train, top, kinds, s)
    mask = len(table) - 1
    names = [w for w, _ in top]
    kind = dict(zip(names, table[_hashes(names) & np.uint32(mask)].tolist()))
    sizes = np.zeros(s.classes)
    votes: dict[bytes, Counter] = defaultdict(Counter)
    for w, n in top:
        sizes[kind[w]] += n
        for k in (1, 2, 3):
            if len(w) >= k:
                votes[w[-k:]][kind[w]] += n
    usual = int(np.argmax(sizes))
    endings = {e: min(c, key=lambda k: (-c[k], k)) for e, c in votes.items()}

    groups = 2 * s.classes + 1
    tier = np.unique(_hashes(names))
    shared = train.sparkSession.sparkContext.broadcast((table, tier))

    def kind_of():
        kinds_here, tier_here = shared.value
        known = _looked_up(tier_here, -1)
        return lambda w: kinds_here[w & np.uint32(mask)].astype(np.int64) + np.where(known(w) < 0, s.classes, 0)

    transitions = _pairs_of(ids, kind_of, groups, groups - 1)
    discard(ids)
    unigram = transitions.sum(0) + 1
    unigram /= unigram.sum()
    smooth = (transitions + s.weight * unigram[None, :]) / (transitions.sum(1, keepdims=True) + s.weight)

    base = lambda n: log10((n + s.alpha) / (tokens + s.alpha * (kinds + 1)))
    words = {w: (kind[w], log10(n / sizes[kind[w]]), base(n)) for w, n in top} | {END: (groups - 1, 0.0, base(ends))}
    rare_size, rare_kinds = _rare_totals(counts, names, table, s.classes)
    return Model(s, words, table, endings, usual, np.log10(smooth), rare_size, rare_kinds, tokens, kinds)


def _rare_totals(counts: DataFrame, tier: list[bytes], table: np.ndarray, classes: int) -> tuple[np.ndarray, np.ndarray]:
    """Tokens and distinct words of each rare twin."""
    shared = counts.sparkSession.sparkContext.broadcast((tier, table))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        claim("classlm")
        names, kinds_here = shared.value
        tier_here, mask = Tier(names), np.uint32(len(kinds_here) - 1)
        size, kinds = np.zeros(classes, np.int64), np.zeros(classes, np.int64)
        for b in batches:
            times = np.asarray(b.column("n"))
            for low, high, w in pieces(b.column("word")):  # a word a row, none for the end
                hashes = w.hashes()
                rare = tier_here.find(w, hashes) < 0
                k = kinds_here[_short(hashes[rare]) & mask]
                k = np.where(k == NONE, 0, k)
                np.add.at(size, k, times[low:high][np.diff(w.first) > 0][rare])
                kinds += np.bincount(k, minlength=classes)
        yield {"k": range(classes), "size": size, "kinds": kinds}

    rows = map_stream(counts.select("word", "n"), run, "k int, size long, kinds long").groupBy("k").agg(F.sum("size").alias("size"), F.sum("kinds").alias("kinds")).collect()
    size, kinds = np.zeros(classes), np.zeros(classes)
    for r in rows:
        size[r["k"]], kinds[r["k"]] = r["size"], r["kinds"]
    return size, kinds


def scorer(m: Model) -> Callable[[pa.Array], dict]:
    """From texts to n_tokens, the parts of score, base score and n_known without the rare words, and these with their times and class."""
    c = m.settings.classes
    end, groups = 2 * c, 2 * c + 1
    names = [w for w in m.words if w != END]
    tier, of = Tier(names), np.array([m.words[w] for w in names]).reshape(-1, 3)
    end_base = m.words[END][2]
    tier_kind, emission, base = of[:, 0].astype(np.int64), of[:, 1], of[:, 2]
    by_ending = _Cache(lambda w: rare_class(w, m.table, m.endings, m.usual, c), 20_000)
    step, mask = m.transition.reshape(-1), np.uint32(len(m.table) - 1)

    def work(column: pa.Array) -> dict:
        out = {n: [np.zeros(0, kind)] for n, kind in (("n_tokens", np.int64), ("part", float), ("base", float), ("known", np.int64))}
        offsets, words, times, classes = [0], [], [], []
        for low, high, w in pieces(column, lower=True):
            rows, sizes, hashes = high - low, np.diff(w.first), w.hashes()
            at = tier.find(w, hashes)
            rare, frequent = np.flatnonzero(at < 0), np.flatnonzero(at >= 0)
            kind = np.zeros(len(w), np.int64)
            kind[frequent] = tier_kind[at[frequent]]
            kind[rare] = m.table[_short(hashes[rare]) & mask].astype(np.int64) + c
            lost = rare[kind[rare] == c + NONE]
            kind[lost] = [by_ending[x] for x in w.listed(lost)]
            row = np.repeat(np.arange(rows), sizes)
            seq = np.full(len(w) + rows + 1, end, np.int64)
            seq[np.arange(len(w)) + row + 1] = kind
            total = lambda where, x: np.bincount(where, x, rows)
            out["n_tokens"].append(sizes + 1)
            out["part"].append(total(np.repeat(np.arange(rows), sizes + 1), step[seq[:-1] * groups + seq[1:]]) + total(row[frequent], emission[at[frequent]]))
            out["base"].append(total(row[frequent], base[at[frequent]]) + end_base)
            out["known"].append((sizes + 1 - np.bincount(row[rare], minlength=rows)) * (m.tokens > 0))
            listed, kinds, bounds = w.listed(rare), (kind[rare] - c).tolist(), np.searchsorted(rare, w.first).tolist()
            for a, b in zip(bounds, bounds[1:]):
                seen = Counter(listed[a:b])
                words += seen
                times += seen.values()
                classes += dict(zip(listed[a:b], kinds[a:b])).values()
                offsets.append(len(words))
        rare_words = pa.StructArray.from_arrays([pa.array(words, pa.binary()), pa.array(times, pa.int64()), pa.array(classes, pa.int32())], ["word", "times", "kind"])
        return {n: pa.array(np.concatenate(x)) for n, x in out.items()} | {"rare": pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), rare_words)}

    return work


def score_documents(docs: DataFrame, model: Model, counts: DataFrame) -> DataFrame:
    """Scores of every row. Rare words (outside the tiers) get their counts by one join on the word.

    Rare words are below the tiers' frequencies, so that join has no hot key; the tiers are broadcast.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def make():
        claim("classlm")
        work = scorer(shared.value)
        return lambda col: {"doc_id": col["doc_id"], "held_out": col["held_out"]} | work(col["text"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out(F.col("doc_id")).alias("held_out"), "text")
    schema = "doc_id long, held_out boolean, n_tokens long, part double, base double, known long, rare array<struct<word:binary,times:long,kind:int>>"
    parts = written(map_rows(rows, make, schema).withColumn("row", F.monotonically_increasing_id()), "lm-parts")
    a = model.settings.alpha
    sizes = F.array(*[F.lit(float(x)) for x in model.rare_size])
    kinds = F.array(*[F.lit(float(x)) for x in model.rare_kinds])
    seen = F.coalesce(F.col("n"), F.lit(0))
    rare = parts.select("row", F.inline("rare")).join(counts, "word", "left").select(
        "row",
        (F.col("times") * F.log10((seen + a) / (F.element_at(sizes, F.col("kind") + 1) + a * (F.element_at(kinds, F.col("kind") + 1) + 1)))).alias("rare_part"),
        (F.col("times") * F.log10((seen + a) / (model.tokens + a * (model.kinds + 1)))).alias("rare_base"),
        F.when(seen > 0, F.col("times")).otherwise(0).alias("rare_known"),
    )
    rare = rare.groupBy("row").agg(F.sum("rare_part").alias("rare_part"), F.sum("rare_base").alias("rare_base"), F.sum("rare_known").alias("rare_known"))
    zero = lambda x: F.coalesce(F.col(x), F.lit(0))
    total = F.col("part") + zero("rare_part")
    return parts.drop("rare").join(rare, "row", "left").select(
        "doc_id", "held_out", "n_tokens", (F.col("known") + zero("rare_known")).alias("n_known"), F.lit(model.tokens).cast("long").alias("train_tokens"),
        (F.col("base") + zero("rare_base")).alias("base_score"), total.alias("score"), F.pow(F.lit(10.0), -total / F.col("n_tokens")).alias("perplexity"),
    )


def query(docs: DataFrame, settings: Settings = Settings()) -> DataFrame:
    """Learn from the rows that are not held out, score all rows.

    Null and empty texts hold the end token alone; without training rows every token is unseen (counts are 0), the end
    too. Equal rows get equal scores, null ids are held out, an empty table gives no rows, other columns are ignored.
    """
    train = docs.where(~held_out(F.col("doc_id")))
    counts = written(word_counts(train), "lm-counts")
    return score_documents(docs, train_model(train, counts, settings), counts)
