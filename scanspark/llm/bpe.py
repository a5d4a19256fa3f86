"""BPE over public vocabulary files: bounded-lookahead streaming transducer and incremental decoder.

A merge list has a sufficient lookahead L: whether a token boundary is final depends on at most L
symbols behind it. The transducer keeps a window of a few L symbols, merges it, emits the tokens
whose end lies L symbols or more before the window's end, and drops them, so its memory is constant
whatever the length of a pre-token.
"""

from __future__ import annotations

import codecs
import hashlib
import heapq
import itertools
import json
import re
from collections import Counter
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scanspark.cluster import ship
from scanspark.llm.common import claim, keeps, map_rows, texts

#: Characters of a text, or bytes of a pre-token, that are worked on at a time.
BLOCK = 1 << 16
_CUT = re.compile(r"(?<=[0-9A-Za-z]) (?=[0-9A-Za-z])").search

#: The printable stand-ins of byte values in byte-level vocabularies.
_PLAIN = [*range(ord("!"), ord("~") + 1), *range(ord("¡"), ord("¬") + 1), *range(ord("®"), ord("ÿ") + 1)]


def byte_letters() -> list[str]:
    """Letter of each byte value: itself where printable, else code points from 256 on."""
    rest = (chr(256 + i) for i in range(256))
    plain = set(_PLAIN)
    return [chr(b) if b in plain else next(rest) for b in range(256)]


class MergeList:
    """Merge rules over integer ids, with the sufficient lookahead computed from the rules."""

    def __init__(self, vocab: dict[str, int], merges: list, suffix: str = ""):
        self.suffix = suffix
        self.rules: dict[tuple[int, int], tuple[int, int]] = {}
        for rank, pair in enumerate(merges):
            a, b = pair.split(" ") if isinstance(pair, str) else pair
            self.rules.setdefault((vocab[a], vocab[b]), (rank, vocab[a + b]))
        self.none = len(merges)
        self.rank_of = {pair: rank for pair, (rank, _) in self.rules.items()}
        self.token_of = {rank: t for rank, t in self.rules.values()}
        letters = byte_letters()
        self.inner = [vocab[x] for x in letters]
        self.final = [vocab[x + suffix] for x in letters]
        self.lookahead, self.longest = self._measure(max(vocab.values()) + 1)

    def _measure(self, n: int) -> tuple[int | None, int]:
        """(lookahead, longest token) in symbols; lookahead None if a token has several derivations or a rule precedes its parts."""
        length, right, made = [1] * n, [-1] * n, {}
        form, best = [0] * n, [0] * n
        for (u, v), (rank, t) in sorted(self.rules.items(), key=lambda x: x[1][0]):
            if t in made or made.get(u, -1) > rank or made.get(v, -1) > rank:
                return None, 0
            made[t] = rank

            def steal(x: int) -> int:
                most = 0
                while x >= 0:
                    most = max(most, best[x])
                    x = right[x]
                return most

            behind = steal(v)
            form[t] = max(form[v], behind, form[u] - length[v], steal(u) - length[v])
            length[t], right[t] = length[u] + length[v], v
            best[u] = max(best[u], length[v] + max(form[v], behind))
        late = any(made.get(u, -1) > rank or made.get(v, -1) > rank for (u, v), (rank, _) in self.rules.items())
        return None if late else max(best, default=0), max(length)

    def symbols(self, data: bytes, ends: bool = True) -> list[int]:
        """Ids of bytes; ``ends``: the last one ends its pre-token."""
        out = [self.inner[b] for b in data]
        if out and ends:
            out[-1] = self.final[data[-1]]
        return out

    def merge(self, ids: list[int]) -> list[int]:
        """Apply the rules to a window: least rank first, leftmost among equals."""
        if len(ids) > 48:
            return self._merge_long(ids)
        ids, get, none = list(ids), self.rank_of.get, self.none
        ranks = [get(p, none) for p in zip(ids, ids[1:])]
        while ranks:
            low = min(ranks)
            if low == none:
                break
            i = ranks.index(low)
            t = ids[i] = self.token_of[low]
            del ids[i + 1], ranks[i]
            if i < len(ranks):
                ranks[i] = get((t, ids[i + 1]), none)
            if i:
                ranks[i - 1] = get((ids[i - 1], t), none)
        return ids

    def _merge_long(self, ids: list[int]) -> list[int]:
        ids, rules, n = list(ids), self.rules, len(ids)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        heap = [(r[0], i, r[1], ids[i], ids[i + 1]) for i in range(n - 1) if (r := rules.get((ids[i], ids[i + 1])))]
        heapq.heapify(heap)
        while heap:
            _, i, t, a, b = heapq.heappop(heap)
            j = after[i]
            if ids[i] != a or j >= n or ids[j] != b:
                continue
            ids[i], ids[j] = t, -1
            after[i] = k = after[j]
            if k < n:
                before[k] = i
                if r := rules.get((t, ids[k])):
                    heapq.heappush(heap, (r[0], i, r[1], t, ids[k]))
            if (h := before[i]) >= 0 and (r := rules.get((ids[h], t))):
                heapq.heappush(heap, (r[0], h, r[1], ids[h], t))
        return [x for x in ids if x >= 0]


class Transducer:
    """Emits tokens while symbols stream in; the end of a pre-token resets it.

    The window holds at most ``limit`` symbols and a step of input. Tokens whose end lies a lookahead or more
    before the window's end are final. Without a known lookahead the window grows to the pre-token.
    """

    def __init__(self, merges: MergeList, step: int = 256):
        self.merges, self.step, self.window, self.emitted, self.most = merges, step, [], 0, 0
        ahead = merges.lookahead
        self.limit = None if ahead is None else 2 * (ahead + merges.longest) + step

    def feed(self, symbols: list[int]) -> list[int]:
        """Tokens that these symbols make final."""
        out: list[int] = []
        for at in range(0, len(symbols), self.step):
            self.window += symbols[at : at + self.step]
            if self.limit and len(self.window) >= self.limit:
                out += self._stable()
        self.emitted += len(out)
        return out

    def _stable(self) -> list[int]:
        self.most = max(self.most, len(self.window))
        out, end, sure = [], 0, len(self.window) - self.merges.lookahead
        size = self.merges.sizes
        for t in self.merges.merge(self.window):
            if end + size[t] > sure:
                break
            end += size[t]
            out.append(t)
        del self.window[:end]
        return out

    def finish(self) -> list[int]:
        """The pre-token ends: the rest of its tokens."""
        out = self.merges.merge(self.window)
        self.window = []
        self.emitted += len(out)
        return out


class Tokenizer:
    """Encoder and decoder of one vocabulary file in the tokenizers JSON format (byte-level kinds)."""

    #: Characters whose class and normal form are the same in all Unicode versions since 6: fast path.
    _ODD = re.compile("[^\x00-\x1b -ɏЀ-џ‐-‧€ぁ-ゖァ-ヺ一-龥]").search
    _RUN = re.compile(r"\s\s").search

    def __init__(self, path: str, cache: int = 150_000):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.suffix = model.get("end_of_word_suffix") or ""
        self.vocab: dict[str, int] = model["vocab"]
        self.merges = MergeList(self.vocab, model["merges"], self.suffix)
        self.special = {x["content"]: x["id"] for x in spec["added_tokens"]}
        self.lower = "Lowercase" in json.dumps(spec["normalizer"])
        splits = [x["pattern"]["Regex"] for x in spec["pre_tokenizer"].get("pretokenizers", []) if x["type"] == "Split"]
        #: Fixed value: the split pattern that the byte-level kind implies.
        byte_level = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
        self.find = regex.compile(splits[0] if splits else byte_level).findall
        self.cut = regex.compile("(" + "|".join(regex.escape(x) for x in sorted(self.special, key=len, reverse=True)) + ")").split if self.special else None
        self.names = {i: t for t, i in self.vocab.items()} | {i: t for t, i in self.special.items()}
        letters = byte_letters()
        self.to_byte = {c: b for b, c in enumerate(letters)}
        n = max(self.names) + 1
        self.merges.sizes = [0] * n
        for t, i in self.vocab.items():
            self.merges.sizes[i] = len(t) - (len(self.suffix) if self.suffix and t.endswith(self.suffix) and t != self.suffix else 0)
        self.byte_decoder = (spec.get("decoder") or {}).get("type") == "ByteLevel"
        self.path, self.bound, self._library = path, cache, None
        self.machine = Transducer(self.merges)
        self.word_ids: dict[str, bytes] = _Cache(lambda w: np.array(self._word(w.encode()), dtype="<u4").tobytes(), cache)
        self.chunk_ids: dict[str, bytes] = _Cache(lambda x: b"".join(map(self.word_ids.__getitem__, self.find(x))), cache)

    def _word(self, data: bytes) -> list[int]:
        """Tokens of one pre-token, all from the machine."""
        return self.machine.feed(self.merges.symbols(data)) + self.machine.finish()

    def _long_word(self, data: bytes) -> Iterator[bytes]:
        """The same in parts as they become final, for a pre-token of any length."""
        for at in range(0, len(data), BLOCK):
            yield np.array(self.machine.feed(self.merges.symbols(data[at : at + BLOCK], at + BLOCK >= len(data))), dtype="<u4").tobytes()
        yield np.array(self.machine.finish(), dtype="<u4").tobytes()

    def chunks(self, text: str) -> list[str] | None:
        """Cut at spaces that no pre-token spans, for plain text; None where that is not safe."""
        if self._ODD(text):
            return None
        if self.lower:
            return text.lower().split()
        if self._RUN(text):
            return None
        return text.replace(" ", "\udc00 ").split("\udc00")

    def pre_tokens(self, text: str) -> list[str]:
        if not self._ODD(text):
            return self.find(text.lower() if self.lower else text)
        if self._library is None:
            import tokenizers

            self._library = tokenizers.Tokenizer.from_file(self.path)
        if self._library.normalizer is not None:
            text = self._library.normalizer.normalize_str(text)
        back = self.to_byte
        return [bytes(back[c] for c in w).decode() for w, _ in self._library.pre_tokenizer.pre_tokenize_str(text)]

    def pieces(self, text: str) -> Iterator[tuple[bool, str]]:
        """(is special, segment) in order; special strings inside a text stand for their own token."""
        if self.cut is None or "<" not in text:
            yield False, text
            return
        for x in self.cut(text):
            if x:
                yield x in self.special, x

    @staticmethod
    def blocks(text: str) -> Iterator[str]:
        """Cut a long text at spaces between ASCII letters or digits: no pre-token, normal form or special string spans one."""
        at = 0
        while len(text) - at > BLOCK and (m := _CUT(text, at + BLOCK)):
            yield text[at : m.start()]
            at = m.start()
        yield text[at:]

    def stream(self, text: str) -> Iterator[bytes]:
        """Token ids as little-endian unsigned 32-bit integers, part by part."""
        for block in self.blocks(text):
            out: list[bytes] = []
            for special, x in self.pieces(block):
                if special:
                    out.append(self.special[x].to_bytes(4, "little"))
                    continue
                parts = self.chunks(x)
                if len(x) <= 2 * BLOCK:
                    out.extend(map(self.chunk_ids.__getitem__, parts) if parts is not None else map(self.word_ids.__getitem__, self.pre_tokens(x)))
                    continue
                for word in itertools.chain.from_iterable(map(self.find, parts)) if parts is not None else self.pre_tokens(x):
                    if len(word) <= _Cache.KEY:
                        out.append(self.word_ids[word])
                    else:
                        yield b"".join(out)
                        out = []
                        yield from self._long_word(word.encode())
            yield b"".join(out)

    def encode(self, text: str) -> bytes:
        return b"".join(self.stream(text))

    def decode(self, ids: Iterable[int]) -> str:
        machine = Decoder(self)
        return machine.feed(ids) + machine.finish()


class _Cache(dict):
    """Bounded memo: when full, the younger half stays; long keys are not kept."""

    KEY = 256

    def __init__(self, make: Callable, bound: int, fixed: dict | None = None):
        super().__init__(fixed or {})
        self.make, self.bound, self.fixed = make, bound, fixed or {}

    def __missing__(self, key):
        if len(key) > self.KEY:
            return self.make(key)
        if len(self) >= self.bound + len(self.fixed):
            keep = list(self.items())[-self.bound // 2 :]
            self.clear()
            self.update(self.fixed)
            self.update(keep)
        value = self[key] = self.make(key)
        return value


class Decoder:
    """Incremental text from ids: bytes of an unfinished character wait for the next token.

    Without a byte-level decoder in the file, tokens are joined by one space, as the file's library does.
    """

    def __init__(self, tokenizer: Tokenizer):
        self.t, self.started = tokenizer, False
        self.state = codecs.getincrementaldecoder("utf-8")("replace")

    def feed(self, ids: Iterable[int]) -> str:
        names = self.t.names
        if not self.t.byte_decoder:
            tokens = list(map(names.__getitem__, ids))
            if not tokens:
                return ""
            text = (" " if self.started else "") + " ".join(tokens)
            self.started = True
            return text
        back = self.t.to_byte
        out = []
        for name in map(names.__getitem__, ids):
            if name in self.t.special:
                out.append(self.state.decode(b"", True) + name)
            else:
                out.append(self.state.decode(bytes(back[c] for c in name)))
        return "".join(out)

    def finish(self) -> str:
        return self.state.decode(b"", True) if self.t.byte_decoder else ""


_LOADED: dict[str, Tokenizer] = {}


def _free() -> None:
    _LOADED.clear()
    _TIERS.clear()


keeps("bpe", _free)


def tokenizer(path: str) -> Tokenizer:
    """The tokenizer of a file, kept by the Python worker."""
    claim("bpe")
    if path not in _LOADED:
        _LOADED[path] = Tokenizer(path)
    return _LOADED[path]


def encode_documents(docs: DataFrame, path: str, keep_ids: bool = False) -> DataFrame:
    """Encode and decode every row: doc_id, n_tokens, ids_sha256, decoded_sha256 (and ids).

    Null and empty texts have no tokens; equal rows give equal rows. A text of any length goes through in blocks, whose
    tokens go on into the digest and the decoder, so that what is held does not grow with it but for ``keep_ids``.
    Other columns are ignored, whatever their names; an empty table gives no rows.
    """

    def make():
        t = tokenizer(path)

        def work(c: dict) -> dict:
            out = {"doc_id": c["doc_id"], "n_tokens": [], "ids_sha256": [], "decoded_sha256": []}
            kept = []
            for text in texts(c["text"]):
                front, back, machine, n, own = hashlib.sha256(), hashlib.sha256(), Decoder(t), 0, []
                for raw in t.stream(text):
                    ids = np.frombuffer(raw, dtype="<u4")
                    n += len(ids)
                    front.update(raw)
                    back.update(machine.feed(ids.tolist()).encode())
                    if keep_ids:
                        own.append(ids.astype(np.int32))
                back.update(machine.finish().encode())
                out["n_tokens"].append(n)
                out["ids_sha256"].append(front.hexdigest())
                out["decoded_sha256"].append(back.hexdigest())
                if keep_ids:
                    kept.append(own[0] if len(own) == 1 else np.concatenate(own))
            return out | ({"ids": kept} if keep_ids else {})

        return work

    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + (", ids array<int>" if keep_ids else "")
    return map_rows(docs.select(F.col("doc_id").cast("long"), "text"), make, schema)


# --- token counts ---------------------------------------------------------------------------------


def frequent_lengths(docs: DataFrame, path: str, sample_rows: int = 4096, entries: int = 65_536) -> dict[str, int]:
    """Token lengths of the most frequent pre-tokens (with their punctuation) of a bounded Bernoulli sample of rows.

    The sample (about ``sample_rows`` rows over all partitions) decides speed only: what the table
    lacks is encoded exactly where it occurs. At most ``entries`` entries reach the driver.
    """
    total = docs.count()
    if total == 0:
        return {}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t, seen = tokenizer(path), Counter()
        for b in batches:
            for text in texts(b.column(0)):
                for special, x in t.pieces(text):
                    if not special:
                        seen.update(w for w in t.chunks(x) or () if len(w) <= 64)
        top = seen.most_common(entries)
        yield pa.RecordBatch.from_arrays([pa.array([w for w, _ in top], pa.string()), pa.array([n for _, n in top], pa.int64())], names=["w", "n"])

    ship(docs.sparkSession)
    part = docs.select("text").sample(fraction=min(1.0, sample_rows / total), seed=7)
    rows = part.mapInArrow(run, "w string, n long").groupBy("w").agg(F.sum("n").alias("n")).orderBy(F.desc("n"), "w").limit(entries).collect()
    t = tokenizer(path)
    return {r["w"]: len(t.chunk_ids[r["w"]]) // 4 for r in rows}


def count_tokens(docs: DataFrame, path: str, limit: int = 512, entries: int = 65_536, cache: int = 200_000) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit per row; map-only after the small table is broadcast.

    Tier one: a broadcast table of frequent lengths, at most ``entries``. Tier two: a bounded
    cache in each worker, filled by encoding the misses. Null and empty texts have 0 tokens; texts of any length are
    counted whole, equal rows give equal rows, an empty table gives none, other columns are ignored.
    """
    table = docs.sparkSession.sparkContext.broadcast(frequent_lengths(docs, path, entries=entries))

    def make():
        t = tokenizer(path)
        by_chunk, by_word = _tiers(path, table, cache)

        def count(text: str) -> int:
            n = 0
            for special, x in t.pieces(text):
                if special:
                    n += 1
                elif (parts := t.chunks(x)) is not None:
                    n += sum(map(by_chunk.__getitem__, parts))
                else:
                    n += sum(map(by_word.__getitem__, t.pre_tokens(x)))
            return n

        def work(c: dict) -> dict:
            rows = texts(c["text"])
            counts = [count(x) for x in rows]
            return {"doc_id": c["doc_id"], "n_bytes": [len(x.encode()) for x in rows], "n_tokens": counts, "over_limit": [n > limit for n in counts]}

        return work

    return map_rows(docs.select(F.col("doc_id").cast("long"), "text"), make, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")


_TIERS: dict[str, tuple] = {}


def _tiers(path: str, table, cache: int) -> tuple[_Cache, _Cache]:
    """Lengths by chunk (broadcast table, then misses) and by pre-token, kept by the worker."""
    fixed = table.value
    if path not in _TIERS or _TIERS[path][0].fixed is not fixed:
        t = tokenizer(path)
        by_word = _Cache(lambda w: len(t._word(w.encode())), cache)
        _TIERS[path] = (_Cache(lambda x: sum(map(by_word.__getitem__, t.find(x))), cache, fixed), by_word)
    return _TIERS[path]
