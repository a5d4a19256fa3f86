"""Words of many texts at a time, as places in one array of bytes, and hashes of all of them without a Python object a word.

Words are maximal runs without space or the control characters 9 to 13, as ``bytes.split`` cuts. In the array every word
is followed by one space, so that a run of words joined by one space is a slice of it.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash

from scanspark.llm.winnow import _mix

#: Bytes of text that are cut at a time, about; a longer row is a piece of its own.
PIECE_BYTES = 1 << 18
#: Bytes that the sums of a hash run over.
_RUN = 1 << 16
#: Words of more bytes are hashed one by one.
LONG = 1 << 12

_INSIDE = np.ones(256, bool)
_INSIDE[[0x20, *range(9, 14)]] = False
_CODE = _mix(np.arange(1, 257, dtype=np.uint64))
_BASE = 0xD6E8FEB86659FD93  # odd, so that its powers have inverses


def _powers(base: int) -> np.ndarray:
    out = np.full(_RUN + 1, base, np.uint64)
    out[0] = 1
    return np.multiply.accumulate(out)


_POWER, _INVERSE = _powers(_BASE), _powers(pow(_BASE, -1, 1 << 64))


@dataclass(frozen=True)
class Words:
    data: bytes  #: the words, a space after each
    starts: np.ndarray
    ends: np.ndarray
    first: np.ndarray  #: number of the first word of each row, and of all words

    def __len__(self) -> int:
        return len(self.starts)

    def joined(self, low: int, high: int) -> bytes:
        """Words ``low`` to ``high`` (exclusive) joined by one space."""
        return self.data[self.starts[low] : self.ends[high - 1]] if high > low else b""

    def listed(self, at: np.ndarray) -> list[bytes]:
        data = self.data
        return [data[s:e] for s, e in zip(self.starts[at].tolist(), self.ends[at].tolist())]

    def hashes(self) -> np.ndarray:
        """64-bit hash of every word, by its bytes alone."""
        starts, ends = self.starts, self.ends
        data, out, low = np.frombuffer(self.data, np.uint8), np.zeros(len(starts), np.uint64), 0
        while low < len(starts):
            base = int(starts[low])
            high = max(low + 1, int(np.searchsorted(ends, base + _RUN, "right")))
            stop = min(int(ends[high - 1]), base + _RUN)  # only a word of its own, a long one, goes beyond
            sums = np.zeros(stop - base + 1, np.uint64)
            np.cumsum(_CODE[data[base:stop]] * _POWER[: stop - base], out=sums[1:])
            s, e = starts[low:high] - base, np.minimum(ends[low:high] - base, stop - base)
            out[low:high] = (sums[e] - sums[s]) * _INVERSE[s]
            low = high
        out = _mix(out + (ends - starts).astype(np.uint64))
        for k in np.flatnonzero(ends - starts > LONG).tolist():
            out[k] = xxhash.xxh64_intdigest(self.data[starts[k] : ends[k]])
        return out


def _cut(data: np.ndarray, offsets: np.ndarray) -> Words:
    inside = _INSIDE[data]
    lead, tail = inside.copy(), inside.copy()
    lead[1:] &= ~inside[:-1]
    tail[:-1] &= ~inside[1:]
    edges = offsets[(offsets > 0) & (offsets < len(data))]  # a row's end ends a word, too
    lead[edges] = inside[edges]
    tail[edges - 1] = inside[edges - 1]
    begins = np.flatnonzero(lead)
    sizes = np.flatnonzero(tail) + 1 - begins
    ends = np.cumsum(sizes + 1) - 1
    out = np.full(int(ends[-1]) + 1 if len(ends) else 0, 0x20, np.uint8)
    filled = np.ones(len(out), bool)
    filled[ends] = False
    out[filled] = data[inside]
    return Words(out.tobytes(), ends - sizes, ends, np.searchsorted(begins, offsets))


def pieces(column: pa.Array | pa.ChunkedArray, lower: bool = False, piece_bytes: int = PIECE_BYTES) -> Iterator[tuple[int, int, Words]]:
    """(first row, end row, words) of about ``piece_bytes`` of a column of texts at a time; null as empty. ``lower``: A-Z in lower case."""
    at = 0
    for chunk in column.chunks if isinstance(column, pa.ChunkedArray) else [column]:
        if chunk.null_count:
            chunk = pc.fill_null(chunk, "" if pa.types.is_string(chunk.type) or pa.types.is_large_string(chunk.type) else b"")
        n, wide = len(chunk), pa.types.is_large_string(chunk.type) or pa.types.is_large_binary(chunk.type)
        if not n:
            continue
        _, where, held = chunk.buffers()
        offsets = np.frombuffer(where, np.int64 if wide else np.int32)[chunk.offset : chunk.offset + n + 1].astype(np.int64)
        data = np.frombuffer(held, np.uint8) if held is not None and held.size else np.zeros(0, np.uint8)
        low = 0
        while low < n:
            high = max(low + 1, int(np.searchsorted(offsets, offsets[low] + piece_bytes, "right")) - 1)
            part = data[offsets[low] : offsets[high]]
            if lower:
                part = np.frombuffer(part.tobytes().lower(), np.uint8)
            yield at + low, at + high, _cut(part, offsets[low : high + 1] - offsets[low])
            low = high
        at += n


def listed_words(words: list[bytes]) -> Words:
    """Given words, none of them with spaces in it or empty, as one row."""
    ends = np.cumsum(np.fromiter((len(w) + 1 for w in words), np.int64, len(words))) - 1
    return Words(b" ".join(words) + b" " * bool(words), ends - np.fromiter(map(len, words), np.int64, len(words)), ends, np.array([0, len(words)]))
