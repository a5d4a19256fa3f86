"""Words cut and hashed many texts at a time."""

import random
import time

import numpy as np
import pyarrow as pa
import pytest

from scanspark.llm import classlm, substring, words


def _texts():
    rnd = random.Random(1)
    odd = ["", None, " ", "a", "a  b\n c", "\x0b\x1c\x85é x  ", "x" * 5000 + " y " + "Z" * 200_000 + " q", "\x00 \x00\x00"]
    return odd + ["".join(rnd.choices("ab \n\tAÉ", k=rnd.randrange(0, 40))) for _ in range(400)]


@pytest.mark.parametrize("lower", [False, True])
@pytest.mark.parametrize("piece", [10, 1000, 1 << 18])
def test_words_and_hashes_by_definition(lower, piece):
    data, known = _texts(), {}
    for column in (pa.array(data), pa.array(data).slice(3, 200), pa.chunked_array([data[:10], data[10:]]), pa.array(data, pa.large_string())):
        rows = 0
        for low, high, w in words.pieces(column, lower, piece):
            hashes = w.hashes()
            for r in range(low, high):
                text = (column[r].as_py() or "").encode()
                want = (text.lower() if lower else text).split()
                a, b = w.first[r - low], w.first[r - low + 1]
                assert w.listed(np.arange(a, b)) == want and w.joined(a, b) == b" ".join(want)
                for x, h in zip(want, hashes[a:b].tolist()):
                    assert known.setdefault(x, h) == h
            rows += high - low
        assert rows == len(column)
    assert len(set(known.values())) == len(known)
    assert words.listed_words(list(known)).hashes().tolist() == list(known.values())
    assert len(words.listed_words([]).hashes()) == 0


def test_kept_words_by_definition():
    rnd = random.Random(2)
    data = ["", " ".join(f"w{i}" for i in range(9)), None, "a", *[" ".join(rnd.choices("abc", k=rnd.randrange(0, 8))) for _ in range(50)]]
    for _, _, w in words.pieces(pa.array(data)):
        for share in (0, 0.3, 0.7, 1):
            keep = np.array([rnd.random() < share for _ in range(len(w))], bool)
            want = [b" ".join(w.listed(np.arange(a, b)[keep[a:b]])) for a, b in zip(w.first, w.first[1:])]
            assert list(substring._kept(w, keep)) == want


def _least(f):
    took = []
    for _ in range(3):
        began = time.thread_time()
        f()
        took.append(time.thread_time() - began)
    return min(took)


NEW = [" ".join(f"{i * 7919 % 1000003:x}{d}" for i in range(d * 400, d * 400 + 400)) for d in range(500)]


def _split():
    return _least(lambda: [t.encode().lower().split() for t in NEW])


def test_anchors_of_new_words_take_a_few_times_their_split():
    """with a Python object and a memo entry for each word, this took over 7 times the split; now 2 to 3."""
    bucket = pa.table({"doc_id": pa.array(range(len(NEW)), pa.int64()), "text": NEW})
    assert _least(lambda: substring._seen(bucket)) < 5 * _split()


@pytest.mark.parametrize("bits", [64, 3, 0])
def test_places_in_a_tier_by_bytes(monkeypatch, bits):
    """Words of equal hashes are told apart, whatever their length."""
    rnd = random.Random(3)
    made = list({bytes(rnd.choices(b"ab\x00", k=rnd.choice((1, 2, 7, 8, 9, 15, 16, 17, 30)))) for _ in range(600)} | {b"a" * 8 + x + b"b" * 8 for x in (b"", b"1", b"2", b"12")})
    whole = words.Words.hashes
    monkeypatch.setattr(words.Words, "hashes", lambda w: whole(w) & np.uint64((1 << bits) - 1))
    names = rnd.sample(made, len(made) // 2)
    tier, w = classlm.Tier(names), words.listed_words(made)
    assert tier.find(w, w.hashes()).tolist() == [names.index(x) if x in names else -1 for x in made]
    assert classlm.Tier([]).find(w, w.hashes()).tolist() == [-1] * len(made)


def test_encoded_words_of_rows():
    data = _texts()
    for t, ids in zip(data, classlm._encode(pa.array(data)).to_pylist()):
        assert np.frombuffer(ids, np.uint32).tolist() == [classlm._HASH[x] for x in (t or "").encode().lower().split()]
    assert classlm._encode(pa.array([], pa.string())).to_pylist() == []


def _model(settings=classlm.Settings(classes=2)):
    """Of 1,000 words; the class table is full, so that no word needs its ending."""
    tier = {b"w%d" % i: (i % 2, -3.0, -4.0) for i in range(1000)} | {classlm.END: (4, 0.0, -1.0)}
    table = np.arange(1 << 12, dtype=np.uint8) % 2
    return classlm.Model(settings, tier, table, {}, 0, np.full((5, 5), -0.7), np.ones(2), np.ones(2), 10**6, 10**5)


def test_scores_of_words_take_a_few_times_their_split():
    """F1: with a look at a memo and a tuple for each word, scores took over 8 times the split and hashes about 3; now 3.6 and 1.1. A fifth of the words is new."""
    data = [" ".join(x if i % 5 == 0 else f"w{i}" for i, x in enumerate(t.split())) for t in NEW]
    split, column, work = _least(lambda: [t.encode().lower().split() for t in data]), pa.array(data), classlm.scorer(_model())
    got = work(column)
    assert got["n_tokens"].to_pylist() == [401] * len(data) and got["known"].to_pylist() == [321] * len(data)
    assert [{bytes(x["word"]) for x in r} for r in got["rare"].to_pylist()] == [{x.encode() for x in t.split()[::5]} for t in NEW]
    assert _least(lambda: work(column)) < 6 * split
    assert _least(lambda: classlm._encode(column)) < 2 * split


def test_slices_of_encoded_rows_lose_no_pair(monkeypatch):
    rows = [np.arange(k, dtype=np.uint32).tobytes() for k in (0, 3, 1, 0, 0, 7, 2)]
    batch = pa.record_batch({"ids": pa.array([b"none", *rows], pa.binary())}).slice(1)
    want = [9, *[x for r in rows for x in [*np.frombuffer(r, np.uint32).tolist(), 9]]]
    for least in (1, 8, 1 << 20):
        monkeypatch.setattr(classlm, "SLICE_BYTES", least)
        got = [classlm._kinds(c, lambda w: w.astype(np.int64), 9).tolist() for c in classlm._slices(iter([batch, batch.slice(0, 0)]))]
        assert [x for g in got for x in g[1:]] == want[1:] and all(g[0] == 9 for g in got)
