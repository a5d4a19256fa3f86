"""Training-data operators against brute force, round trips and held-out accuracy; odd rows in every operator."""

import base64
import hashlib
import itertools
import math
import random
import re
import time
import zlib
from collections import Counter

import numpy as np
from scanspark import _tokenizer_assets
import pyarrow.parquet as pq
import pytest
import tokenizers
import xxhash

from scanspark.llm import bpe, classlm, components, decontaminate, secrets, simhash, substring, toxicity, warc, winnow
from scanspark.llm.automata import Pattern, Scanner, compile_rules

SF = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long"
LOW = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def texts():
    return list(zip(*[pq.read_table(f"{SF}/documents.parquet")[c].to_pylist() for c in ("doc_id", "text")]))


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.fixture(scope="module")
def bench(spark):
    return spark.read.parquet(f"{SF}/benchmark.parquet")


LONG = "same words again and again " * 4000
ODD = [
    (1, "a b c d e f g h i j k l m n o p", "en", "s", 31), (1, "a b c d e f g h i j k l m n o p", "en", "s", 31), (2, "a b c d e f g h i j k l m n o p", None, None, None),
    (3, "", "en", "s", 0), (4, None, None, None, None), (None, "no id here", "en", "s", 10), (None, None, None, None, None), (5, LONG, "en", "s", len(LONG)), (6, " \n\t ", "en", "s", 4), (7, "token=abcdefgh12345678 \U0001f600", "en", "s", 24),
]


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in every column, empty and long texts, repeated rows, and columns named like the operators' own."""
    from pyspark.sql import functions as F

    d = spark.createDataFrame(ODD, DOCS)
    for c in ("fp", "n_tokens", "bucket", "row", "u", "h", "key"):
        d = d.withColumn(c, F.lit(9))
    return d


def rows(df):
    return df.collect()


# --- each operator on odd rows and on an empty table ---------------------------------------------------


RUNS = {
    "winnow": lambda d, b: winnow.query(d), "fingerprints": lambda d, b: winnow.fingerprints(d), "bpe": lambda d, b: bpe.encode_documents(d, _tokenizer_assets.path("word_bpe_49k.json"), keep_ids=True),
    "lm": lambda d, b: classlm.query(d), "substring": lambda d, b: substring.self_dedup(d, keep_text=True), "tokens": lambda d, b: bpe.count_tokens(d, _tokenizer_assets.path("byte_bpe_50k.json")),
    "secrets": lambda d, b: secrets.scan(d), "contamination": lambda d, b: decontaminate.contamination(d, b), "simhash": lambda d, b: simhash.near_groups(d),
}


@pytest.mark.parametrize("name", RUNS)
def test_odd_rows_and_empty_tables(spark, odd, bench, name):
    out = RUNS[name](odd, bench)
    got = rows(out)
    assert len(got) == len(ODD)
    assert sorted(str(r["doc_id"]) for r in got) == sorted(str(r[0]) for r in ODD)
    assert RUNS[name](odd.limit(0), bench).count() == 0


def test_filters_keep_columns_and_odd_rows(spark, odd, bench):
    assert simhash.representatives(odd).columns == odd.columns
    kept = secrets.redact(odd)
    assert kept.columns == odd.columns and kept.count() == len(ODD)
    assert decontaminate.keep_clean(odd, bench).count() == len(ODD)
    assert [r["text"] for r in kept.where("doc_id = 7").collect()] == ["[SECRET] \U0001f600"]


# --- 1 ---------------------------------------------------------------------------------------------------


def test_chain_learns_held_out_rows():
    rnd = random.Random(2)
    made = []
    for _ in range(600):
        low, toxic = rnd.random() < 0.4, rnd.random() < 0.3
        words = [f"w{rnd.randrange(300)}" for _ in range(40)] + (["junk"] if low else []) + (["slur"] if toxic else [])
        made.append((" ".join(words), float(low), float(toxic)))
    feats = [np.unique(np.array([i for w in set(toxicity.alnum_words(t)) for i in toxicity.word_features(w)], dtype=np.int64)) for t, _, _ in made]
    y = np.array([[a, b] for _, a, b in made])
    models, oof = toxicity.fit_chain(feats, y)
    assert len(models[1].earlier) == 1
    for j in range(2):
        assert ((oof[:, j] >= models[j].threshold) == (y[:, j] > 0)).mean() > 0.98
    scorer = toxicity.Scorer(toxicity.Chain(("low", "toxic"), models))
    assert scorer.probabilities("w1 slur w2")[-1] >= models[1].threshold > scorer.probabilities("w1 w2")[-1]


def test_chain_on_odd_rows_and_without_labels(spark, odd):
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert rows(toxicity.query(odd, none)) and not any(r["toxic"] for r in rows(toxicity.query(odd, none)))
    nulls = spark.createDataFrame([(1, None, 1), (2, 1, None), (None, 1, 1), (7, 0, 1), (5, 1, 0)], "doc_id long, quality int, toxic int")
    chain = toxicity.train(odd, nulls)
    assert toxicity.score(odd, chain).count() == len(ODD)
    assert toxicity.keep_clean(odd, chain).columns == odd.columns


# --- 2 ---------------------------------------------------------------------------------------------------


def test_winnowing_by_definition():
    rnd = random.Random(4)
    for _ in range(60):
        text = "".join(rnd.choice("ab") for _ in range(rnd.randrange(0, 90)))
        k, w = rnd.choice([(3, 4), (5, 7), (24, 40), (1, 1)])
        f = winnow.fingerprint(text, k, w)
        if not text:
            assert not len(f.hashes)
            continue
        h = winnow.gram_hashes(np.array([ord(c) for c in text]), min(k, len(text)))
        top = [int(v) for v in h]
        width = min(w, len(h))
        chosen = {max(j for j in range(i, i + width) if top[j] == min(top[i : i + width])) for i in range(len(h) - width + 1)}
        assert f.positions.tolist() == sorted(chosen)
    shared = "".join(rnd.choice("abcdefgh ") for _ in range(winnow.GUARANTEE))
    a, b = winnow.fingerprint("x" * 50 + shared + "y" * 40), winnow.fingerprint("q" * 70 + shared)
    assert set(a.hashes.tolist()) & set(b.hashes.tolist())


def test_edited_neighbours(spark, docs):
    t = sorted(texts(), reverse=True)
    got = {r["doc_id"]: r for r in rows(winnow.query(docs))}
    for i, (d, x) in enumerate(t):
        half = len(x) // 2
        want = x[: len(x) - half] + t[(i + 1) % len(t)][1][:half]
        assert got[d]["edited_sha256"] == hashlib.sha256(want.encode()).hexdigest()
        assert 0 <= got[d]["near_next"] <= 1 and 0 <= got[d]["near_edited"] <= 1


# --- 3 and 6 -----------------------------------------------------------------------------------------------


WEIRD = ["", "<|endoftext|>a<|startoftext|>B  <|endoftext|>", "Σ ΣΑΣ İstanbul ſ K Å é ̇", "a\x1cb\x85c\xa0d　e", "it's IT'S they'LL 123 ½ ²", "你好 日本語 カタカナ", "\U0001f600 !!! ...", " \n\n  x  \t", "a" * 3000, "ab" * 2000 + " " + "xyz" * 900, "퟿\U0010ffff"]


@pytest.mark.parametrize("name", ["word_bpe_49k.json", "byte_bpe_50k.json"])
def test_tokens_equal_the_library(name):
    t, lib = bpe.Tokenizer(_tokenizer_assets.path(name)), tokenizers.Tokenizer.from_file(_tokenizer_assets.path(name))
    rnd = random.Random(8)
    noise = ["".join(chr(rnd.choice([rnd.randrange(32, 127), rnd.randrange(0x250), rnd.randrange(0x3000)])) for _ in range(40)) for _ in range(300)]
    for x in [*WEIRD, *noise, *(x for _, x in texts())]:
        ids = lib.encode(x, add_special_tokens=False).ids
        assert np.frombuffer(t.encode(x), "<u4").tolist() == ids
        assert t.decode(ids) == lib.decode(ids, skip_special_tokens=False)
    for _ in range(40):  # the window fills many times and the tokens stay those of the whole
        word = "".join(rnd.choice("thearinoesld") for _ in range(4000)).encode()
        machine = bpe.Transducer(t.merges, step=5)
        symbols = t.merges.symbols(word)
        assert [*machine.feed(symbols), *machine.finish()] == t.merges.merge(symbols)


@pytest.mark.parametrize("name", ["word_bpe_49k.json", "byte_bpe_50k.json"])
def test_every_token_comes_from_the_machine(name, monkeypatch):
    t, lib = bpe.Tokenizer(_tokenizer_assets.path(name)), tokenizers.Tokenizer.from_file(_tokenizer_assets.path(name))
    long = "".join(random.Random(1).choice("thearinoesld") for _ in range(2000))
    data = [x for _, x in texts()[:60]] + [f"some words {long} and more {long}"]
    total = sum(len(t.encode(x)) // 4 for x in data)
    assert total == sum(len(lib.encode(x, add_special_tokens=False).ids) for x in data)
    kept = sum(len(v) // 4 for v in t.word_ids.values())  # what repeats comes from the memo of the machine's words
    again = t.machine.emitted - kept
    assert kept < t.machine.emitted and again >= 2 * len(lib.encode(long, add_special_tokens=False).ids) - 1
    monkeypatch.setattr(bpe, "BLOCK", 64)  # many blocks a text, and pre-tokens of many blocks
    for x in [*data, *WEIRD, "x" * 1000 + " " + "Straße ÉCOLE ΣΑΣ " * 40 + "end of <|endoftext|> it  all " * 9]:
        parts = list(t.stream(x))
        assert np.frombuffer(b"".join(parts), "<u4").tolist() == lib.encode(x, add_special_tokens=False).ids


def test_memory_is_flat_on_a_long_pre_token():
    t = bpe.Tokenizer(_tokenizer_assets.path("byte_bpe_50k.json"))
    word = b"thearinoesld" * (10_000_000 // 12)
    n = 0
    for part in t._long_word(word[:600_000]):
        n += len(part) // 4
        assert len(part) <= 8 * bpe.BLOCK
    assert n == t.machine.emitted and t.machine.most <= t.machine.limit + t.machine.step and not t.machine.window


def test_token_counts(spark, docs):
    lib = tokenizers.Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    for entries in (16, 65_536):  # what the table lacks is encoded exactly
        got = {r["doc_id"]: r for r in rows(bpe.count_tokens(docs, _tokenizer_assets.path("byte_bpe_50k.json"), entries=entries, cache=50))}
        for d, x in texts():
            n = len(lib.encode(x, add_special_tokens=False).ids)
            assert (got[d]["n_tokens"], got[d]["n_bytes"], got[d]["over_limit"]) == (n, len(x.encode()), n > 512)


# --- 4 -----------------------------------------------------------------------------------------------------


def test_exchange_raises_the_likelihood_and_finds_groups():
    rnd = np.random.default_rng(1)
    table = np.zeros((22, 22))
    for _ in range(4000):  # two languages that do not mix
        g = rnd.integers(0, 2)
        a, b = rnd.integers(0, 10, 2) * 2 + g
        table[a, b] += 1
    of = classlm.exchange(table, 2, 2, 20)
    assert len(set(of[0:20:2])) == len(set(of[1:20:2])) == 1 and of[0] != of[1]


def test_base_score_and_gain(spark, docs):
    got = {r["doc_id"]: r for r in rows(classlm.query(docs, classlm.Settings(exchanged=200, placed=1000, classes=8)))}
    counts = Counter()
    for d, x in texts():
        if zlib.crc32(str(d).encode()) % 10:
            counts.update(x.encode().lower().split())
            counts[b""] += 1
    n, v = sum(counts.values()), len(counts)
    for d, x in texts():
        words = [*x.encode().lower().split(), b""]
        base = sum(math.log10((counts[w] + 0.1) / (n + 0.1 * (v + 1))) for w in words)
        r = got[d]
        assert (r["n_tokens"], r["n_known"], r["train_tokens"]) == (len(words), sum(counts[w] > 0 for w in words), n)
        assert r["base_score"] == pytest.approx(base, rel=1e-9)
    held = [r for r in got.values() if r["held_out"]]
    assert sum(r["score"] for r in held) > sum(r["base_score"] for r in held)


def test_probabilities_sum_to_one(spark, docs):
    train = docs.where(~classlm.held_out(docs.doc_id))
    counts = classlm.written(classlm.word_counts(train), "test-counts")
    m = classlm.train_model(train, counts, classlm.Settings(exchanged=100, placed=400, classes=6))
    assert np.allclose((10.0**m.transition).sum(1), 1)
    by_class = Counter()
    for k, e, _ in m.words.values():
        by_class[k] += 10**e
    assert all(by_class[k] == pytest.approx(1) for k in by_class)
    rare = Counter()
    for r in counts.collect():
        w = bytes(r["word"])
        if w and w not in m.words:
            k = classlm.rare_class(w, m.table, m.endings, m.usual, 6) - 6
            rare[k] += (r["n"] + 0.1) / (m.rare_size[k] + 0.1 * (m.rare_kinds[k] + 1))
    for k in rare:  # and the unseen word of the class
        assert rare[k] + 0.1 / (m.rare_size[k] + 0.1 * (m.rare_kinds[k] + 1)) == pytest.approx(1)


def test_scores_by_definition(spark, docs):
    """The score of every text from the model's own parts and the words' counts, word by word."""
    s = classlm.Settings(exchanged=100, placed=400, classes=6)
    train = docs.where(~classlm.held_out(docs.doc_id))
    counts = classlm.written(classlm.word_counts(train), "test-counts")
    m = classlm.train_model(train, counts, s)
    n = {bytes(r["word"]): r["n"] for r in counts.collect()}
    got = {r["doc_id"]: r for r in rows(classlm.score_documents(docs, m, counts))}
    for d, x in texts():
        before, total = 2 * s.classes, 0.0
        for w in [*x.encode().lower().split(), b""]:
            if w in m.words:
                kind, emission, _ = m.words[w]
                if w:
                    same = sum(n[v] for v in m.words if v and m.words[v][0] == kind) if len(n) < 50 else 10**-emission * n[w]
                    assert same >= n[w]
            else:
                kind = classlm.rare_class(w, m.table, m.endings, m.usual, s.classes)
                k = kind - s.classes
                emission = math.log10((n.get(w, 0) + s.alpha) / (m.rare_size[k] + s.alpha * (m.rare_kinds[k] + 1)))
            total += m.transition[before, kind] + emission
            before = kind
        assert got[d]["score"] == pytest.approx(total, rel=1e-9)


def test_a_sweep_by_definition(spark):
    """Each word goes to the class of greatest likelihood beside its neighbours' classes; all words take part."""
    rnd, classes = random.Random(4), 3
    vocabulary = [f"w{i}" for i in range(60)]
    data = [(i, " ".join(rnd.choices(vocabulary, k=rnd.randrange(0, 30)))) for i in range(200)]
    df = spark.createDataFrame(data, "doc_id long, text string")
    ids = classlm.written(classlm.encoded(df), "test-tokens")
    slots = 1 << 12
    slot = {w: int(classlm._HASH[w.encode()]) & (slots - 1) for w in vocabulary}
    table = np.full(slots, classlm.NONE, np.uint8)
    for w in vocabulary[:20]:
        table[slot[w]] = rnd.randrange(classes)
    bigrams, beside = np.zeros((classes + 2, classes + 2)), {w: np.zeros(2 * (classes + 2)) for w in vocabulary}
    for _, x in data:
        seq = [classes + 1, *[min(int(table[slot[w]]), classes) for w in x.split()], classes + 1]
        for a, b in zip(seq, seq[1:]):
            bigrams[a, b] += 1
        for i, w in enumerate(x.split(), 1):
            beside[w][seq[i - 1]] += 1
            beside[w][classes + 2 + seq[i + 1]] += 1
    kind_of = lambda: lambda w: np.minimum(table[w & np.uint32(slots - 1)], classes).astype(np.int64)
    assert (classlm._pairs_of(ids, kind_of, classes + 2, classes + 1)[:-1] == bigrams[:-1]).all()
    made = classlm.sweep(ids, table, bigrams, classes)
    size = bigrams.sum(1)[:classes] + 1
    for w in vocabulary:
        gain = [sum(beside[w][k] * math.log((bigrams[k, c] + 0.5) / size[c]) + beside[w][classes + 2 + k] * math.log((bigrams[c, k] + 0.5) / size[c]) for k in range(classes + 2)) for c in range(classes)]
        assert gain[made[slot[w]]] == pytest.approx(max(gain))
    assert (made != classlm.NONE).sum() == len({slot[w] for w in vocabulary if beside[w].sum()})


def test_without_training_rows(spark):
    held = [i for i in range(200) if zlib.crc32(str(i).encode()) % 10 == 0]
    df = spark.createDataFrame([(i, "some words here") for i in held] + [(held[0], None)], "doc_id long, text string")
    for r in rows(classlm.query(df)):
        assert (r["held_out"], r["n_known"], r["train_tokens"]) == (True, 0, 0)
        assert r["base_score"] == pytest.approx(r["n_tokens"] * math.log10(0.1 / (0 + 0.1 * 1)), abs=1e-9)


def test_most_frequent(spark):
    rnd = random.Random(1)
    data = [(f"w{i}".encode(), int(rnd.paretovariate(1))) for i in range(3000)]
    df = spark.createDataFrame(data, "word binary, n long")
    for k in (1, 10, 500, 5000):
        assert classlm.most_frequent(df, k) == sorted(data, key=lambda x: (-x[1], x[0]))[:k]


# --- 5 -----------------------------------------------------------------------------------------------------


def test_suffix_automaton_windows():
    rnd = random.Random(0)
    for _ in range(200):
        a, added = substring.SuffixAutomaton(), []
        for owner in range(5):
            t = [rnd.choice("ab") for _ in range(rnd.randrange(1, 25))]
            added.append(t)
            a.add(t, owner)
        q = [rnd.choice("ab") for _ in range(40)]
        want = []
        for i in range(len(q) - 3):
            owners = [o for o, t in enumerate(added) if any(t[j : j + 4] == q[i : i + 4] for j in range(len(t)))]
            if owners:
                want.append((i, owners[0]))
        assert list(a.windows(q, 4)) == want


def _passage_cases():
    rnd = random.Random(6)
    passage = [f"p{i}" for i in range(60)]
    out = []
    for d in range(80):
        own = [f"x{rnd.randrange(10**6)}" for _ in range(rnd.randrange(0, 40))]
        if d % 3 == 0:
            own += passage[rnd.randrange(0, 40) :] + [f"y{rnd.randrange(10**6)}" for _ in range(5)]
        if d % 7 == 0:
            own += passage[:20]
        out.append((d, " ".join(own)))
    return out + [(90, "z " * 40), (91, "z " * 30), (91, "z " * 20)]


@pytest.mark.parametrize("case", ["tables", "passages", "hot"])
def test_removed_words_by_definition(spark, docs, case, monkeypatch):
    if case == "hot":  # the local workers are forked from here
        monkeypatch.setattr(substring, "HOT", 3)
    data = texts() if case == "tables" else _passage_cases()
    df = docs if case == "tables" else spark.createDataFrame(data, "doc_id long, text string")
    first = {}
    for d, x in data:
        w = x.encode().split()
        for i in range(len(w) - 12):
            first[tuple(w[i : i + 13])] = min(d, first.get(tuple(w[i : i + 13]), d))
    want = []
    for d, x in data:
        w = x.encode().split()
        gone = [False] * len(w)
        for i in range(len(w) - 12):
            if first[tuple(w[i : i + 13])] < d:
                gone[i : i + 13] = [True] * 13
        want.append((d, len(w), sum(gone), hashlib.sha256(b" ".join(a for a, b in zip(w, gone) if not b)).hexdigest()))
    assert sorted(tuple(r) for r in rows(substring.query(df))) == sorted(want)


def test_against_a_reference(spark):
    ref = spark.createDataFrame([(" ".join(f"r{i}" for i in range(30)),), (None,)], "text string")
    d = spark.createDataFrame([(1, "a " + " ".join(f"r{i}" for i in range(5, 25)) + " b"), (2, "r1 r2"), (3, None)], "doc_id long, text string")
    got = {r["doc_id"]: (r["n_removed"], r["kept"]) for r in rows(substring.against_reference(d, ref))}
    assert got == {1: (20, "a b"), 2: (0, "r1 r2"), 3: (0, "")}
    many = spark.createDataFrame([(" ".join(f"r{i}" for i in range(k, k + 16)),) for k in range(0, 40, 2)], "text string")
    one = rows(substring.against_reference(d, many))
    assert sorted(one) == sorted(rows(substring.against_reference(d, many, shard_bytes=40, round_bytes=200)))  # several rounds
    assert {r["doc_id"]: r["n_removed"] for r in one} == {1: 20, 2: 0, 3: 0}


# --- 7 -----------------------------------------------------------------------------------------------------


def test_archives_round_trip(spark, tmp_path):
    data = [(1, "http://a", "<p>x</p>"), (2, "http://b\n", "<p>x</p>"), (3, None, None), (4, "u", ""), (5, "http://c", "é" * 5000), (None, "n", "<p>x</p>"), (6, "http://d", "once")]
    pages = spark.createDataFrame(data, "page_id long, url string, html string")
    index = warc.write(pages, f"file://{tmp_path}/w")
    got = {r["page_id"]: r for r in rows(warc.read(index, f"file://{tmp_path}/w", payloads=True))}
    assert len(got) == len(data)
    for page, _, html in data:
        body = (html or "").encode()
        best = max((p for p, _, h in data if (h or "") == (html or "") and p is not None), default=None)
        r = got[page]
        assert (r["payload_bytes"], r["payload_digest"]) == (len(body), base64.b32encode(hashlib.sha1(body).digest()).decode())
        assert (r["record_type"], r["refers_to"]) == (("response", None) if page == best else ("revisit", best))
        assert r["payload"] == (body if page == best else None)
    some = warc.read(index.where("page_id in (1, 5)"), f"file://{tmp_path}/w")
    assert sorted(r["page_id"] for r in rows(some)) == [1, 5]
    assert warc.query(pages.limit(0)).count() == 0


def test_ranges_merge_neighbours():
    assert warc.ranges([(0, 10), (10, 5), (200, 5)], gap=50) == [(0, 15, 2), (200, 205, 1)]
    assert warc.ranges([(0, 10), (10, 10)], most=15) == [(0, 10, 1), (10, 20, 1)]


# --- 8 -----------------------------------------------------------------------------------------------------


BASE = [("assign", re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)), ("access", re.compile("AKIA[A-Z0-9]+")), ("hex", re.compile("[0-9a-f]+"))]


def base_spans(text):
    out = []
    for i, (k, r) in enumerate(BASE):
        for m in r.finditer(text):
            size = len(m[2]) if k == "assign" else len(m[0])
            if size >= {"assign": 8, "access": 16, "hex": 32}[k]:
                out.append((m.start(), i, k, m.end()))
    return [(k, a, b) for a, _, k, b in sorted(out)]


def test_spans_equal_the_regexes():
    engine = secrets.Engine(secrets.compile_all())
    rnd = random.Random(3)
    parts = ["token", "secret", "api_key", "API_KEY", "passwd", "=", ":", " ", "'", '"', "abcdefgh", "abc", "AKIA", "ABCDEFGH1234", "0123456789abcdef", "é", "ſecret", "\n", "-", "==", "zz", "ghp_"]
    for x in [*("".join(rnd.choice(parts) for _ in range(rnd.randrange(1, 25))) for _ in range(4000)), *(x for _, x in texts())]:
        assert [s for s in engine.spans(x) if s[0] in ("assign", "access", "hex")] == base_spans(x)
    found = engine.spans("-----BEGIN RSA PRIVATE KEY----- ghp_abcdefghijklmnopqrstuvwx xoxb-1234567890ab")
    assert [k for k, _, _ in found] == ["private_key", "forge_token", "chat_token"]


def test_automata_match_regexes():
    for source in ("ab*c", "(a|bc)+d?", "[a-c]{2,3}x", "a{2}"):
        scanner, pattern = Scanner(compile_rules([Pattern(source)], False)), re.compile(source)
        for n in range(6):
            for letters in itertools.product("abcdx", repeat=n):
                text = "".join(letters)
                ends = [e for e in range(1, n + 1) if pattern.fullmatch(text[:e])]
                assert scanner.longest(text.encode().translate(scanner.dfa.byte_class), 0) == max(ends, default=-1)


# --- 9 -----------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("block_bytes", [1 << 20, 2000])
def test_contamination_by_definition(spark, docs, bench, block_bytes):
    find = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+").findall
    owners = {}
    for r in bench.collect():
        w = find(r["text"].translate(LOW))
        for k in range(max(1, len(w) - 12)) if w else []:
            owners.setdefault(tuple(w[k : k + 13]), set()).add(str(r["item_id"]))
    sizes = {len(w) for w in owners}
    got = {r["doc_id"]: r for r in rows(decontaminate.contamination(docs, bench, block_bytes=block_bytes))}
    for d, x in texts():
        w = find(x.translate(LOW))
        hit, ids = set(), set()
        for n in sizes:
            for k in range(len(w) - n + 1):
                if (key := tuple(w[k : k + n])) in owners:
                    hit |= set(range(k, k + n))
                    ids |= owners[key]
        r = got[d]
        assert (r["n_words"], r["n_hit"], r["n_items"], r["items_sha256"]) == (len(w), len(hit), len(ids), hashlib.sha256(",".join(sorted(ids)).encode()).hexdigest())
        assert r["contaminated"] == (len(hit) > 0 and 20 * len(hit) >= len(w))


def test_short_items_and_nulls(spark):
    d = spark.createDataFrame([(1, "say Hello, world now"), (2, None), (3, "hello"), (3, "hello")], "doc_id long, text string")
    b = spark.createDataFrame([(7, "hello WORLD"), (8, ""), (9, None), (7, "hello world")], "item_id long, text string")
    for block in (1 << 20, 4):
        got = sorted((r["doc_id"], r["n_hit"], r["n_items"]) for r in rows(decontaminate.contamination(d, b, block_bytes=block)))
        assert got == [(1, 2, 1), (2, 0, 0), (3, 0, 0), (3, 0, 0)]
        assert sorted(r["doc_id"] for r in rows(decontaminate.keep_clean(d, b, block_bytes=block))) == [2, 3, 3]


# --- 10 ----------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("radius,prime", [(1, 2), (2, 2), (2, 3), (2, 5), (3, 2)])
def test_masks_cover_all_positions(radius, prime):
    masks = simhash.covering_masks(radius, prime)
    for bits in itertools.combinations(range(64), min(radius, 2)):
        assert any(all(not m >> b & 1 for b in bits) for m in masks)
    rnd = random.Random(1)
    for _ in range(300):
        bits = rnd.sample(range(64), radius)
        assert any(all(not m >> b & 1 for b in bits) for m in masks)


def test_fingerprint_bits():
    for _, x in texts()[:40]:
        w = re.findall(r"[^\x20\x09-\x0D]+", x.translate(LOW))
        grams = [" ".join(w[i : i + 3]) for i in range(max(1, len(w) - 2))] if w else []
        hashes = [xxhash.xxh64_intdigest(g.encode(), seed=42) for g in grams]
        assert simhash.fingerprint(x) == sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))
    assert simhash.fingerprint("") == 0


def test_links_lose_no_pair(spark):
    rnd = random.Random(3)
    values = set()
    for _ in range(30):
        base = rnd.getrandbits(64)
        for _ in range(30):
            values.add(base ^ sum(1 << b for b in rnd.sample(range(64), rnd.randrange(0, 4))))
    core = rnd.getrandbits(64)
    values |= {core ^ rnd.getrandbits(11) for _ in range(1500)}  # one bucket that is far over the direct size
    values = sorted(values)
    parent = {v: v for v in values}

    def find(v):
        while parent[v] != v:
            v = parent[v]
        return v

    known = set(values)
    single = [1 << i for i in range(64)]
    deltas = single + [a | b for a, b in itertools.combinations(single, 2)]
    for v in values:
        for d in deltas:
            if v ^ d in known:
                a, b = find(v), find(v ^ d)
                parent[max(a, b)] = min(a, b)
    signed = lambda v: v - (1 << 64) if v >> 63 else v
    df = spark.createDataFrame([(signed(v),) for v in values], "fp long")
    got = {r["node"]: r["root"] for r in rows(components.components(simhash.links(df)))}
    groups, mine = {}, {}
    for v in values:
        groups.setdefault(find(v), set()).add(signed(v))
        mine.setdefault(got.get(signed(v), signed(v)), set()).add(signed(v))
    assert sorted(map(sorted, groups.values())) == sorted(map(sorted, mine.values()))


def test_components_of_a_long_chain(spark):
    df = spark.createDataFrame([(i, i + 1) for i in range(200)] + [(500, 501), (None, 3), (7, 7)], "u long, v long")
    got = {r["node"]: r["root"] for r in rows(components.components(df))}
    assert all(got[i] == 0 for i in range(201)) and got[501] == 500
    assert components.components(df.limit(0)).count() == 0


STRICT = {
    "private_key": r"-----BEGIN [A-Z ]*PRIVATE KEY-----", "forge_token": "gh[pousr]_[A-Za-z0-9]+", "chat_token": r"xox[abprs]-[A-Za-z0-9-]+", "jwt": r"eyJ[A-Za-z0-9_-]+\.[A-Za-z0-9_-]+\.[A-Za-z0-9_-]+",
}


def test_further_rules_equal_the_regexes():
    engine, rnd = secrets.Engine(secrets.compile_all()), random.Random(9)
    parts = ["eyJ_-abcdef.abcd_efgh.", "eyJ", "eyJ_-", ".", "abcdefgh", "-", "_", "ghp_", "gho_", "0123456789abcdefghijkl", "xoxb-", "xoxp-12", "-----BEGIN ", "RSA ", "PRIVATE KEY-----", "-----BEGIN EC PRIVATE KEY-----", "ghp_0123456789abcdefghijkl", " ", "é", "a", "\n"]
    counts = Counter()
    for _ in range(6000):
        x = "".join(rnd.choice(parts) for _ in range(rnd.randrange(1, 16)))
        want = []
        for i, rule in enumerate(secrets.MORE_RULES):
            for m in re.finditer(STRICT[rule.kind], x):
                if len(m[0]) >= rule.least and (not rule.strict or re.fullmatch(rule.strict, m[0])):
                    want.append((m.start(), i, rule.kind, m.end()))
                    counts[rule.kind] += 1
        assert [s for s in engine.spans(x) if s[0] in STRICT] == [(k, a, b) for a, _, k, b in sorted(want)]
    assert min(counts[k] for k in STRICT) > 5, counts


def test_secret_scan_is_linear_and_crosses_blocks():
    engine = secrets.Engine(secrets.compile_all())
    began = time.perf_counter()
    assert engine.spans("eyJ" * 80_000) == []
    assert [s[0] for s in engine.spans("eyJ" * 80_000 + ".aaaaaaaaa.b")] == ["jwt"]
    assert time.perf_counter() - began < 1
    size = engine.every.BLOCK
    for lead in (size - 40, size - 20, size - 3, size, size + 5, 3 * size - 7):
        assert engine.spans(" " * lead + "AKIA" + "Z9" * 8 + " x") == [("access", lead, lead + 20)]


# --- memory of workers ---------------------------------------------------------------------------------------


def test_a_worker_keeps_one_operator():
    from scanspark.llm import common

    common.claim("simhash")
    simhash.word_grams("a b c d e f g")
    assert len(simhash._WORD_HASH)
    common.claim("bpe")
    assert not len(simhash._WORD_HASH)
    t = bpe.tokenizer(_tokenizer_assets.path("byte_bpe_50k.json"))
    assert bpe.tokenizer(_tokenizer_assets.path("byte_bpe_50k.json")) is t
    common.claim("simhash")
    assert not bpe._LOADED
