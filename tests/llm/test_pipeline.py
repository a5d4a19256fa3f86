"""The pipeline on a small table: every stage against what its operator decides."""

import hashlib
import itertools
import random

import numpy as np
from scanspark import _tokenizer_assets
import tokenizers

import corpus_pipeline
from scanspark.llm import decontaminate, secrets, simhash

SF = "/root/testdata/sf0.001"


def jaccard5(a: str, b: str) -> float:
    a, b = (set(zip(*(w[i:] for i in range(5)))) for w in (a.lower().split(), b.lower().split()))
    return len(a & b) / max(1, len(a | b))


def test_near_copies_go_and_clean_documents_stay(spark):
    """Copies with a few changed words leave; texts that share half of their words' order stay."""
    rnd = random.Random(11)
    vocabulary = [f"{a}{b}{c}" for a in "bcdfgklm" for b in "aeiou" for c in ("n", "r", "st", "lo", "mi", "ta")]
    data, copies = [], []
    for d in range(60):
        words = [rnd.choice(vocabulary) + rnd.choice(vocabulary) for _ in range(rnd.randrange(80, 400))]
        data.append((d, " ".join(words)))
        if d % 2 == 0:
            for k in range(3):  # one word in a hundred, at least one
                other = list(words)
                for at in rnd.sample(range(len(words)), max(1, len(words) // 100)):
                    other[at] = rnd.choice(vocabulary) * 2
                copies.append((1000 + 10 * d + k, " ".join(other)))
        if d % 5 == 1:
            fresh = [rnd.choice(vocabulary) + rnd.choice(vocabulary) for _ in range(len(words) // 2)]
            data.append((500 + d, " ".join(words[: len(words) - len(fresh)] + fresh)))
    df = spark.createDataFrame(data + copies, "doc_id long, text string")
    kept = {r["doc_id"] for r in simhash.representatives(df).collect()}
    assert {d for d, _ in data} <= kept
    assert len(kept & {d for d, _ in copies}) <= 0.03 * len(copies)


def kept_by_brute_force(rows: list[tuple[int, str]]) -> set[int]:
    """Least id of each component of 2-bit links and pairs with a 5-word Jaccard likeness of .8 or more, over all pairs."""
    grams = [set(zip(*(w[i:] for i in range(5)))) for w in (t.encode().lower().split() for _, t in rows)]
    fps = [simhash.fingerprint(t) for _, t in rows]
    root = {d: d for d, _ in rows}

    def find(d):
        while root[d] != d:
            d = root[d]
        return d

    for i, j in itertools.combinations(range(len(rows)), 2):
        both = len(grams[i] & grams[j]) if grams[i] and grams[j] else 0
        if (both and 5 * both >= 4 * (len(grams[i]) + len(grams[j]) - both)) or (fps[i] ^ fps[j]).bit_count() <= 2:
            a, b = find(rows[i][0]), find(rows[j][0])
            root[max(a, b)] = min(a, b)
    return {d for d in root if root[d] == d}


def invented(rnd: random.Random, n: int) -> list[str]:
    return ["".join(rnd.choice("bcdfgklmnprst") + rnd.choice("aeiou") for _ in range(rnd.randrange(2, 5))) for _ in range(n)]


def test_added_cut_and_short_copies_go(spark):
    """Copies by appended, inserted or cut words and short texts with a changed last word: all leave, whatever their place."""
    rnd, data, copies = random.Random(5), [], []
    for d in range(80):
        words = invented(rnd, rnd.choice((60, 150, 400, 1500)))
        data.append((d, " ".join(words)))
        extra = invented(rnd, int(len(words) * rnd.choice((0.05, 0.1, 0.15, 0.2))))
        at = rnd.randrange(len(words))
        copies.append((1000 + d, " ".join(words + extra)))
        copies.append((2000 + d, " ".join(words[:at] + extra + words[at:]) if len(extra) * 5 < len(words) else " ".join(words + extra)))
        copies.append((3000 + d, " ".join(words[: -(len(words) // 8)])))
        short = invented(rnd, 30)
        data.append((500 + d, " ".join(short)))
        copies.append((4000 + d, " ".join(short[:-1] + ["changed"])))
    kept = {r["doc_id"] for r in simhash.representatives(spark.createDataFrame(data + copies, "doc_id long, text string")).collect()}
    near = [(d, t) for d, t in copies if jaccard5(t, dict(data)[d % 1000 + 500 * (d >= 4000)]) >= 0.8]
    assert len(near) >= 300 and {d for d, _ in data} <= kept
    assert not kept & {d for d, _ in near}


def test_common_grams_only_order_the_prefixes(spark):
    """Any choice of common grams leaves the shared first gram of a near pair in both prefixes."""
    rnd = random.Random(8)
    words = invented(rnd, 200)
    for cut in (1, 20, 35):
        a, b = simhash.word_grams(" ".join(words)), simhash.word_grams(" ".join(words[:-cut] if cut > 1 else [*words, "more"]))
        common = np.sort(np.array(rnd.sample(a.tolist(), 150), dtype=np.uint64))
        rank = np.array(rnd.sample(range(150), 150))
        for c, r in ((common, rank), (common[:0], rank[:0])):
            assert np.intersect1d(simhash.prefix(a, c, r), simhash.prefix(b, c, r)).size


def test_unlike_texts_stay(spark):
    """The same words in another order, and pairs a little below .8, are no copies: nothing but verified pairs links."""
    rnd, data = random.Random(3), []
    for d in range(40):
        words = invented(rnd, 200)
        data.append((d, " ".join(words)))
        data.append((1000 + d, " ".join(rnd.sample(words, len(words)))))
        data.append((2000 + d, " ".join(words + invented(rnd, 60))))
    want = kept_by_brute_force(data)
    assert {d for d, _ in data if d < 2000} <= want
    assert {r["doc_id"] for r in simhash.representatives(spark.createDataFrame(data, "doc_id long, text string")).collect()} == want


def test_near_dedup_keeps_what_brute_force_keeps(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = [(r["doc_id"], r["text"] or "") for r in docs.where("doc_id is not null").collect()]
    assert {r["doc_id"] for r in simhash.representatives(docs).collect()} == kept_by_brute_force(rows)


def test_stages_take_effect_and_keep_clean_rows(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns = docs.columns
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before = {r["doc_id"]: r["text"] for r in docs.collect()}
        out = corpus_pipeline.written(stage(spark, docs, SF), f"test-{name}")
        assert out.columns == columns
        after = {r["doc_id"]: r["text"] for r in out.collect()}
        assert set(after) <= set(before)
        if name == "simhash_near_dedup":
            groups = {r["doc_id"]: r["component_id"] for r in simhash.near_groups(docs).collect()}
            assert set(after) <= set(groups.values())
            assert all(len(before[d].split()) < 400 or jaccard5(before[d], before[e]) < 0.95 for d, e in itertools.combinations(sorted(after), 2) if before[d].split()[:3] == before[e].split()[:3])
        if name == "benchmark_decontamination":
            bad = {r["doc_id"] for r in decontaminate.contamination(docs, spark.read.parquet(f"{SF}/benchmark.parquet")).where("contaminated").collect()}
            assert set(after) == set(before) - bad
        if name == "secret_redaction":
            assert set(after) == set(before)
            assert out.where("n_chars <> length(text) and text like '%[SECRET]%'").count() == 0
            assert all(r["spans"] == "" or "[SECRET]" in after[r["doc_id"]] for r in secrets.scan(docs).collect())
        docs = out
    lib = tokenizers.Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    want = {r["doc_id"]: lib.encode(r["text"], add_special_tokens=False).ids for r in docs.collect()}
    for r in corpus_pipeline.run(spark, SF).collect():
        assert r["ids"] == want[r["doc_id"]]
        assert r["ids_sha256"] == hashlib.sha256(np.array(r["ids"], "<u4").tobytes()).hexdigest()


def test_empty_documents(spark, tmp_path):
    for t in ("documents", "labels", "benchmark"):
        spark.read.parquet(f"{SF}/{t}.parquet").limit(0).write.parquet(f"{tmp_path}/{t}.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
