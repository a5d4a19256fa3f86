"""Toxicity by a classifier chain: each category's linear model also sees the probabilities of the earlier ones.

While training, those probabilities are out-of-fold predictions, so that a later model learns how far
an earlier one can be trusted on texts it has not seen. The models are sparse (L1), so what is
broadcast is small and a worker's memo maps a word to the few weighted features it has.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from zlib import crc32

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scanspark.llm.bpe import _Cache
from scanspark.llm.common import alnum_words, claim, keeps, map_rows, texts, trim

#: Bound on the labelled rows that the models are fitted on: those of least hash, so any table order gives the same.
SAMPLE_ROWS = 6000
FEATURE_BITS = 22
STEMS = (4, 5, 6, 7)
#: Categories in chain order: label column, value that counts as positive, name.
CHAIN = (("quality", 0, "low_quality"), ("toxic", 1, "toxic"))


def word_features(word: bytes) -> list[int]:
    """Hashed presence features of a word: itself and its stems by characters."""
    text = word.decode("utf-8", "replace")
    mask = (1 << FEATURE_BITS) - 1
    return [crc32(word) & mask, *(crc32(b"%d:" % n + text[:n].encode()) & mask for n in STEMS if len(text) >= n)]


@dataclass(frozen=True)
class LinearModel:
    index: np.ndarray  #: hashed features, ascending
    weight: np.ndarray
    bias: float
    earlier: np.ndarray  #: weights of the earlier categories' probabilities
    threshold: float


@dataclass(frozen=True)
class Chain:
    names: tuple[str, ...]
    models: tuple[LinearModel, ...]


def _sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


class _Rows:
    """Presence features of documents, compressed by row over the kept columns."""

    def __init__(self, rows: list[np.ndarray], kept: np.ndarray):
        at = [np.searchsorted(kept, r) for r in rows]
        at = [a[(a < len(kept)) & (kept[np.minimum(a, len(kept) - 1)] == r)] if len(kept) else a[:0] for a, r in zip(at, rows)]
        at = [a.astype(np.int32) for a in at]
        self.col = np.concatenate(at) if at else np.zeros(0, np.int32)
        self.row = np.repeat(np.arange(len(rows), dtype=np.int32), [len(a) for a in at])
        self.n, self.width = len(rows), len(kept)

    def dot(self, w: np.ndarray) -> np.ndarray:
        return np.bincount(self.row, w[self.col], self.n)

    def back(self, r: np.ndarray) -> np.ndarray:
        return np.bincount(self.col, r[self.row], self.width)

    def take(self, keep: np.ndarray) -> _Rows:
        part = object.__new__(_Rows)
        mask = keep[self.row]
        part.col, part.row = self.col[mask], (np.cumsum(keep) - 1)[self.row[mask]]
        part.n, part.width = int(keep.sum()), self.width
        return part


def fit_linear(x: _Rows, extra: np.ndarray, y: np.ndarray, penalty: float = 0.0003, rounds: int = 150) -> tuple[np.ndarray, float, np.ndarray]:
    """L1-penalised logistic regression by accelerated proximal gradient steps, positives weighted to half."""
    n, pos = x.n, y.sum()
    if pos == 0 or pos == n:
        return np.zeros(x.width), 4.0 if pos else -4.0, np.zeros(extra.shape[1])
    weight = np.where(y > 0, 0.5 / pos, 0.5 / (n - pos))
    w, e, b = np.zeros(x.width), np.zeros(extra.shape[1]), 0.0
    pw, pe, pb, t = w, e, b, 1.0
    step = 1.0
    loss_of = lambda z: float((weight * np.logaddexp(0, np.where(y > 0, -z, z))).sum())
    for _ in range(rounds):
        z = x.dot(pw) + extra @ pe + pb
        base = loss_of(z)
        r = weight * (_sigmoid(z) - y)
        gw, ge, gb = x.back(r), extra.T @ r, r.sum()
        while True:
            nw = pw - step * gw
            nw = np.sign(nw) * np.maximum(np.abs(nw) - step * penalty, 0)
            ne, nb = pe - step * ge, pb - step * gb
            dw, de, db = nw - pw, ne - pe, nb - pb
            bound = base + gw @ dw + ge @ de + gb * db + (dw @ dw + de @ de + db * db) / (2 * step)
            if loss_of(x.dot(nw) + extra @ ne + nb) <= bound + 1e-12 or step < 1e-4:
                break
            step /= 2
        nt = (1 + (1 + 4 * t * t) ** 0.5) / 2
        m = (t - 1) / nt
        pw, pe, pb = nw + m * (nw - w), ne + m * (ne - e), nb + m * (nb - b)
        w, e, b, t = nw, ne, nb, nt
        step *= 1.25
    return w, b, e


def best_threshold(p: np.ndarray, y: np.ndarray) -> float:
    """Probability cut with the best F1 on out-of-fold predictions; .5 without both classes."""
    if y.sum() in (0, len(y)):
        return 0.5
    order = np.argsort(-p, kind="stable")
    hits = np.cumsum(y[order])
    f1 = 2 * hits / (np.arange(1, len(y) + 1) + y.sum())
    p_sorted = p[order]
    last = np.concatenate([p_sorted[1:] != p_sorted[:-1], [True]])
    k = int(np.argmax(np.where(last, f1, -1)))
    return float((p_sorted[k] + (p_sorted[k + 1] if k + 1 < len(p) else 0)) / 2)


def fit_chain(rows: list[np.ndarray], labels: np.ndarray, folds: int = 4, features: int = 4096) -> tuple[tuple[LinearModel, ...], np.ndarray]:
    """Models in chain order, and the out-of-fold probabilities (rows x categories)."""
    n, k = labels.shape
    everything = np.concatenate(rows) if rows else np.zeros(0, np.int32)
    names, seen = np.unique(everything, return_counts=True)
    del everything
    names = names[(seen >= 3) & (seen < n)] if n else names
    x = _Rows(rows, names)
    fold = np.arange(n) % folds
    oof = np.zeros((n, k))
    models = []
    for j in range(k):
        y = labels[:, j]
        expected = x.back(np.ones(n)) * (y.mean() if n else 0)
        score = np.abs(x.back(y) - expected) / np.sqrt(expected + 1)
        kept = np.sort(np.argsort(-score, kind="stable")[:features])
        part = _Rows(rows, names[kept])
        earlier = oof[:, :j]
        for f in range(folds):
            train = fold != f
            w, b, e = fit_linear(part.take(train), earlier[train], y[train])
            oof[~train, j] = _sigmoid(part.take(~train).dot(w) + earlier[~train] @ e + b)
        w, b, e = fit_linear(part, earlier, y)
        used = np.flatnonzero(w)
        models.append(LinearModel(names[kept][used], w[used], float(b), e, best_threshold(oof[:, j], y)))
    return tuple(models), oof


def train(docs: DataFrame, labels: DataFrame, chain: Sequence[tuple] = CHAIN, sample_rows: int = SAMPLE_ROWS) -> Chain:
    """Fit the chain on at most ``sample_rows`` labelled ids (documented bound).

    Labels with a null are left out. An id with several labels has the least of them, an id with several texts the one
    of least features, so the fit does not depend on the order of rows. Without labels, or with one class only, the
    model of a category is a constant. Empty texts have no features; other columns are ignored.
    """
    columns = [c for c, _, _ in chain]
    chosen = labels.select(F.col("doc_id").cast("long").alias("doc_id"), *columns).dropna()
    chosen = chosen.groupBy("doc_id").agg(F.min(F.struct(*columns)).alias("label")).select("doc_id", "label.*")
    total = chosen.count()
    if total > sample_rows:  # about sample_rows rows pass this cut, so no task sends that many of its own
        share = (sample_rows + 8 * sample_rows**0.5 + 10) / total
        cut = chosen.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < int(min(1.0, share) * (1 << 30)))
        chosen = cut if cut.count() >= sample_rows else chosen
    chosen = chosen.orderBy(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)), "doc_id").limit(sample_rows)
    pairs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(chosen), "doc_id")

    def make():
        def work(c: dict) -> dict:
            feats = [np.unique(np.array([i for w in set(alnum_words(t)) for i in word_features(w)], dtype=np.int32)).tobytes() for t in texts(c["text"])]
            return {"doc_id": c["doc_id"], "feats": feats} | {n: c[n] for n in columns}

        return work

    made = map_rows(pairs, make, "doc_id long, feats binary, " + ", ".join(f"{c} int" for c in columns))
    got = made.groupBy("doc_id").agg(F.min(F.struct("feats", *columns)).alias("row")).select("doc_id", "row.*").toArrow()
    ids = got.column("doc_id").to_pylist()
    order = sorted(range(len(ids)), key=lambda i: (crc32(str(ids[i]).encode()), ids[i]))
    y = np.array([np.asarray(got.column(c)) == v for c, v, _ in chain], float).T[order].reshape(len(ids), len(chain))
    feats = [np.frombuffer(got.column("feats")[i].as_buffer(), dtype=np.int32) for i in order]
    del got, made
    models, _ = fit_chain(feats, y)
    del feats
    trim()
    return Chain(tuple(n for _, _, n in chain), models)


class Scorer:
    def __init__(self, chain: Chain, cache: int = 150_000):
        self.chain = chain
        union = np.unique(np.concatenate([m.index for m in chain.models]) if chain.models else np.zeros(0, np.int64))
        self.weights = {int(i): tuple(float(m.weight[np.searchsorted(m.index, i)]) if i in m.index else 0.0 for m in chain.models) for i in union}
        self.known = _Cache(lambda w: tuple(i for i in word_features(w) if i in self.weights), cache)

    def probabilities(self, text: str) -> list[float]:
        found = {i for f in map(self.known.__getitem__, set(alnum_words(text))) if f for i in f}
        out: list[float] = []
        for j, m in enumerate(self.chain.models):
            z = m.bias + sum(self.weights[i][j] for i in sorted(found)) + float(np.dot(m.earlier, out))
            out.append(float(_sigmoid(np.float64(z))))
        return out


_SCORERS: dict[int, Scorer] = {}
keeps("toxicity", _SCORERS.clear)


def score(docs: DataFrame, chain: Chain) -> DataFrame:
    """doc_id, p_<name> per category, and the last category as a boolean; map-only, whole texts.

    Null and empty texts get the probabilities of a text without features; equal rows give equal rows.
    """
    shared = docs.sparkSession.sparkContext.broadcast(chain)
    last = chain.names[-1]

    def make():
        claim("toxicity")
        chain_here = shared.value
        if id(chain_here) not in _SCORERS:
            _SCORERS.clear()
            _SCORERS[id(chain_here)] = Scorer(chain_here)
        scorer = _SCORERS[id(chain_here)]

        def work(c: dict) -> dict:
            p = [scorer.probabilities(t) for t in texts(c["text"])]
            out = {f"p_{n}": [x[j] for x in p] for j, n in enumerate(chain_here.names)}
            return out | {"doc_id": c["doc_id"], last: [x[-1] >= chain_here.models[-1].threshold for x in p]}

        return work

    return map_rows(docs.select(F.col("doc_id").cast("long"), "text"), make, "doc_id long, " + ", ".join(f"p_{n} double" for n in chain.names) + f", {last} boolean")


def keep_clean(docs: DataFrame, chain: Chain) -> DataFrame:
    """Rows of ``docs`` that the chain's last category does not reject, with all their columns; map-only.

    Null and empty texts are judged as texts without features; equal rows are judged alike; an empty table stays empty.
    """
    shared = docs.sparkSession.sparkContext.broadcast(chain)

    def make():
        claim("toxicity")
        scorer = Scorer(shared.value)
        cut = shared.value.models[-1].threshold

        def work(c: dict) -> dict:
            import pyarrow as pa

            keep = pa.array([scorer.probabilities(t)[-1] < cut for t in texts(c["text"])])
            return {n: v.filter(keep) for n, v in c.items()}

        return work

    return map_rows(docs, make, docs.schema)


def query(docs: DataFrame, labels: DataFrame) -> DataFrame:
    return score(docs, train(docs, labels))
