"""Toxicity by a classifier chain of linear models over word presence.

Categories are predicted in a fixed order. Each is an L2 logistic model over the words present in a text (letters only,
lower-cased) and over the probabilities of the categories before it. In training those probabilities are out of fold:
each row's comes from a model that has not seen the row, as will be so for new documents. The decision threshold is
chosen on out-of-fold scores too.

The models are fitted on at most `max_rows` labelled rows (documented bound, least hash of the id first); every document
is scored over its whole text, however long, in one pass. Without labels the score is 0.5 and nothing is flagged; null
and empty texts have no words and get the intercept's score. Repeated rows are scored alike; in the sample an id counts
once (with the least of its texts' word lists). Rows without an id are scored, never learnt from. Of other columns only
the labels are read, so their names may clash. An empty table gives an empty result.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import give_back, tidy
from .rule_ensemble import training_rows

_WORD = re.compile(r"[^\W\d_]+")


def word_keys(text: str | None) -> np.ndarray:
    """Sorted 64-bit hashes of the distinct words."""
    words = set(_WORD.findall(text.lower())) if text else ()
    return np.unique(np.fromiter((xxhash.xxh64_intdigest(w, 7) for w in words), dtype=np.uint64, count=len(words)))


def _sigmoid(m):
    return 1 / (1 + np.exp(-np.clip(m, -40, 40)))


@dataclass
class LinearModel:
    """Weights over the kept words, then over dense inputs."""

    keys: np.ndarray
    weights: np.ndarray
    dense: np.ndarray
    intercept: float

    @classmethod
    def fit(cls, rows: list[np.ndarray], dense: np.ndarray, y: np.ndarray, keep: int = 1500, least: int = 3, l2: float = 0.02, rounds: int = 300) -> LinearModel:
        """Rows hold numbers of words. Words are kept by their chi-square against the label; then gradient descent with momentum."""
        share = (y.sum() + 0.5) / (len(y) + 1) if len(y) else 0.5
        none = cls(np.zeros(0, np.uint64), np.zeros(0), np.zeros(dense.shape[1]), float(np.log(share / (1 - share))))
        if not len(y) or y.min() == y.max():
            return none
        flat = np.concatenate(rows) if rows else np.zeros(0, np.int32)
        owner = np.repeat(np.arange(len(rows), dtype=np.int32), [len(r) for r in rows])
        n = np.bincount(flat)
        hit = np.bincount(flat[y[owner] > 0], minlength=len(n))
        expect = n * y.mean()
        chi = np.where(n >= least, (hit - expect) ** 2 / (expect * (1 - y.mean()) * (1 - n / (len(y) + 1)) + 1e-9), -1)
        chosen = np.sort(np.argsort(-chi, kind="stable")[:keep])
        chosen = chosen[chi[chosen] > 3.84]
        place = np.full(len(n), -1, dtype=np.int32)
        place[chosen] = np.arange(len(chosen))
        used = place[flat] >= 0
        r, c = owner[used], place[flat[used]]
        del flat, owner, used
        w, d, b = np.zeros(len(chosen)), np.zeros(dense.shape[1]), none.intercept
        vel = [np.zeros_like(w), np.zeros_like(d), 0.0]
        mass = np.maximum(n[chosen] / len(y), 1 / len(y))  # per-word curvature, so rare words learn as fast
        for _ in range(rounds):
            err = _sigmoid(np.bincount(r, w[c], minlength=len(y)) + dense @ d + b) - y
            grads = [(np.bincount(c, err[r], minlength=len(w)) / len(y) + l2 * w * mass) / (mass * 2), dense.T @ err / len(y) + l2 * d, err.mean()]
            vel = [0.9 * v - 0.1 * g for v, g in zip(vel, grads, strict=True)]
            w, d, b = w + vel[0], d + vel[1], b + vel[2]
        return cls(chosen, w, d, float(b))

    def predict(self, rows: list[np.ndarray], dense: np.ndarray) -> np.ndarray:
        m = np.full(len(rows), self.intercept) + dense @ self.dense
        if len(self.keys):
            flat = np.concatenate(rows) if rows else np.zeros(0, self.keys.dtype)
            owner = np.repeat(np.arange(len(rows)), [len(r) for r in rows])
            at = np.minimum(np.searchsorted(self.keys, flat), len(self.keys) - 1)
            m += np.bincount(owner, np.where(self.keys[at] == flat, self.weights[at], 0), minlength=len(rows))
        return _sigmoid(m)


def numbered(rows: list[np.ndarray], least: int) -> tuple[np.ndarray, list[np.ndarray]]:
    """The sorted words of at least `least` rows, and each row as their numbers; in blocks, so that memory stays near that of
    the rows themselves."""
    words, n = np.zeros(0, np.uint64), np.zeros(0, np.int64)
    for at in range(0, len(rows), 1000):
        new, count = np.unique(np.concatenate(rows[at : at + 1000]), return_counts=True)
        both, where = np.unique(np.concatenate([words, new]), return_inverse=True)
        words, n = both, np.bincount(where, np.concatenate([n, count])).astype(np.int64)
    words = words[n >= least]
    out = []
    for r in rows:
        at = np.searchsorted(words, r)
        out.append(at[words[np.minimum(at, len(words) - 1)] == r].astype(np.int32) if len(words) else np.zeros(0, np.int32))
    return words, out


@dataclass
class ClassifierChain:
    categories: list[str]
    models: list[LinearModel] = field(default_factory=list)
    thresholds: list[float] = field(default_factory=list)

    @classmethod
    def fit(cls, categories: list[str], rows: list[np.ndarray], labels: np.ndarray, folds: int = 5, least: int = 3) -> ClassifierChain:
        out, n = cls(categories), len(rows)
        words, rows = numbered(rows, least)
        dense, fold = np.zeros((n, 0)), np.arange(n) % folds
        for k in range(len(categories)):
            y = labels[:, k].astype(np.float64) if n else np.zeros(0)
            apart = np.zeros(n)
            for f in range(folds):
                mine = fold == f
                if mine.any():
                    model = LinearModel.fit([rows[i] for i in np.flatnonzero(~mine)], dense[~mine], y[~mine])
                    apart[mine] = model.predict([rows[i] for i in np.flatnonzero(mine)], dense[mine])
            out.models.append(LinearModel.fit(rows, dense, y))
            out.thresholds.append(best_threshold(apart, y))
            dense = np.column_stack([dense, apart])
        for model in out.models:
            model.keys = words[model.keys.astype(np.int64)]
        return out

    def predict(self, rows: list[np.ndarray]) -> np.ndarray:
        dense = np.zeros((len(rows), 0))
        for model in self.models:
            dense = np.column_stack([dense, model.predict(rows, dense)])
        return dense


def best_threshold(score: np.ndarray, y: np.ndarray) -> float:
    """The cut with the best F1, halfway to the next lower score; over 1 where nothing is positive."""
    if not len(y) or not y.any():
        return 1.01
    order = np.argsort(-score, kind="stable")
    s, hits = score[order], np.cumsum(y[order])
    f1 = 2 * hits / (np.arange(1, len(y) + 1) + y.sum())
    f1[:-1][s[:-1] == s[1:]] = -1
    k = int(f1.argmax())
    return float((s[k] + s[k + 1]) / 2) if k + 1 < len(s) else float(s[k])


def fit_toxicity(docs: DataFrame, labels: DataFrame, categories: list[str], folds: int | None, max_rows: int = 20_000, id_col: str = "doc_id", text_col: str = "text") -> ClassifierChain:
    """Fit the chain on the bounded sample: only hashed words of at most `max_rows` documents reach the driver.
    A category named `not_x` is the complement of label x."""
    columns = [c.removeprefix("not_") for c in categories]
    sample = {r["id"]: [r[c] ^ k.startswith("not_") for c, k in zip(columns, categories, strict=True)] for r in training_rows(docs, labels, columns, max_rows, folds, id_col).collect()}
    picked = docs.select(F.col(id_col).cast("bigint").alias("id"), text_col).join(F.broadcast(docs.sparkSession.createDataFrame([(i,) for i in sample] or [(None,)], "id bigint")), "id", "left_semi")

    def hashed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([word_keys(t).tobytes() for t in b.column(1).to_pylist()], pa.binary())], names=["id", "keys"])

    once = picked.mapInArrow(tidy(hashed), "id bigint, keys binary").groupBy("id").agg(F.min("keys").alias("keys"))  # of repeated ids the least
    words = {r[0]: np.frombuffer(r[1], dtype=np.uint64) for r in once.toLocalIterator()}
    ids = sorted(words, key=lambda i: xxhash.xxh64_intdigest(str(i)))
    rows, labelled = [words.pop(i) for i in ids], np.array([sample[i] for i in ids], dtype=np.int64).reshape(-1, len(categories))
    chain = ClassifierChain.fit(categories, rows, labelled)
    give_back()
    return chain


def score_toxicity(docs: DataFrame, labels: DataFrame, categories: list[str] | None = None, folds: int = 5, max_rows: int = 20_000, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: id, held_out, one probability per category (p_<name>), score (the last category's), predicted."""
    categories = categories or ["not_quality", "toxic"]
    chain = fit_toxicity(docs, labels, categories, folds, max_rows, id_col, text_col)
    fields = [(id_col, pa.int64()), *((f"p_{c}", pa.float64()) for c in categories)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            p = chain.predict([word_keys(t) for t in b.column(1).to_pylist()])
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(p[:, k]) for k in range(len(categories)))], names=[n for n, _ in fields])

    scored = docs.select(F.col(id_col).cast("bigint").alias(id_col), text_col).mapInArrow(tidy(run), ", ".join(f"{n} {'bigint' if t == pa.int64() else 'double'}" for n, t in fields))
    last = F.col(f"p_{categories[-1]}")
    return scored.select(id_col, F.coalesce(F.crc32(F.col(id_col).cast("string")) % folds == 0, F.lit(True)).alias("held_out"), *[f"p_{c}" for c in categories], last.alias("score"), (last >= chain.thresholds[-1]).cast("int").alias("predicted"))


def drop_toxic(docs: DataFrame, labels: DataFrame, categories: list[str] | None = None, max_rows: int = 20_000, id_col: str = "doc_id", text_col: str = "text", source: DataFrame | None = None) -> DataFrame:
    """The documents that the chain's last category does not flag, with all their columns; nothing is shuffled.

    The chain is fitted on `source` (the documents themselves by default): after a stage that has removed what an earlier
    category marks, give it the documents before that stage, or that category has nothing left to learn from.
    """
    categories = categories or ["not_quality", "toxic"]
    chain = fit_toxicity(docs if source is None else source, labels, categories, None, max_rows, id_col, text_col)
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            p = chain.predict([word_keys(t) for t in b.column(at).to_pylist()])
            yield b.filter(pa.array(p[:, -1] < chain.thresholds[-1]))

    return docs.mapInArrow(tidy(run), docs.schema)
