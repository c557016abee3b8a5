"""Quality classifier: a sparse rule ensemble compiled into Spark column expressions.

Shallow regression trees, boosted on logistic loss over statistics of whole texts, give candidate rules: every path from
a root is a conjunction of threshold tests. A logistic model with an L1 penalty over rules and scaled statistics keeps
few of them. The kept rules become CASE expressions over the statistics' columns and are scored inside Spark.

The model is fitted on at most `max_rows` labelled rows (a documented bound: those with the least hash of the id); the
statistics and scores cover every document. Without labels, or with labels of one kind, the score is the labels' share
of ones, smoothed (0.5 without any). Labels, language, source and id are never inputs of a score.

Null and empty texts have all statistics zero; texts of any length are read whole. Repeated rows are scored alike, and an
id counts once in the sample. Rows without an id are scored (held out), never learnt from. Other columns are not read, or
kept as they are, whatever their names. An empty table gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import least_hashed, tidy
from .statistics import NAMES, statistic_batches, statistics

Rule = tuple[tuple[int, float, bool], ...]  # (statistic, threshold, above)


def boosted_rules(x: np.ndarray, y: np.ndarray, trees: int = 40, depth: int = 3, bins: int = 32, rate: float = 0.2, least: int = 10) -> list[Rule]:
    """All paths of all trees, each once."""
    cuts = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1])) for j in range(x.shape[1])]
    coded = np.stack([np.searchsorted(c, x[:, j], side="left") for j, c in enumerate(cuts)], axis=1)
    margin, found = np.full(len(y), np.log((y.mean() + 1e-6) / (1 - y.mean() + 1e-6))), {}
    for _ in range(trees):
        p = 1 / (1 + np.exp(-margin))
        grad, hess = y - p, p * (1 - p) + 1e-9
        leaves: list[tuple[np.ndarray, Rule]] = [(np.arange(len(y)), ())]
        for _ in range(depth):
            grown = []
            for rows, path in leaves:
                best = (1e-6, None)
                if len(rows) >= 2 * least:
                    g, h = grad[rows], hess[rows]
                    for j, c in enumerate(cuts):
                        if not len(c):
                            continue
                        code = coded[rows, j]
                        gs, hs, ns = (np.cumsum(np.bincount(code, w, minlength=len(c) + 1))[:-1] for w in (g, h, np.ones(len(g))))
                        gain = gs**2 / (hs + 1) + (g.sum() - gs) ** 2 / (h.sum() - hs + 1) - g.sum() ** 2 / (h.sum() + 1)
                        gain[(ns < least) | (len(rows) - ns < least)] = -1
                        k = int(gain.argmax())
                        if gain[k] > best[0]:
                            best = (gain[k], (j, k))
                if best[1] is None:
                    grown.append((rows, path))
                    continue
                j, k = best[1]
                below = coded[rows, j] <= k
                for part, above in ((rows[below], False), (rows[~below], True)):
                    longer = (*path, (j, float(cuts[j][k]), above))
                    found.setdefault(tuple(sorted(longer)), None)
                    grown.append((part, longer))
            leaves = grown
        for rows, _ in leaves:
            margin[rows] += rate * grad[rows].sum() / (hess[rows].sum() + 1)
    return list(found)


def holds(rule: Rule, x: np.ndarray) -> np.ndarray:
    out = np.ones(len(x), dtype=bool)
    for j, cut, above in rule:
        out &= (x[:, j] > cut) if above else (x[:, j] <= cut)
    return out


def lasso_logistic(z: np.ndarray, y: np.ndarray, penalty: float, rounds: int = 400) -> tuple[np.ndarray, float]:
    """Accelerated proximal gradient; the intercept is not penalised."""
    n = len(y)
    step = 4.0 * n / max(1e-9, float(np.linalg.norm(z.T @ z, 2)) + n)
    w, b = np.zeros(z.shape[1]), float(np.log((y.mean() + 1e-6) / (1 - y.mean() + 1e-6)))
    v, c, t = w, b, 1.0
    for _ in range(rounds):
        err = 1 / (1 + np.exp(-(z @ v + c))) - y
        nw = v - step * (z.T @ err) / n
        nw = np.sign(nw) * np.maximum(np.abs(nw) - step * penalty, 0)
        nb = c - step * err.mean()
        nt = (1 + np.sqrt(1 + 4 * t * t)) / 2
        v, c = nw + (t - 1) / nt * (nw - w), nb + (t - 1) / nt * (nb - b)
        w, b, t = nw, nb, nt
    return w, b


@dataclass
class RuleEnsemble:
    """Rules and linear terms with their weights; `names` are the statistics' columns."""

    names: list[str]
    rules: list[tuple[Rule, float]]
    linear: list[tuple[int, float, float, float]]  # statistic, low, high, weight per unit
    intercept: float

    @classmethod
    def fit(cls, x: np.ndarray, y: np.ndarray, names: list[str], penalty: float = 0.001) -> RuleEnsemble:
        if len(y) == 0 or y.min() == y.max():
            share = (y.sum() + 0.5) / (len(y) + 1) if len(y) else 0.5
            return cls(names, [], [], float(np.log(share / (1 - share))))
        rules = boosted_rules(x, y)
        low, high = np.quantile(x, 0.025, axis=0), np.quantile(x, 0.975, axis=0)
        scale = np.maximum(np.clip(x, low, high).std(axis=0), 1e-9)
        made = [holds(r, x) for r in rules]
        z = np.concatenate([np.stack(made, axis=1).astype(np.float64) if made else np.zeros((len(y), 0)), 0.4 * np.clip(x, low, high) / scale], axis=1)
        mean = z.mean(axis=0)
        w, b = lasso_logistic(z - mean, y, penalty)
        k = len(rules)
        return cls(names, [(r, float(v)) for r, v in zip(rules, w[:k], strict=True) if v], [(j, float(low[j]), float(high[j]), float(0.4 * v / scale[j])) for j, v in enumerate(w[k:]) if v], float(b - mean @ w))

    def predict(self, x: np.ndarray) -> np.ndarray:
        m = np.full(len(x), self.intercept)
        for r, w in self.rules:
            m += w * holds(r, x)
        for j, lo, hi, w in self.linear:
            m += w * np.clip(x[:, j], lo, hi)
        return 1 / (1 + np.exp(-m))

    def column(self) -> Column:
        """The score as one expression over the statistics' columns."""
        terms = [F.lit(self.intercept)]
        for rule, w in self.rules:
            test = F.lit(True)
            for j, cut, above in rule:
                c = F.col(self.names[j])
                test = test & ((c > cut) if above else (c <= cut))
            terms.append(F.when(test, F.lit(w)).otherwise(F.lit(0.0)))
        terms += [F.lit(w) * F.greatest(F.lit(lo), F.least(F.lit(hi), F.col(self.names[j]))) for j, lo, hi, w in self.linear]
        while len(terms) > 1:  # a balanced sum keeps the expression tree shallow
            terms = [terms[i] + terms[i + 1] if i + 1 < len(terms) else terms[i] for i in range(0, len(terms), 2)]
        return F.lit(1.0) / (F.lit(1.0) + F.exp(-terms[0]))


def training_rows(docs: DataFrame, labels: DataFrame, label_cols: list[str], max_rows: int, folds: int | None, id_col: str = "doc_id") -> DataFrame:
    """At most `max_rows` labelled ids (least hash first), each once, with their labels; rows of the held-out fold 0 never.
    A label is taken only where it is 0 or 1; ids with differing labels take the larger."""
    known = labels.filter(F.col(id_col).isNotNull())
    if folds:
        known = known.filter(F.crc32(F.col(id_col).cast("string")) % folds != 0)
    for c in label_cols:
        known = known.filter(F.col(c).isin(0, 1))
    once = known.groupBy(F.col(id_col).cast("bigint").alias("id")).agg(*[F.max(c).cast("int").alias(c) for c in label_cols])
    return least_hashed(once, max_rows, "id")


def text_statistics(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    schema = f"{id_col} bigint, " + ", ".join(f"{n} double" for n in NAMES)
    return docs.select(F.col(id_col).cast("bigint").alias(id_col), text_col).mapInArrow(tidy(lambda b: statistic_batches(b, id_col)), schema)


def fit_quality(docs: DataFrame, labels: DataFrame, max_rows: int = 20_000, folds: int | None = 5, label_col: str = "quality", id_col: str = "doc_id", text_col: str = "text") -> RuleEnsemble:
    """Fit on the bounded sample; its texts are found by a join with at most `max_rows` ids and measured where they lie."""
    sample = {r["id"]: r[label_col] for r in training_rows(docs, labels, [label_col], max_rows, folds, id_col).collect()}
    picked = docs.select(F.col(id_col).cast("bigint").alias(id_col), text_col).join(F.broadcast(docs.sparkSession.createDataFrame([(i,) for i in sample] or [(None,)], f"{id_col} bigint")), id_col, "left_semi")
    once = text_statistics(picked, id_col, text_col).groupBy(id_col).agg(F.min(F.struct(*NAMES)).alias("x"))  # of repeated ids the least
    rows = {r[0]: tuple(r[1]) for r in once.collect()}  # at most max_rows rows of doubles
    x = np.array([rows[i] for i in sorted(rows)], dtype=np.float64).reshape(-1, len(NAMES))
    return RuleEnsemble.fit(x, np.array([sample[i] for i in sorted(rows)], dtype=np.float64), NAMES)


def score_quality(docs: DataFrame, labels: DataFrame, threshold: float = 0.3, folds: int = 5, max_rows: int = 20_000, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: id, held_out, score, predicted (1 from the threshold). Rows without an id are held out."""
    model = fit_quality(docs, labels, max_rows, folds, "quality", id_col, text_col)
    scored = text_statistics(docs, id_col, text_col).select(id_col, F.coalesce(F.crc32(F.col(id_col).cast("string")) % folds == 0, F.lit(True)).alias("held_out"), model.column().alias("score"))
    return scored.withColumn("predicted", (F.col("score") >= threshold).cast("int"))


def keep_quality(docs: DataFrame, labels: DataFrame, threshold: float = 0.3, max_rows: int = 20_000, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents whose score reaches the threshold, with all their columns; nothing is shuffled."""
    model = fit_quality(docs, labels, max_rows, None, "quality", id_col, text_col)
    kind = "struct<" + ",".join(f"{n}:double" for n in NAMES) + ">"

    @F.pandas_udf(kind)
    def measured(texts: pd.Series) -> pd.DataFrame:
        return pd.DataFrame([statistics(t) for t in texts], columns=NAMES, dtype="float64")

    inner = "__statistics"
    while inner in docs.columns:
        inner += "_"
    model.names = [f"{inner}.{n}" for n in NAMES]
    return docs.withColumn(inner, measured(F.col(text_col))).filter(model.column() >= threshold).drop(inner)
