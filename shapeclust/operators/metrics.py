"""Cluster quality against labels, from contingency counts: no pairs of series are ever formed."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def contingency(df: DataFrame, pred: str = "cluster", label: str = "label") -> DataFrame:
    """(pred, label, n, level): cells (level 0), margins by cluster (1) and by class (2), and the total (3)."""
    rows = df.filter(F.col(pred).isNotNull() & F.col(label).isNotNull()).select(F.col(pred).alias("p"), F.col(label).alias("l"))
    return rows.cube("p", "l").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("level"))


def _pairs(c):
    return c * (c - 1) / 2


def scores(df: DataFrame, pred: str = "cluster", label: str = "label") -> DataFrame:
    """One row: rand_index, adjusted_rand_index, nmi (arithmetic mean of entropies). Two trivial partitions agree: 1."""
    cube = contingency(df, pred, label)
    n = F.col("n").cast("double")

    def over(level, value):
        return F.sum(F.when(F.col("level") == level, value).otherwise(0.0))

    e = cube.agg(over(0, _pairs(n)).alias("s"), over(1, _pairs(n)).alias("a"), over(2, _pairs(n)).alias("b"), over(3, _pairs(n)).alias("t"), over(3, n).alias("n"), *[over(i, n * F.ln(n)).alias(f"h{i}") for i in range(3)])
    s, a, b, t, total = (F.col(x) for x in ("s", "a", "b", "t", "n"))
    chance = a * b / t
    hp, hl = F.ln(total) - F.col("h1") / total, F.ln(total) - F.col("h2") / total
    mutual = F.ln(total) + (F.col("h0") - F.col("h1") - F.col("h2")) / total
    ari = F.when((a + b) / 2 == chance, 1.0).otherwise((s - chance) / ((a + b) / 2 - chance))
    return e.select(
        F.when(t > 0, (t + 2 * s - a - b) / t).otherwise(1.0).alias("rand_index"), F.when(t > 0, ari).otherwise(1.0).alias("adjusted_rand_index"), F.when(hp + hl <= 1e-12, 1.0).otherwise(2 * mutual / (hp + hl)).alias("nmi")
    )


def rand_index(df: DataFrame, pred: str = "cluster", label: str = "label") -> DataFrame:
    return scores(df, pred, label).select("rand_index")


def adjusted_rand_index(df: DataFrame, pred: str = "cluster", label: str = "label") -> DataFrame:
    return scores(df, pred, label).select("adjusted_rand_index")


def normalized_mutual_info(df: DataFrame, pred: str = "cluster", label: str = "label") -> DataFrame:
    return scores(df, pred, label).select("nmi")


def inertia(assignment: DataFrame) -> DataFrame:
    """Per cluster: members and the sum of their distances."""
    return assignment.groupBy("cluster").agg(F.count(F.lit(1)).alias("members"), F.sum("dist").alias("inertia"))


def rand_index_of(pred: list, label: list) -> float:
    """By definition, over all pairs: for tests."""
    n = len(pred)
    agree = sum((pred[i] == pred[j]) == (label[i] == label[j]) for i in range(n) for j in range(i))
    return agree / math.comb(n, 2) if n > 1 else 1.0
