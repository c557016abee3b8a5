"""Planted datasets computed from spark.range without random functions, and the thirty-dataset suite."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import kernels as K
from . import series as S
from .dense import fill_linear

FAMILIES = ["sine", "square", "triangle", "chirp", "bump"]


def noise(*parts):
    """A repeatable value in [-1, 1) from whole numbers: the fraction of a large sine."""
    mixed = sum((F.col(p) if isinstance(p, str) else F.lit(p)) * F.lit(m) for p, m in zip(parts, (12.9898, 78.233, 37.719, 9.131), strict=False))
    wave = F.sin(mixed + F.lit(0.5)) * F.lit(43758.5453)
    return (wave - F.floor(wave)) * 2 - 1


def _shape(family, at):
    """at: position in [0, 1), the shapes fill the middle half."""
    u = (at - 0.25) * 2
    inside = (u >= 0) & (u < 1)
    tau = 2 * 3.141592653589793
    sine = F.sin(u * tau)
    square = F.when(F.sin(u * tau * 2) >= 0, 1.0).otherwise(-1.0)
    triangle = F.lit(1.0) - F.abs(u * 4 - F.floor(u * 2 + 0.5) * 2) * 2
    chirp = F.sin(u * u * tau * 4)
    bump = F.exp(-((u - 0.5) * (u - 0.5)) * 60)
    chosen = F.when(family == 0, sine).when(family == 1, square).when(family == 2, triangle).when(family == 3, chirp).otherwise(bump)
    return F.when(inside, chosen).otherwise(0.0)


def synth(spark: SparkSession, n: int, length: int, channels: int = 1, k: int = 3, max_shift: int = 0, level: float = 0.1, noisy_channels: int = 0, missing_pct: int = 0, seed: int = 0, split_shifts: bool = False, shares: tuple[int, ...] | None = None, shortest: int | None = None) -> DataFrame:
    """Long rows (series_id, channel, t, value, label). Family: id mod k, or by percent `shares`; one shift per series, or
    per channel; trailing `noisy_channels` hold noise only; missing values are null; lengths from `shortest` to `length`."""
    if shares:
        part, bound = (F.col("series_id") * 37 + seed) % 100, 0
        family = F.lit(len(shares) - 1)
        for i, s in reversed(list(enumerate(shares[:-1]))):
            family = F.when(part < sum(shares[: i + 1]), F.lit(i)).otherwise(family)
    else:
        family = F.col("series_id") % k
    base = spark.range(n).select(F.col("id").alias("series_id"), family.cast("int").alias("label"))
    grid = base.select("*", F.explode(F.sequence(F.lit(0), F.lit(channels - 1))).alias("channel")).select("*", F.explode(F.sequence(F.lit(0), F.lit(length - 1))).alias("t"))
    turn = F.col("series_id") * 7919 + (F.col("channel") * 104729 if split_shifts else 0) + seed
    lag = F.pmod(turn, F.lit(2 * max_shift + 1)) - max_shift
    scale = 1 + F.pmod(F.col("series_id") * 31 + seed, F.lit(7)) / 7.0
    at = (F.col("t") - lag) / F.lit(float(length))
    clean = _shape((F.col("label") + F.col("channel")) % len(FAMILIES), at) * scale
    value = F.when(F.col("channel") >= channels - noisy_channels, noise("series_id", "channel", "t", seed) * 2).otherwise(clean + noise("series_id", "channel", "t", seed) * level)
    gone = F.pmod(F.col("series_id") * 13 + F.col("channel") * 29 + F.col("t") * 17 + seed, F.lit(100)) < missing_pct
    rows = grid.select("series_id", "channel", "t", F.when(~gone, value).alias("value"), F.col("label").cast("string").alias("label"))
    if shortest:
        rows = rows.filter(F.col("t") < F.lit(shortest) + F.pmod(F.col("series_id") * 11, F.lit(length - shortest + 1)))
    return rows


def planted(spark: SparkSession, length: int = 100, **options) -> DataFrame:
    """(series_id, channels, label), complete: gaps interpolated, unequal lengths resampled to the longest."""
    rows = synth(spark, length=length, **options)
    labels = rows.select("series_id", "label").distinct()
    long = rows.drop("label")
    if options.get("missing_pct"):
        long = S.fill_linear(long)
    if options.get("shortest"):
        long = S.resample_long(long, length)
    return S.widen(long).join(labels, "series_id")


def _noise_values(*parts) -> np.ndarray:
    wave = np.sin(sum(p * m for p, m in zip(parts, (12.9898, 78.233, 37.719, 9.131), strict=False)) + 0.5) * 43758.5453
    return (wave - np.floor(wave)) * 2 - 1


def planted_values(n: int, length: int = 100, channels: int = 1, k: int = 3, max_shift: int = 0, level: float = 0.1, noisy_channels: int = 0, missing_pct: int = 0, seed: int = 0, split_shifts: bool = False, shares: tuple[int, ...] | None = None, shortest: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(series (n, channels, length), labels) of `planted` in memory, for the suite's small datasets."""
    i, c, t = np.arange(n)[:, None, None], np.arange(channels)[None, :, None], np.arange(length)[None, None]
    label = i[:, 0, 0] % k
    if shares:
        label = np.minimum(np.searchsorted(np.cumsum(shares[:-1]), (i[:, 0, 0] * 37 + seed) % 100, side="right"), len(shares) - 1)
    lag = (i * 7919 + (c * 104729 if split_shifts else 0) + seed) % (2 * max_shift + 1) - max_shift
    u = ((t - lag) / float(length) - 0.25) * 2
    tau, family = 2 * 3.141592653589793, (label[:, None, None] + c) % len(FAMILIES)
    shapes = [np.sin(u * tau), np.where(np.sin(u * tau * 2) >= 0, 1.0, -1.0), 1 - np.abs(u * 4 - np.floor(u * 2 + 0.5) * 2) * 2, np.sin(u * u * tau * 4), np.exp(-((u - 0.5) * (u - 0.5)) * 60)]
    clean = np.where((u >= 0) & (u < 1), np.select([family == f for f in range(4)], shapes[:4], shapes[4]), 0.0) * (1 + (i * 31 + seed) % 7 / 7.0)
    noise = _noise_values(i, c, t, seed)
    x = np.where(c >= channels - noisy_channels, noise * 2, clean + noise * level)
    if missing_pct:
        x = fill_linear(np.where((i * 13 + c * 29 + t * 17 + seed) % 100 < missing_pct, np.nan, x))
    if shortest:
        x = np.array([[K.resample_linear(row[: shortest + s * 11 % (length - shortest + 1)], length) for row in one] for s, one in enumerate(x)])
    return x, label


@dataclass(frozen=True)
class Dataset:
    name: str
    k: int
    view: str | None = None
    label: tuple[str, str, str] | None = None
    options: tuple = ()

    def build(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        """Every labelled series; sampling is left to `preprocess.downsample`."""
        if not self.view:
            return planted(spark, k=self.k, **dict(self.options))
        labels = self.labels(spark, sf_dir)
        return S.series(spark, sf_dir, self.view).join(labels.filter("label is not null"), "series_id")

    def labels(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        """(series_id, label) of a view's series."""
        return S._label(*self.label)(spark, sf_dir) if self.label else S.VIEWS[self.view].label(spark, sf_dir)


def _p(name, k, **options):
    return Dataset(name, k, options=tuple(options.items()))


SUITE = [
    Dataset("supplier_month_region", 5, "series_supplier_month_multi"),
    Dataset("supplier_flags_region", 5, "series_supplier_flags"),
    Dataset("part_month_type", 6, "series_part_month"),
    Dataset("part_month_brand", 25, "series_part_month", ("part", "p_partkey", "p_brand")),
    Dataset("customer_month_segment", 5, "series_customer_month"),
    Dataset("nation_month_region", 5, "series_nation_month"),
    Dataset("embeddings_label", 10, "series_embeddings"),
    Dataset("embeddings_4x16_label", 10, "series_embeddings_4x16"),
    Dataset("document_words_lang", 4, "series_document_words"),
    Dataset("document_letters_lang", 4, "series_document_letters"),
    Dataset("document_words_quality", 2, "series_document_words", ("labels", "doc_id", "quality")),
    Dataset("document_words_toxic", 2, "series_document_words", ("labels", "doc_id", "toxic")),
    *[_p(f"planted_aligned_{i}", 3, n=120, channels=3, level=v) for i, v in enumerate((0.1, 0.5, 1.0))],
    *[_p(f"planted_joint_shift_{v}", 3, n=120, channels=3, max_shift=v, level=0.3) for v in (5, 15, 30)],
    *[_p(f"planted_split_shift_{v}", 3, n=120, channels=3, max_shift=v, level=0.3, split_shifts=True) for v in (5, 15, 30)],
    *[_p(f"planted_noisy_channels_{v}", 5, n=150, channels=6, max_shift=10, level=0.3, noisy_channels=v) for v in (1, 2, 4)],
    *[_p(f"planted_missing_{v}", 5, n=150, channels=2, max_shift=10, level=0.2, missing_pct=v) for v in (10, 30)],
    _p("planted_unequal", 5, n=150, length=167, channels=6, level=0.2, shortest=60),
    _p("planted_unbalanced", 3, n=200, channels=3, max_shift=10, level=0.3, shares=(80, 15, 5)),
    _p("planted_many_channels", 2, n=60, length=64, channels=20, max_shift=6, level=0.3),
    _p("planted_median_shape", 5, n=413, length=167, channels=6, max_shift=20, level=0.3),
]
