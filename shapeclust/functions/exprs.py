"""Column expressions over arrays: everything here stays inside Spark's engine.

A series column is array<array<double>>, channels outside, time inside.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def total(values: Column) -> Column:
    return F.aggregate(values, F.lit(0.0), lambda a, x: a + x)


def mean(values: Column) -> Column:
    return total(values) / F.size(values)


def bind(value: Column, f) -> Column:
    """f(value) with the value computed once: lambda bodies would otherwise compute it again for every element."""
    return F.get(F.transform(F.array(value), f), F.lit(0))


def _spread(values: Column, m: Column) -> Column:
    return F.sqrt(total(F.transform(values, lambda x: (x - m) * (x - m))) / F.size(values))


def deviation(values: Column) -> Column:
    """Population standard deviation."""
    return bind(mean(values), lambda m: _spread(values, m))


def _scaled(values: Column, m: Column, s: Column) -> Column:
    return F.transform(values, lambda x: F.when(s > 1e-12, (x - m) / s).otherwise(F.lit(0.0)))


def znorm(channels: Column, scope: str = "channel") -> Column:
    """z-score per channel, or with one mean and deviation over all values ('series'); constant input gives zeros."""
    if scope == "channel":
        return F.transform(channels, lambda row: bind(mean(row), lambda m: bind(_spread(row, m), lambda s: _scaled(row, m, s))))
    return bind(F.flatten(channels), lambda flat: bind(mean(flat), lambda m: bind(_spread(flat, m), lambda s: F.transform(channels, lambda row: _scaled(row, m, s)))))


def centre_row(row: Column) -> Column:
    return bind(mean(row), lambda m: F.transform(row, lambda x: x - m))


def centre(channels: Column) -> Column:
    """Each channel less its mean: what multiplication by I - 1/L does, without the matrix."""
    return F.transform(channels, centre_row)


def dot(a: Column, b: Column) -> Column:
    return total(F.zip_with(a, b, lambda x, y: x * y))


def norm(a: Column) -> Column:
    return F.sqrt(dot(a, a))


def euclid(a: Column, b: Column) -> Column:
    """Over all channels and times; joint and split are the same."""
    return F.sqrt(total(F.transform(F.zip_with(F.flatten(a), F.flatten(b), lambda x, y: x - y), lambda d: d * d)))


def shift_row(row: Column, lag: Column) -> Column:
    """Delay by lag with zeros moving in."""
    size = F.size(row)
    late = F.concat(F.array_repeat(F.lit(0.0), lag), F.slice(row, F.lit(1), size - lag))
    early = F.concat(F.slice(row, F.lit(1) - lag, size + lag), F.array_repeat(F.lit(0.0), -lag))
    return F.when(lag >= size, F.array_repeat(F.lit(0.0), size)).when(-lag >= size, F.array_repeat(F.lit(0.0), size)).when(lag >= 0, late).otherwise(early)


def shift(channels: Column, lag: Column) -> Column:
    """One lag for all channels."""
    return F.transform(channels, lambda row: shift_row(row, lag))


def shift_each(channels: Column, lags: Column) -> Column:
    """A lag per channel."""
    return F.zip_with(channels, lags, shift_row)


def lagged_product(template: Column, series: Column, lag: Column) -> Column:
    """Sum over t of template[t + lag] * series[t]."""
    size = F.size(series)
    from_t, from_s = F.greatest(lag, F.lit(0)) + 1, F.greatest(-lag, F.lit(0)) + 1
    return dot(F.slice(template, from_t, size - F.abs(lag)), F.slice(series, from_s, size - F.abs(lag)))


def lags(series: Column) -> Column:
    """-(L - 1) .. L - 1"""
    return F.sequence(1 - F.size(series), F.size(series) - 1)


def cross_correlation(template: Column, series: Column) -> Column:
    """All lags of two one-channel arrays, by direct sums: for short series; the kernels use the transform."""
    return F.transform(lags(series), lambda w: lagged_product(template, series, w))


def sliding_joint(a: Column, b: Column) -> Column:
    """struct(dist, shift) by direct sums over channels and lags; ties: the shortest lag, then the positive one."""

    def found(scale):
        def score(w):
            s = total(F.zip_with(a, b, lambda x, y: lagged_product(x, y, w)))
            return F.struct(F.round(F.when(scale > 0, s / scale).otherwise(0.0), 9).alias("s"), (-F.abs(w)).alias("near"), w.alias("w"))

        best = F.array_max(F.transform(lags(F.get(b, F.lit(0))), score))
        return bind(best, lambda x: F.struct((F.lit(1.0) - x["s"]).alias("dist"), F.when(scale > 0, x["w"]).otherwise(0).cast("int").alias("shift")))

    return bind(norm(F.flatten(a)) * norm(F.flatten(b)), found)
