"""Clustering methods as distance plus additive centroid update.

A method assigns a batch of series to the current state (an array led by the cluster axis) and turns the batch into
partial sums per cluster. Partial sums add up over tasks in any order, so one scan of the data per iteration serves both
steps; `finish` turns the totals into the next state on the driver.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from ..functions import kernels as K


def pick(dist: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Nearest cluster by rounded distance (ties: the lowest number), and that distance."""
    rounded = np.round(dist, K.DECIMALS)
    own = rounded.argmin(axis=1)
    return own, rounded[np.arange(len(own)), own]


def add_by_cluster(own: np.ndarray, values: np.ndarray, k: int) -> np.ndarray:
    out = np.zeros((k, *values.shape[1:]))
    for c in np.unique(own):
        out[c] = values[own == c].sum(axis=0)
    return out


@dataclass
class Method:
    """Base: lock-step distance and mean, which is k-means."""

    needs_znorm = False

    def shape(self, d: int, length: int) -> tuple[int, ...]:
        """Of the partial sums of one cluster."""
        return (d, length)

    def start(self, k: int, d: int, length: int) -> np.ndarray:
        return np.zeros((k, d, length))

    def assign(self, x: np.ndarray, state: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(cluster, lag per series and channel, distance)"""
        own, dist = K.euclid_nearest(x, state)
        return own, np.zeros(x.shape[:2], dtype=np.int64), dist

    def accumulate(self, x: np.ndarray, own: np.ndarray, lag: np.ndarray, state: np.ndarray) -> np.ndarray:
        return add_by_cluster(own, x, len(state))

    def finish(self, total: np.ndarray, count: np.ndarray, state: np.ndarray) -> np.ndarray:
        return total / np.maximum(count, 1)[:, None, None]


class LockstepKMeans(Method):
    """k-means on one channel or many."""


@dataclass
class SumCentroid(Method):
    """Sliding distance with the normalised sum of aligned members; distance and centroid each joint or split."""

    distance: str = "joint"
    centroid: str = "joint"
    znorm_members: str = "joint"
    znorm_centroid: str = "joint"
    needs_znorm = True

    def assign(self, x, state):
        own, lag, best = K.sliding_nearest(x, state, self.distance == "joint")
        return own, np.broadcast_to(lag[:, None], x.shape[:2]) if lag.ndim == 1 else lag, best

    def accumulate(self, x, own, lag, state):
        return add_by_cluster(own, K.aligned_members(x, lag, self.znorm_members), len(state))

    def finish(self, total, count, state):
        return K.finish_centroid(total, self.centroid, self.znorm_centroid)


def oriented(v: np.ndarray, total: np.ndarray) -> np.ndarray:
    """An eigenvector on the side of the members' sum; where that is orthogonal, with its largest component positive."""
    side = v @ total
    if abs(side) <= 1e-9 * np.sqrt(total @ total):
        side = v[np.abs(v).argmax()]
    return v if side >= 0 else -v


@dataclass
class ScatterCentroid(SumCentroid):
    """Centroids per channel from the scatter matrix of the aligned members. Partial sums hold the matrix and, as a last
    row, the members' sum; where they are too large, or their decomposition too long for the driver, the clusterer deals
    the members by cluster and channel (see `ShapeClusterer`) and each task adds and decomposes its own."""

    centroid: str = "split"

    def shape(self, d, length):
        return (d, length + 1, length)

    def members(self, x, lag):
        raise NotImplementedError

    def finish_channel(self, scatter: np.ndarray, total: np.ndarray, count: int) -> np.ndarray:
        raise NotImplementedError

    def accumulate(self, x, own, lag, state):
        y = self.members(x, lag)
        out = np.zeros((len(state), *self.shape(*x.shape[1:])))
        for c in np.unique(own):
            mine = y[own == c].transpose(1, 0, 2)
            out[c, :, :-1] = mine.transpose(0, 2, 1) @ mine
            out[c, :, -1] = mine.sum(axis=1)
        return out

    def finish(self, total, count, state):
        out = np.zeros_like(state)
        for c in np.flatnonzero(count):
            for d in range(state.shape[1]):
                out[c, d] = self.finish_channel(total[c, d, :-1], total[c, d, -1], int(count[c]))
        return out


@dataclass
class EigenCentroid(ScatterCentroid):
    """The sliding distances with the leading eigenvector of the centred scatter, per channel; joint only for one channel."""

    solver: str = "eigh"

    def members(self, x, lag):
        return K.znorm(K.shift(x, lag), "channel")

    def finish_channel(self, scatter, total, count):
        v = K.leading_vector(scatter, None if self.solver == "eigh" else total / max(1e-12, np.linalg.norm(total)), self.solver)
        return K.znorm(oriented(v, total)[None])[0]


@dataclass
class SpectralCentroid(ScatterCentroid):
    """Distance free of scale and shift; the centroid minimises the members' mean squared such distance."""

    needs_znorm = False

    def assign(self, x, state):
        own, lag, best = K.sliding_nearest(x, state, signed=False)
        return own, np.broadcast_to(lag[:, None], x.shape[:2]), best

    def members(self, x, lag):
        y = K.shift(x, lag)
        return y / np.sqrt(np.maximum((y**2).sum(axis=(1, 2), keepdims=True), 1e-12))

    def finish_channel(self, scatter, total, count):
        v = np.linalg.eigh(count * np.eye(len(scatter)) - scatter)[1][:, 0]
        return oriented(v, total) * np.sqrt(max(0.0, np.trace(scatter)))


@dataclass
class Barycentre(Method):
    """DTW with averages along warping paths; `passes` further refinements happen as further iterations."""

    band_pct: float = 100
    mode: str = "joint"

    def shape(self, d, length):
        return (d + 1, length)

    def assign(self, x, state):
        own, best = pick(K.elastic_to_all("dtw", x, state, self.mode == "joint", band_pct=self.band_pct))
        return own, np.zeros(x.shape[:2], dtype=np.int64), best

    def accumulate(self, x, own, lag, state):
        out = np.zeros((len(state), x.shape[1] + 1, x.shape[2]))
        started = state.any(axis=(1, 2))[own]
        fresh = np.flatnonzero(~started)
        out[:, :-1] += add_by_cluster(own[fresh], x[fresh], len(state))
        out[:, -1] += np.bincount(own[fresh], minlength=len(state))[:, None]
        x, own = x[started], own[started]
        pair, i, j = K.matched(K.dtw, state[own], x, band_pct=self.band_pct)
        np.add.at(out, (own[pair][:, None], np.arange(x.shape[1])[None], i[:, None]), x[pair, :, j])
        np.add.at(out, (own[pair], -1, i), 1)
        return out

    def finish(self, total, count, state):
        return total[:, :-1] / np.maximum(total[:, -1:], 1)


@dataclass
class FractionalShape(Barycentre):
    """Sliding distance of fractionally differenced series, with the barycentre update (an approximation: the text gives
    no formula for the fractional-order measure)."""

    alpha: float = 0.5

    def assign(self, x, state):
        dist, _ = K.sliding_to_all(K.znorm(K.fractional(x, self.alpha)), K.znorm(K.fractional(state, self.alpha)))
        own, best = pick(dist)
        return own, np.zeros(x.shape[:2], dtype=np.int64), best


@dataclass
class SubgradientMSM(Method):
    """Move-split-merge distance; centroids step along the subgradient of the differences along optimal paths."""

    c: float = 1.0
    step: float = 0.5

    def shape(self, d, length):
        return (d + 1, length)

    def assign(self, x, state):
        own, best = pick(K.elastic_to_all("msm", x, state, False, c=self.c))
        return own, np.zeros(x.shape[:2], dtype=np.int64), best

    def accumulate(self, x, own, lag, state):
        out = np.zeros((len(state), *self.shape(*x.shape[1:])))
        started = state.any(axis=(1, 2))[own]
        fresh = np.flatnonzero(~started)
        out[:, :-1] -= add_by_cluster(own[fresh], x[fresh], len(state))
        out[:, -1] += np.bincount(own[fresh], minlength=len(state))[:, None]
        x, own = x[started], own[started]
        for d in range(x.shape[1]):
            pair, i, j = K.matched(K.msm, state[own, d : d + 1], x[:, d : d + 1], c=self.c)
            np.add.at(out, (own[pair], d, i), state[own[pair], d, i] - x[pair, d, j])
            np.add.at(out, (own[pair], -1, i), 1 / x.shape[1])
        return out

    def finish(self, total, count, state):
        step = np.where(state.any(axis=(1, 2)), self.step, 1.0)[:, None, None]
        return state - step * total[:, :-1] / np.maximum(total[:, -1:], 1e-9)


@dataclass
class CommonPCA(Method):
    """A projection per cluster from the mean of the members' channel covariances; the distance is what it cannot rebuild."""

    keep: int = 2

    def shape(self, d, length):
        return (d, d)

    def start(self, k, d, length):
        return np.zeros((k, d, min(self.keep, d)))

    def assign(self, x, state):
        y = x - x.mean(axis=-1, keepdims=True)
        whole = (y**2).sum(axis=(1, 2))[:, None]
        inside = np.einsum("ndl,kdp->nkpl", y, state, optimize=True)
        own, best = pick(np.maximum(0, whole - (inside**2).sum(axis=(2, 3))) / y.shape[-1])
        return own, np.zeros(x.shape[:2], dtype=np.int64), best

    def accumulate(self, x, own, lag, state):
        y = x - x.mean(axis=-1, keepdims=True)
        return add_by_cluster(own, np.einsum("ndl,nel->nde", y, y, optimize=True) / x.shape[-1], len(state))

    def finish(self, total, count, state):
        out = np.zeros_like(state)
        for c in range(len(state)):
            v = np.linalg.eigh(total[c] / max(1, count[c]))[1][:, ::-1][:, : state.shape[2]]
            big = np.abs(v).argmax(axis=0)
            out[c] = v * np.sign(v[big, np.arange(v.shape[1])])
        return out
