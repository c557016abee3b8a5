"""Five small learned representations in numpy, each followed by the shared k-means protocol.

The originals need a deep-learning library and are far larger; these keep what names each of them (its architecture and its
loss) at a size that trains in seconds, with gradients from the reverse-mode `Tensor` below. They are fitted on at most
`MOST` series (a documented bound, those of least hashed id) and applied to all.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np

from ..functions import kernels as K

MOST = 512
#: Series that a trained map takes at once: its intermediate values are many times theirs.
ROWS = 512


class Tensor:
    """A value with the way back to its inputs; broadcasting operators. What is fixed, or made of fixed values only, gets no
    gradient."""

    def __init__(self, value, back=(), fixed=False):
        self.v, self.back, self.grad = np.asarray(value, dtype=np.float64), back, None
        self.fixed = fixed or (bool(back) and all(p.fixed for p, _ in back))

    def _send(self, g):
        while g.ndim > self.v.ndim:
            g = g.sum(axis=0)
        for a, n in enumerate(self.v.shape):
            if n == 1 and g.shape[a] != 1:
                g = g.sum(axis=a, keepdims=True)
        self.grad = g if self.grad is None else self.grad + g

    def backward(self):
        order, seen, stack = [], set(), [(self, False)]
        while stack:
            t, done = stack.pop()
            if done:
                order.append(t)
            elif id(t) not in seen:
                seen.add(id(t))
                stack.append((t, True))
                stack += [(p, False) for p, _ in t.back if not p.fixed]
        self.grad = np.ones_like(self.v)
        for t in reversed(order):
            for p, f in t.back:
                if not p.fixed:
                    p._send(f(t.grad))

    def __add__(self, o):
        o = lift(o)
        return Tensor(self.v + o.v, [(self, lambda g: g), (o, lambda g: g)])

    def __mul__(self, o):
        o = lift(o)
        return Tensor(self.v * o.v, [(self, lambda g: g * o.v), (o, lambda g: g * self.v)])

    def __sub__(self, o):
        return self + lift(o) * -1.0

    def __matmul__(self, o):
        return Tensor(self.v @ o.v, [(self, lambda g: g @ np.swapaxes(o.v, -1, -2)), (o, lambda g: np.swapaxes(self.v, -1, -2) @ g)])

    def __getitem__(self, key):
        def spread(g):
            out = np.zeros_like(self.v)
            np.add.at(out, key, g)
            return out

        return Tensor(self.v[key], [(self, spread)])

    def sum(self, axis=None):
        if axis is None:
            return Tensor(self.v.sum(), [(self, lambda g: np.broadcast_to(g, self.v.shape))])
        return Tensor(self.v.sum(axis=axis, keepdims=True), [(self, lambda g: np.broadcast_to(g, self.v.shape))])

    def mean(self):
        return self.sum() * (1.0 / self.v.size)

    def map(self, value, slope):
        return Tensor(value, [(self, lambda g: g * slope)])

    def tanh(self):
        t = np.tanh(self.v)
        return self.map(t, 1 - t * t)

    def relu(self):
        return self.map(np.maximum(self.v, 0), (self.v > 0).astype(np.float64))

    def exp(self):
        e = np.exp(self.v)
        return self.map(e, e)

    def log(self):
        return self.map(np.log(self.v), 1 / self.v)

    def power(self, p: float):
        return self.map(self.v**p, p * self.v ** (p - 1))

    def sigmoid(self):
        s = 1 / (1 + np.exp(-np.clip(self.v, -40, 40)))
        return self.map(s, s * (1 - s))

    def max(self, axis: int):
        at = np.expand_dims(self.v.argmax(axis=axis), axis)

        def spread(g):
            out = np.zeros_like(self.v)
            np.put_along_axis(out, at, np.expand_dims(g, axis), axis)
            return out

        return Tensor(np.take_along_axis(self.v, at, axis).squeeze(axis), [(self, spread)])


def lift(x) -> Tensor:
    return x if isinstance(x, Tensor) else Tensor(x, fixed=True)


class Adam:
    """All weights become views of one array."""

    def __init__(self, weights: list[Tensor], rate: float):
        self.weights, self.rate, self.t = weights, rate, 0
        self.flat, at = np.concatenate([w.v.ravel() for w in weights]), 0
        for w in weights:
            w.v, at = self.flat[at : at + w.v.size].reshape(w.v.shape), at + w.v.size
        self.m, self.s = np.zeros_like(self.flat), np.zeros_like(self.flat)

    def step(self, loss: Tensor) -> None:
        for w in self.weights:
            w.grad = None
        loss.backward()
        self.t += 1
        g = np.concatenate([np.zeros(w.v.size) if w.grad is None else w.grad.ravel() for w in self.weights])
        self.m *= 0.9
        self.m += 0.1 * g
        self.s *= 0.999
        g *= g
        g *= 0.001
        self.s += g
        step, scale = self.m / (1 - 0.9**self.t), self.s / (1 - 0.999**self.t)
        np.sqrt(scale, out=scale)
        scale += 1e-8
        step *= self.rate
        step /= scale
        self.flat -= step


def dense(rng, a: int, b: int) -> list[Tensor]:
    return [Tensor(rng.normal(size=(a, b)) * np.sqrt(2 / (a + b))), Tensor(np.zeros((1, b)))]


def _coder(rng, size: int, hidden: int, code: int):
    """(weights, encode, decode) of a two-layer autoencoder."""
    w = [*dense(rng, size, hidden), *dense(rng, hidden, code), *dense(rng, code, hidden), *dense(rng, hidden, size)]
    return w, lambda x: (x @ w[0] + w[1]).tanh() @ w[2] + w[3], lambda z: (z @ w[4] + w[5]).tanh() @ w[6] + w[7]


def _batches(rng, n: int, size: int, steps: int):
    for _ in range(steps):
        yield rng.permutation(n)[:size]


def _gaps(z: Tensor, centres: Tensor) -> Tensor:
    """Squared distances (n, k)."""
    n, k, p = len(z.v), len(centres.v), z.v.shape[1]
    flat = Tensor(z.v.reshape(n, 1, p), [(z, lambda g: g.reshape(n, p))]) - Tensor(centres.v.reshape(1, k, p), [(centres, lambda g: g.reshape(k, p))])
    out = (flat * flat).sum(axis=2)
    return Tensor(out.v.reshape(n, k), [(out, lambda g: g.reshape(n, k, 1))])


def clustering_autoencoder(x: np.ndarray, k: int, seed: int, steps: int = 200, code: int = 8) -> Callable:
    """Reconstruction first; then soft assignments to centres (Student kernel) are drawn to their sharpened selves."""
    rng, flat = np.random.default_rng(seed), x.reshape(len(x), -1)
    w, encode, decode = _coder(rng, flat.shape[1], 32, code)
    opt = Adam(w, 5e-3)
    for rows in _batches(rng, len(x), 64, steps):
        gap = decode(encode(lift(flat[rows]))) - flat[rows]
        opt.step((gap * gap).mean())
    z = encode(lift(flat)).v
    centres = Tensor(z[rng.permutation(len(z))[:k]].copy())
    opt = Adam([*w, centres], 2e-3)
    for rows in _batches(rng, len(x), 128, steps // 2):
        code_of = encode(lift(flat[rows]))
        q = (_gaps(code_of, centres) + 1.0).power(-1)
        q = q * q.sum(axis=1).power(-1)
        sharp = q.v**2 / np.maximum(q.v.sum(axis=0), 1e-9)
        sharp /= sharp.sum(axis=1, keepdims=True)
        gap = decode(code_of) - flat[rows]
        opt.step((gap * gap).mean() - (q.log() * sharp).sum() * (0.1 / len(rows)))
    return lambda y: encode(lift(y.reshape(len(y), -1))).v


def map_autoencoder(x: np.ndarray, k: int, seed: int, steps: int = 250, code: int = 8) -> Callable:
    """Codes are drawn to the nearest unit of a self-organising line of 2k units and, less, to its neighbours; both the code
    and the unit are decoded."""
    rng, flat = np.random.default_rng(seed), x.reshape(len(x), -1)
    w, encode, decode = _coder(rng, flat.shape[1], 32, code)
    units = Tensor(rng.normal(size=(2 * k, code)) * 0.1)
    opt = Adam([*w, units], 5e-3)
    for rows in _batches(rng, len(x), 64, steps):
        z = encode(lift(flat[rows]))
        gaps = _gaps(z, units)
        best = gaps.v.argmin(axis=1)
        near = np.exp(-((np.arange(2 * k)[None] - best[:, None]) ** 2) / 0.5)
        one, two = decode(z) - flat[rows], decode(units[best]) - flat[rows]
        opt.step((one * one).mean() + (two * two).mean() + (gaps * near).sum() * (0.2 / len(rows)))
    return lambda y: encode(lift(y.reshape(len(y), -1))).v


def _convolved_top(x: np.ndarray, w: list[Tensor], gap: int) -> Tensor:
    """Causal dilated convolution of (n, d, l) with taps w[:-1] (d, f), then relu; the greatest value over time: (n, f). Only
    the times of the greatest values have a part in the gradient."""
    taps, bias, (n, d, length) = w[:-1], w[-1], x.shape
    late = np.zeros((len(taps), d, n, length))
    for i in range(len(taps)):
        if i * gap < length:
            late[i, :, :, i * gap :] = x[:, :, : length - i * gap].transpose(1, 0, 2)
    sums = (np.concatenate([t.v for t in taps]).T @ late.reshape(len(taps) * d, -1)).reshape(-1, n, length)
    at = sums.argmax(axis=-1)  # f, n
    top = np.take_along_axis(sums, at[..., None], -1)[..., 0].T + bias.v
    positive = top > 0

    def of_tap(i):
        return lambda g: np.einsum("dfn,nf->df", late[i][:, np.arange(n)[None], at], g * positive)

    return Tensor(np.where(positive, top, 0), [*((t, of_tap(i)) for i, t in enumerate(taps)), (bias, lambda g: g * positive)])


def triplet_convolution(x: np.ndarray, k: int, seed: int, steps: int = 60, size: int = 24) -> Callable:
    """Dilated convolutions, the greatest value over time, a linear code; a window's code is near that of a part of itself
    and far from those of other series' windows (logistic triplet loss)."""
    rng, (_, d, length) = np.random.default_rng(seed), x.shape
    branches = [([*(Tensor(rng.normal(size=(d, size)) / np.sqrt(3 * d)) for _ in range(3)), Tensor(np.zeros((1, size)))], gap) for gap in (1, 2, 4, 8) if 2 * gap < length]
    branches = branches or [([Tensor(rng.normal(size=(d, size)) / np.sqrt(d)), Tensor(np.zeros((1, size)))], 1)]
    last = [dense(rng, size, 16) for _ in branches]

    def encode(y: np.ndarray) -> Tensor:
        out = None
        for (w, gap), (a, b) in zip(branches, last, strict=True):
            part = _convolved_top(y, w, gap) @ a + b
            out = part if out is None else out + part
        return out

    opt = Adam([t for w, _ in branches for t in w] + [t for pair in last for t in pair], 3e-3)
    wide = max(2, length // 2)
    for rows in _batches(rng, len(x), 32, steps if len(x) > 1 else 0):
        at = int(rng.integers(0, length - wide + 1))
        inner = max(2, wide // 2)
        off = at + int(rng.integers(0, wide - inner + 1))
        anchor, part, other = encode(x[rows][:, :, at : at + wide]), encode(x[rows][:, :, off : off + inner]), encode(x[np.roll(rows, 1)][:, :, at : at + wide])
        opt.step(((anchor * part).sum(axis=1).sigmoid() + 1e-9).log().mean() * -1.0 - (((anchor * other).sum(axis=1) * -1.0).sigmoid() + 1e-9).log().mean())
    return lambda y: np.concatenate([encode(y[a : a + 64]).v for a in range(0, max(1, len(y)), 64)])  # convolutions that stay in the cache


def _gated(x: np.ndarray, gate: list[Tensor], new: list[Tensor]) -> Tensor:
    """The states (t, n, size) of a gated recurrent pass over x (t, n, d); each weight's rows are the input's, then the last
    state's."""
    (t, n, d), size = x.shape, gate[1].v.shape[1]
    w = np.concatenate([gate[0].v, new[0].v], axis=1)
    given = x @ w[:d] + np.concatenate([gate[1].v, new[1].v], axis=1)
    h, z, u = np.zeros((t + 1, n, size)), np.empty((t, n, size)), np.empty((t, n, size))
    for i in range(t):
        a = given[i] + h[i] @ w[d:]
        z[i] = 1 / (1 + np.exp(-np.clip(a[:, :size], -40, 40)))
        u[i] = np.tanh(a[:, size:])
        h[i + 1] = h[i] + z[i] * (u[i] - h[i])
    found: list = []

    def back(g):
        if not found or found[0] is not g:
            slope, later = np.empty((t, n, 2 * size)), np.zeros((n, size))
            up, across = (u - h[:-1]) * z * (1 - z), z * (1 - u * u)
            for i in range(t - 1, -1, -1):
                later = later + g[i]
                slope[i, :, :size], slope[i, :, size:] = later * up[i], later * across[i]
                later = later * (1 - z[i]) + slope[i] @ w[d:].T
            flat = slope.reshape(t * n, -1)
            both = np.concatenate([x.reshape(t * n, d).T @ flat, h[:-1].reshape(t * n, size).T @ flat])
            found[:] = [g, both, flat.sum(axis=0, keepdims=True)]
        return found[1:]

    return Tensor(h[1:], [(gate[0], lambda g: back(g)[0][:, :size]), (gate[1], lambda g: back(g)[1][:, :size]), (new[0], lambda g: back(g)[0][:, size:]), (new[1], lambda g: back(g)[1][:, size:])])


def recurrent_attention(x: np.ndarray, k: int, seed: int, steps: int = 80, size: int = 12, points: int = 24) -> Callable:
    """A gated recurrent pass over `points` resampled times; attention over its states gives the code, from which the
    channels' resampled values are rebuilt."""
    rng, d = np.random.default_rng(seed), x.shape[1]

    def sampled(y: np.ndarray) -> np.ndarray:
        return y[:, :, np.linspace(0, y.shape[2] - 1, points).round().astype(int)] if y.shape[2] > points else y

    t = sampled(x).shape[2]
    gate, new = dense(rng, d + size, size), dense(rng, d + size, size)
    score, out = dense(rng, size, 1), dense(rng, size, d * t)

    def encode(y: np.ndarray) -> Tensor:
        states = _gated(np.ascontiguousarray(y.transpose(2, 0, 1)), gate, new)
        weight = (states @ score[0] + score[1]).tanh().exp()
        first = lambda z: Tensor(z.v[0], [(z, lambda g: g[None])])
        return first((states * weight).sum(axis=0)) * first(weight.sum(axis=0)).power(-1)

    opt = Adam([*gate, *new, *score, *out], 1e-2)
    y = sampled(x)
    for rows in _batches(rng, len(x), 48, steps):
        gap = encode(y[rows]) @ out[0] + out[1] - y[rows].reshape(len(rows), -1)
        opt.step((gap * gap).mean())
    return lambda v: encode(sampled(v)).v


def _beside(a: Tensor, b: Tensor) -> Tensor:
    n = a.v.shape[1]
    return Tensor(np.concatenate([a.v, b.v], axis=1), [(a, lambda g: g[:, :n]), (b, lambda g: g[:, n:])])


def graph_autoencoder(x: np.ndarray, k: int, seed: int, steps: int = 150, code: int = 8) -> Callable:
    """Channels are nodes of a graph weighted by their mean absolute correlation; each channel's code is a mix over its
    neighbours, decoded both into the channel and, by products of codes, into the graph."""
    rng, (_, d, length) = np.random.default_rng(seed), x.shape
    y = K.znorm(x)
    links = np.abs(np.einsum("ncl,nml->cm", y, y)) / (len(y) * length) + np.eye(d)
    mix = links / links.sum(axis=1, keepdims=True)
    goal = links / links.max()
    w = [*dense(rng, length, 24), *dense(rng, 24, code), *dense(rng, code, length)]

    def encode(v: np.ndarray) -> Tensor:
        first = (lift(mix @ v) @ w[0] + w[1]).tanh()
        return lift(mix[None]) @ first @ w[2] + w[3]

    opt = Adam(w, 5e-3)
    for rows in _batches(rng, len(x), 48, steps):
        z = encode(x[rows])
        gap = z @ w[4] + w[5] - x[rows]
        turned = Tensor(np.swapaxes(z.v, 1, 2), [(z, lambda g: np.swapaxes(g, 1, 2))])
        edge = (z @ turned).sigmoid() - goal
        opt.step((gap * gap).mean() + (edge * edge).mean() * 0.1)
    return lambda v: encode(v).v.reshape(len(v), -1)


MODELS = {"clustering_autoencoder": clustering_autoencoder, "map_autoencoder": map_autoencoder, "triplet_convolution": triplet_convolution, "recurrent_attention": recurrent_attention, "graph_autoencoder": graph_autoencoder}


def fit(name: str, ids: np.ndarray, x: np.ndarray, k: int, seed: int) -> Callable:
    """The trained map from (n, channels, length) to (n, p)."""
    from .cluster import mix_ids

    chosen = np.sort(np.argsort(mix_ids(ids, 7), kind="stable")[:MOST])
    return MODELS[name](x[chosen], k, seed)


def clusters(name: str, ids: np.ndarray, x: np.ndarray, k: int, seed: int, max_iter: int = 20) -> np.ndarray:
    from .local import vector_kmeans

    f = fit(name, ids, x, k, seed)
    v = np.concatenate([f(np.asarray(x[a : a + ROWS])) for a in range(0, max(1, len(x)), ROWS)])
    std = v.std(axis=0)
    return vector_kmeans(ids, (v - v.mean(axis=0)) / np.where(std > 1e-9, std, 1), k, seed, max_iter)
