"""A run-length index over many short sequences, and matching statistics streamed against it in lockstep.

The Burrows-Wheeler transform of the sequences is kept as runs: where each begins, its symbol, where its first row goes
when a symbol is prepended, and the suffix-array values at both of its ends. Streaming a pattern from right to left
keeps one row, one occurrence and the match length; where the symbol to prepend is not the row's, the nearest runs of
that symbol above and below offer their sampled ends, and the one with the longer common extension is taken. All
patterns of a batch advance together.
"""

from __future__ import annotations

import numpy as np


def suffix_array(text: np.ndarray, depth: int = 4) -> tuple[np.ndarray, np.ndarray]:
    """The suffixes' order, and their ranks by the first 2^i symbols, the largest such power up to `depth` (4 at least).

    Four symbols of 16 bits are sorted at once, then ranks are doubled in length, sorting only suffixes that are still
    tied. The end marks are distinct, so all suffixes differ in the end.
    """
    n, step = len(text), 4
    if n and int(text.max()) >= 1 << 16:
        raise ValueError("too many symbols for one index")
    key = text.astype(np.uint64) << np.uint64(48)
    for ahead in range(1, 4):
        key[: max(0, n - ahead)] |= text[ahead:].astype(np.uint64) << np.uint64(48 - 16 * ahead)
    order = np.argsort(key).astype(np.int32)
    slots, tied, rank, kept = np.arange(n, dtype=np.int32), order.copy(), np.zeros(n, dtype=np.uint32), None
    key = key[order]
    while True:
        heads = np.flatnonzero(np.concatenate([np.ones(min(1, len(key)), dtype=bool), key[1:] != key[:-1]]))
        size = np.diff(np.append(heads, len(key)))
        rank[tied] = np.repeat(slots[heads], size)
        if kept is None and 2 * step > depth:
            kept = rank.copy()
        again = np.repeat(size > 1, size)
        slots, tied = slots[again], tied[again]
        if not len(slots):
            return order, rank if kept is None else kept
        after = tied + step
        key = rank[tied].astype(np.uint64) << np.uint64(32)
        key |= np.where(after < n, rank[np.minimum(after, n - 1)] + np.uint32(1), np.uint32(0))
        by = np.argsort(key)
        tied, key = tied[by], key[by]
        order[slots] = tied
        step *= 2


class RunIndex:
    """Index of symbol sequences (arrays of non-negative ints); a distinct end mark below all symbols closes each.
    Positions and symbols take 32 bits, so that the indexes of an executor's tasks fit its memory together."""

    def __init__(self, sequences: np.ndarray, lengths: np.ndarray, window: int = 0, place: np.ndarray | None = None):
        """sequences: all symbols end to end; lengths: of each sequence. With `window`, the rows that agree in that many
        symbols form an interval, which keeps the least `place` (a number per sequence) of its occurrences."""
        m = len(lengths)
        ends = np.cumsum(lengths) + np.arange(m)
        self.text = np.empty(len(sequences) + m, dtype=np.int32)
        inside = np.ones(len(self.text), dtype=bool)
        inside[ends] = False
        self.text[inside], self.text[ends] = sequences + m, np.arange(m)
        self.marks = m
        sa, ranks = suffix_array(self.text, window)
        bwt = self.text[sa - 1]
        self.n = len(sa)
        self.begin = np.flatnonzero(np.concatenate([[True], bwt[1:] != bwt[:-1]]))
        self.symbol = bwt[self.begin].astype(np.int64)
        last = np.append(self.begin[1:], self.n) - 1
        self.last, self.head, self.tail = last, sa[self.begin], sa[last]
        order = np.argsort(bwt, kind="stable")
        forward = np.empty(self.n, dtype=np.int32)
        forward[order] = np.arange(self.n, dtype=np.int32)
        self.forward = forward[self.begin]  # within a run, rows move together
        del order, forward, bwt
        runs = len(self.begin)
        self.by_symbol = np.sort(self.symbol * runs + np.arange(runs))
        self.runs = runs
        if window:
            half = 1 << (window.bit_length() - 1)
            apart = np.zeros(self.n, dtype=bool)
            for ahead in (0, window - half):  # two overlapping halves cover the window
                at = ranks[np.minimum(sa + ahead, self.n - 1)]
                apart[1:] |= at[1:] != at[:-1]
            self.interval = np.cumsum(apart, dtype=np.int32)
            apart[:1] = True
            heads = np.flatnonzero(apart)
            owner = np.repeat(np.asarray(place, dtype=np.int32), lengths + 1)
            self.least = np.minimum.reduceat(owner[sa], heads)

    def common(self, a: np.ndarray, b: np.ndarray, most: np.ndarray) -> np.ndarray:
        """Length of the common extension of text positions a and b, at most `most`."""
        out, live, chunk = np.zeros(len(a), dtype=np.int64), np.flatnonzero(most > 0), np.arange(16)
        while len(live):
            i, j = a[live] + out[live], b[live] + out[live]
            same = self.text[np.minimum(i[:, None] + chunk, self.n - 1)] == self.text[np.minimum(j[:, None] + chunk, self.n - 1)]
            got = np.where(same.all(axis=1), 16, same.argmin(axis=1))
            out[live] += got
            live = live[(got == 16) & (out[live] < most[live])]
        return np.minimum(out, most)

    def matching_statistics(self, patterns: np.ndarray) -> np.ndarray:
        """patterns: one per row, aligned right, -1 where a row has no symbol. Entry (i, x): the longest match of what
        begins at x with anything in the index, cut at the row's end."""
        return self.stream(patterns)[0]

    def stream(self, patterns: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Matching statistics, and the row of the index where each match was found."""
        rows, width = patterns.shape
        out, found = np.zeros((rows, width), dtype=np.int32), np.zeros((rows, width), dtype=np.int32)
        row = np.zeros(rows, dtype=np.int64)
        at = np.full(rows, self.head[0] if self.n else 0, dtype=np.int64)
        length = np.zeros(rows, dtype=np.int64)
        for x in range(width - 1, -1, -1):
            here = np.flatnonzero(patterns[:, x] >= 0)
            if not len(here):
                continue
            c = patterns[here, x].astype(np.int64) + self.marks
            q, run = row[here], np.searchsorted(self.begin, row[here], side="right") - 1
            off = np.flatnonzero(self.symbol[run] != c)
            lost = np.zeros(len(here), dtype=bool)
            if len(off):
                key = c[off] * self.runs + run[off]
                k = np.searchsorted(self.by_symbol, key)
                below, above = self.by_symbol[np.minimum(k, self.runs - 1)], self.by_symbol[np.maximum(k - 1, 0)]
                down, up = (k < self.runs) & (below // self.runs == c[off]), (k > 0) & (above // self.runs == c[off])
                below, above = below % self.runs, above % self.runs
                who = here[off]
                reach = length[who]
                one = np.where(up, self.common(at[who], self.tail[above], np.where(up, reach, 0)), -1)
                two = np.where(down, self.common(at[who], self.head[below], np.where(down, reach, 0)), -1)
                first = one >= two
                run[off] = np.where(first, above, below)
                q[off] = np.where(first, self.last[above], self.begin[below])
                at[who] = np.where(first, self.tail[above], self.head[below])
                length[who] = np.maximum(np.maximum(one, two), 0)
                lost[off] = ~(up | down)
            q = self.forward[run] + q - self.begin[run]
            row[here] = np.where(lost, 0, q)
            at[here] = np.where(lost, self.head[0], at[here] - 1)
            length[here] = np.where(lost, 0, length[here] + 1)
            out[here, x], found[here, x] = length[here], row[here]
        return out, found
