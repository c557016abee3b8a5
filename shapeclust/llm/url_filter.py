"""URL filters: glob rules as one bit-parallel automaton over canonical URLs.

Every glob owns one run of bits, bit i standing for "i symbols matched"; all globs are packed into 64-bit words.
One byte moves all of them: advance = (state << 1) & literal[byte], stay = state & loop[byte]. A batch of URLs moves
in lockstep, longest first, so that the active ones are always a prefix of the arrays.

Edge cases: null, or no '://': host and path are empty and no rule fits, so the default verdict holds. Rows are judged
one by one, repeated rows alike; an empty table gives an empty result; other columns are not touched.
"""

from __future__ import annotations

import re
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

_PARTS = re.compile(r"([^/?#]*)([^?#]*)", re.DOTALL)
_ASCII = {c: c + 32 for c in range(65, 91)}


@dataclass(frozen=True)
class UrlRule:
    verdict: str
    host: str
    path: str

    @property
    def name(self) -> str:
        return self.host + self.path

    @property
    def glob(self) -> str:
        """The rule over '.' + host + path: `*` stays inside the host, `**` runs over anything."""
        return f"*.{self.host}{self.path}**"


def split_url(url: str | None) -> tuple[str, str]:
    """Host (A-Z lower-cased) and path; both empty where there is no '://'."""
    at = url.find("://") if url else -1
    if at < 0:
        return "", ""
    host, path = _PARTS.match(url, at + 3).groups()
    return host.translate(_ASCII), path


class GlobAutomaton:
    """All globs at once. `*` matches any bytes but '/', `**` any bytes, `?` one byte but '/', the rest itself."""

    def __init__(self, globs: Iterable[str]):
        parsed = [re.findall(rb"\*\*|.", g.encode(), re.DOTALL) for g in globs]
        sizes = [sum(t not in (b"*", b"**") for t in p) + 1 for p in parsed]
        self.words = max(1, -(-sum(sizes) // 64))
        bits = np.zeros((256, self.words * 64), dtype=bool)
        loops, start, self.accept, at = bits.copy(), np.zeros(self.words * 64, dtype=bool), [], 0
        no_slash = np.ones(256, dtype=bool)
        no_slash[ord("/")] = False
        for tokens in parsed:
            start[at] = True
            for t in tokens:
                if t == b"**":
                    loops[:, at] = True
                elif t == b"*":
                    loops[:, at] |= no_slash
                else:
                    at += 1
                    bits[:, at] = no_slash if t == b"?" else np.arange(256) == t[0]
            self.accept.append(at)
            at += 1
        self.literal, self.loop = (self._pack(x) for x in (bits, loops))
        self.start = self._pack(start[None])[0]

    def _pack(self, flags: np.ndarray) -> np.ndarray:
        return np.ascontiguousarray(np.packbits(flags, axis=1, bitorder="little")).view("<u8")

    def run(self, texts: list[bytes]) -> np.ndarray:
        """Boolean matrix, texts x globs: which glob matches the whole text."""
        out = np.zeros((len(texts), len(self.accept)), dtype=bool)
        if not texts:
            return out
        size = np.fromiter(map(len, texts), dtype=np.int64, count=len(texts))
        order = np.argsort(-size, kind="stable")
        begin = np.concatenate([[0], np.cumsum(size)[:-1]])[order]
        size, flat = size[order], np.frombuffer(b"".join(texts), dtype=np.uint8)
        state = np.repeat(self.start[None], len(texts), axis=0)
        for i in range(int(size[0])):
            live = int(np.searchsorted(-size, -i, side="left"))
            now, byte = state[:live], flat[begin[:live] + i]
            moved = now << np.uint64(1)
            if self.words > 1:
                moved[:, 1:] |= now[:, :-1] >> np.uint64(63)
            state[:live] = (moved & self.literal[byte]) | (now & self.loop[byte])
        for k, bit in enumerate(self.accept):
            out[order, k] = (state[:, bit // 64] >> np.uint64(bit % 64)) & np.uint64(1)
        return out


def filter_urls(pages: DataFrame, rules: list[UrlRule], default: str = "allow", id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """One row per page: id, host, path, rule (the longest that fits, the first listed among equals; else null), verdict."""
    ranked = sorted(rules, key=lambda r: -len(r.name))
    schema = f"{id_col} bigint, host string, path string, rule string, verdict string"
    names, verdicts = [r.name for r in ranked] + [None], [r.verdict for r in ranked] + [default]

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        automaton = GlobAutomaton(r.glob for r in ranked)
        for batch in batches:
            parts = [split_url(u) for u in batch.column(1).to_pylist()]
            hits = automaton.run([f".{h}{p}".encode() for h, p in parts])
            first = np.where(hits.any(axis=1), hits.argmax(axis=1), len(ranked)) if ranked else np.zeros(len(parts), dtype=int)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).cast(pa.int64()), pa.array([h for h, _ in parts], pa.string()), pa.array([p for _, p in parts], pa.string()), pa.array([names[i] for i in first], pa.string()), pa.array([verdicts[i] for i in first], pa.string())],
                names=[id_col, "host", "path", "rule", "verdict"],
            )

    return pages.select(id_col, url_col).mapInArrow(judge, schema)
