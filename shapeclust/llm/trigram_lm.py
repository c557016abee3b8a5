"""The third order of the language model: the same counting, shards and lookups with two words of context.

Each chunk deals its distinct triples by the hash of their last two words, so a part knows every word before a pair: it
writes the triples' counts and the pairs' numbers of distinct words before them. What it knows of contexts (the first two
words) and of words is dealt by their hashes and written by a second step. Documents are led by two start marks.

Probability of c after a b: (n - D(n)) / n(a b) + g(a b) * P(c | b), with P(c | b) = (k - E(k)) / K(b) + h(b) * P(c) over k distinct
words before the pair, and P(c) as in the second order. Unseen contexts fall back to the next shorter one.
"""

from __future__ import annotations

import struct
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import crc_mod, parallelism, scratch, tidy, whole_groups
from .ngram_lm import _add_up, _eight, _pairs, _part_of, _six, _tight, _token_chunks, _within, _word_part, discounts, map_arrays, pack_pairs, pair_keys, unpack_pairs, write_arrays

_WORD = ["raw", "before", "sum", "one", "two", "more"]
_CONTEXT = ["sum", "one", "two", "more"]
_SUMS = [f"{level}{i}" for level in "fg" for i in (1, 2, 3, 4)]
_TOTALS = [*_SUMS, *[f"e{i}" for i in (1, 2, 3, 4)], "tokens", "vocabulary", "pairs"]


def triples(hashes: np.ndarray, flat: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct triples of word numbers as one number each, the place of each token's, and the numbers' hashes."""
    one, table = _pairs(hashes, flat, bounds)
    two = np.empty_like(one)
    two[1:] = one[:-1]
    two[bounds[:-1]] = len(table) - 1
    if len(table) >= 1 << 21:
        raise ValueError("too many distinct words in a chunk")
    return (two << 42 | one << 21 | flat), table, one


def _split(triple: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    low = (1 << 21) - 1
    return triple >> 42, triple >> 21 & low, triple & low


def hash_table(key: np.ndarray, n: np.ndarray) -> dict[str, np.ndarray]:
    """Sorted keys as a bucket index over their leading bits and the next 32; counts over 254 apart."""
    order = np.argsort(key)
    key, n = key[order], n[order]
    bits = max(1, int(len(key) // 3).bit_length())
    big = np.flatnonzero(n > 254)
    return {"start": _tight(np.searchsorted(key >> np.uint64(64 - bits), np.arange((1 << bits) + 1, dtype=np.uint64))), "rest": ((key << np.uint64(bits)) >> np.uint64(32)).astype(np.uint32), "count": np.minimum(n, 255).astype(np.uint8), "big": big.astype(np.int64), "value": n[big].astype(np.int64)}


def look_up(shard: dict[str, np.ndarray], name: str, key: np.ndarray) -> np.ndarray:
    """Counts of keys in the table `name` of a shard, 0 where there is none."""
    start, rest = shard[f"{name}_start"], shard[f"{name}_rest"]
    bits = (len(start) - 1).bit_length() - 1
    lead, mine = (key >> np.uint64(64 - bits)).astype(np.int64), ((key << np.uint64(bits)) >> np.uint64(32)).astype(np.uint32)
    lo, hi = start[lead].astype(np.int64), start[lead + 1].astype(np.int64)
    found, live = np.full(len(key), -1), np.flatnonzero(lo < hi)
    while len(live):
        same = rest[lo[live]] == mine[live]
        found[live[same]] = lo[live[same]]
        live = live[~same]
        lo[live] += 1
        live = live[lo[live] < hi[live]]
    out, hit = np.zeros(len(key), dtype=np.int64), np.flatnonzero(found >= 0)
    out[hit] = shard[f"{name}_count"][found[hit]]
    large = hit[out[hit] == 255]
    out[large] = shard[f"{name}_value"][np.searchsorted(shard[f"{name}_big"], found[large])]
    return out


def _count(parts: int, chunk: int, learn):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def learnt():
            for b in batches:
                yield b.filter(pa.array([learn(i) for i in b.column(0).to_pylist()], pa.bool_()))

        for _, hashes, flat, bounds in _token_chunks(learnt(), chunk):
            triple, table, _ = triples(hashes, flat, bounds)
            distinct, n = np.unique(triple, return_counts=True)
            a, b, c = (table[x] for x in _split(distinct))
            context, part = pair_keys(a, b), _part_of(pair_keys(b, c), parts)
            order = np.lexsort((c, b, part))
            b, c, n, context, part = b[order], c[order], n[order], context[order], part[order]
            cuts = np.searchsorted(part, np.arange(parts + 1))
            used = [p for p in range(parts) if cuts[p + 1] > cuts[p]]
            for at in range(0, len(used), 64):
                some = used[at : at + 64]
                blobs = []
                for p in some:
                    s = slice(cuts[p], cuts[p + 1])
                    packed = pack_pairs(b[s], c[s], n[s])
                    blobs.append(struct.pack("<I", len(packed)) + packed + context[s].tobytes())
                yield pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), pa.array(blobs, pa.binary())], names=["part", "raw"])

    return run


def _unpack(raw: bytes):
    size = struct.unpack_from("<I", raw)[0]
    b, c, n = unpack_pairs(raw[4 : 4 + size])
    return b, c, np.frombuffer(raw, np.uint64, len(n), 4 + size), n


def _columns(known: np.ndarray) -> bytes:
    return b"".join(struct.pack("<c", t.dtype.char.encode()) + t.tobytes() for t in (_tight(known[:, j]) for j in range(known.shape[1])))


def _read_columns(raw: bytes, at: int, n: int, count: int) -> np.ndarray:
    columns = []
    for _ in range(count):
        kind = np.dtype(chr(raw[at]))
        columns.append(np.frombuffer(raw, kind, n, at + 1).astype(np.int64))
        at += 1 + kind.itemsize * n
    return np.stack(columns, axis=1)


def _shards(uri: str, parts: int, spread: int):
    """Writes a part's triples and pairs; gives what it knows of contexts (kind 0) and words (kind 1), and counts of counts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table, bounds in whole_groups(batches, 1):
            for s, e in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
                part = table.column("part")[s].as_py()
                b, c, context, n = (np.concatenate(x) for x in zip(*(_unpack(r) for r in table.column("raw").slice(s, e - s).to_pylist()), strict=True))
                (b, c, context), n = _add_up([b, c, context], n)
                first = np.flatnonzero(np.concatenate([[True], (b[1:] != b[:-1]) | (c[1:] != c[:-1])]))
                k = np.diff(np.append(first, len(n)))
                shard = {f"triple_{x}": v for x, v in hash_table(pair_keys(context, c), n).items()} | {f"pair_{x}": v for x, v in hash_table(_within(pair_keys(b[first], c[first]), parts), k).items()}
                write_arrays(f"{uri}/grams-{part}", shard)
                (context,), held = _add_up([context], np.stack([n, n == 1, n == 2, n > 2], axis=1).astype(np.int64))
                zero = np.zeros(len(k), np.int64)
                ahead = np.stack([np.add.reduceat(n, first), zero + 1, zero, zero, zero, zero], axis=1)
                after = np.stack([zero, zero, k, k == 1, k == 2, k > 2], axis=1)
                (word,), known = _add_up([np.concatenate([c[first], b[first]])], np.concatenate([ahead, after]).astype(np.int64))
                rows = []
                for kind, key, place, values in ((0, context, _part_of(context, spread), held), (1, word, _word_part(word, spread), known)):
                    order = np.argsort(place, kind="stable")
                    cuts = np.searchsorted(place[order], np.arange(spread + 1))
                    for p in range(spread):
                        mine = order[cuts[p] : cuts[p + 1]]
                        if len(mine):
                            rows.append((kind, p, struct.pack("<I", len(mine)) + (key[mine].tobytes() if kind == 0 else _six(key[mine])) + _columns(values[mine])))
                sums = [int((v == i).sum()) for v in (n, k) for i in (1, 2, 3, 4)]
                yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int32()), pa.array([r[1] for r in rows], pa.int32()), pa.array([r[2] for r in rows], pa.binary()), *(pa.array([x] + [0] * (len(rows) - 1), pa.int64()) for x in sums)], names=["kind", "part", "raw", *_SUMS])

    return run


def _known_shards(uri: str):
    """Adds contexts, or words, up and writes their shard; gives totals."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table, bounds in whole_groups(batches, 2):
            for s, e in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
                kind, part = table.column("kind")[s].as_py(), table.column("part")[s].as_py()
                wide, fields = (8, _CONTEXT) if kind == 0 else (6, _WORD)
                keys, values = [], []
                for raw in table.column("raw").slice(s, e - s).to_pylist():
                    n = struct.unpack_from("<I", raw)[0]
                    keys.append(np.frombuffer(raw, np.uint64, n, 4) if kind == 0 else _eight(raw[4 : 4 + 6 * n], n))
                    values.append(_read_columns(raw, 4 + wide * n, n, len(fields)))
                (key,), known = _add_up([np.concatenate(keys)], np.concatenate(values))
                write_arrays(f"{uri}/{'contexts' if kind == 0 else 'words'}-{part}", {"key": key, **{f: _tight(known[:, j]) for j, f in enumerate(fields)}})
                sums = [sum(table.column(x).slice(s, e - s).to_pylist()) for x in _SUMS]
                few = [int((known[:, 1] == i).sum()) for i in (1, 2, 3, 4)] + [int(known[:, 0].sum()), int((known[:, 0] > 0).sum()), int(known[:, 1].sum())] if kind else [0] * 7
                yield pa.RecordBatch.from_arrays([pa.array([x], pa.int64()) for x in (*sums, *few)], names=_TOTALS)

    return run


class MappedTrigrams:
    """Looks triples, contexts, pairs and words up in mapped shards."""

    def __init__(self, uri: str, parts: int, spread: int, totals: dict):
        self.uri, self.parts, self.spread, self.totals, self.files = uri, parts, spread, totals, {}
        d = lambda x: np.array([0.0, *discounts(*(totals[f"{x}{i}"] for i in (1, 2, 3, 4)))])
        self.top, self.middle, self.low = d("f"), d("g"), d("e")
        v = totals["vocabulary"]
        self.left = float(self.low[1:] @ [totals["e1"], totals["e2"], v - totals["e1"] - totals["e2"]]) / totals["pairs"] if totals["pairs"] else 1.0

    def _file(self, name: str):
        if name not in self.files:
            self.files[name] = map_arrays(f"{self.uri}/{name}")
        return self.files[name]

    def _by_part(self, part: np.ndarray):
        """(part, places of its entries)"""
        order = np.argsort(part, kind="stable")
        cuts = np.flatnonzero(np.concatenate([[True], part[order][1:] != part[order][:-1], [True]])) if len(part) else np.zeros(1, np.int64)
        return [(int(part[order[s]]), order[s:e]) for s, e in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True)]

    def known(self, kind: str, key: np.ndarray, part: np.ndarray, fields: list[str]) -> dict[str, np.ndarray]:
        out = {f: np.zeros(len(key), np.int64) for f in fields}
        for p, mine in self._by_part(part):
            shard = self._file(f"{kind}-{p}")
            if shard is None or not len(shard["key"]):
                continue
            at = np.minimum(np.searchsorted(shard["key"], key[mine]), len(shard["key"]) - 1)
            hit = shard["key"][at] == key[mine]
            for f in fields:
                out[f][mine] = np.where(hit, shard[f][at], 0)
        return out

    def grams(self, triple: np.ndarray, pair: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        n, k = np.zeros(len(pair), np.int64), np.zeros(len(pair), np.int64)
        for p, mine in self._by_part(_part_of(pair, self.parts)):
            shard = self._file(f"grams-{p}")
            if shard is not None:
                n[mine], k[mine] = look_up(shard, "triple", triple[mine]), look_up(shard, "pair", _within(pair[mine], self.parts))
        return n, k

    def score(self, hashes: np.ndarray, flat: np.ndarray, bounds: np.ndarray):
        """Per document: known tokens, base score, model score."""
        t, level = self.totals, lambda n: np.minimum(n, 3)
        triple, table, _ = triples(hashes, flat, bounds)
        words = self.known("words", table, _word_part(table, self.spread), _WORD)
        low = np.maximum(words["before"] - self.low[level(words["before"])], 0) / max(1, t["pairs"]) + self.left / (t["vocabulary"] + 1)
        distinct, where = np.unique(triple, return_inverse=True)
        a, b, c = _split(distinct)
        context, pair = pair_keys(table[a], table[b]), pair_keys(table[b], table[c])
        n, k = self.grams(pair_keys(context, table[c]), pair)
        held = self.known("contexts", context, _part_of(context, self.spread), _CONTEXT)

        def step(count, discount, total, one, two, more, below):
            seen = np.maximum(total, 1)
            return np.where(total > 0, np.maximum(count - discount[level(count)], 0) / seen + (discount[1] * one + discount[2] * two + discount[3] * more) / seen * below, below)

        middle = step(np.where(words["sum"][b] > 0, k, 0), self.middle, *(words[f][b] for f in ("sum", "one", "two", "more")), low[c])
        p = step(np.where(held["sum"] > 0, n, 0), self.top, *(held[f] for f in _CONTEXT), middle)
        base = np.log10((words["raw"] + 0.1) / (t["tokens"] + 0.1 * (t["vocabulary"] + 1)))
        add = lambda x: np.add.reduceat(x, bounds[:-1])
        return add((words["raw"][flat] > 0).astype(np.int64)), add(base[flat]), add(np.log10(p)[where])


@lru_cache(maxsize=2)
def model(uri: str, parts: int, spread: int, totals: tuple) -> MappedTrigrams:
    return MappedTrigrams(uri, parts, spread, dict(totals))


def fit(docs: DataFrame, folds: int | None = 10, id_col: str = "doc_id", text_col: str = "text", chunk: int = 1_500_000) -> tuple[str, int, int, tuple]:
    """Counts and writes the shards; returns their folder, the numbers of their parts, and the totals."""
    spark = docs.sparkSession
    uri, parts, spread = scratch(spark, "trigrams"), 4 * parallelism(spark), 2 * parallelism(spark)
    learn = (lambda i: i is not None and crc_mod(i, folds) != 0) if folds else (lambda i: i is not None)
    counted = docs.select(F.col(id_col).cast("bigint").alias("id"), text_col).mapInArrow(tidy(_count(parts, chunk, learn)), "part int, raw binary")
    sharded = counted.repartition("part").sortWithinPartitions("part").mapInArrow(tidy(_shards(uri, parts, spread)), "kind int, part int, raw binary, " + ", ".join(f"{x} bigint" for x in _SUMS))
    known = sharded.repartition("kind", "part").sortWithinPartitions("kind", "part").mapInArrow(tidy(_known_shards(uri)), ", ".join(f"{x} bigint" for x in _TOTALS))
    totals = known.agg(*[F.coalesce(F.sum(x), F.lit(0)).cast("bigint").alias(x) for x in _TOTALS]).first().asDict()
    return uri, parts, spread, tuple(totals.items())
