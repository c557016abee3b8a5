"""Interpolated modified Kneser-Ney model, counted in Spark, kept as sorted hash arrays that workers map.

`order` is two by default, or three (`trigram_lm`): the longer context predicts better and takes several times the disk
(README). What follows is of order two.

Counting. Tokens are words (A-Z lower-cased) and one end per document; the first token follows a start mark. Each chunk
of documents counts its distinct pairs and deals them by the pair's hash, so no word or pair is hot anywhere: packed
48-bit word hashes with small counts. A part adds its chunks' counts up and writes one shard: pairs sorted by hash, a
bucket index over the leading bits, the next 32 bits of each and its count. What parts know of words (occurrences,
distinct words before, distinct words after by count one, two, more) is dealt by word and written as word shards, sorted
by hash too. All shards lie in the shared folder; a worker maps them and touches only the pages it needs.

Probability of b after a: (c - D(c)) / n(a) + g(a) * P(b), with P(b) = (k - E(k)) / K + G / (V + 1) over k distinct words
before b; D and E are the modified discounts of their level. After an unseen word it is P(b); an unseen b has k = 0.
Null and empty texts are one end token; texts of any length are read whole. Repeated rows are learnt from and scored each.
Rows without an id are scored, never learnt from. Other columns are not read, whatever their names. With nothing to learn
from, every probability is one; an empty table gives an empty result.
"""

from __future__ import annotations

import mmap
import os
import struct
import tempfile
import uuid
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import crc_mod, local_of, parallelism, scratch, tidy, whole_groups

_MASK = (1 << 48) - 1
END, START = (xxhash.xxh3_64_intdigest(m) & _MASK for m in (b"the end", b"the start"))  # words hold no space
_WORD_FIELDS = ["raw", "before", "one", "two", "more"]


def _hash(words: list[bytes]) -> np.ndarray:
    digest = xxhash.xxh3_64_intdigest
    return np.fromiter((digest(w) & _MASK for w in words), dtype=np.uint64, count=len(words))


def pair_keys(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    k = a * np.uint64(0x9E3779B97F4A7C15) + (b ^ (b >> np.uint64(23))) * np.uint64(0xD1B54A32D192ED03)
    k ^= k >> np.uint64(32)
    k *= np.uint64(0xBF58476D1CE4E5B9)
    return k ^ (k >> np.uint64(29))


def _part_of(key: np.ndarray, parts: int) -> np.ndarray:
    return ((key >> np.uint64(32)) * np.uint64(parts)) >> np.uint64(32)


def _within(key: np.ndarray, parts: int) -> np.ndarray:
    """The key's place inside its part, over all 64 bits."""
    return ((key >> np.uint64(32)) * np.uint64(parts)) << np.uint64(32) | key & np.uint64(0xFFFFFFFF)


def _word_part(h: np.ndarray, parts: int) -> np.ndarray:
    return ((h >> np.uint64(16)) * np.uint64(parts)) >> np.uint64(32)


def _six(h: np.ndarray) -> bytes:
    return np.ascontiguousarray(h.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6]).tobytes()


def _eight(raw: bytes, n: int) -> np.ndarray:
    out = np.zeros((n, 8), dtype=np.uint8)
    out[:, :6] = np.frombuffer(raw, dtype=np.uint8).reshape(n, 6)
    return out.view("<u8").ravel().astype(np.uint64)


def pack_pairs(a: np.ndarray, b: np.ndarray, n: np.ndarray) -> bytes:
    """Pairs sorted by a: each a once with its number of pairs, then b and counts, counts over 254 apart."""
    first = np.flatnonzero(np.concatenate([[True], a[1:] != a[:-1]])) if len(a) else np.zeros(0, np.int64)
    big = n > 254
    small = np.where(big, 255, n).astype(np.uint8)
    return b"".join([struct.pack("<III", len(first), len(a), int(big.sum())), _six(a[first]), np.diff(np.append(first, len(a))).astype("<u4").tobytes(), _six(b), small.tobytes(), n[big].astype("<u8").tobytes()])


def unpack_pairs(raw: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    heads, n, big = struct.unpack_from("<III", raw)
    at = 12
    a = _eight(raw[at : at + 6 * heads], heads)
    times = np.frombuffer(raw, "<u4", heads, at := at + 6 * heads)
    b = _eight(raw[(at := at + 4 * heads) : at + 6 * n], n)
    count = np.frombuffer(raw, np.uint8, n, at := at + 6 * n).astype(np.int64)
    count[count == 255] = np.frombuffer(raw, "<u8", big, at + n)
    return np.repeat(a, times), b, count


def _tight(x: np.ndarray) -> np.ndarray:
    return x.astype(np.min_scalar_type(int(x.max()) if len(x) else 0))


def write_arrays(uri: str, arrays: dict[str, np.ndarray]) -> None:
    """One file, put in place whole: a retried task writes the same bytes again."""
    head = repr([(k, v.dtype.str, len(v)) for k, v in arrays.items()]).encode()
    parts = [struct.pack("<I", len(head)), head]
    at = 4 + len(head)
    for v in arrays.values():
        parts += [b"\0" * (-at % 8), v.tobytes()]
        at += -at % 8 + v.nbytes
    path = local_of(uri)
    if path:
        os.makedirs(os.path.dirname(path), exist_ok=True)
        other = f"{path}.{uuid.uuid4().hex}"
        with open(other, "wb") as f:
            f.writelines(parts)
        os.replace(other, path)
    else:
        from pyarrow import fs

        store, where = fs.FileSystem.from_uri(uri)
        store.create_dir(os.path.dirname(where))
        other = f"{where}.{uuid.uuid4().hex}"
        with store.open_output_stream(other) as f:
            f.write(b"".join(parts))
        store.move(other, where)


def map_arrays(uri: str) -> dict[str, np.ndarray] | None:
    """The arrays of a file as views of mapped memory; None if there is no such file. A remote file is first copied to an
    unnamed local one, which goes with the process."""
    import ast

    path = local_of(uri)
    try:
        if path:
            f = open(path, "rb")
        else:
            from pyarrow import fs

            store, where = fs.FileSystem.from_uri(uri)
            f = tempfile.TemporaryFile()
            with store.open_input_stream(where) as source:
                while block := source.read(1 << 22):
                    f.write(block)
            f.flush()
    except FileNotFoundError:
        return None
    with f:
        memory = mmap.mmap(f.fileno(), 0, access=mmap.ACCESS_READ)
    size = struct.unpack_from("<I", memory)[0]
    out, at = {}, 4 + size
    for name, kind, n in ast.literal_eval(memory[4:at].decode()):
        at += -at % 8
        out[name] = np.frombuffer(memory, np.dtype(kind), n, at)
        at += out[name].nbytes
    return out


def _token_chunks(batches: Iterator[pa.RecordBatch], most: int):
    """Per chunk: ids, words (distinct), and per token the word's number, with each document's bounds; number 0 is the end."""
    numbers, words, flat, bounds, ids = {}, [], [], [0], []

    def out():
        return ids, _hash(words), np.fromiter(flat, dtype=np.int64, count=len(flat)), np.array(bounds, dtype=np.int64)

    for batch in batches:
        for ident, text in zip(batch.column(0).to_pylist(), batch.column(1).cast(pa.binary()).to_pylist(), strict=True):
            for w in text.lower().split() if text else ():
                n = numbers.get(w)
                if n is None:
                    n = numbers[w] = len(numbers) + 1
                    words.append(w)
                flat.append(n)
            flat.append(0)
            bounds.append(len(flat))
            ids.append(ident)
            if len(flat) >= most:
                yield out()
                numbers, words, flat, bounds, ids = {}, [], [], [0], []
    if ids:
        yield out()


def _pairs(hashes: np.ndarray, flat: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Per token, the number of the word before it; the start mark has the number after the last word's."""
    before = np.empty_like(flat)
    before[1:] = flat[:-1]
    before[bounds[:-1]] = len(hashes) + 1
    return before, np.concatenate([np.array([END], np.uint64), hashes, np.array([START], np.uint64)])


def _count(parts: int, chunk: int, learn):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def learnt():
            for b in batches:
                yield b.filter(pa.array([learn(i) for i in b.column(0).to_pylist()], pa.bool_()))

        for _, hashes, flat, bounds in _token_chunks(learnt(), chunk):
            before, table = _pairs(hashes, flat, bounds)
            pair, n = np.unique(before << 32 | flat, return_counts=True)
            a, b = table[pair >> 32], table[pair & 0xFFFFFFFF]
            part = _part_of(pair_keys(a, b), parts)
            order = np.lexsort((a, part))
            a, b, n, part = a[order], b[order], n[order], part[order]
            cuts = np.searchsorted(part, np.arange(parts + 1))
            used = [p for p in range(parts) if cuts[p + 1] > cuts[p]]
            for at in range(0, len(used), 64):
                some = used[at : at + 64]
                yield pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), pa.array([pack_pairs(*(x[cuts[p] : cuts[p + 1]] for x in (a, b, n))) for p in some], pa.binary())], names=["part", "raw"])

    return run


def _add_up(keys: list[np.ndarray], values: np.ndarray) -> tuple[list[np.ndarray], np.ndarray]:
    order = np.lexsort(keys[::-1])
    keys = [k[order] for k in keys]
    new = np.zeros(len(order), dtype=bool)
    new[:1] = True
    for k in keys:
        new[1:] |= k[1:] != k[:-1]
    at = np.flatnonzero(new)
    return [k[at] for k in keys], np.add.reduceat(values[order], at, axis=0) if len(at) else values[:0]


def _shards(uri: str, parts: int, word_parts: int):
    """Adds a part's pairs up, writes its shard; gives what it knows of words, by word part, and counts of counts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table, bounds in whole_groups(batches, 1):
            for s, e in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
                part = table.column("part")[s].as_py()
                a, b, n = (np.concatenate(x) for x in zip(*(unpack_pairs(r) for r in table.column("raw").slice(s, e - s).to_pylist()), strict=True))
                (a, b), n = _add_up([a, b], n)
                key = _within(pair_keys(a, b), parts)
                order = np.argsort(key)
                bits = max(1, int(len(a) // 3).bit_length())
                lead = key[order] >> np.uint64(64 - bits)
                rest = ((key[order] << np.uint64(bits)) >> np.uint64(32)).astype(np.uint32)
                big = np.flatnonzero(n[order] > 254)
                write_arrays(f"{uri}/pairs-{part}", {"start": _tight(np.searchsorted(lead, np.arange((1 << bits) + 1, dtype=np.uint64))), "rest": rest, "count": np.minimum(n[order], 255).astype(np.uint8), "big": big.astype(np.int64), "value": n[order][big]})
                zero = np.zeros(len(a), np.int64)
                after = np.stack([np.where(a == np.uint64(START), n, 0), zero, n == 1, n == 2, n > 2], axis=1)
                ahead = np.stack([n, zero + 1, zero, zero, zero], axis=1)
                (word,), known = _add_up([np.concatenate([a, b])], np.concatenate([after, ahead]).astype(np.int64))
                own = _word_part(word, word_parts)
                cuts = np.searchsorted(own, np.arange(word_parts + 1))
                used = [p for p in range(word_parts) if cuts[p + 1] > cuts[p]]
                blobs = [struct.pack("<I", cuts[p + 1] - cuts[p]) + _six(word[cuts[p] : cuts[p + 1]]) + b"".join(struct.pack("<c", t.dtype.char.encode()) + t.tobytes() for t in (_tight(known[cuts[p] : cuts[p + 1], j]) for j in range(5))) for p in used]
                few = [int((n == i).sum()) for i in (1, 2, 3, 4)]
                yield pa.RecordBatch.from_arrays([pa.array(used, pa.int32()), pa.array(blobs, pa.binary()), *(pa.array([f] + [0] * (len(used) - 1), pa.int64()) for f in few)], names=["part", "raw", "f1", "f2", "f3", "f4"])

    return run


def _unpack_words(raw: bytes) -> tuple[np.ndarray, np.ndarray]:
    n = struct.unpack_from("<I", raw)[0]
    word, at, columns = _eight(raw[4 : 4 + 6 * n], n), 4 + 6 * n, []
    for _ in range(5):
        kind = np.dtype(chr(raw[at]))
        columns.append(np.frombuffer(raw, kind, n, at + 1).astype(np.int64))
        at += 1 + kind.itemsize * n
    return word, np.stack(columns, axis=1)


def _word_shards(uri: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table, bounds in whole_groups(batches, 1):
            for s, e in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
                part = table.column("part")[s].as_py()
                words, known = (np.concatenate(x) for x in zip(*(_unpack_words(r) for r in table.column("raw").slice(s, e - s).to_pylist()), strict=True))
                (word,), known = _add_up([words], known)
                write_arrays(f"{uri}/words-{part}", {"word": word, **{f: _tight(known[:, j]) for j, f in enumerate(_WORD_FIELDS)}})
                start = word == np.uint64(START)
                few = [int((known[~start, 1] == i).sum()) for i in (1, 2, 3, 4)]
                sums = [int(known[~start, 0].sum()), int((known[~start, 0] > 0).sum()), int(known[:, 1].sum())]
                yield pa.RecordBatch.from_arrays([*(pa.array([sum(table.column(f"f{i}").slice(s, e - s).to_pylist())], pa.int64()) for i in (1, 2, 3, 4)), *(pa.array([x], pa.int64()) for x in (*few, *sums))], names=["f1", "f2", "f3", "f4", "e1", "e2", "e3", "e4", "tokens", "vocabulary", "pairs"])

    return run


def discounts(n1: int, n2: int, n3: int, n4: int) -> tuple[float, float, float]:
    """Modified discounts for counts of one, two, and more; halves of the count where counts of counts are lacking."""
    y = n1 / (n1 + 2 * n2) if n1 + n2 else 0.5
    d = [1 - 2 * y * n2 / n1 if n1 else 0.5, 2 - 3 * y * n3 / n2 if n2 else 1.0, 3 - 4 * y * n4 / n3 if n3 else 1.5]
    return tuple(float(min(max(v, 0.05), i + 0.95)) for i, v in enumerate(d))


class MappedModel:
    """Looks words and pairs up in mapped shards."""

    def __init__(self, uri: str, parts: int, word_parts: int, totals: dict):
        self.uri, self.parts, self.word_parts, self.totals = uri, parts, word_parts, totals
        self.files: dict[str, dict | None] = {}
        self.d = np.array([0.0, *discounts(*(totals[f"f{i}"] for i in (1, 2, 3, 4)))])
        self.e = np.array([0.0, *discounts(*(totals[f"e{i}"] for i in (1, 2, 3, 4)))])
        v = totals["vocabulary"]
        few = [totals["e1"], totals["e2"], v - totals["e1"] - totals["e2"]]
        self.left = float(self.e[1:] @ few) / totals["pairs"] if totals["pairs"] else 1.0

    def _file(self, name: str):
        if name not in self.files:
            self.files[name] = map_arrays(f"{self.uri}/{name}")
        return self.files[name]

    def words(self, word: np.ndarray) -> dict[str, np.ndarray]:
        out = {f: np.zeros(len(word), np.int64) for f in _WORD_FIELDS}
        order = np.argsort(word)
        part = _word_part(word[order], self.word_parts)
        cuts = np.flatnonzero(np.concatenate([[True], part[1:] != part[:-1], [True]])) if len(word) else [0]
        for s, e in zip(cuts[:-1], cuts[1:], strict=True):
            shard = self._file(f"words-{part[s]}")
            if shard is None or not len(shard["word"]):
                continue
            mine = order[s:e]
            at = np.minimum(np.searchsorted(shard["word"], word[mine]), len(shard["word"]) - 1)
            hit = shard["word"][at] == word[mine]
            for f in _WORD_FIELDS:
                out[f][mine] = np.where(hit, shard[f][at], 0)
        return out

    def pairs(self, key: np.ndarray) -> np.ndarray:
        """Counts of sorted keys."""
        out = np.zeros(len(key), dtype=np.int64)
        part = _part_of(key, self.parts)
        cuts = np.flatnonzero(np.concatenate([[True], part[1:] != part[:-1], [True]])) if len(key) else [0]
        for s, e in zip(cuts[:-1], cuts[1:], strict=True):
            shard = self._file(f"pairs-{part[s]}")
            if shard is None:
                continue
            bits = (len(shard["start"]) - 1).bit_length() - 1
            k = _within(key[s:e], self.parts)
            lead = (k >> np.uint64(64 - bits)).astype(np.int64)
            rest = ((k << np.uint64(bits)) >> np.uint64(32)).astype(np.uint32)
            lo, hi = shard["start"][lead].astype(np.int64), shard["start"][lead + 1].astype(np.int64)
            live = np.flatnonzero(lo < hi)
            found = np.full(len(k), -1)
            while len(live):
                same = shard["rest"][lo[live]] == rest[live]
                found[live[same]] = lo[live[same]]
                live = live[~same]
                lo[live] += 1
                live = live[lo[live] < hi[live]]
            hit = np.flatnonzero(found >= 0)
            count = shard["count"][found[hit]].astype(np.int64)
            large = np.flatnonzero(count == 255)
            if len(large):
                count[large] = shard["value"][np.searchsorted(shard["big"], found[hit[large]])]
            out[s + hit] = count
        return out

    def score(self, hashes: np.ndarray, flat: np.ndarray, bounds: np.ndarray):
        """Per document: known tokens, base score, model score."""
        t = self.totals
        before, table = _pairs(hashes, flat, bounds)
        known = self.words(table)
        level = lambda n: np.minimum(n, 3)
        back = np.maximum(known["before"] - self.e[level(known["before"])], 0) / max(1, t["pairs"]) + self.left / (t["vocabulary"] + 1)
        spread = self.d[1] * known["one"] + self.d[2] * known["two"] + self.d[3] * known["more"]
        pair, where = np.unique(before << 32 | flat, return_inverse=True)
        a, b = pair >> 32, pair & 0xFFFFFFFF
        key = pair_keys(table[a], table[b])
        order = np.argsort(key)
        n = np.zeros(len(pair), dtype=np.int64)
        n[order] = self.pairs(key[order])
        n = np.where(known["raw"][a] > 0, n, 0)
        seen = np.maximum(known["raw"][a], 1)
        p = np.where(known["raw"][a] > 0, np.maximum(n - self.d[level(n)], 0) / seen + spread[a] / seen * back[b], back[b])
        base = np.log10((known["raw"] + 0.1) / (t["tokens"] + 0.1 * (t["vocabulary"] + 1)))
        add = lambda x: np.add.reduceat(x, bounds[:-1])
        return add((known["raw"][flat] > 0).astype(np.int64)), add(base[flat]), add(np.log10(p)[where])


@lru_cache(maxsize=2)
def _model(uri: str, parts: int, word_parts: int, totals: tuple) -> MappedModel:
    return MappedModel(uri, parts, word_parts, dict(totals))


def fit(docs: DataFrame, folds: int | None = 10, id_col: str = "doc_id", text_col: str = "text", chunk: int = 3_000_000) -> tuple[str, int, int, tuple]:
    """Counts and writes the shards; returns their folder, the numbers of pair and word parts, and the totals. With `folds`, documents whose
    crc32(id) falls in remainder 0 are not learnt from."""
    spark = docs.sparkSession
    uri, parts, word_parts = scratch(spark, "ngrams"), 2 * parallelism(spark), parallelism(spark)
    learn = (lambda i: i is not None and crc_mod(i, folds) != 0) if folds else (lambda i: i is not None)
    counted = docs.select(F.col(id_col).cast("bigint").alias("id"), text_col).mapInArrow(_count(parts, chunk, learn), "part int, raw binary")
    sharded = counted.repartition("part").sortWithinPartitions("part").mapInArrow(_shards(uri, parts, word_parts), "part int, raw binary, f1 bigint, f2 bigint, f3 bigint, f4 bigint")
    names = ["f1", "f2", "f3", "f4", "e1", "e2", "e3", "e4", "tokens", "vocabulary", "pairs"]
    worded = sharded.repartition("part").sortWithinPartitions("part").mapInArrow(_word_shards(uri), ", ".join(f"{n} bigint" for n in names))
    totals = worded.agg(*[F.coalesce(F.sum(n), F.lit(0)).cast("bigint").alias(n) for n in names]).first().asDict()
    return uri, parts, word_parts, tuple(totals.items())


def score_documents(docs: DataFrame, folds: int = 10, id_col: str = "doc_id", text_col: str = "text", order: int = 2) -> DataFrame:
    """Per document: id, held_out, n_tokens, n_known, train_tokens, base_score, score, perplexity."""
    from . import trigram_lm

    if order not in (2, 3):
        raise ValueError("the order is two or three")
    uri, parts, word_parts, totals = (fit if order == 2 else trigram_lm.fit)(docs, folds, id_col, text_col)
    train = dict(totals)["tokens"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = (_model if order == 2 else trigram_lm.model)(uri, parts, word_parts, totals)
        for ids, hashes, flat, bounds in _token_chunks(batches, 400_000):
            known, base, score = model.score(hashes, flat, bounds)
            n = np.diff(bounds)
            held = [i is None or crc_mod(i, folds) == 0 for i in ids]
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(held), pa.array(n), pa.array(known), pa.array(np.full(len(n), train, np.int64)), pa.array(base), pa.array(score), pa.array(10 ** (-score / n))], names=[id_col, "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score", "perplexity"])

    return docs.select(F.col(id_col).cast("bigint").alias(id_col), text_col).mapInArrow(tidy(run), f"{id_col} bigint, held_out boolean, n_tokens bigint, n_known bigint, train_tokens bigint, base_score double, score double, perplexity double")
