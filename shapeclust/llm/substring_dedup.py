"""Suffix-array dedup over all documents: remove each byte covered by a W-byte string that also starts earlier.

1. Anchors. In every window of W bytes the k-grams with the least hash are its anchors, so equal windows have equal
   anchors at equal places. Each chunk of documents joins its own occurrences of one anchor in one equal context (the
   bytes that windows holding the anchor can reach): all but the first are repeats at once, only the first travels on.
   However common a passage is, its anchors reach a task at most once per chunk.
2. By anchor. Equal contexts of different chunks are settled the same way. What is left are different contexts of one
   anchor, where repeated passages begin and end. Those that share neither side with another are dropped.
3. Edges. The contexts' bytes are fetched. A run-length index (run-compressed BWT with sampled run ends) is built over the
   contexts of many anchors, up to `most` together; they stream their matching statistics against it, and matches of W
   bytes through the anchor are marked where the matched interval holds an earlier place. The contexts of one anchor
   that exceed one index are split by what they share, window by window: dealt by the windows' keys, with one row per
   chunk and window, so that no passage, however common, has to fit in a task.
4. The spans meet their documents, overlaps are merged, and the bytes are cut out.

Order: smaller id, then earlier start. Null texts are empty; texts under W bytes lose nothing; rows without an id match
nothing and keep all; repeated rows (equal id and text) are one document and get equal results. 128-bit keys
(anchor and context) stand for equality.
"""

from __future__ import annotations

import gc
import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import batches_of, materialise, parallelism, slices, tidy, whole_groups
from .run_index import RunIndex

SPAN, ANCHOR, EDGE = 1, 0, 2
_RNG = np.random.default_rng(20240607)
_BYTE = _RNG.integers(1, 2**63, size=256, dtype=np.uint64) | np.uint64(1)
_STEP = _RNG.integers(1, 2**63, size=8, dtype=np.uint64) | np.uint64(1)


def gram_hashes(buf: np.ndarray, k: int) -> np.ndarray:
    """Hash of the k bytes (a power of two) at each position; the last k - 1 entries are meaningless."""
    h, size, level = _BYTE[buf], 1, 0
    while size < k:
        n = max(0, len(h) - size)
        h[:n] = h[:n] * _STEP[level] + h[size : size + n]
        h[:n] ^= h[:n] >> np.uint64(29)
        size, level = size * 2, level + 1
    h *= np.uint64(0x9E3779B97F4A7C15)
    h ^= h >> np.uint64(32)
    h *= np.uint64(0xD6E8FEB86659FD93)
    h ^= h >> np.uint64(31)
    return h | np.uint64(1)


def _slide(x: np.ndarray, w: int, pick) -> np.ndarray:
    """pick over x[i : i + w], shorter at the end."""
    out, size = x.copy(), 1
    while size * 2 <= w:
        out[: len(out) - size] = pick(out[: len(out) - size], out[size:])
        size *= 2
    if size < w:
        out[: len(out) - (w - size)] = pick(out[: len(out) - (w - size)], out[w - size :].copy())
    return out


def anchors(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray, window: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Positions of all anchors of documents lying end to end in `buf`, and all gram hashes."""
    h = gram_hashes(buf, k)
    reach = window - k + 1
    least = _slide(h, reach, np.minimum)
    valid = np.zeros(len(buf) + 1, dtype=np.int32)
    long = ends - starts >= window
    np.add.at(valid, starts[long], 1)
    np.add.at(valid, ends[long] - window + 1, -1)
    least[np.cumsum(valid[:-1]) == 0] = 0
    greatest = _slide(least[::-1], reach, np.maximum)[::-1]  # over the windows that hold the position
    return np.flatnonzero((h == greatest) & (greatest > 0)), h


def merge_spans(doc: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Overlapping or touching spans of a document become one."""
    if not len(doc):
        return doc, lo, hi
    order = np.lexsort((lo, doc))
    doc, lo, hi = doc[order], lo[order], hi[order]
    codes = np.cumsum(np.concatenate([[0], doc[1:] != doc[:-1]]))
    shifted = codes * (int(hi.max()) + 2)
    top = np.maximum.accumulate(hi + shifted)
    new = np.concatenate([[True], (doc[1:] != doc[:-1]) | (lo[1:] + shifted[1:] > top[:-1])])
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(doc)) - 1
    return doc[first], lo[first], top[last] - shifted[last]


def _first_of(keys: list[np.ndarray], doc: np.ndarray, pos: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order by keys, doc, pos; and, in that order, which rows come after their key's first place."""
    order = np.lexsort((pos, doc, *reversed(keys)))
    new = np.zeros(len(doc), dtype=bool)
    new[:1] = True
    for k in keys:
        new[1:] |= k[order][1:] != k[order][:-1]
    head = np.flatnonzero(new)[np.cumsum(new) - 1]
    d, p = doc[order], pos[order]
    return order, (d != d[head]) | (p != p[head])


_FOUND = "kind int, anchor bigint, ctx bigint, doc bigint, pos bigint, more bigint"
_NAMES = ["kind", "anchor", "ctx", "doc", "pos", "more"]


def _found(kind: int, anchor, ctx, doc, pos, more) -> pa.RecordBatch:
    n = len(doc)
    as_long = lambda x: pa.array(np.zeros(n, np.int64) if x is None else np.asarray(x).astype(np.uint64).view(np.int64) if np.asarray(x).dtype == np.uint64 else np.asarray(x, dtype=np.int64))
    return pa.RecordBatch.from_arrays([pa.array(np.full(n, kind, np.int32)), *(as_long(x) for x in (anchor, ctx, doc, pos, more))], names=_NAMES)


def _local(window: int, k: int, most: int):
    """Per chunk: the first occurrence of each (anchor, context), and spans of the others."""
    side = window - k
    half = side // 2

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list[np.ndarray]] = [[] for _ in range(6)]
        count = 0

        def flush():
            nonlocal held, count
            anchor, ctx, doc, pos, size, sides = (np.concatenate(x) for x in held)
            held, count = [[] for _ in range(6)], 0
            order, later = _first_of([anchor, ctx], doc, pos)
            again, keep = order[later], order[~later]
            d, lo, hi = merge_spans(doc[again], np.maximum(0, pos[again] - side), np.minimum(size[again], pos[again] + window))
            yield from slices(_found(SPAN, d * 0x9E3779B1 ^ lo, None, d, lo, hi))
            yield from slices(_found(ANCHOR, anchor[keep], ctx[keep], doc[keep], pos[keep], sides[keep]))

        for batch in batches:
            ids, texts = batch.column(0).to_pylist(), batch.column(1).cast(pa.binary()).to_pylist()
            rows = [(i, t) for i, t in zip(ids, texts, strict=True) if i is not None and t and len(t) >= window]
            while rows:
                size, take = 0, 0
                while take < len(rows) and (take == 0 or size + len(rows[take][1]) <= 1 << 18):
                    size, take = size + len(rows[take][1]), take + 1
                part, rows = rows[:take], rows[take:]
                raw = b"".join(t for _, t in part)
                length = np.fromiter((len(t) for _, t in part), dtype=np.int64, count=take)
                ends = np.cumsum(length)
                starts = ends - length
                p, h = anchors(np.frombuffer(raw, dtype=np.uint8), starts, ends, window, k)
                owner = np.searchsorted(ends, p, side="right")
                s, e = starts[owner], ends[owner]
                lo, hi = np.maximum(s, p - side), np.minimum(e, p + window)
                digest = xxhash.xxh3_64_intdigest
                ctx = np.fromiter((digest(raw[a:b], c) for a, b, c in zip(lo.tolist(), hi.tolist(), ((p - lo) * 4096 + hi - p).tolist(), strict=True)), dtype=np.uint64, count=len(p))
                left = np.where(p - half >= s, h[np.maximum(p - half, 0)] >> np.uint64(33) << np.uint64(1) | np.uint64(1), np.uint64(0)) if len(p) else np.zeros(0, np.uint64)
                right = np.where(p + k + half <= e, h[np.minimum(p + k, len(h) - 1)] >> np.uint64(33) << np.uint64(1) | np.uint64(1), np.uint64(0)) if len(p) else np.zeros(0, np.uint64)
                for store, value in zip(held, (h[p], ctx, np.fromiter((i for i, _ in part), dtype=np.int64, count=take)[owner], p - s, length[owner], left << np.uint64(32) | right), strict=True):
                    store.append(value)
                count += len(p)
                if count >= most:
                    yield from flush()
        if count:
            yield from flush()

    return run


def _settle(window: int, k: int):
    """By anchor: equal contexts are settled; different ones that share a side go on as edges, `more` being their number."""
    side = window - k

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table, _ in whole_groups(batches, 1):
            kind = np.asarray(table.column("kind"))
            anchor, ctx, doc, pos, more = (np.asarray(table.column(n)) for n in _NAMES[1:])
            span = kind == SPAN
            yield from slices(_found(SPAN, None, None, doc[span], pos[span], more[span]))
            anchor, ctx, doc, pos, more = (x[~span] for x in (anchor, ctx, doc, pos, more))
            if not len(doc):
                continue
            order, later = _first_of([anchor, ctx], doc, pos)
            again = order[later]
            # the document's end is not known here: spans are cut there when they meet it
            yield from slices(_found(SPAN, None, None, doc[again], np.maximum(0, pos[again] - side), pos[again] + window))
            keep = order[~later]
            if len(keep):
                fresh = np.concatenate([[True], (anchor[keep][1:] != anchor[keep][:-1]) | (ctx[keep][1:] != ctx[keep][:-1])])
                keep = keep[fresh]
            anchor, doc, pos, more = anchor[keep], doc[keep], pos[keep], more[keep].view(np.uint64)
            shared = np.zeros(len(keep), dtype=bool)
            for part in (more >> np.uint64(32), more & np.uint64(0xFFFFFFFF)):
                o = np.lexsort((part, anchor))
                same = (anchor[o][1:] == anchor[o][:-1]) & (part[o][1:] == part[o][:-1]) & (part[o][1:] != 0)
                shared[o[1:][same]] = True
                shared[o[:-1][same]] = True
            anchor, doc, pos = anchor[shared], doc[shared], pos[shared]
            if len(anchor):
                _, where, n = np.unique(anchor, return_inverse=True, return_counts=True)
                many = n[where] > 1
                yield _found(EDGE, anchor[many], None, doc[many], pos[many], n[where][many])

    return run


def _contexts(window: int, k: int):
    """Documents and their edges, sorted so that edges come first: each edge with its left and right bytes."""
    side = window - k

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, edges = None, []
        for batch in batches:
            out: list[tuple] = []
            for doc, kind, text, anchor, pos, more in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).cast(pa.binary()).to_pylist(), *(batch.column(i).to_pylist() for i in (3, 4, 5)), strict=True):
                if doc != now:
                    now, edges = doc, []
                if kind == 0:
                    edges.append((anchor, pos, more))
                else:
                    out += [(a, m, doc, p, text[max(0, p - side) : p], text[p + k : p + window]) for a, p, m in edges if p + k <= len(text or b"")]
                    edges = []
            yield batches_of(out, _CONTEXT)

    return run


_CONTEXT = pa.schema([("anchor", pa.int64()), ("group", pa.int64()), ("doc", pa.int64()), ("pos", pa.int64()), ("left", pa.binary()), ("right", pa.binary())])


#: Contexts that are spelled or hashed at once: what lies between the steps stays small.
_BLOCK = 1024


def _codes(left: list[bytes], right: list[bytes], side: int) -> np.ndarray:
    """Contexts as rows of symbols: left bytes aligned right, the anchor's place (0), right bytes; -1 where there is none."""
    out = np.full((len(left), 2 * side + 1), -1, dtype=np.int16)
    for begin in range(0, len(left), _BLOCK):
        for at, every in ((0, left), (side + 1, right)):
            parts = every[begin : begin + _BLOCK]
            size = np.fromiter(map(len, parts), dtype=np.int64, count=len(parts))
            flat = np.frombuffer(b"".join(parts), dtype=np.uint8)
            row = np.repeat(np.arange(begin, begin + len(parts)), size)
            within = np.arange(len(flat)) - np.repeat(np.cumsum(size) - size, size)
            out[row, at + within + (np.repeat(side - size, size) if at == 0 else 0)] = flat
    out[:, side] = 0
    return out


def repeats_by_index(codes: np.ndarray, group: np.ndarray, rank: np.ndarray, side: int) -> np.ndarray:
    """Boolean matrix (context, left bytes o = 0..side): the window with o bytes before the anchor occurs in an earlier
    context of the group. group: number per context; rank: order within the group.

    One index holds the contexts of all groups (each group has its own anchor symbol, so none matches another's). The
    contexts stream their matching statistics against it; a match of a whole window leads to the interval of its equals,
    and the window is marked if the least rank there is not its own.
    """
    named = codes.astype(np.int32)
    named[:, side] = 256 + group
    there = named >= 0
    index = RunIndex(named[there], there.sum(axis=1), side + 1, rank)
    length, row = index.stream(named)
    long = length[:, : side + 1] > side
    return (long & (index.least[index.interval[row[:, : side + 1]]] < rank[:, None]))[:, ::-1]


def window_hashes(codes: np.ndarray, side: int) -> np.ndarray:
    """(context, o): 64-bit hash of the window with o bytes before the anchor; 0 where the context does not reach."""
    if len(codes) > _BLOCK:
        return np.concatenate([window_hashes(codes[at : at + _BLOCK], side) for at in range(0, len(codes), _BLOCK)])
    n = len(codes)
    mult, base = np.uint64(0x5851F42D4C957F2D), codes.astype(np.uint64) + np.uint64(0x9E37)
    base = (base * np.uint64(0xBF58476D1CE4E5B9)) ^ (base << np.uint64(17))
    prefix = np.zeros((n, 2 * side + 2), dtype=np.uint64)
    for x in range(2 * side + 1):
        prefix[:, x + 1] = prefix[:, x] * mult + base[:, x]
    power = np.uint64(pow(0x5851F42D4C957F2D, side + 1, 1 << 64))
    begin = side - np.arange(side + 1)
    out = prefix[:, begin + side + 1] - prefix[:, begin] * power
    out = (out ^ (out >> np.uint64(29))) * np.uint64(0x94D049BB133111EB)
    out ^= out >> np.uint64(32)
    fits = (codes[:, begin] >= 0) & (codes[:, begin + side] >= 0)
    return np.where(fits, out | np.uint64(1), np.uint64(0))


def _mark(marked: np.ndarray, doc: np.ndarray, pos: np.ndarray, window: int) -> pa.RecordBatch:
    row, o = np.nonzero(marked)
    start = pos[row] - o
    d, lo, hi = merge_spans(doc[row], start, start + window)
    return _found(SPAN, None, None, d, lo, hi)


def _edges(window: int, k: int, most: int):
    """Groups of contexts with one anchor, whole: spans of windows that an earlier context of the group has. Groups of
    together up to `most` contexts share an index."""
    side = window - k

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole, bounds in whole_groups(batches, 1):
            at = 0
            while at < len(bounds) - 1:  # groups together up to a size
                to = max(at + 1, int(np.searchsorted(bounds, bounds[at] + most, side="right")) - 1)
                table = whole.slice(int(bounds[at]), int(bounds[to] - bounds[at]))
                cuts = bounds[at : to + 1] - bounds[at]
                at = to
                doc, pos = np.asarray(table.column("doc")), np.asarray(table.column("pos"))
                codes = _codes(table.column("left").to_pylist(), table.column("right").to_pylist(), side)
                group = np.repeat(np.arange(len(cuts) - 1), np.diff(cuts))
                order = np.lexsort((pos, doc, group))
                doc, pos, codes = doc[order], pos[order], codes[order]
                fresh = np.concatenate([[True], (doc[1:] != doc[:-1]) | (pos[1:] != pos[:-1]) | (group[1:] != group[:-1])])  # repeated rows
                doc, pos, codes, group = doc[fresh], pos[fresh], codes[fresh], group[fresh]
                size = np.bincount(group, minlength=len(cuts) - 1)
                rank = np.arange(len(group)) - np.repeat(np.cumsum(size) - size, size)
                yield _mark(repeats_by_index(codes, group, rank, side), doc, pos, window)

    return run


_PACKED = "bucket int, anchor binary, ctx binary, doc binary, pos binary"


def _packed(bucket: list[int], columns: list[list[bytes]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(bucket, pa.int32()), *(pa.array(c, pa.binary()) for c in columns)], names=["bucket", "anchor", "ctx", "doc", "pos"])


def _spell(window: int, k: int, buckets: int):
    """Contexts of very large groups: each window's key with its chunk's first place, dealt by the key in one packed row
    per chunk and bucket; spans of the others go in bucket -1."""
    side = window - k

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            anchor, doc, pos = (np.asarray(batch.column(batch.schema.get_field_index(n))) for n in ("anchor", "doc", "pos"))
            key = window_hashes(_codes(batch.column(4).to_pylist(), batch.column(5).to_pylist(), side), side)
            row, o = (x.astype(np.int32) for x in np.nonzero(key))
            a, w, d, s = anchor[row], key[row, o] ^ (o.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)), doc[row], pos[row] - o
            del key, row, o
            order, later = _first_of([a, w], d, s)
            again, keep = order[later], order[~later]
            x, lo, hi = merge_spans(d[again], s[again], s[again] + window)
            del order, later, again
            mixed = (w[keep] ^ a[keep].view(np.uint64)) * np.uint64(0xD6E8FEB86659FD93)
            place = ((mixed >> np.uint64(33)) % np.uint64(buckets)).astype(np.int32)
            del mixed
            keep = keep[np.argsort(place, kind="stable")]
            cuts = np.searchsorted(np.sort(place), np.arange(buckets + 1))
            used = np.flatnonzero(np.diff(cuts)).tolist()
            columns = [[v[keep[cuts[p] : cuts[p + 1]]].tobytes() for p in used] for v in (a, w, d, s)]
            yield _packed([-1 - int(batch.num_rows) % buckets] + used, [[hi.tobytes(), *columns[0]], [b"", *columns[1]], [x.tobytes(), *columns[2]], [lo.tobytes(), *columns[3]]])

    return run


def _settle_windows(window: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table, bounds in whole_groups(batches, 1):
            for b, e in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
                part = table.slice(b, e - b)
                anchor, ctx, doc, pos = (np.frombuffer(b"".join(part.column(n).to_pylist()), dtype=np.int64) for n in ("anchor", "ctx", "doc", "pos"))
                if part.column("bucket")[0].as_py() < 0:
                    yield _found(SPAN, None, None, doc, pos, anchor)
                    continue
                order, later = _first_of([anchor, ctx], doc, pos)
                d, lo, hi = merge_spans(doc[order[later]], pos[order[later]], pos[order[later]] + window)
                yield _found(SPAN, None, None, d, lo, hi)

    return run


def _release(spark: SparkSession) -> None:
    """Lets Spark delete the shuffle files of finished steps."""
    gc.collect()
    spark._jvm.System.gc()


def repeated_spans(docs: DataFrame, window: int = 100, k: int = 32, most: int = 8192, chunk: int = 500_000, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc, lo, hi): byte spans, possibly overlapping, whose union per document is what is covered by repeats."""
    if k & (k - 1) or not 0 < k < window or (window - k) // 2 < k:
        raise ValueError("k must be a power of two, at most half of window - k")
    spark = docs.sparkSession
    base = docs.select(F.col(id_col).cast("bigint").alias("doc"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    local = base.mapInArrow(tidy(_local(window, k, chunk)), _FOUND)
    found = materialise(local.repartition("anchor").sortWithinPartitions("anchor").mapInArrow(tidy(_settle(window, k)), _FOUND), "anchors")
    _release(spark)
    spans = found.filter(F.col("kind") == SPAN).select("doc", F.col("pos").alias("lo"), F.col("more").alias("hi"))
    none = {"text": F.lit(None).cast("string"), "anchor": F.lit(0).cast("bigint"), "pos": F.lit(0).cast("bigint"), "more": F.lit(0).cast("bigint")}
    edges = found.filter(F.col("kind") == EDGE).select("doc", F.lit(0).alias("step"), none["text"].alias("text"), "anchor", "pos", "more")
    texts = base.filter("doc is not null").select("doc", F.lit(1).alias("step"), "text", none["anchor"].alias("anchor"), none["pos"].alias("pos"), none["more"].alias("more"))
    kind = "anchor bigint, group bigint, doc bigint, pos bigint, left binary, right binary"
    contexts = materialise(edges.union(texts).repartition("doc").sortWithinPartitions("doc", "step").mapInArrow(tidy(_contexts(window, k)), kind), "contexts")
    _release(spark)
    grouped = contexts.filter(F.col("group") <= most).repartition("anchor").sortWithinPartitions("anchor").mapInArrow(tidy(_edges(window, k, most)), _FOUND)
    spelled = contexts.filter(F.col("group") > most).mapInArrow(tidy(_spell(window, k, 4 * parallelism(spark))), _PACKED).repartition("bucket").sortWithinPartitions("bucket").mapInArrow(tidy(_settle_windows(window)), _FOUND)
    more = grouped.union(spelled).select("doc", F.col("pos").alias("lo"), F.col("more").alias("hi"))
    return spans.union(materialise(more, "spans"))


def _with_spans(docs: DataFrame, spans: DataFrame, row, id_col: str, text_col: str) -> DataFrame:
    """Documents behind their spans: (doc, step, lo, hi, text, row), dealt by document."""
    kept = docs.select(F.col(id_col).cast("bigint").alias("doc"), F.lit(1).alias("step"), F.lit(0).cast("bigint").alias("lo"), F.lit(0).cast("bigint").alias("hi"), F.col(text_col).alias("text"), row.alias("row"))
    cuts = spans.select("doc", F.lit(0).alias("step"), "lo", "hi", F.lit(None).cast("string").alias("text"), F.lit(None).cast(kept.schema["row"].dataType).alias("row"))
    # rows without an id are spread; they have no spans
    place = F.coalesce(F.xxhash64("doc"), F.xxhash64(F.coalesce(F.substring("text", 1, 64), F.lit(""))))
    return cuts.union(kept).withColumn("place", place).repartition("place").sortWithinPartitions("place", "doc", "step").drop("place")


def _kept(text: bytes, spans: list[tuple[int, int]]) -> tuple[bytes, int]:
    """What is left, and the number of maximal removed runs."""
    if not spans:
        return text, 0
    lo, hi = np.array(spans, dtype=np.int64).T
    hi = np.minimum(hi, len(text))
    _, lo, hi = merge_spans(np.zeros(len(lo), np.int64), lo, hi)
    real = hi > lo
    lo, hi = lo[real].tolist(), hi[real].tolist()
    return b"".join(text[a:b] for a, b in zip([0, *hi], [*lo, len(text)], strict=True)), len(lo)


def _walk(batches: Iterator[pa.RecordBatch]):
    """(doc, text bytes, row, spans) of each document."""
    now, spans = None, []
    for batch in batches:
        doc, step, lo, hi = (batch.column(i).to_pylist() for i in range(4))
        text = batch.column(4).cast(pa.binary())
        for i in range(batch.num_rows):
            if doc[i] != now:
                now, spans = doc[i], []
            if step[i] == 0:
                spans.append((lo[i], hi[i]))
            else:
                yield doc[i], text[i].as_py() or b"", batch, i, spans


def remove_repeats(docs: DataFrame, window: int = 100, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """Per document: id, n_bytes, n_removed, n_spans, kept_sha256 of the bytes that stay."""
    schema = pa.schema([(id_col, pa.int64()), ("n_bytes", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept_sha256", pa.string())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = []
        for doc, text, _, _, spans in _walk(batches):
            left, n = _kept(text, spans)
            out.append((doc, len(text), len(text) - len(left), n, hashlib.sha256(left).hexdigest()))
            if len(out) == 5000:
                yield batches_of(out, schema)
                out = []
        yield batches_of(out, schema)

    spans = repeated_spans(docs, window, id_col=id_col, text_col=text_col, **options)
    return _with_spans(docs, spans, F.lit(None).cast("int"), id_col, text_col).mapInArrow(tidy(run), f"{id_col} bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string")


def cut_repeats(docs: DataFrame, window: int = 100, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """The documents with all their columns and the repeated bytes cut out of the text; a character that loses some of its
    bytes goes whole. Documents that lose nothing keep their text, null ones included."""
    others = [c for c in docs.columns if c != text_col]
    row = F.struct(*[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(others)], F.lit(0).alias("end"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        batch, picked, texts = None, [], []

        def flush():
            rows, whole = batch.column(5).take(pa.array(picked)), batch.column(4).take(pa.array(picked)).to_pylist()
            columns = {c: rows.field(i) for i, c in enumerate(others)}
            columns[text_col] = pa.array([w if t is None else t for w, t in zip(whole, texts, strict=True)], pa.string())
            return pa.RecordBatch.from_arrays([columns[c] for c in docs_names], names=docs_names)

        for _, text, source, i, spans in _walk(batches):
            if source is not batch:
                if picked:
                    yield flush()
                batch, picked, texts = source, [], []
            left, n = _kept(text, spans)
            picked.append(i)
            texts.append(left.decode("utf-8", "ignore") if n else None)
        if picked:
            yield flush()

    docs_names = docs.columns
    spans = repeated_spans(docs, window, id_col=id_col, text_col=text_col, **options)
    return _with_spans(docs, spans, row, id_col, text_col).mapInArrow(tidy(run), docs.schema)
