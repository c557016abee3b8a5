"""Document fingerprints: SimHash votes, and permuted block tables that find all fingerprints within a Hamming radius.

A text's terms are its word shingles (A-Z lower-cased; fewer words than one shingle: the whole sequence), each weighted
by 1 + ln(frequency). A term's 128-bit hash adds its weight to the bits it has and takes it from those it has not; bits
with a positive sum are set. Null and empty texts have no terms: fingerprint zero. Equal texts give equal fingerprints.
Texts of any length are read whole, repeated rows give equal rows, columns besides id and text are not read whatever their
names, and an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections import Counter
from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower_words, batches_of, materialise, parallelism, tidy, whole_groups
from .components import cells, components, forest

BITS = 128

#: Edges that the driver joins itself: 16 bytes each, and twice as many nodes at most.
LOCAL_EDGES = 200_000


def shingles(words: list[bytes], size: int) -> list[bytes]:
    """All runs of `size` words, space-joined, repeats included; the whole sequence where it is shorter; none if empty."""
    if len(words) <= size:
        return [b" ".join(words)] if words else []
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), dtype=np.int64, count=len(words)) + 1) - 1
    begins = np.concatenate([[0], ends[:-1] + 1])
    return [joined[a:b] for a, b in zip(begins[: len(words) - size + 1].tolist(), ends[size - 1 :].tolist(), strict=True)]


def simhash(text: str | None, shingle: int = 3) -> bytes:
    """The 16-byte fingerprint of one text."""
    terms = Counter(shingles(ascii_lower_words(text), shingle))
    if not terms:
        return bytes(BITS // 8)
    weight = 1 + np.log(np.fromiter(terms.values(), dtype=np.float64, count=len(terms)))
    votes, digest, keys = np.zeros(BITS), xxhash.xxh3_128_digest, list(terms)
    for at in range(0, len(keys), 1 << 15):
        part = np.frombuffer(b"".join(map(digest, keys[at : at + (1 << 15)])), dtype=np.uint8).reshape(-1, BITS // 8)
        votes += weight[at : at + (1 << 15)] @ np.unpackbits(part, axis=1)
    return np.packbits(2 * votes > weight.sum()).tobytes()


def likeness(a: bytes, b: bytes) -> float:
    """Share of equal bits."""
    return 1 - (int.from_bytes(a, "big") ^ int.from_bytes(b, "big")).bit_count() / (8 * len(a))


def fingerprint_with_edits(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3) -> DataFrame:
    """Each text's fingerprint, that of its edited text, and the likeness to the edited text and to the next document.

    Edited: the last floor(n/4) code points give way to the first as many of the next document by id (repeated ids: by
    text; after the last: the first). Documents are dealt to id ranges cut at ids that occur, and the first document of a
    range also travels to the range before it, so each task meets every neighbour it needs and no task sees all rows.
    A table with one document is its own neighbour. Rows without an id have no neighbour: nothing follows, near_next null.
    """
    spark = docs.sparkSession
    base = docs.select(F.col(id_col).cast("bigint").alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    ranges = 4 * parallelism(spark)
    known = base.agg(F.min("id"), F.percentile_approx("id", F.array(*[F.lit(i / ranges) for i in range(ranges)]), 100 * ranges)).first()
    cuts = np.array(sorted({known[0], *(known[1] or [])} - {None}), dtype=np.int64)
    last = max(0, len(cuts) - 1)

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Adds the range; a copy (own = 0) of a document that opens a range goes to the one before, of the first to the last."""
        for batch in batches:
            null = np.asarray(batch.column(0).is_null())
            ids = np.asarray(batch.column(0).fill_null(0))
            place = np.where(null, np.arange(len(ids)) % ranges, np.searchsorted(cuts[1:], ids, side="right"))
            opens = np.flatnonzero(~null & np.isin(ids, cuts))
            taken = batch.take(pa.array(np.concatenate([np.arange(len(ids)), opens])))
            where = np.concatenate([place, np.where(place[opens] > 0, place[opens] - 1, last)]).astype(np.int64)
            own = np.concatenate([np.where(null, 2, 1), np.zeros(len(opens))]).astype(np.int32)
            yield pa.RecordBatch.from_arrays([pa.array(where), pa.array(own), taken.column(0), taken.column(1)], names=["range", "own", "id", "text"])

    schema = pa.schema([(id_col, pa.int64()), ("n_chars", pa.int64()), ("edited_sha256", pa.binary()), ("fingerprint", pa.binary()), ("edited_fingerprint", pa.binary()), ("near_edited", pa.float64()), ("near_next", pa.float64())])

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, out = None, []

        def row(doc, following):
            _, ident, text, print_ = doc
            n = len(text)
            edited = text[: n - n // 4] + (following[2][: n // 4] if following else "")
            again = print_ if edited == text else simhash(edited, shingle)
            return (ident, n, hashlib.sha256(edited.encode()).digest(), print_, again, likeness(print_, again), likeness(print_, following[3]) if following else None)

        for batch in batches:
            for place, own, ident, text in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if held and held[0] != place:
                    held = None
                if not own and not held:
                    continue
                now = (place, ident, text, simhash(text, shingle))
                if held:
                    out.append(row(held, now))
                held = now if own == 1 else None  # what follows the first copy is not this range's
                if own == 2:
                    out.append(row(now, None))
                if len(out) >= 2000:
                    yield batches_of(out, schema)
                    out = []
        if out:
            yield batches_of(out, schema)

    dealt = base.mapInArrow(tidy(deal), "range bigint, own int, id bigint, text string")
    kinds = ", ".join(f"{f.name} {({'int64': 'bigint', 'double': 'double'}).get(str(f.type), 'binary')}" for f in schema)
    return dealt.repartition(max(1, ranges // 2), "range").sortWithinPartitions("range", F.desc("own"), "id", "text").mapInArrow(tidy(judge), kinds)


def in_hex(df: DataFrame) -> DataFrame:
    """Binary columns as lower-case hexadecimal digits."""
    return df.select(*[F.lower(F.hex(c)).alias(c) if kind == "binary" else F.col(c) for c, kind in df.dtypes])


def lead_blocks(count: int, bits: int, radius: int) -> int:
    """How many blocks to cut the bits into: the fewest whose tables lead with bits enough to tell `count` fingerprints
    apart. Any pair within the radius agrees on blocks - radius of them."""
    for lead in range(1, 5):
        if bits * lead // (radius + lead) >= count.bit_length():
            return radius + lead
    return radius + 4


class BlockTables:
    """Permuted block tables over distinct binary fingerprints of one width (column fp).

    The bits are cut into `blocks` runs of hexadecimal digits. Two fingerprints within the radius agree on at least
    blocks - radius runs, so one table per choice of that many, permuted to lead with those, brings every such pair into
    one list. Long lists are cut into parts that all meet; a pair counts in the first table where it meets only.
    """

    def __init__(self, prints: DataFrame, radius: int, blocks: int | None = None, most: int = 4096):
        self.radius, size = radius, prints.agg(F.max(F.length("fp")), F.min(F.length("fp")), F.count(F.lit(1))).first()
        if size[0] != size[1]:
            raise ValueError("fingerprints of different widths")
        digits = 2 * (size[0] or 16)
        self.blocks = blocks or lead_blocks(size[2], 4 * digits, radius)
        if not radius < self.blocks <= digits:
            raise ValueError("more blocks than the radius are needed, and a digit for each")
        cuts = [digits * i // self.blocks for i in range(self.blocks + 1)]
        self.runs = list(zip(cuts[:-1], cuts[1:], strict=True))
        self.tables = list(combinations(range(self.blocks), self.blocks - radius))
        spelled = F.hex("fp")
        keys = F.array(*[F.concat_ws("|", F.lit(str(i)), *[F.substring(spelled, self.runs[k][0] + 1, self.runs[k][1] - self.runs[k][0]) for k in t]) for i, t in enumerate(self.tables)])
        self.cells = cells(prints.select("fp", F.explode(keys).alias("key")), most).select("key", "lo", "hi", "part", "fp").repartition("key", "lo", "hi").sortWithinPartitions("key", "lo", "hi")

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k != "cells"}  # what workers need

    def _lists(self, batches: Iterator[pa.RecordBatch]):
        """(left fingerprints, right ones, whether they are the same, close_of) of each cell."""
        for table, bounds in whole_groups(batches, 3):
            part, lo, hi = (np.asarray(table.column(n)) for n in ("part", "lo", "hi"))
            raw = table.column("fp").combine_chunks().to_pylist()
            keys = table.column("key").to_pylist()
            for s, e in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
                same, t = bool(lo[s] == hi[s]), int(keys[s].split("|", 1)[0])
                sides = [raw[s:e]] * 2 if same else [[f for f, p in zip(raw[s:e], part[s:e], strict=True) if p == x] for x in (lo[s], hi[s])]
                if sides[0] and sides[1]:
                    yield *sides, same, self._close(*sides, t)

    def _close(self, left: list[bytes], right: list[bytes], t: int):
        def arrays(side):
            flat = np.frombuffer(b"".join(side), dtype=np.uint8).reshape(len(side), -1)
            digit = np.stack([flat >> 4, flat & 15], axis=2).reshape(len(side), -1).astype(np.uint64)
            block = np.stack([sum(digit[:, c] << np.uint64(4 * ((c - a) % 16)) for c in range(a, b)) for a, b in self.runs], axis=1)  # 16 digits tell blocks apart
            return flat, block

        (a, blocks_a), (b, blocks_b) = arrays(left), arrays(right)

        def close(i, j):
            x, y = a[i], b[j]
            far = np.zeros((len(x), len(y)), dtype=np.int64)
            for c in range(a.shape[1]):
                far += np.bitwise_count(x[:, None, c] ^ y[None, :, c])
            self.distance = far
            near = far <= self.radius
            row, col = np.nonzero(near)
            agree = blocks_a[i][row] == blocks_b[j][col]
            for earlier in self.tables[:t]:
                again = agree[:, earlier].all(axis=1)
                near[row[again], col[again]] = False
            return near

        return close

    def pairs(self) -> DataFrame:
        """(left, right, distance) of all pairs within the radius, left < right."""

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for left, right, same, close in self._lists(batches):
                for i in range(0, len(left), 512):
                    for j in range(i if same else 0, len(right), 512):
                        near = close(slice(i, i + 512), slice(j, j + 512))
                        row, col = np.nonzero(np.triu(near, 1) if same and i == j else near)
                        if len(row):
                            one, two = [left[i + r] for r in row], [right[j + c] for c in col]
                            yield pa.RecordBatch.from_arrays([pa.array([min(p) for p in zip(one, two, strict=True)], pa.binary()), pa.array([max(p) for p in zip(one, two, strict=True)], pa.binary()), pa.array(self.distance[row, col].astype(np.int32))], names=["left", "right", "distance"])

        return self.cells.mapInArrow(tidy(run), "left binary, right binary, distance int")

    def links(self) -> DataFrame:
        """Rows (a, b, n): with b, an edge of a spanning forest of the list; without, n more partners of a."""

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for left, right, same, close in self._lists(batches):
                p, q, n, m = forest(close, len(left), len(right), same)
                counts = [(left, n + m)] if same else [(left, n), (right, m)]
                rows = [(left[x], right[y], 0) for x, y in zip(p.tolist(), q.tolist(), strict=True)] + [(side[x], None, int(of[x])) for side, of in counts for x in np.flatnonzero(of).tolist()]
                if rows:
                    yield batches_of(rows, _LINK)

        return self.cells.mapInArrow(tidy(run), "a binary, b binary, n bigint")


_LINK = pa.schema([("a", pa.binary()), ("b", pa.binary()), ("n", pa.int64())])


def near_fingerprints(prints: DataFrame, radius: int, fp_col: str = "fingerprint", blocks: int | None = None, most: int = 4096) -> DataFrame:
    """All pairs (left < right) of distinct hex fingerprints that differ in at most `radius` bits, with `distance`. Null
    fingerprints take no part; equal ones count once. For groups without their pairs see `near_classes`."""
    distinct = prints.select(F.unhex(F.col(fp_col)).alias("fp")).filter("fp is not null").distinct()
    return in_hex(BlockTables(materialise(distinct, "prints"), radius, blocks, most).pairs())


def near_classes(prints: DataFrame, radius: int, id_col: str = "doc_id", fp_col: str = "fingerprint", blocks: int | None = None, most: int = 4096) -> DataFrame:
    """(fp, near_class, near_links) per distinct binary fingerprint: the least id of all that links of at most `radius` bits
    reach (its own included), and how many other fingerprints are within the radius. No pair leaves the task that finds it
    but those of a spanning forest."""
    least = materialise(prints.filter(F.col(fp_col).isNotNull()).groupBy(F.col(fp_col).alias("fp")).agg(F.min(id_col).alias("least")), "least")
    found = materialise(BlockTables(least.select("fp"), radius, blocks, most).links(), "links")
    number = F.xxhash64  # nodes of the graph are numbers
    edges = found.filter("b is not null").select(number("a").alias("a"), number("b").alias("b"))
    counted = found.filter("b is null").groupBy("a").agg(F.sum("n").alias("near_links"))
    named = least.withColumn("node", number("fp")).join(components(edges, most_local=LOCAL_EDGES), "node", "left").withColumn("class", F.coalesce("component", "node"))
    named = materialise(named.join(counted, F.col("fp") == F.col("a"), "left").select("fp", "least", "class", F.coalesce("near_links", F.lit(0).cast("bigint")).alias("near_links")), "classes")
    heads = materialise(named.groupBy("class").agg(F.min("least").alias("near_class")), "heads")
    return named.join(heads, "class").select("fp", "near_class", "near_links")


def fingerprint_documents(docs: DataFrame, radius: int = 6, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3) -> DataFrame:
    """`fingerprint_with_edits` in hexadecimal digits, with each document's class by the block tables (near_class: the least
    id that links of at most `radius` bits reach) and the number of other fingerprints within the radius (near_links)."""
    found = materialise(fingerprint_with_edits(docs, id_col, text_col, shingle), "fingerprints")
    named = near_classes(found.select(F.col(id_col).alias("id"), "fingerprint"), radius, "id")
    return in_hex(found.join(named, found["fingerprint"] == named["fp"]).drop("fp"))
