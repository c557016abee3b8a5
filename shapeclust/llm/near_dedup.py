"""SimHash near-duplicates by an inverted index over byte positions with count filtering.

A fingerprint is eight positional bytes. Two fingerprints within `radius` <= 4 bits differ in at most `radius` bytes, so
they share at least 8 - radius of them. The index lists fingerprints under triples of positional bytes; the twenty
triples of `TRIPLES` hold at least one triple out of any four positions, so every pair with four shared bytes meets in a
list. Within a list each pair's shared positional bytes are tallied, pairs that reach the guaranteed minimum are kept
and verified bit by bit. Equal fingerprints are joined first; long lists are listed again under a fourth byte, then cut
into blocks, and each task returns links enough to keep its list's components (a spanning forest), never all pairs.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import ascii_lower_words, materialise, tidy, unused, whole_groups
from .components import cells, components, forest
from .fingerprints import shingles

_RINGS = [(0, 1, 2), (3, 4, 5), (6, 7)]


def _cover() -> list[tuple[int, int, int]]:
    """Triples such that any four positions contain one: inside a ring, or two of a ring with one of the following ring."""
    out = []
    for i, ring in enumerate(_RINGS):
        out += combinations(ring, 3)
        out += [(*pair, one) for pair in combinations(ring, 2) for one in _RINGS[(i + 1) % 3]]
    return [tuple(sorted(t)) for t in out]


TRIPLES = _cover()


def fingerprint(text: str | None, shingle: int = 4) -> int:
    """64-bit SimHash: a bit is set if it is set in over half of the shingles' XXH64 (seed 42); zero without words."""
    digest, votes, n = xxhash.xxh64_digest, np.zeros(64, dtype=np.int64), 0
    pieces = shingles(ascii_lower_words(text), shingle)
    for at in range(0, len(pieces), 1 << 15):
        bits = np.unpackbits(np.frombuffer(b"".join([digest(p, 42) for p in pieces[at : at + (1 << 15)]]), dtype=np.uint8).reshape(-1, 8), axis=1)
        votes, n = votes + bits.sum(axis=0, dtype=np.int64), n + len(bits)
    return int.from_bytes(np.packbits(2 * votes > n).tobytes(), "big")


def fingerprints(docs: DataFrame, shingle: int = 4, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fp): fp is the fingerprint's bits as a signed bigint."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            prints = np.array([fingerprint(t, shingle) for t in batch.column(1).to_pylist()], dtype=np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(prints.view(np.int64))], names=[id_col, "fp"])

    return docs.select(F.col(id_col).cast("bigint").alias(id_col), text_col).mapInArrow(tidy(run), f"{id_col} bigint, fp bigint")


def links(prints: DataFrame, radius: int = 4, most: int = 4096) -> DataFrame:
    """Edges (a, b) between distinct fingerprints (column fp bigint) that keep every component of the <= radius graph.

    Two of a list share its three bytes and, being near, a fourth one at least. A list over `most` is therefore listed
    again under each of the five other positional bytes; only what is still longer is cut into parts that all meet.
    """
    if not 0 <= radius <= 4:
        raise ValueError("four shared bytes are guaranteed up to four differing bits")
    octet = lambda i: F.shiftrightunsigned(F.col("fp"), 8 * (7 - i)).bitwiseAND(F.lit(255))
    keys = [F.lit(n).cast("bigint") * (1 << 24) + octet(a) * 65536 + octet(b) * 256 + octet(c) for n, (a, b, c) in enumerate(TRIPLES)]
    index = prints.select("fp", F.explode(F.array(*keys)).alias("key"))
    long = index.groupBy("key").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") > most).select("key", F.lit(True).alias("long"))
    others = [F.array(*[F.lit(p * 256).cast("bigint") + octet(p) for p in range(8) if p not in t]) for t in TRIPLES]
    fourth = F.when(F.col("long"), F.element_at(F.array(*others), (F.shiftright("key", 24) + 1).cast("int"))).otherwise(F.array(F.lit(0).cast("bigint")))
    listed = index.join(long, "key", "left").select("fp", F.explode(fourth).alias("more"), "key").select("fp", (F.col("key") * 4096 + F.col("more")).alias("key"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table, bounds in whole_groups(batches, 3):
            fp = np.asarray(table.column("fp")).view(np.uint64)
            part, lo, hi = (np.asarray(table.column(n)) for n in ("part", "lo", "hi"))
            a, b = [np.zeros(0, np.uint64)], [np.zeros(0, np.uint64)]
            for s, e in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
                same = bool(lo[s] == hi[s])
                left = fp[s:e] if same else fp[s:e][part[s:e] == lo[s]]
                right = left if same else fp[s:e][part[s:e] == hi[s]]

                def close(i, j, left=left, right=right):
                    diff = np.ascontiguousarray(left[i, None] ^ right[None, j])
                    tally = (diff.view(np.uint8).reshape(*diff.shape, 8) == 0).sum(axis=2, dtype=np.uint8)
                    out = tally >= 8 - radius
                    out[out] = np.bitwise_count(diff[out]) <= radius
                    return out

                p, q, _, _ = forest(close, len(left), len(right), same)
                a.append(left[p]), b.append(right[q])
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x).view(np.int64)) for x in (a, b)], names=["a", "b"])

    dealt = cells(listed, most).select("key", "lo", "hi", "part", "fp").repartition("key", "lo", "hi").sortWithinPartitions("key", "lo", "hi")
    return dealt.mapInArrow(tidy(run), "a bigint, b bigint").distinct()


def classes(prints: DataFrame, radius: int, id_col: str) -> DataFrame:
    """(fp, id, kept): per distinct fingerprint of prints (id_col, fp) the least id of its group, and the fingerprint under
    which that id has it (the least, if several). Null ids come last. The two sides of the last join are read from
    written tables, so that a group with very many fingerprints can be split over tasks."""
    least = materialise(prints.groupBy("fp").agg(F.min(id_col).alias("least")), "least")
    graph = components(links(least.select("fp"), radius))
    named = materialise(least.join(graph.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "least", F.coalesce("component", "fp").alias("class")), "classes")
    first = F.min(F.struct(F.col("least").isNull().alias("none"), F.col("least").alias("id"), F.col("fp").alias("kept")))
    heads = materialise(named.groupBy("class").agg(first.alias("head")), "heads")
    return named.join(heads, "class").select("fp", "head.id", "head.kept")


def near_duplicates(docs: DataFrame, radius: int = 4, shingle: int = 4, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: id, fingerprint (16 hex digits), component_id (the least id that can be reached, its own included).

    Null and empty texts have fingerprint zero, which links like any other. Repeated ids give a row each; rows without an
    id link through their fingerprint, but their id counts for no minimum (component_id is null if all are null). Other
    columns, whatever their names, are not read. An empty table gives an empty result.
    """
    prints = materialise(fingerprints(docs, shingle, id_col, text_col), "prints")
    named = classes(prints, radius, id_col).select("fp", F.col("id").alias("component_id"))
    return prints.join(named, "fp").select(id_col, F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def keep_first(docs: DataFrame, radius: int = 4, shingle: int = 4, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents, with all their columns, that have the least id of their group: one row of each group.

    Rows of one id with different texts belong each to their own text's group. Of rows with the kept id and fingerprint
    that with the least text stays. Rows without an id stay: nothing names them as another's copy. Null and empty texts
    are one group. An empty table gives an empty result.
    """

    @F.pandas_udf("bigint")
    def print_of(texts: pd.Series) -> pd.Series:
        return pd.Series(np.array([fingerprint(t, shingle) for t in texts], dtype=np.uint64).view(np.int64))

    used = set(docs.columns)
    fp, kept, kept_id, nth = (unused(n, used) for n in ("fp", "kept", "kept_id", "nth"))
    marked = materialise(docs.withColumn(fp, print_of(F.col(f"`{text_col}`"))), "marked")
    prints = marked.select(F.col(f"`{id_col}`").cast("bigint").alias("id"), F.col(fp).alias("fp"))
    heads = classes(prints, radius, "id").filter("id is not null").select(F.col("id").alias(kept_id), F.col("kept").alias(kept)).distinct()
    known = marked.filter(F.col(f"`{id_col}`").isNotNull())
    chosen = known.join(heads, (F.col(f"`{id_col}`") == F.col(kept_id)) & (F.col(fp) == F.col(kept)), "left_semi")
    order = Window.partitionBy(f"`{id_col}`", fp).orderBy(f"`{text_col}`")
    first = chosen.withColumn(nth, F.row_number().over(order)).filter(F.col(nth) == 1)
    return first.select(*[f"`{c}`" for c in docs.columns]).unionByName(marked.filter(F.col(f"`{id_col}`").isNull()).drop(fp))
