"""Best-fit packing by minimum bin slack, planned over the histogram of piece lengths.

A piece matters to a bin only by its length, so the plan needs one count per length: at most `capacity` of them, however
large the corpus. For each bin a subset-sum over bitsets (bit s: some multiset of the lengths at hand sums to s) finds the
fullest feasible combination that holds the longest piece left, and the bin's lengths are taken out as often as the counts
allow, so each plan step uses up a length or leaves fewer than one more round of it. Pieces then get a number within
their length from counts per written chunk, and the number fixes the sequence and the place in it: no task holds all
pieces of a length, however common it is.

Edge cases: null and empty texts are one id (the end id); repeated rows are packed like any others, and null ids of
documents stay null; an empty table gives an empty result.
"""

from __future__ import annotations

import json
import zlib
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import tiktoken
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from .bpe import read_ranks
from .common import materialise


@lru_cache(maxsize=2)
def _tokenizer(json_path: str, ranks_path: str | None, pattern: str | None) -> Callable[[str], list[int]]:
    """Ids by the tokenizers library; where the same vocabulary is given as ranks, by the faster equivalent, but for texts
    that spell one of the special tokens."""
    with open(json_path, encoding="utf-8") as f:
        special = [t["content"] for t in json.load(f)["added_tokens"]]

    @lru_cache(maxsize=1)
    def library() -> Tokenizer:
        return Tokenizer.from_file(json_path)

    def exact(text: str) -> list[int]:
        return library().encode(text, add_special_tokens=False).ids

    if ranks_path is None:
        return exact
    fast = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=read_ranks(ranks_path), special_tokens={}).encode_ordinary
    return lambda text: exact(text) if any(s in text for s in special) else fast(text)


def fill_bins(counts: dict[int, int], capacity: int) -> list[tuple[tuple[tuple[int, int], ...], int]]:
    """Plan steps (((length, copies), ...), bins): minimum-bin-slack combinations until every length is used up."""
    left = {size: n for size, n in counts.items() if n > 0}
    if any(not 0 < size <= capacity for size in left):
        raise ValueError("a length is outside 1..capacity")
    steps, mask = [], (1 << (capacity + 1)) - 1
    while left:
        longest = max(left)
        sizes = sorted((s for s in left if s <= capacity - longest), reverse=True)
        layers, reach = [], 1 << longest
        full = 1 << capacity
        for size in sizes:  # reach after each size, for walking back
            layers.append((size, reach))
            most = min(left[size] - (size == longest), (capacity - longest) // size)
            step = 1
            while most > 0:  # counts in binary: up to `most` copies
                take = min(step, most)
                reach |= (reach << (take * size)) & mask
                most, step = most - take, step * 2
            if reach & full:
                break
        total = reach.bit_length() - 1
        chosen = {longest: 1}
        for size, before in reversed(layers):
            copies = 0
            while not before >> total & 1:
                total, copies = total - size, copies + 1
            if copies:
                chosen[size] = chosen.get(size, 0) + copies
        bins = min(left[s] // c for s, c in chosen.items())
        steps.append((tuple(sorted(chosen.items(), reverse=True)), bins))
        for s, c in chosen.items():
            left[s] -= c * bins
            if not left[s]:
                del left[s]
    return steps


def cut_pieces(docs: DataFrame, capacity: int, tokenizer_json: str, ranks_path: str | None = None, pattern: str | None = None, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per piece: id, piece, start, length, ids_crc32; `chunk` names the task, `nth` counts its pieces of a length.
    Documents over the capacity are cut into pieces of that many ids, the first taking the remainder."""
    types = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64()]
    names = [id_col, "piece", "start", "length", "ids_crc32", "chunk", "nth"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, seen = _tokenizer(tokenizer_json, ranks_path, pattern), np.zeros(capacity + 1, dtype=np.int64)
        for batch in batches:
            for at in range(0, batch.num_rows, 500):
                out: list[list] = [[] for _ in names]
                for ident, text, chunk in zip(*(c.to_pylist() for c in batch.slice(at, 500).columns), strict=True):
                    ids = np.array([*(encode(text) if text else ()), end_id], dtype="<u4")
                    first = len(ids) % capacity or min(len(ids), capacity)
                    for k, start in enumerate([0, *range(first, len(ids), capacity)]):
                        size = first if k == 0 else capacity
                        for column, value in zip(out, (ident, k, start, size, zlib.crc32(ids[start : start + size].tobytes()), chunk, int(seen[size])), strict=True):
                            column.append(value)
                        seen[size] += 1
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, types, strict=True)], names=names)

    base = docs.select(F.col(id_col).cast("bigint").alias(id_col), text_col, F.spark_partition_id().cast("bigint").alias("chunk"))
    return base.mapInArrow(run, f"{id_col} bigint, piece int, start bigint, length bigint, ids_crc32 bigint, chunk bigint, nth bigint")


def place_pieces(pieces: DataFrame, capacity: int, id_col: str = "doc_id") -> DataFrame:
    """Adds sequence_id and offset to written pieces (they must give the same rows when read again)."""
    per_chunk = pieces.groupBy("length", "chunk").agg(F.count(F.lit(1)).alias("n"))
    earlier = Window.partitionBy("length").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)
    bases = per_chunk.withColumn("base", F.coalesce(F.sum("n").over(earlier), F.lit(0)))
    counts = {r["length"]: r["n"] for r in per_chunk.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # at most `capacity` rows
    rows, first_bin, given = [], 0, dict.fromkeys(counts, 0)
    for combination, bins in fill_bins(counts, capacity):
        at = 0
        for size, copies in combination:
            rows.append((size, given[size], given[size] + copies * bins, copies, first_bin, at))
            given[size] += copies * bins
            at += size * copies
        first_bin += bins
    # a row per plan step and length: bounded by the capacity, not by the corpus
    plan = pieces.sparkSession.createDataFrame(rows, "length bigint, low bigint, high bigint, copies bigint, first_bin bigint, at bigint")
    numbered = pieces.join(bases.select("length", "chunk", "base"), ["length", "chunk"]).withColumn("number", F.col("base") + F.col("nth"))
    place = F.col("number") - F.col("low")
    met = numbered.alias("n").join(F.broadcast(plan.alias("p")), (F.col("n.length") == F.col("p.length")) & (F.col("number") >= F.col("low")) & (F.col("number") < F.col("high")))
    return met.select(id_col, "piece", "start", F.col("n.length").alias("length"), "ids_crc32", F.expr("first_bin + (number - low) div copies").alias("sequence_id"), (F.col("at") + place % F.col("copies") * F.col("n.length")).alias("offset"))


def pack_documents(docs: DataFrame, capacity: int, tokenizer_json: str, ranks_path: str | None = None, pattern: str | None = None, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Tokenize, cut, write the pieces (their ids' checks, not the ids) to the shared folder, plan, place."""
    pieces = materialise(cut_pieces(docs, capacity, tokenizer_json, ranks_path, pattern, end_id, id_col, text_col), "pieces")
    return place_pieces(pieces, capacity, id_col)
