"""Links inside lists of candidates, and connected components over any number of edges (alternating large-star and
small-star rounds of joins and minima)."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, materialise


def forest(close_of, n: int, m: int, same: bool, block: int = 512) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Links of a spanning forest of the close pairs between n left and m right entries (same: they are one side), and how
    many close partners each left and each right entry has. close_of(left slice, right slice): a boolean matrix."""
    shift = 0 if same else n
    label = np.arange(n + (0 if same else m))
    links: list[tuple[int, int]] = []
    left, right = np.zeros(n, dtype=np.int64), np.zeros(m, dtype=np.int64)
    for i in range(0, n, block):
        for j in range(i if same else 0, m, block):
            close = close_of(slice(i, i + block), slice(j, j + block))
            if same and i == j:
                close = np.triu(close, 1)
            left[i : i + close.shape[0]] += close.sum(axis=1)
            right[j : j + close.shape[1]] += close.sum(axis=0)
            theirs = label[shift + j : shift + j + close.shape[1]]
            for x in np.flatnonzero(close.any(axis=1)).tolist():
                while len(new := np.flatnonzero(close[x] & (theirs != label[i + x]))):
                    y = int(new[0])
                    links.append((i + x, j + y))
                    low, high = sorted((int(label[i + x]), int(theirs[y])))
                    label[label == high] = low
    pairs = np.array(links, dtype=np.int64).reshape(-1, 2)
    return pairs[:, 0], pairs[:, 1], left, right


def cells(listed: DataFrame, most: int, key: str = "key", fp: str = "fp") -> DataFrame:
    """Rows (key, fp, ...) of lists with two entries at least, cut into parts of about `most`; part p of a list goes to the
    cells (p, q) and (q, p), so that in a list every part meets every other: adds lo, hi, part. The sizes are merged, never
    broadcast: the planner takes exploded lists for as small as what they were exploded from."""
    sizes = listed.groupBy(key).agg(F.count(F.lit(1)).alias("n")).filter("n > 1").withColumn("parts", F.ceil(F.col("n") / most).cast("int")).drop("n")
    dealt = listed.join(sizes.hint("merge"), key).withColumn("part", F.expr(f"cast(pmod(xxhash64({fp}), parts) as int)"))
    return dealt.select("*", F.explode(F.expr("transform(sequence(0, parts - 1), q -> named_struct('lo', least(part, q), 'hi', greatest(part, q)))")).alias("cell")).select("*", "cell.lo", "cell.hi").drop("cell", "parts")


def _stars(edges: DataFrame, large: bool) -> DataFrame:
    """Large: every larger neighbour of u joins the least of u and its neighbours. Small: so do u and its smaller ones."""
    if large:
        sides = edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    else:
        sides = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = sides.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
    tied = sides.join(least, "a")
    if large:
        out = tied.filter("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    else:
        out = tied.select(F.col("b").alias("a"), F.col("m").alias("b")).union(least.select("a", F.col("m").alias("b")))
    return out.filter("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()


def least_reached(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(nodes, the least node that each reaches) of edges held in memory: roots hook onto the least root beside them, and
    paths are halved until all point at roots."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y, root = at[: len(a)], at[len(a) :], np.arange(len(nodes))
    while (root[x] != root[y]).any():
        low = np.minimum(root[x], root[y])
        new = root.copy()
        np.minimum.at(new, root[x], low)
        np.minimum.at(new, root[y], low)
        while (new[new] != new).any():
            new = new[new]
        root = new
    return nodes, nodes[root]


def components(edges: DataFrame, max_rounds: int = 60, most_local: int = 0) -> DataFrame:
    """(node, component): the least node that can be reached, for every other node of an edge (a, b bigint, a <> b).

    Up to `most_local` edges are fetched and joined on the driver: rounds of joins over so few leave it more plans and
    task records than edges.
    Ends when a round changes nothing, judged by count and two sums over all edges. Neighbours are never gathered in
    one place: hubs take part as rows of joins that the adaptive planner can split.
    """
    now = materialise(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")

    def mark(df: DataFrame) -> tuple:
        return tuple(df.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("a", "b")), F.sum(F.xxhash64("a", "b").bitwiseAND(F.lit(0x7FFFFFFF)))).first())

    before = mark(now)
    if 0 < before[0] <= most_local:
        held = now.toArrow()  # at most `most_local` rows
        nodes, least = least_reached(np.asarray(held.column("a").combine_chunks()), np.asarray(held.column("b").combine_chunks()))
        discard(now)
        other = nodes != least
        return edges.sparkSession.createDataFrame(pa.table({"node": nodes[other], "component": least[other]}))
    for _ in range(max_rounds):
        if before[0] == 0:
            break
        past, now = now, materialise(_stars(_stars(now, True), False), "edges")
        discard(past)
        after = mark(now)
        if after == before:
            break
        before = after
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("a").alias("node"), F.col("b").alias("component"))
