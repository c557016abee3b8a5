"""Nearest neighbours over balanced posting lists.

Centroids come from k-means on a bounded sample and are searched through an in-memory neighbour graph (best-first over a
k-nearest-neighbour graph, all queries of a block in lockstep). Every vector is posted to the list of its closest
centroid and, when it lies near a boundary, to further lists within a distance ratio; a query opens the lists whose
centroid is within another ratio of its nearest, and the nearest ones in any case. Long lists are cut into blocks of bounded size, so copies of one vector
or a crowded region spread over many tasks.

What the opened lists miss is found by a second pass. A vector's own list is that of its closest centroid, and each list
knows its radius, the largest distance of its own vectors; by the triangle inequality a list whose centroid is farther
than the radius plus the distance of the last answer so far holds nothing nearer. Every other list is scanned, own vectors
only, so the answers are those of brute force at any size. With structure few lists are left; without any, all are, and
the pass costs what brute force costs.

Equal vectors are searched once: of each distinct vector only the `k + 1` smallest ids can ever be among anyone's k
nearest (ties go to smaller ids), so those ids travel with it; this loses no answer. Repeated rows (equal id and vector)
count each. Distances are exact, in doubles, on the original vectors, wherever they lie: products only choose candidates,
with a bound of their rounding error. Other columns are not read, whatever their names. Vectors that are null, zero, of another length than most, or hold null or non-finite components
take no part. An empty table, or one without queries, gives an empty result.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import batches_of, least_hashed, materialise, parallelism, whole_groups


class CentroidGraph:
    """k-nearest-neighbour graph over centroids with best-first search. Everything is taken relative to the centroids' mean,
    so that vectors far from the origin lose no digits."""

    def __init__(self, centroids: np.ndarray, degree: int = 16):
        self.mid = centroids.astype(np.float64).mean(axis=0)
        self.c = centroids.astype(np.float64) - self.mid
        self.norm = (self.c**2).sum(axis=1)
        n = len(self.c)
        degree = min(degree, n - 1)
        near = np.empty((n, degree), dtype=np.int64)
        for i in range(0, n, 512):
            d = self.norm[None] - 2 * self.c[i : i + 512] @ self.c.T
            d[np.arange(len(d)), np.arange(i, i + len(d))] = np.inf
            near[i : i + 512] = np.argpartition(d, max(0, degree - 1), axis=1)[:, :degree] if degree else 0
        rng = np.random.default_rng(5)
        far = rng.integers(0, n, size=(n, 4))  # some long edges keep the graph in one piece
        self.edges = np.concatenate([near, far], axis=1)
        self.entry = np.arange(0, n, max(1, n // 32))

    def search(self, q: np.ndarray, wide: int, rounds: int = 12) -> tuple[np.ndarray, np.ndarray]:
        """The `wide` closest centroids found and their distances, closest first, for a block of queries."""
        n, wide, q = len(q), min(wide, len(self.c)), q - self.mid
        q2 = (q**2).sum(axis=1)

        def distance(ids):
            return np.sqrt(np.maximum(self.norm[ids] - 2 * np.einsum("ij,ikj->ik", q, self.c[ids]) + q2[:, None], 0))

        pool = np.repeat(self.entry[None], n, axis=0)
        dist, open_ = distance(pool), np.ones(pool.shape, dtype=bool)
        for _ in range(rounds * 4):
            rank = np.where(open_, dist, np.inf)
            best = np.argpartition(rank, min(3, rank.shape[1] - 1), axis=1)[:, :4]
            rows = np.arange(n)[:, None]
            if not np.isfinite(rank[rows, best]).any():
                break
            live = np.isfinite(rank[rows, best])
            open_[rows, best] = False
            new = self.edges[pool[rows, best]]
            new = np.where(live[:, :, None], new, pool[:, :1, None])  # nothing to expand: names one that is there
            new = new.reshape(n, -1)
            pool = np.concatenate([pool, new], axis=1)
            dist = np.concatenate([dist, distance(new)], axis=1)
            open_ = np.concatenate([open_, np.ones(new.shape, dtype=bool)], axis=1)
            order = np.argsort(pool, axis=1, kind="stable")  # drop repeats: of equal ids the expanded one stays
            pool, dist, open_ = (np.take_along_axis(x, order, 1) for x in (pool, dist, open_))
            again = np.zeros(pool.shape, dtype=bool)
            again[:, 1:] = pool[:, 1:] == pool[:, :-1]
            dist = np.where(again, np.inf, dist)
            order = np.argsort(dist, axis=1, kind="stable")[:, : max(wide, len(self.entry))]
            pool, dist, open_ = (np.take_along_axis(x, order, 1) for x in (pool, dist, open_))
            open_ &= np.isfinite(dist)
        return pool[:, :wide], dist[:, :wide]


def balanced_means(x: np.ndarray, k: int, rounds: int = 12, seed: int = 11, flat: int = 1024) -> np.ndarray:
    """k-means whose crowded clusters are split: after each round the smallest clusters restart inside the largest.
    Above `flat` means in two levels: about the root of k coarse ones, and inside each its share by size."""
    rng = np.random.default_rng(seed)
    k = max(1, min(k, len(x)))
    mid = x.mean(axis=0)
    x = x - mid  # far from the origin the expanded squares below would lose their digits
    coarse = balanced_means(x, int(k**0.5), rounds, seed, flat) if k > flat else None
    if coarse is not None:
        own = _closest(x, coarse)
        size = np.bincount(own, minlength=len(coarse))
        share = np.maximum(1, np.floor(size * (k / len(x)))).astype(np.int64)
        return mid + np.concatenate([balanced_means(x[own == i], int(share[i]), rounds, seed, len(x)) for i in np.flatnonzero(size)])
    c = x[rng.permutation(len(x))[:k]].astype(np.float64)
    for r in range(rounds):
        own = _closest(x, c)
        size = np.bincount(own, minlength=k)
        total = np.zeros_like(c)
        np.add.at(total, own, x)
        c = np.where(size[:, None] > 0, total / np.maximum(size, 1)[:, None], c)
        if r < rounds - 2:
            few, many = np.argsort(size, kind="stable"), np.argsort(-size, kind="stable")
            for a, b in zip(few[: k // 10], many, strict=False):
                if size[a] * 8 < size[b]:
                    c[a] = x[rng.choice(np.flatnonzero(own == b))]
    return mid + c


def _closest(x: np.ndarray, c: np.ndarray) -> np.ndarray:
    return np.concatenate([np.argmin((c**2).sum(axis=1)[None] - 2 * x[i : i + 4096] @ c.T, axis=1) for i in range(0, len(x), 4096)])


def centred(base: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """A block's mean, its vectors relative to that, and their squared norms."""
    mid = base.mean(axis=0)
    b = base - mid
    return mid, b, (b**2).sum(axis=1)


def squares(p: np.ndarray, block: tuple[np.ndarray, np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Squared distances of every p to a centred block by one product, and per p a bound of their rounding error. Both sides
    are relative to the block's mean: subtraction is exact to the last digit, so what is lost depends on how far apart the
    vectors are, not on where they lie."""
    mid, b, norm = block
    q = p - mid
    far = (q**2).sum(axis=1)
    reach = np.sqrt(far) + np.sqrt(norm.max())
    return norm[None] + far[:, None] - 2 * q @ b.T, (8 + 2 * b.shape[1]) * np.finfo(np.float64).eps * reach**2


def usable_vectors(df: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """(id, v) rows that take part."""
    v = F.col(vec_col).cast("array<double>")
    fine = F.col(vec_col).isNotNull() & F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))) & F.exists(v, lambda x: x != 0)
    return df.select(F.col(id_col).cast("bigint").alias("id"), v.alias("v"), fine.alias("fine")).filter("fine and id is not null").select("id", F.transform("v", lambda x: x + F.lit(0.0)).alias("v"))


def search_vectors(df: DataFrame, k: int = 10, every: int = 100, id_col: str = "vec_id", vec_col: str = "embedding", sample: int = 20_000, per_list: int = 200, list_bytes: int = 32 << 20, copies: int = 4, post_ratio: float = 1.15, lists: int = 64, open_ratio: float = 1.6, block: int = 2000, hold: int = 32_768, exact: bool = True) -> DataFrame:
    """query_id, rank, id, score: each query's k nearest of all other rows. Queries: ids divisible by `every`.

    The number of lists grows with the table, a list for `per_list` vectors, until their centroids take `list_bytes`: what
    the driver fits (on `sample` vectors, or four for each list) and each worker holds. lists and open_ratio set how many
    lists a query opens at first, copies and post_ratio how far a vector is replicated, block the longest run that one task
    scores at once, hold about how many vectors a task of the second pass keeps. None of them changes the answers. With
    exact=False the second pass is left out: cheaper on tables without structure, and what the first pass misses is lost.
    """
    spark = df.sparkSession
    rows = usable_vectors(df, id_col, vec_col)
    width = rows.groupBy(F.size("v").alias("n")).count().orderBy(F.desc("count"), "n").first()
    empty = spark.createDataFrame([], f"query_id bigint, rank int, {id_col} bigint, score double")
    if width is None:
        return empty
    dim = width["n"]
    rows = materialise(rows.filter(F.size("v") == dim), "vectors")
    order = Window.partitionBy("v").orderBy("id")
    ranked = rows.withColumn("r", F.row_number().over(order)).filter(F.col("r") <= k + 1)
    distinct = materialise(ranked.groupBy("v").agg(F.sort_array(F.collect_list("id")).alias("ids")), "distinct")
    total = distinct.count()
    wanted = max(1, min(list_bytes // (8 * dim), total // per_list))
    got = least_hashed(distinct.select("v"), max(sample, 4 * wanted), "v", total).toArrow()  # at most four times list_bytes
    x = np.array(got.column("v").combine_chunks().flatten(), dtype=np.float64).reshape(-1, dim)
    graph = CentroidGraph(balanced_means(x, min(wanted, len(x))))
    shared = spark.sparkContext.broadcast(graph)  # at most list_bytes of vectors, and their edges

    def vectors(batch: pa.RecordBatch) -> np.ndarray:
        return np.asarray(batch.column("v").flatten(), dtype=np.float64).reshape(-1, dim)

    def grouped(row: np.ndarray, value: np.ndarray, n: int) -> pa.Array:
        """One array of values per row number; `row` ascends."""
        return pa.ListArray.from_arrays(pa.array(np.searchsorted(row, np.arange(n + 1)).astype(np.int32)), pa.array(value.astype(np.int32)))

    def post(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                found, dist = shared.value.search(vectors(part), copies)
                row, col = np.nonzero((dist <= dist[:, :1] * post_ratio + 1e-12) & np.isfinite(dist))
                taken = part.take(pa.array(row))
                yield pa.RecordBatch.from_arrays([pa.array(found[row, col].astype(np.int32)), pa.array(col == 0), pa.array(dist[row, col]), taken.column("v"), taken.column("ids")], names=["list", "own", "far", "v", "ids"])

    def route(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                found, dist = shared.value.search(vectors(part), lists)
                held = np.cumsum(filled[found], axis=1)  # a query at its centroid would open one list: some are always opened
                always = (np.arange(found.shape[1]) < lists // 4) | (np.roll(held, 1, axis=1) < 4 * (k + 1))
                row, col = np.nonzero(((dist <= dist[:, :1] * open_ratio + 1e-12) | always) & np.isfinite(dist))
                yield pa.RecordBatch.from_arrays([part.column("v"), part.column("q"), grouped(row, found[row, col], len(part))], names=["v", "q", "open"])

    def remain(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """The lists that the first pass left closed and that may hold something as near as its last answer."""
        c, norm = shared.value.c, shared.value.norm
        step = max(1, min(256, (1 << 20) // len(c)))
        for b in batches:
            for at in range(0, b.num_rows, step):
                part = b.slice(at, step)
                x = vectors(part) - shared.value.mid
                square = (x**2).sum(axis=1)
                dist = np.sqrt(np.maximum(norm[None] - 2 * x @ c.T + square[:, None], 0))
                slack = 1e-6 * (np.sqrt(square)[:, None] + np.sqrt(norm)[None] + dist + radius[None])  # far above the rounding of `dist`
                left = (dist - radius[None] <= np.asarray(part.column("bound"))[:, None] + slack) & (radius >= 0)[None]
                opened = part.column("open")
                left[np.repeat(np.arange(len(part)), np.asarray(opened.value_lengths())), np.asarray(opened.flatten())] = False
                row, col = np.nonzero(left)
                yield pa.RecordBatch.from_arrays([part.column("v"), part.column("q"), part.column("bound"), grouped(row, col, len(part))], names=["v", "q", "bound", "open"])

    postings = materialise(distinct.mapInArrow(post, "list int, own boolean, far double, v array<double>, ids array<bigint>"), "postings")
    counted = postings.groupBy("list").agg(F.count(F.lit(1)).alias("n"), F.count_if("own").alias("own"), F.max(F.when(F.col("own"), F.col("far"))).alias("far")).collect()  # a row per list
    filled, radius = np.zeros(len(graph.c), dtype=np.int64), np.full(len(graph.c), -1.0)  # negative: no own vectors
    for r in counted:
        filled[r["list"]] = r["n"]
        radius[r["list"]] = -1.0 if r["far"] is None else r["far"]
    sizes = spark.createDataFrame([(r["list"], -(-r["n"] // block)) for r in counted], "list int, parts int")
    asked = rows.filter(F.col("id") % every == 0).select("v").distinct().withColumn("q", F.xxhash64("v"))
    posted = postings.join(F.broadcast(sizes), "list").select("list", F.expr("cast(pmod(xxhash64(v), parts) as int)").alias("part"), F.lit(0).alias("kind"), "v", F.lit(0).cast("bigint").alias("q"), "ids")
    routes = materialise(asked.mapInArrow(route, "v array<double>, q bigint, open array<int>"), "routes")
    routed = routes.select(F.explode("open").alias("list"), "v", "q").join(F.broadcast(sizes), "list").select("list", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), F.lit(1).alias("kind"), "v", "q", F.array().cast("array<bigint>").alias("ids"))
    cells = posted.union(routed).repartition("list", "part").sortWithinPartitions("list", "part", "kind")
    out = pa.schema([("q", pa.int64()), ("id", pa.int64()), ("score", pa.float64())])

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table, bounds in whole_groups(batches, 2):
            kind, q = (np.asarray(table.column(n)) for n in ("kind", "q"))
            flat = np.asarray(table.column("v").combine_chunks().flatten()).reshape(-1, dim)
            ids = table.column("ids").to_pylist()
            made = []
            for s, e in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
                mid = s + int((kind[s:e] == 0).sum())
                if mid in (s, e):
                    continue
                base, probes = flat[s:mid], flat[mid:e]
                held = centred(base)
                for at in range(0, len(probes), 256):
                    p = probes[at : at + 256]
                    rough, slack = squares(p, held)
                    keep = min(len(base), k + 1)
                    edge = np.partition(rough, keep - 1, axis=1)[:, keep - 1]  # every vector that may tie with the last is kept
                    for i in range(len(p)):
                        near = np.flatnonzero(rough[i] <= edge[i] + 2 * slack[i])
                        dist = np.sqrt(((base[near] - p[i]) ** 2).sum(axis=1))
                        best = sorted((d, j) for d, t in zip(dist.tolist(), near.tolist(), strict=True) for j in ids[s + t])[: k + 1]
                        made += [(int(q[mid + at + i]), j, d) for d, j in best]
            if made:
                yield batches_of(made, out)

    def score_rest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """A bin's vectors come first, by list, and are held; its queries follow and are scored as they come."""
        now, held, flat, ids = None, [], None, None
        for b in batches:
            bins, kind = np.asarray(b.column("bin")), np.asarray(b.column("kind"))
            change = np.flatnonzero((bins[1:] != bins[:-1]) | (kind[1:] != kind[:-1])) + 1
            for s, e in zip([0, *change.tolist()], [*change.tolist(), b.num_rows], strict=True):
                if s == e:
                    continue
                if bins[s] != now:
                    now, held, flat = bins[s], [], None
                if kind[s] == 0:
                    held.append(b.slice(s, e - s))
                    continue
                if not held:
                    continue
                if flat is None:
                    base = pa.Table.from_batches(held).combine_chunks()
                    flat = np.asarray(base.column("v").combine_chunks().flatten()).reshape(-1, dim)
                    ids, own = base.column("ids"), np.asarray(base.column("list"))
                    names, starts = np.unique(own, return_index=True)
                    blocks = [(name, i, j, centred(flat[i:j])) for name, i, j in zip(names.tolist(), starts.tolist(), [*starts[1:].tolist(), len(own)], strict=True)]
                made = []
                for at in range(s, e, 128):
                    part = b.slice(at, min(128, e - at))
                    p, q, bound, opened = vectors(part), np.asarray(part.column("q")), np.asarray(part.column("bound")), part.column("open")
                    asked_for = np.zeros((len(p), len(graph.c)), dtype=bool)
                    asked_for[np.repeat(np.arange(len(p)), np.asarray(opened.value_lengths())), np.asarray(opened.flatten())] = True
                    low, most = np.full((len(p), len(flat)), np.inf), np.zeros(len(p))  # squared distances at least, and how far below
                    for name, i, j, held_list in blocks:
                        asks = np.flatnonzero(asked_for[:, name])
                        if len(asks):
                            rough, slack = squares(p[asks], held_list)
                            low[asks, i:j] = rough - slack[:, None]
                            most[asks] = np.maximum(most[asks], slack)
                    limit = bound**2 * (1 + 1e-12)
                    for i in np.flatnonzero(np.isinf(bound)):  # fewer answers than asked for so far
                        keep = min(len(flat), k + 1)
                        limit[i] = np.partition(low[i], keep - 1)[keep - 1] + 2 * most[i]
                    row, col = np.nonzero((low <= limit[:, None]) & np.isfinite(low))
                    dist = np.sqrt(((flat[col] - p[row]) ** 2).sum(axis=1))
                    cuts = np.searchsorted(row, np.arange(len(p) + 1))
                    for i in np.unique(row).tolist():
                        one = slice(cuts[i], cuts[i + 1])
                        best = sorted((d, j) for d, t in zip(dist[one].tolist(), col[one].tolist(), strict=True) for j in ids[t].as_py())[: k + 1]
                        made += [(int(q[i]), j, d) for d, j in best]
                if made:
                    yield batches_of(made, out)

    def least(hits: DataFrame) -> DataFrame:
        hits = hits.groupBy("q", "id").agg(F.min("score").alias("score"))
        return hits.withColumn("r", F.row_number().over(Window.partitionBy("q").orderBy("score", "id"))).filter(F.col("r") <= k + 1).drop("r")

    top = materialise(least(cells.mapInArrow(score, "q bigint, id bigint, score double")), "first")
    bounds = top.groupBy("q").agg(F.when(F.count(F.lit(1)) > k, F.max("score")).otherwise(float("inf")).alias("bound"))
    bounded = routes.join(bounds, "q", "left").select("v", "q", F.coalesce("bound", F.lit(float("inf"))).alias("bound"), "open")
    rest = materialise(bounded.mapInArrow(remain, "v array<double>, q bigint, bound double, open array<int>").filter(F.size("open") > 0), "rest") if exact else None
    needed = {r["list"] for r in rest.select(F.explode("open").alias("list")).distinct().collect()} if exact else set()  # of the lists
    if needed:
        # a list's blocks are dealt to bins of about `hold` vectors, the largest first to the emptiest
        size = {r["list"]: r["own"] for r in counted if r["list"] in needed}
        cut = {x: -(-n // block) for x, n in size.items()}
        number = max(-(-sum(size.values()) // hold), min(sum(cut.values()), 2 * parallelism(spark)))
        load, place = [(0, i) for i in range(number)], {x: [] for x in size}
        for x in sorted(size, key=lambda x: (-size[x], x)):
            for _ in range(cut[x]):
                has, at = heapq.heappop(load)
                place[x].append(at)
                heapq.heappush(load, (has + -(-size[x] // cut[x]), at))
        placed = spark.createDataFrame(list(place.items()), "list int, bins array<int>")
        where = spark.sparkContext.broadcast({x: np.unique(bins) for x, bins in place.items()})

        def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            """A query once for each bin, with those of its lists that lie there."""
            for b in batches:
                for at in range(0, b.num_rows, 256):
                    part = b.slice(at, 256)
                    row, bins, lists_ = [], [], []
                    for i, opened in enumerate(part.column("open").to_pylist()):
                        there = {}
                        for x in opened:
                            for y in where.value[x].tolist():
                                there.setdefault(y, []).append(x)
                        row += [i] * len(there)
                        bins += there.keys()
                        lists_ += there.values()
                    taken = part.take(pa.array(row, pa.int64()))
                    yield pa.RecordBatch.from_arrays([pa.array(bins, pa.int32()), taken.column("v"), taken.column("q"), taken.column("bound"), pa.array(lists_, pa.list_(pa.int32()))], names=["bin", "v", "q", "bound", "open"])

        bases = postings.filter("own").join(F.broadcast(placed), "list").select(F.expr("bins[cast(pmod(xxhash64(v), size(bins)) as int)]").alias("bin"), F.lit(0).alias("kind"), "list", "v", "ids", F.lit(0).cast("bigint").alias("q"), F.lit(0.0).alias("bound"), F.array().cast("array<int>").alias("open"))
        probes = rest.mapInArrow(spread, "bin int, v array<double>, q bigint, bound double, open array<int>").select("bin", F.lit(1).alias("kind"), F.lit(-1).alias("list"), "v", F.array().cast("array<bigint>").alias("ids"), "q", "bound", "open")
        more = bases.union(probes).repartition(number, "bin").sortWithinPartitions("bin", "kind", "list").mapInArrow(score_rest, "q bigint, id bigint, score double")
        top = least(top.union(more))
    per_query = rows.filter(F.col("id") % every == 0).select(F.col("id").alias("query_id"), F.xxhash64("v").alias("q"))
    mine = top.join(per_query, "q").filter("id <> query_id")
    return mine.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy("score", "id"))).filter(F.col("rank") <= k).select("query_id", "rank", F.col("id").alias(id_col), "score")
