"""Distances between series of two DataFrames, and nearest neighbours.

`pairs` computes chosen pairs; `to_reference` compares every row with a bounded reference side that is broadcast (its
values and spectra). Where that side is too large for a task, both sides are numbered into pieces, and each cell of two
pieces is a group of rows that a task streams: it holds the cell's references, never more than a task's bytes of them.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import exprs
from ..functions import kernels as K
from ..plans import strategy
from .preprocess import check_shape, to_numpy

ELASTIC = tuple(K.ELASTIC)


def distances(name: str, a: np.ndarray, b: np.ndarray, mode: str = "joint", **options) -> tuple[np.ndarray, np.ndarray]:
    """Rows of a against rows of b: (distance, lag per channel or zeros)."""
    none = np.zeros(a.shape[:2], dtype=np.int64)
    if name == "euclid":
        return np.sqrt(((a - b) ** 2).sum(axis=(1, 2))), none
    if name == "fractional":
        alpha = options.get("alpha", 0.5)
        return K.sliding(K.znorm(K.fractional(a, alpha)), K.znorm(K.fractional(b, alpha)))[0], none
    if name == "sliding":
        dist, lag = K.sliding(a, b, mode == "joint")
        return dist, np.broadcast_to(lag[:, None], a.shape[:2]) if lag.ndim == 1 else lag
    return K.elastic(name, a, b, mode == "joint", **options), none


def to_all(name: str, x: np.ndarray, reference: np.ndarray, mode: str = "joint", **options) -> np.ndarray:
    """(n, m) distances with the reference as the template."""
    if name == "euclid":
        step = max(1, min(64, (strategy.TASK_BYTES >> 2) // max(1, reference.nbytes)))  # differences to a large reference add up
        return np.concatenate([K.euclid_to_all(x[i : i + step], reference) for i in range(0, len(x), step)])
    if name == "sliding":
        return K.sliding_distances(x, reference, mode == "joint")
    if name == "fractional":
        alpha = options.get("alpha", 0.5)
        return K.sliding_distances(K.znorm(K.fractional(x, alpha)), K.znorm(K.fractional(reference, alpha)))
    return K.elastic_to_all(name, x, reference, mode == "joint", **options)


def pair_distances(pairs: DataFrame, name: str = "sliding", mode: str = "joint", **options) -> DataFrame:
    """Rows (id_a, id_b, a, b) to (id_a, id_b, dist, shift, shifts): a is the template, b the one that would be shifted."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                dist, lag = distances(name, to_numpy(batch.column(2)), to_numpy(batch.column(3)), mode, **options)
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(dist), pa.array(lag[:, 0].astype(np.int32)), pa.array(list(lag.astype(np.int32)), pa.list_(pa.int32()))], names=["id_a", "id_b", "dist", "shift", "shifts"])

    return pairs.select("id_a", "id_b", "a", "b").mapInArrow(run, "id_a bigint, id_b bigint, dist double, shift int, shifts array<int>")


def all_pairs(df: DataFrame, id_col: str = "series_id", column: str = "channels", max_pairs: int = 2_000_000) -> DataFrame:
    """(id_a, id_b, a, b) with id_a < id_b; refuses more than `max_pairs`: quadratic work is for downsampled data."""
    n = df.count()
    if n * (n - 1) // 2 > max_pairs:
        raise ValueError(f"{n} series give more than {max_pairs} pairs: downsample first")
    a = df.select(F.col(id_col).alias("id_a"), F.col(column).alias("a"))
    b = df.select(F.col(id_col).alias("id_b"), F.col(column).alias("b"))
    return a.join(b, F.col("id_a") < F.col("id_b"))


#: Bytes of values on one side of a cell of `every_pair`.
CELL_BYTES = 16 << 20


def every_pair(df: DataFrame, name: str = "sliding", mode: str = "joint", id_col: str = "series_id", column: str = "channels", cell_bytes: int = CELL_BYTES, every_lag: bool = True, **options) -> DataFrame:
    """`pair_distances` of all pairs id_a < id_b, however many: (id_a, id_b, dist, shift[, shifts: with every_lag]).

    Ids are cut into ranges of bounded size, and each cell of two ranges is a group of rows that one task holds; a series
    travels once for every range, never once for every pair: there are as few ranges as their size and the cores allow.
    """
    ident, cores = F.col(id_col).cast("bigint"), df.sparkSession.sparkContext.defaultParallelism
    parts = lambda m: F.percentile_approx(ident, F.array(*[F.lit(i / m) for i in range(1, m)]), 100 * m)
    d, length, n, cuts = check_shape(df, column, F.count(F.lit(1)), parts(256))  # the series are made once for all of it
    pieces = max(1, -(-n * d * length * 8 // cell_bytes), min(n // 64, int((16 * cores) ** 0.5)))
    cuts = df.agg(parts(pieces)).first()[0] if pieces > 64 else [cuts[i * 256 // pieces - 1] for i in range(1, pieces)]
    base = df.select(ident.alias("id"), F.col(column).alias("x"))
    cuts = np.array(sorted(set(cuts or [])), dtype=np.int64)
    pieces = len(cuts) + 1

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                own = np.repeat(np.searchsorted(cuts, np.asarray(part.column(0)), side="left"), pieces).astype(np.int32)
                other = np.tile(np.arange(pieces, dtype=np.int32), part.num_rows)
                taken = part.take(pa.array(np.repeat(np.arange(part.num_rows), pieces)))
                yield pa.RecordBatch.from_arrays([pa.array(np.minimum(own, other)), pa.array(np.maximum(own, other)), pa.array(own), taken.column(0), taken.column(1)], names=["i", "j", "own", "id", "x"])

    def compare(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cell = pa.Table.from_batches(held).combine_chunks()
        i, own, ids = cell.column("i")[0].as_py(), np.asarray(cell.column("own")), np.asarray(cell.column("id"))
        x = to_numpy(cell.column("x").combine_chunks())
        left, right = np.flatnonzero(own == i), np.flatnonzero(own == cell.column("j")[0].as_py())
        for at in range(0, len(right), 128):
            b = right[at : at + 128]
            for start in range(0, len(left), 256):
                a = left[start : start + 256]
                below = ids[a][None] < ids[b][:, None]
                if not below.any():
                    continue
                dist, lag = lags_to_all(name, x[b], x[a], mode, **options)
                row, col = np.nonzero(below)
                found = [pa.array(ids[a[col]]), pa.array(ids[b[row]]), pa.array(dist[row, col]), pa.array(lag[row, col, 0].astype(np.int32))]
                if every_lag:
                    lag = lag[row, col].astype(np.int32)
                    found.append(pa.ListArray.from_arrays(pa.array(np.arange(0, lag.size + 1, d, dtype=np.int32)), pa.array(lag.ravel())))
                yield pa.RecordBatch.from_arrays(found, names=["id_a", "id_b", "dist", "shift", "shifts"][: len(found)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, []
        for b in batches:
            keys = np.stack([np.asarray(b.column(c)) for c in (0, 1)], axis=1)
            cuts_in = [0, *(np.flatnonzero((keys[1:] != keys[:-1]).any(axis=1)) + 1).tolist(), b.num_rows]
            for s, e in zip(cuts_in[:-1], cuts_in[1:], strict=True):
                if s == e:
                    continue
                if tuple(keys[s]) != now:
                    if held:
                        yield from compare(held)
                    now, held = tuple(keys[s]), []
                held.append(b.slice(s, e - s))
        if held:
            yield from compare(held)

    cells = base.mapInArrow(deal, "i int, j int, own int, id bigint, x array<array<double>>").repartition(pieces * (pieces + 1) // 2, "i", "j").sortWithinPartitions("i", "j", "id")
    return cells.mapInArrow(run, "id_a bigint, id_b bigint, dist double, shift int" + (", shifts array<int>" if every_lag else ""))


def lags_to_all(name: str, x: np.ndarray, reference: np.ndarray, mode: str = "joint", **options) -> tuple[np.ndarray, np.ndarray]:
    """(n, m) distances with the reference as the template, and (n, m, channels) lags or zeros."""
    shape = (len(x), len(reference), x.shape[1])
    if name != "sliding":
        return to_all(name, x, reference, mode, **options), np.broadcast_to(np.int64(0), shape)
    dist, lag = K.sliding_lags(x, reference, mode == "joint")
    return dist, np.broadcast_to(lag[..., None], shape) if lag.ndim == 2 else lag


def direct_pairs(pairs: DataFrame) -> DataFrame:
    """Joint sliding distance inside the engine, for short series and few pairs."""
    return pairs.select("id_a", "id_b", exprs.sliding_joint(F.col("a"), F.col("b")).alias("d")).select("id_a", "id_b", "d.dist", "d.shift")


def to_reference(df: DataFrame, reference: DataFrame, name: str = "sliding", mode: str = "joint", nearest: int | None = None, id_col: str = "series_id", column: str = "channels", skip_same: bool = False, **options) -> DataFrame:
    """(id, ref_id, dist) to every reference series, or to the `nearest` ones (ties: the lower id).

    A reference within the task's bytes is broadcast and each batch compared with all of it: no shuffle. A larger one is
    cut into pieces of that size at most, the left side into as many; only the nearest of each cell are merged.
    """
    d, length = check_shape(reference, column)
    n_ref = reference.count()
    how = strategy.choose_pairs(d, length, n_ref, df.count() if n_ref * d * length * 40 > strategy.TASK_BYTES else n_ref)
    schema = f"{id_col} bigint, ref_id bigint, dist double"

    def compare(ids, x, ref_ids, ref):
        dist = np.round(to_all(name, x, ref, mode, **options), K.DECIMALS)
        if skip_same:
            dist[ids[:, None] == ref_ids[None]] = np.inf
        if nearest == 1 and dist.shape[1] > 1:  # the least; of equals the lowest id: no order of all is needed
            dist[np.isnan(dist)] = np.inf
            by_id = np.argsort(ref_ids, kind="stable")
            order = by_id[dist[:, by_id].argmin(axis=1)][:, None]
        elif nearest and nearest < dist.shape[1]:
            order = np.lexsort((np.broadcast_to(ref_ids, dist.shape), dist), axis=1)[:, :nearest]
        else:
            order = np.broadcast_to(np.arange(dist.shape[1]), dist.shape)
        row = np.repeat(np.arange(len(ids)), order.shape[1])
        col = order.ravel()
        fine = np.isfinite(dist[row, col])
        return pa.RecordBatch.from_arrays([pa.array(ids[row[fine]]), pa.array(ref_ids[col[fine]]), pa.array(dist[row[fine], col[fine]])], names=[id_col, "ref_id", "dist"])

    base = df.select(F.col(id_col).cast("bigint").alias(id_col), column)
    if how != "blocks":
        rows = reference.select(F.col(id_col).cast("bigint"), column).toArrow()
        shared = df.sparkSession.sparkContext.broadcast((np.asarray(rows.column(0).combine_chunks()), to_numpy(rows.column(1).combine_chunks())))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                for at in range(0, b.num_rows, 256):
                    part = b.slice(at, 256)
                    yield compare(np.asarray(part.column(0)), to_numpy(part.column(1)), *shared.value)

        out = base.mapInArrow(run, schema)
    else:
        per = max(1, strategy.TASK_BYTES // (40 * d * length))
        pieces = -(-2 * n_ref // per)  # half full on average: pieces are cut by hash
        every = F.sequence(F.lit(0), F.lit(pieces - 1))
        piece = lambda salt: F.pmod(F.xxhash64(id_col, F.lit(salt)), F.lit(pieces)).cast("int")
        right = reference.select(F.col(id_col).cast("bigint").alias("id"), F.col(column).alias("x"), F.explode(every).alias("i"), F.lit(0).alias("side"), piece(1).alias("j"))
        left = base.select(F.col(id_col).alias("id"), F.col(column).alias("x"), piece(2).alias("i"), F.lit(1).alias("side"), F.explode(every).alias("j"))
        cells = right.unionByName(left).repartition("i", "j").sortWithinPartitions("i", "j", "side")
        held_rows = per

        def stream(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            """References of a cell come first and are held, in parts of the bound; its left rows follow in batches."""
            now, held, parts = None, [], None
            for b in batches:
                keys = np.stack([np.asarray(b.column(c)) for c in (2, 4, 3)], axis=1)  # i, j, side
                cuts = [0, *(np.flatnonzero((keys[1:] != keys[:-1]).any(axis=1)) + 1).tolist(), b.num_rows]
                for s, e in zip(cuts[:-1], cuts[1:], strict=True):
                    if s == e:
                        continue
                    cell, side, rows = tuple(keys[s, :2]), keys[s, 2], b.slice(s, e - s)
                    if cell != now:
                        now, held, parts = cell, [], None
                    if side == 0:
                        held.append(rows)
                        continue
                    if parts is None:
                        whole = pa.Table.from_batches(held).combine_chunks() if held else None
                        parts = [(np.asarray(t.column(0)), to_numpy(t.column(1).combine_chunks())) for at in range(0, whole.num_rows, held_rows) for t in [whole.slice(at, held_rows).combine_chunks()]] if held else []
                    for at in range(0, rows.num_rows, 256):
                        part = rows.slice(at, 256)
                        for ref_ids, ref in parts:
                            yield compare(np.asarray(part.column(0)), to_numpy(part.column(1)), ref_ids, ref)

        out = cells.mapInArrow(stream, schema)
    if nearest and how == "blocks":
        order = Window.partitionBy(id_col).orderBy("dist", "ref_id")
        out = out.withColumn("__r", F.row_number().over(order)).filter(F.col("__r") <= nearest).drop("__r")
    return out


def nearest_labels(test: DataFrame, train: DataFrame, name: str = "sliding", mode: str = "joint", **options) -> DataFrame:
    """(series_id, label, predicted): the label of the nearest training series."""
    best = to_reference(test, train, name, mode, nearest=1, **options)
    return best.join(train.select(F.col("series_id").alias("ref_id"), F.col("label").alias("predicted")), "ref_id").join(test.select("series_id", "label"), "series_id").select("series_id", "label", "predicted")


def nn1_accuracy(test: DataFrame, train: DataFrame, name: str = "sliding", mode: str = "joint", **options) -> DataFrame:
    """One row: tested, correct, accuracy."""
    found = nearest_labels(test, train, name, mode, **options)
    return found.agg(F.count(F.lit(1)).alias("tested"), F.count_if(F.col("label") == F.col("predicted")).alias("correct"), F.avg((F.col("label") == F.col("predicted")).cast("double")).alias("accuracy"))


def split_even_odd(df: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(train, test): even ids train."""
    return df.filter(F.col("series_id") % 2 == 0), df.filter(F.col("series_id") % 2 != 0)
