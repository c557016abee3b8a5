"""Queries of the clustering methods, distances, baselines and measures, each over whole tables."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import exprs, udfs
from ..functions import kernels as K
from ..operators import baselines as B
from ..operators import centroid as C
from ..operators import distance as D
from ..operators import methods as M
from ..operators import learned, metrics, preprocess, stats, tall
from ..operators.cluster import ShapeClusterer, initial_cluster
from ..sources import series as S
from ..sources.tables import load, materialise
from . import baseline_sql as BQ
from . import series_sql as Q
from .registry import query

SUPPLIER, NATION, EVENTS, EVENTS5, EMBED, EMBED4 = "series_supplier_month_multi", "series_nation_month", "series_events_daily_uni", "series_events_daily_multi", "series_embeddings", "series_embeddings_4x16"


def r6(c):
    """Six decimals without a negative zero."""
    return F.round(c, 6) + F.lit(0.0)


def z(spark, d, view=SUPPLIER) -> DataFrame:
    return preprocess.znorm(S.series(spark, d, view))


def rows(df: DataFrame, column: str = "channels", key: str = "series_id") -> DataFrame:
    """One row per value, rounded."""
    long = df.select(F.col(key).alias("series_id"), column)
    return S.lengthen(long, column).select("series_id", "channel", "t", r6(F.col("value")).alias("value"))


# Series views


def _view_query(name):
    def run(spark, d):
        return S.VIEWS[name].build(spark, d).select(F.col("series_id").cast("bigint").alias("series_id"), F.col("channel").cast("int").alias("channel"), F.col("t").cast("int").alias("t"), r6(F.col("value")).alias("value"))

    return run


for _name, _v in S.VIEWS.items():
    query(_name, f"WITH {_v.sql} SELECT series_id::BIGINT AS series_id, channel::INTEGER AS channel, t::INTEGER AS t, {Q.rounded()} FROM long")(_view_query(_name))

# Normalisation, alignment, preprocessing

_OUT = f"SELECT series_id, channel, t, {Q.rounded()} FROM z"


@query("znorm_channel", f"WITH {Q.view(SUPPLIER)} {_OUT}")
def znorm_channel(spark, d):
    return rows(z(spark, d))


@query("znorm_series", f"WITH {Q.view(SUPPLIER, 'series')} {_OUT}")
def znorm_series(spark, d):
    return rows(preprocess.znorm(S.series(spark, d, SUPPLIER), "series"))


@query("znorm_kernel", f"WITH {Q.view(SUPPLIER)} {_OUT}")
def znorm_kernel(spark, d):
    return rows(preprocess.map_series(S.series(spark, d, SUPPLIER), K.znorm))


@query("center_rows", f"WITH {Q.view(SUPPLIER, None)} SELECT series_id, channel, t, round(value - avg(value) OVER (PARTITION BY series_id, channel), 6) + 0.0 AS value FROM long")
def center_rows(spark, d):
    s = S.series(spark, d, SUPPLIER)
    return rows(s.withColumn("channels", exprs.centre(F.col("channels"))))


_GIVEN = "((series_id % 5) - 2)"


def _shift_sql(lag):
    return f"WITH {Q.view(SUPPLIER)} SELECT g.series_id, g.channel, g.t, round(coalesce(q.value, 0.0), 6) + 0.0 AS value FROM z g LEFT JOIN z q ON q.series_id = g.series_id AND q.channel = g.channel AND q.t = g.t - {lag}"


@query("align_joint", _shift_sql("((g.series_id % 5) - 2)"))
def align_joint(spark, d):
    """Every series delayed by a given lag, the same for all channels."""
    s = z(spark, d)
    return rows(s.withColumn("channels", exprs.shift(F.col("channels"), (F.col("series_id") % 5 - 2).cast("int"))))


@query("align_split", _shift_sql("((g.series_id + g.channel) % 7 - 3)"))
def align_split(spark, d):
    s = z(spark, d)
    lags = F.transform(F.sequence(F.lit(0), F.size("channels") - 1), lambda c: ((F.col("series_id") + c) % 7 - 3).cast("int"))
    return rows(s.withColumn("channels", exprs.shift_each(F.col("channels"), lags)))


@query("interpolate_linear", f"WITH {S.VIEWS[EVENTS].sql} SELECT series_id, channel, t, {Q.rounded()} FROM long")
def interpolate_linear(spark, d):
    """The kernel's gap filling over arrays with null slots; the view does it with windows."""
    e = load(spark, d, "events").select(F.col("user_id").alias("series_id"), F.lit(0).alias("channel"), S.day_index(F.col("ts")).alias("t"), "value").filter(F.col("t").between(0, S.DAYS - 1))
    raw = S.complete(e.groupBy("series_id", "channel", "t").agg(F.sum("value").alias("value")), S.DAYS, 1)
    return rows(preprocess.interpolate(S.widen(raw)))


@query("resample_linear", f"WITH {S.VIEWS['series_conversation_turns'].sql} SELECT series_id, channel, t, {Q.rounded()} FROM long")
def resample_linear(spark, d):
    """The kernel's resampling of unequal lengths to the eight turns of the longest conversation."""
    c = load(spark, d, "conversations").select(F.col("conv_id").alias("series_id"), F.col("turn").cast("int").alias("t"), F.length("text").cast("double").alias("chars"), F.size(F.split("text", "[ \\n]+")).cast("double").alias("words"))
    return rows(preprocess.resample(S.widen(S._stack(c, ["chars", "words"])), 8))


@query("downsample_stratified", """WITH rows AS (SELECT vec_id AS series_id, label::VARCHAR AS label FROM embeddings), n AS (SELECT label, count(*) AS n, sum(count(*)) OVER () AS s FROM rows GROUP BY label)
SELECT label, least(n, CASE WHEN s <= 100 THEN n ELSE greatest(1, round(n * 100.0::DOUBLE / s)) END)::BIGINT AS kept FROM n""")
def downsample_stratified(spark, d):
    """How many series of each class the stratified choice of 100 keeps."""
    labels = S.VIEWS[EMBED].label(spark, d)
    return preprocess.stratified(labels, 100).groupBy("label").agg(F.count(F.lit(1)).alias("kept"))


def _polyphase_sql(length=83, most=40, channels=4, keep=3, zeros=10, beta=5.0):
    """Kaiser-windowed taps by the series of the Bessel function; the channels that the seed chooses."""
    import numpy as np

    chosen = np.sort(np.random.default_rng(0).permutation(channels)[:keep]).tolist()
    wide, half = max(length, most), zeros * max(length, most)
    bessel = lambda x: f"list_sum(list_transform(range(0, 20), lambda m: pow({x} / 2, 2 * m) / pow(factorial(m::INTEGER)::DOUBLE, 2)))"
    return f"""WITH {Q.view(SUPPLIER, None)}, rawtap AS (SELECT k, CASE WHEN k = 0 THEN 1.0 ELSE sin(pi() * k / {wide}) / (pi() * k / {wide}) END / {wide} * {bessel(f'({beta} * sqrt(greatest(0.0, 1 - pow(k / {float(half)}, 2))))')} / {bessel(f'{beta}::DOUBLE')} AS tap FROM range({-half}, {half + 1}) r(k)),
taps AS MATERIALIZED (SELECT k, tap * {most} / (SELECT sum(tap) FROM rawtap) AS tap FROM rawtap)
SELECT l.series_id, list_position({chosen}, l.channel::BIGINT)::INTEGER - 1 AS channel, o.i::INTEGER AS t, round(sum(l.value * p.tap), 6) + 0.0 AS value FROM long l, range({most}) o(i) JOIN taps p ON p.k = o.i * {length} - l.t * {most} WHERE l.channel IN {tuple(chosen)} GROUP BY ALL"""


@query("downsample_polyphase", _polyphase_sql())
def downsample_polyphase(spark, d):
    """Three of four channels, 83 points to 40."""
    out = preprocess.downsample(S.series(spark, d, SUPPLIER), max_channels=3, max_len=40)
    return rows(out)


# Correlation and distance


def pairs(df: DataFrame, most: int = 2_000_000) -> DataFrame:
    return D.all_pairs(df, max_pairs=most)


def lag_rows(df: DataFrame, normal: bool) -> DataFrame:
    """All lags of all pairs through the transform."""
    import numpy as np
    import pyarrow as pa

    def run(batches):
        for b in batches:
            if b.num_rows:
                x, y = preprocess.to_numpy(b.column(2)), preprocess.to_numpy(b.column(3))
                v = K.correlate(x, y, True)
                if normal:
                    v = v / np.sqrt((x**2).sum(axis=(1, 2)) * (y**2).sum(axis=(1, 2)))[:, None]
                n = v.shape[1]
                yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(np.repeat(np.arange(len(v)), n))), b.column(1).take(pa.array(np.repeat(np.arange(len(v)), n))), pa.array(np.tile(np.arange(n) - n // 2, len(v)).astype(np.int32)), pa.array(v.ravel())], names=["id_a", "id_b", "lag", "value"])

    return pairs(df).select("id_a", "id_b", "a", "b").mapInArrow(run, "id_a bigint, id_b bigint, lag int, value double").withColumn("value", r6(F.col("value")))


def _lags_sql(value):
    return f"WITH {Q.view(NATION)}, n AS (SELECT series_id, sqrt(sum(value * value)) AS n FROM z GROUP BY 1) SELECT x.series_id AS id_a, y.series_id AS id_b, (x.t - y.t)::INTEGER AS lag, round({value}, 6) + 0.0 AS value FROM z x JOIN z y ON x.series_id < y.series_id AND x.channel = y.channel JOIN n a ON a.series_id = x.series_id JOIN n b ON b.series_id = y.series_id GROUP BY 1, 2, 3"


@query("xcorr_lags", _lags_sql("sum(x.value * y.value)"))
def xcorr_lags(spark, d):
    return lag_rows(z(spark, d, NATION), False)


@query("ncc_lags", _lags_sql("sum(x.value * y.value) / any_value(a.n * b.n)"))
def ncc_lags(spark, d):
    return lag_rows(z(spark, d, NATION), True)


_PAIRS = "pairs AS MATERIALIZED (SELECT a.series_id AS id_a, b.series_id AS id_b FROM (SELECT DISTINCT series_id FROM z) a JOIN (SELECT DISTINCT series_id FROM z) b ON a.series_id < b.series_id)"


def _joint_sql(view):
    return f"WITH {Q.view(view)}, {_PAIRS}, {Q.sliding('z', 'z', 'pairs', True)} SELECT id_a, id_b, round(1 - score, 6) + 0.0 AS dist, shift::INTEGER AS shift FROM best"


#: A mean of four scores of nine decimals often lies midway between two values of six: this moves it off, the same way for both sides.
_OFF_TIE = 1e-10


def _split_sql(view):
    return f"WITH {Q.view(view)}, {_PAIRS}, {Q.sliding('z', 'z', 'pairs', False)} SELECT id_a, id_b, round(avg(1 - score) + {_OFF_TIE}, 6) + 0.0 AS dist, string_agg(shift::VARCHAR, ',' ORDER BY channel) AS shifts FROM best GROUP BY 1, 2"


def _joint(df):
    return D.every_pair(df, every_lag=False).select("id_a", "id_b", r6(F.col("dist")).alias("dist"), "shift")


@query("sliding_uni_pairs", _joint_sql(EVENTS))
def sliding_uni_pairs(spark, d):
    return _joint(z(spark, d, EVENTS))


@query("sliding_joint_pairs", _joint_sql(SUPPLIER))
def sliding_joint_pairs(spark, d):
    return _joint(z(spark, d))


@query("sliding_direct_pairs", _joint_sql(NATION))
def sliding_direct_pairs(spark, d):
    """The same inside the engine, by direct sums."""
    return D.direct_pairs(pairs(z(spark, d, NATION))).select("id_a", "id_b", r6(F.col("dist")).alias("dist"), "shift")


@query("sliding_split_pairs", _split_sql(SUPPLIER))
def sliding_split_pairs(spark, d):
    out, channels = D.every_pair(z(spark, d), mode="split"), S.VIEWS[SUPPLIER].channels
    return out.select("id_a", "id_b", r6(F.col("dist") + _OFF_TIE).alias("dist"), F.concat_ws(",", *[F.get("shifts", F.lit(c)) for c in range(channels)]).alias("shifts"))


@query("dist_euclid", f"WITH {Q.view(SUPPLIER)} SELECT x.series_id AS id_a, y.series_id AS id_b, round(sqrt(sum((x.value - y.value) * (x.value - y.value))), 6) + 0.0 AS dist FROM z x JOIN z y ON x.series_id < y.series_id AND x.channel = y.channel AND x.t = y.t GROUP BY 1, 2")
def dist_euclid(spark, d):
    return D.every_pair(z(spark, d), "euclid", every_lag=False).select("id_a", "id_b", r6(F.col("dist")).alias("dist"))


@query("dist_fractional", f"WITH RECURSIVE {Q.view(NATION)}, {_PAIRS}, {BQ.fractional('z', 'zf', 80, 0.5)}, {Q.sliding('zf', 'zf', 'pairs', True)} SELECT id_a, id_b, round(1 - score, 6) + 0.0 AS dist FROM best")
def dist_fractional(spark, d):
    return D.pair_distances(pairs(z(spark, d, NATION)), "fractional", alpha=0.5).select("id_a", "id_b", r6(F.col("dist")).alias("dist"))


#: The parameters of the compared rows: measure, mode, options.
ELASTIC_ROWS = [
    ("msm", "split", {"c": 1.0}), ("dtw", "split", {"band_pct": 100}), ("dtw", "split", {"band_pct": 10}), ("dtw", "split", {"band_pct": 5}), ("lcss", "split", {"band_pct": 10, "eps": 0.5}),
    ("dtw", "joint", {"band_pct": 100}), ("dtw", "joint", {"band_pct": 10}), ("dtw", "joint", {"band_pct": 5}), ("twe", "split", {"lam": 0.5, "nu": 0.01}), ("msm", "joint", {"c": 0.5}),
    ("erp", "split", {"band_pct": 100}), ("twe", "joint", {"lam": 0.75, "nu": 1e-5}), ("erp", "joint", {"band_pct": 100}), ("lcss", "joint", {"band_pct": 50, "eps": 0.5}),
]


def _elastic_query(name, mode, options):
    def run(spark, d):
        return D.pair_distances(pairs(z(spark, d, NATION)), name, mode, **options).select("id_a", "id_b", r6(F.col("dist")).alias("dist"))

    return run


for _m, _mode, _o in ELASTIC_ROWS:
    _band = _o.get("band_pct", 100)
    _sql = f"WITH RECURSIVE {Q.view(NATION)}, {Q.elastic(_m, _mode == 'joint', 2, 80, K.band_width(80, _band), **{k: v for k, v in _o.items() if k != 'band_pct'})} SELECT id_a, id_b, round(dist, 6) + 0.0 AS dist FROM ends"
    query(f"dist_{_m}_{_mode}" + (f"_{_band}" if _m == "dtw" else ""), _sql)(_elastic_query(_m, _mode, _o))

# Centroids and clustering


def _given(df: DataFrame, k: int = 4, lag: bool = True) -> DataFrame:
    """Members with a given cluster and lag."""
    return df.withColumns({"cluster": (F.col("series_id") * 7 % k).cast("int"), "shift": ((F.col("series_id") % 5 - 2) if lag else F.lit(0)).cast("int")})


_ASSIGNED = "a0 AS MATERIALIZED (SELECT DISTINCT series_id, ((series_id * 7) % 4)::BIGINT AS cluster, channel, ((series_id % 5) - 2) AS shift FROM z)"
_CENTROID_OUT = f"SELECT series_id::INTEGER AS cluster, channel, t, {Q.rounded()} FROM c1"


def _centroid_sql(view, mode, members="joint", last="joint"):
    return f"WITH {Q.view(view)}, {_ASSIGNED}, {Q.members('a0', 'm1', members)}, {Q.centroid('m1', 'c1', mode, last)} {_CENTROID_OUT}"


def _cells(df: DataFrame) -> DataFrame:
    return df.select("cluster", "channel", F.posexplode("values").alias("t", "value")).select("cluster", "channel", "t", r6(F.col("value")).alias("value"))


@query("centroid_uni", _centroid_sql(EVENTS, "joint"))
def centroid_uni(spark, d):
    return C.sum_sql(_given(z(spark, d, EVENTS))).withColumn("value", r6(F.col("value")))


@query("centroid_split", _centroid_sql(SUPPLIER, "split"))
def centroid_split(spark, d):
    return C.sum_sql(_given(z(spark, d)), mode="split").withColumn("value", r6(F.col("value")))


@query("centroid_joint", _centroid_sql(SUPPLIER, "joint"))
def centroid_joint(spark, d):
    return C.sum_sql(_given(z(spark, d))).withColumn("value", r6(F.col("value")))


@query("centroid_joint_kernel", _centroid_sql(SUPPLIER, "joint"))
def centroid_joint_kernel(spark, d):
    return _cells(C.sum_centroid(_given(z(spark, d))))


_SCOPES = ["split", "joint", "none"]


def _grid_sql():
    parts, outs = [], []
    for i, m in enumerate(_SCOPES):
        parts.append(Q.members("a0", f"m{i}", m))
        for j, c in enumerate(_SCOPES):
            parts.append(Q.centroid(f"m{i}", f"c{i}{j}", "joint", c))
            outs.append(f"SELECT '{m}' AS members, '{c}' AS centroid, series_id::INTEGER AS cluster, channel, t, {Q.rounded()} FROM c{i}{j}")
    return f"WITH {Q.view(SUPPLIER)}, {_ASSIGNED}, {','.join(parts)} " + " UNION ALL ".join(outs)


@query("centroid_norm_grid", _grid_sql())
def centroid_norm_grid(spark, d):
    given, out = _given(z(spark, d)), None
    for m in _SCOPES:
        for c in _SCOPES:
            one = C.sum_sql(given, znorm_members=m, znorm_centroid=c).select(F.lit(m).alias("members"), F.lit(c).alias("centroid"), "cluster", "channel", "t", r6(F.col("value")).alias("value"))
            out = one if out is None else out.unionByName(one)
    return out


@query("centroid_mean", f"WITH {Q.view(SUPPLIER)} SELECT ((series_id * 7) % 4)::INTEGER AS cluster, channel, t, round(avg(value), 6) + 0.0 AS value FROM z GROUP BY 1, 2, 3")
def centroid_mean(spark, d):
    return _cells(C.mean_centroid(_given(z(spark, d))))


_MEMBERS4 = "a0 AS MATERIALIZED (SELECT DISTINCT series_id, ((series_id * 7) % 4)::BIGINT AS cluster, channel, ((series_id % 5) - 2) AS shift FROM z)"


@query("centroid_eigen", f"WITH RECURSIVE {Q.view(SUPPLIER)}, {_MEMBERS4}, {BQ.eigen_centroid('a0', 'c1')} {_CENTROID_OUT}")
def centroid_eigen(spark, d):
    return _cells(C.eigen_centroid(_given(z(spark, d))))


@query("centroid_spectral", f"WITH RECURSIVE {Q.view(SUPPLIER)}, {_MEMBERS4}, {BQ.spectral_centroid('a0', 'c1')} {_CENTROID_OUT}")
def centroid_spectral(spark, d):
    return _cells(C.spectral_centroid(_given(z(spark, d))))


@query("objective_eq8", f"WITH {Q.view(EVENTS)}, {_ASSIGNED}, {Q.members('a0', 'm1')}, {Q.centroid('m1', 'c1', 'joint', 'none')}, sh AS (SELECT g.series_id, a.cluster, g.channel, g.t, coalesce(q.value, 0.0) AS v FROM z g JOIN a0 a ON a.series_id = g.series_id AND a.channel = g.channel LEFT JOIN z q ON q.series_id = g.series_id AND q.channel = g.channel AND q.t = g.t - a.shift) SELECT sh.cluster::INTEGER AS cluster, round(sum(sh.v * c.value), 6) + 0.0 AS objective FROM sh JOIN c1 c ON c.series_id = sh.cluster AND c.channel = sh.channel AND c.t = sh.t GROUP BY 1")
def objective_eq8(spark, d):
    """The alignment objective of the unit-norm sum centroids."""
    given = _given(z(spark, d, EVENTS))
    cells = C.sum_sql(given, znorm_centroid="none")
    flat = cells.groupBy("cluster").agg(F.transform(F.array_sort(F.collect_list(F.struct("channel", "t", "value"))), lambda x: x["value"]).alias("centroid"))
    return C.alignment_objective(given, flat).select("cluster", r6(F.col("objective")).alias("objective"))


@query("init_linear", "SELECT l_suppkey AS series_id, ((l_suppkey * 7 + 3) % 4)::INTEGER AS cluster FROM (SELECT DISTINCT l_suppkey FROM lineitem)")
def init_linear(spark, d):
    return load(spark, d, "lineitem").select(F.col("l_suppkey").alias("series_id")).distinct().select("series_id", ((F.col("series_id") * 7 + 3) % 4).cast("int").alias("cluster"))


@query("init_hash", f"SELECT l_suppkey AS series_id, ({BQ.mixed('l_suppkey')} % 4)::INTEGER AS cluster FROM (SELECT DISTINCT l_suppkey FROM lineitem)")
def init_hash(spark, d):
    """The clusterer's own random start."""
    import numpy as np

    @F.pandas_udf("int")
    def start(ids: pd.Series) -> pd.Series:
        return pd.Series(initial_cluster(ids.to_numpy(dtype=np.int64), 4, "hash", 0).astype(np.int32))

    return load(spark, d, "lineitem").select(F.col("l_suppkey").alias("series_id")).distinct().select("series_id", start("series_id").alias("cluster"))


def fit(df, k=4, rounds=3, **options):
    return ShapeClusterer(k, M.SumCentroid(**options), max_iter=rounds, init="linear", early_stop=False).fit(df)


def _assignment(df: DataFrame) -> DataFrame:
    return df.select("series_id", "cluster", F.array_join(F.transform("shifts", lambda x: x.cast("string")), ",").alias("shifts"), r6(F.col("dist")).alias("dist"))


def _cluster_sql(view, k, rounds, distance="joint", mode="joint", name=None):
    shape = "" if name is None else f"'{name}' AS variant, "
    return f"WITH {Q.view(view)}, {Q.clustering(k, rounds, distance, mode)} SELECT {shape}series_id, cluster::INTEGER AS cluster, string_agg(shift::VARCHAR, ',' ORDER BY channel) AS shifts, round(any_value(dist), 6) + 0.0 AS dist FROM a{rounds} GROUP BY series_id, cluster"


def _tall_assignment(df: DataFrame, channels: int) -> DataFrame:
    return df.select("series_id", "cluster", F.array_join(F.array_repeat(F.col("shift").cast("string"), channels), ",").alias("shifts"), r6(F.col("dist")).alias("dist"))


@query("assign_uni", _cluster_sql(EVENTS, 3, 1))
def assign_uni(spark, d):
    s = z(spark, d, EVENTS)
    return _assignment(fit(s, 3, 1).transform(s))


@query("assign_joint", _cluster_sql(SUPPLIER, 4, 1))
def assign_joint(spark, d):
    s = z(spark, d)
    return _assignment(fit(s, 4, 1).transform(s))


@query("assign_split", _cluster_sql(SUPPLIER, 4, 1, "split"))
def assign_split(spark, d):
    s = z(spark, d)
    return _assignment(fit(s, 4, 1, distance="split").transform(s))


@query("cluster_uni", _cluster_sql(EVENTS, 3, 3))
def cluster_uni(spark, d):
    s = z(spark, d, EVENTS)
    return _assignment(fit(s, 3).transform(s))


@query("cluster_joint", _cluster_sql(SUPPLIER, 4, 3))
def cluster_joint(spark, d):
    s = z(spark, d)
    return _assignment(fit(s).transform(s))


@query("cluster_tall", _cluster_sql(SUPPLIER, 4, 3))
def cluster_tall(spark, d):
    """The joint-channel clustering of series kept as a row per channel."""
    s = tall.to_tall(z(spark, d))
    found = tall.TallClusterer(4, max_iter=3, init="linear", early_stop=False).fit(s)[0]
    return _tall_assignment(found, 4)


@query("assign_tall", _cluster_sql(SUPPLIER, 4, 1))
def assign_tall(spark, d):
    """One round of it, with centroids compared two at a time and parts of few series."""
    s = tall.to_tall(z(spark, d))
    return _tall_assignment(tall.TallClusterer(4, max_iter=1, init="linear", task_bytes=5000).fit(s)[0], 4)


@query("cluster_events", _cluster_sql(EVENTS5, 3, 3))
def cluster_events(spark, d):
    s = z(spark, d, EVENTS5)
    return _assignment(fit(s, 3).transform(s))


_VARIANTS = [("joint", "joint"), ("joint", "split"), ("split", "joint"), ("split", "split")]
_NATION_K = 3


@query("cluster_grid", " UNION ALL ".join(f"SELECT * FROM ({_cluster_sql(NATION, _NATION_K, 2, a, b, f'{a}/{b}')})" for a, b in _VARIANTS))
def cluster_grid(spark, d):
    """The four combinations of distance and centroid."""
    s, out = z(spark, d, NATION), None
    for a, b in _VARIANTS:
        one = _assignment(fit(s, _NATION_K, 2, distance=a, centroid=b).transform(s)).select(F.lit(f"{a}/{b}").alias("variant"), "series_id", "cluster", "shifts", "dist")
        out = one if out is None else out.unionByName(one)
    return out


def _until_settled(k, rounds, start=None):
    """CTEs with a1..a{rounds} and done(t): the first round whose clusters are those of the round before."""
    parts = [start or Q.start(k)]
    for r in range(1, rounds + 1):
        before = f"UNION ALL SELECT * FROM c{r - 1} WHERE series_id NOT IN (SELECT series_id FROM f{r})" if r > 1 else ""
        parts += [Q.members(f"a{r - 1}", f"m{r}"), Q.centroid(f"m{r}", f"f{r}"), f"c{r} AS MATERIALIZED (SELECT * FROM f{r} {before})", Q.assign(f"c{r}", f"a{r}")]
    same = [f"SELECT {r} AS t WHERE NOT EXISTS (SELECT 1 FROM a{r} x JOIN a{r - 1} y ON x.series_id = y.series_id AND x.channel = y.channel WHERE x.cluster <> y.cluster)" for r in range(2, rounds + 1)]
    return ",".join(parts) + f", done AS MATERIALIZED (SELECT coalesce(min(t), {rounds}) AS t FROM ({' UNION ALL '.join(same)}))"


def _settled_sql(view, k, rounds, columns, start=None):
    return f"WITH {Q.view(view)}, {_until_settled(k, rounds, start)} " + " UNION ALL ".join(f"SELECT {columns} FROM a{r}, done WHERE done.t = {r} GROUP BY series_id" for r in range(1, rounds + 1))


_TRACE_ROUNDS = 12


def _trace_sql():
    n = "(SELECT count(DISTINCT series_id) FROM z)"
    row = "SELECT {r}::INTEGER AS iter, (SELECT count(*) FROM a{r} x JOIN a{p} y ON x.series_id = y.series_id AND x.channel = y.channel WHERE x.channel = 0 AND x.cluster <> y.cluster) AS changed, round(sum(dist), 6) + 0.0 AS inertia, 4 * 4 * 83 * 8 AS bytes_broadcast, {n} * 8 + 16 AS ffts, count(DISTINCT cluster)::INTEGER AS clusters_used FROM a{r}, done WHERE channel = 0 AND {r} <= done.t HAVING count(*) > 0"
    return f"WITH {Q.view(SUPPLIER)}, {_until_settled(4, _TRACE_ROUNDS)} " + " UNION ALL ".join(row.format(r=r, p=r - 1, n=n) for r in range(1, _TRACE_ROUNDS + 1))


@query("cluster_trace", _trace_sql())
def cluster_trace(spark, d):
    m = ShapeClusterer(4, init="linear", max_iter=_TRACE_ROUNDS, count_changes=True).fit(z(spark, d))
    return m.trace(spark).select("iter", "changed", r6(F.col("inertia")).alias("inertia"), "bytes_broadcast", "ffts", "clusters_used")


_HASH_START = f"a0 AS MATERIALIZED (SELECT DISTINCT series_id, ({BQ.mixed('series_id')} % 4)::BIGINT AS cluster, channel, 0 AS shift FROM z)"


@query("cluster_converged", _settled_sql(SUPPLIER, 4, 16, "series_id, any_value(cluster)::INTEGER AS cluster, string_agg(shift::VARCHAR, ',' ORDER BY channel) AS shifts, round(any_value(dist), 6) + 0.0 AS dist", _HASH_START))
def cluster_converged(spark, d):
    """The flagship run from its random start until nothing changes (sixteen rounds at most, for the SQL's sake)."""
    s = z(spark, d)
    return _assignment(ShapeClusterer(4, max_iter=16).fit(s).transform(s))


@query("centroids_joint", f"WITH {Q.view(SUPPLIER)}, {Q.clustering(4, 3)} SELECT series_id::INTEGER AS cluster, channel, t, {Q.rounded()} FROM c3")
def centroids_joint(spark, d):
    return _cells(fit(z(spark, d)).centroids(spark))


@query("predict_joint", f"WITH {Q.view(SUPPLIER)}, {Q.clustering(4, 2)}, {Q.assign('c2', 'p')} SELECT DISTINCT series_id, cluster::INTEGER AS cluster, shift::INTEGER AS shift, round(dist, 6) + 0.0 AS dist FROM p")
def predict_joint(spark, d):
    s = z(spark, d)
    return fit(s, 4, 2).transform(s).select("series_id", "cluster", "shift", r6(F.col("dist")).alias("dist"))


@query("inertia_by_cluster", f"WITH {Q.view(SUPPLIER)}, {Q.clustering(4, 3)} SELECT cluster::INTEGER AS cluster, count(*) AS members, round(sum(dist), 6) + 0.0 AS inertia FROM (SELECT DISTINCT series_id, cluster, dist FROM a3) GROUP BY 1")
def inertia_by_cluster(spark, d):
    s = z(spark, d)
    return metrics.inertia(fit(s).transform(s)).select("cluster", "members", r6(F.col("inertia")).alias("inertia"))


# Clustering baselines


def _kmeans_sql(view, k, rounds):
    parts = [f"a0 AS MATERIALIZED (SELECT DISTINCT series_id, ((series_id * 7) % {k})::BIGINT AS cluster FROM z)"]
    for r in range(1, rounds + 1):
        parts.append(f"""c{r} AS MATERIALIZED (SELECT a.cluster, z.channel, z.t, avg(z.value) AS value FROM z JOIN a{r - 1} a USING (series_id) GROUP BY ALL),
a{r} AS MATERIALIZED (SELECT series_id, cluster, dist FROM (SELECT *, row_number() OVER (PARTITION BY series_id ORDER BY dist, cluster) AS k FROM (SELECT z.series_id, c.cluster, round(sqrt(sum((z.value - c.value) * (z.value - c.value))), 9) AS dist FROM z JOIN c{r} c ON c.channel = z.channel AND c.t = z.t GROUP BY ALL)) WHERE k = 1)""")
    return f"WITH {Q.view(view)}, {','.join(parts)} SELECT series_id, cluster::INTEGER AS cluster, round(dist, 6) + 0.0 AS dist FROM a{rounds}"


def _kmeans(spark, d, view, k):
    s = z(spark, d, view)
    return ShapeClusterer(k, M.LockstepKMeans(), max_iter=3, init="linear", early_stop=False).fit(s).transform(s).select("series_id", "cluster", r6(F.col("dist")).alias("dist"))


query("kmeans_uni", _kmeans_sql(EVENTS, 3, 3))(lambda spark, d: _kmeans(spark, d, EVENTS, 3))
query("kmeans_multi", _kmeans_sql(SUPPLIER, 4, 3))(lambda spark, d: _kmeans(spark, d, SUPPLIER, 4))


#: Lengths and channels of the views that the baselines use.
_SHAPE = {SUPPLIER: (4, 83), NATION: (2, 80), EVENTS: (1, 30)}


def _loop_sql(view, k, rounds, update, assign):
    return f"WITH RECURSIVE {Q.view(view)}, {BQ.refined(k, rounds, update, assign)} {BQ.assignment(rounds)}"


def _members_start(k):
    mixed = "((series_id % 1000003) * 7919) % 1000003"
    return f"p0 AS MATERIALIZED (SELECT series_id, row_number() OVER (ORDER BY {mixed}, series_id) - 1 AS cluster FROM (SELECT DISTINCT series_id FROM z) QUALIFY cluster < {k}), c0 AS MATERIALIZED (SELECT p.cluster AS series_id, z.channel, z.t, z.value FROM z JOIN p0 p USING (series_id)), {Q.assign('c0', 'a0')}"


def _features_sql(source, length, channels):
    """u(series_id, i, v): the statistics of source(series_id, channel, t, value) by number."""
    pairs = [(a, b) for a in range(channels) for b in range(a + 1, channels)]
    cross = " UNION ALL ".join(f"SELECT x.series_id, {7 * channels + n} AS i, CASE WHEN stddev_pop(x.value) * stddev_pop(y.value) > 1e-12 THEN (sum(x.value * y.value) / {length} - avg(x.value) * avg(y.value)) / (stddev_pop(x.value) * stddev_pop(y.value)) ELSE 0 END AS v FROM {source} x JOIN {source} y ON x.series_id = y.series_id AND x.t = y.t AND x.channel = {a} AND y.channel = {b} GROUP BY 1" for n, (a, b) in enumerate(pairs))
    return f"""p AS (SELECT *, avg(value) OVER c AS m, stddev_pop(value) OVER c AS s, lag(value) OVER (PARTITION BY series_id, channel ORDER BY t) AS v0 FROM {source} WINDOW c AS (PARTITION BY series_id, channel)),
f AS (SELECT series_id, channel, any_value(m) AS f0, any_value(s) AS f1, min(value) AS f2, max(value) AS f3, coalesce(sum((value - v0) * (value - v0)), 0) AS f4, CASE WHEN any_value(s) > 1e-12 THEN coalesce(sum((value - m) * (v0 - m)), 0) / (any_value(s) * any_value(s) * {length}) ELSE 0 END AS f5, count(*) FILTER ((value - m) * (v0 - m) < 0)::DOUBLE AS f6 FROM p GROUP BY 1, 2),
u AS MATERIALIZED (SELECT series_id, channel * 7 + k AS i, [f0, f1, f2, f3, f4, f5, f6][k + 1] AS v FROM f, range(7) g(k){' UNION ALL ' + cross if pairs else ''}),
um AS MATERIALIZED (SELECT i, avg(v) AS m, stddev_pop(v) AS s FROM u GROUP BY i)"""


def _scaled_sql(chosen="um WHERE s > 1e-6"):
    """x(series_id, channel, t, value): the chosen statistics, z-scored, as a series of one channel."""
    return f"x AS MATERIALIZED (SELECT u.series_id, 0 AS channel, u.i AS t, (u.v - m.m) / m.s AS value FROM u JOIN (SELECT * FROM {chosen}) m USING (i))"


def _features_kmeans_sql():
    pick = f"""cr AS MATERIALIZED (SELECT a.i, b.i AS j, avg((a.v - p.m) * (b.v - q.m)) / any_value(p.s * q.s) AS r FROM u a JOIN u b USING (series_id) JOIN um p ON p.i = a.i JOIN um q ON q.i = b.i WHERE p.s > 1e-6 AND q.s > 1e-6 GROUP BY 1, 2),
far AS MATERIALIZED (SELECT i, list(j) FILTER (abs(r) > 0.95 AND i <> j) AS alike FROM cr GROUP BY i),
ordered AS MATERIALIZED (SELECT list({{'i': m.i, 'alike': coalesce(f.alike, [])}} ORDER BY -m.s / (abs(m.m) + 1e-9), m.i) AS l FROM um m JOIN far f USING (i)),
pk AS MATERIALIZED (SELECT list_reduce(l, lambda acc, e: CASE WHEN len(acc) < 20 AND NOT list_has_any(acc, e.alike) THEN list_append(acc, e.i) ELSE acc END, []::BIGINT[]) AS l FROM ordered)"""
    return f"WITH {Q.view(SUPPLIER)}, {_features_sql('z', 83, 4)}, {pick}, {_scaled_sql('um WHERE i IN (SELECT unnest(l) FROM pk)')}, {BQ.kmeans(4, 3, 'x')} SELECT series_id, cluster::INTEGER AS cluster FROM a3"


def _fuzzy_sql(k=3, rounds=3):
    parts = [f"p0 AS MATERIALIZED (SELECT series_id, row_number() OVER (ORDER BY ((series_id % 1000003) * 7919) % 1000003, series_id) - 1 AS cluster FROM (SELECT DISTINCT series_id FROM x) QUALIFY cluster < {k})", "e0 AS MATERIALIZED (SELECT p.cluster, x.t, x.value FROM x JOIN p0 p USING (series_id))", "g0 AS MATERIALIZED (SELECT t, 1.0 / (SELECT count(DISTINCT t) FROM x) AS w FROM (SELECT DISTINCT t FROM x))"]
    for r in range(rounds + 1):
        parts.append(f"d{r} AS MATERIALIZED (SELECT x.series_id, e.cluster, 1 / (sum(g.w * (x.value - e.value) * (x.value - e.value)) + 1e-12) AS q FROM x JOIN e{r} e USING (t) JOIN g{r} g USING (t) GROUP BY ALL), u{r} AS MATERIALIZED (SELECT series_id, cluster, q / sum(q) OVER (PARTITION BY series_id) AS u FROM d{r})")
        if r < rounds:
            parts.append(f"""e{r + 1} AS MATERIALIZED (SELECT u.cluster, x.t, sum(u.u * u.u * x.value) / greatest(sum(u.u * u.u), 1e-12) AS value FROM x JOIN u{r} u USING (series_id) GROUP BY ALL),
i{r} AS MATERIALIZED (SELECT x.t, 1 / (sum(u.u * u.u * (x.value - e.value) * (x.value - e.value)) + 1e-9) AS w FROM x JOIN u{r} u USING (series_id) JOIN e{r} e ON e.cluster = u.cluster AND e.t = x.t GROUP BY ALL), g{r + 1} AS MATERIALIZED (SELECT t, w / sum(w) OVER () AS w FROM i{r})""")
    return f"WITH {Q.view(NATION)}, {_features_sql('z', 80, 2)}, {_scaled_sql()}, {','.join(parts)} SELECT series_id, cluster::INTEGER AS cluster, round(u, 5) AS membership FROM u{rounds}"


def _markov_sql(k=3, window=20, step=10, length=80, rho=0.1):
    cov = lambda a, b: f"(covar_samp({a}, {b}) + {1e-3 if a == b else 0.0})"
    return f"""WITH {Q.view(NATION)}, v AS MATERIALIZED (SELECT a.series_id, w.n, {cov('a.value', 'a.value')} AS s11, {cov('a.value', 'b.value')} AS s12, {cov('b.value', 'b.value')} AS s22 FROM z a JOIN z b ON a.series_id = b.series_id AND a.t = b.t AND a.channel = 0 AND b.channel = 1, range(0, {length - window + 1}, {step}) w(n) WHERE a.t >= w.n AND a.t < w.n + {window} GROUP BY ALL),
g AS MATERIALIZED (SELECT *, sign(s12) * greatest(abs(s12) - {rho}, 0) AS w12 FROM v), h AS MATERIALIZED (SELECT *, s11 * s22 - w12 * w12 AS det FROM g),
x AS MATERIALIZED (SELECT series_id, 0 AS channel, t, [avg(s22 / det), avg(-w12 / det), avg(s11 / det)][t + 1] AS value FROM h, range(3) r(t) GROUP BY series_id, t), {BQ.kmeans(k, 3, 'x')} SELECT series_id, cluster::INTEGER AS cluster FROM a3"""


def _graph_sql(view, length, bins, name="", out=True):
    """gr{name}(series_id, channel, src, dst, w)"""
    n, size = name, length
    return f"""
su{n} AS MATERIALIZED (SELECT z.series_id, z.channel, b.a AS t, list(z.value ORDER BY z.t) AS s FROM z, (SELECT unnest(range(0, (SELECT max(t) + 1 FROM z) - {size} + 1)) AS a) b WHERE z.t >= b.a AND z.t < b.a + {size} GROUP BY ALL),
mu{n} AS MATERIALIZED (SELECT list(m ORDER BY i) AS m FROM (SELECT i, avg(s[i]) AS m FROM su{n}, range(1, {size} + 1) r(i) GROUP BY i)),
ct{n} AS MATERIALIZED (SELECT series_id, channel, t, list_transform(range(1, {size} + 1), lambda i: s[i] - m[i]) AS s FROM su{n}, mu{n}),
cv{n} AS MATERIALIZED (SELECT 0 AS cluster, 0 AS channel, list(r ORDER BY i) AS m FROM (SELECT i, list(c ORDER BY j) AS r FROM (SELECT i, j, avg(s[i] * s[j]) AS c FROM ct{n}, range(1, {size} + 1) a(i), range(1, {size} + 1) b(j) GROUP BY ALL) GROUP BY i)), {BQ.leading(f'cv{n}', f'xa{n}')},
cw{n} AS MATERIALIZED (SELECT 0 AS cluster, 0 AS channel, list_transform(range(1, {size} + 1), lambda i: list_transform(range(1, {size} + 1), lambda j: m[i][j] - list_dot_product(m[i], v) * v[j])) AS m FROM cv{n}, xa{n} p), {BQ.leading(f'cw{n}', f'ya{n}')},
nd{n} AS MATERIALIZED (SELECT c.series_id, c.channel, c.t, (floor((atan2(round(list_dot_product(c.s, q.v), 9), round(list_dot_product(c.s, p.v), 9)) / (2 * pi()) + 0.5) * {bins})::INTEGER % {bins}) AS src FROM ct{n} c, xa{n} p, ya{n} q),
gr{n} AS MATERIALIZED (SELECT series_id, channel, src, dst, count(*) AS w FROM (SELECT *, lead(src) OVER (PARTITION BY series_id, channel ORDER BY t) AS dst FROM nd{n}) WHERE dst IS NOT NULL GROUP BY ALL)"""


def _graph_kmeans_sql():
    cells = " UNION ALL ".join(f"SELECT series_id, (channel * 2 + {n}) * 64 + src * 8 + dst AS t, w FROM gr{name}" for n, name in enumerate(("a", "b")))
    return f"""WITH RECURSIVE {Q.view(EVENTS)}, {_graph_sql(EVENTS, 8, 8, 'a')}, {_graph_sql(EVENTS, 16, 8, 'b')}, ce AS MATERIALIZED ({cells}), tt AS MATERIALIZED (SELECT series_id, sum(w) AS s FROM ce GROUP BY 1),
x AS MATERIALIZED (SELECT g.series_id, 0 AS channel, g.t, coalesce(c.w, 0) / tt.s AS value FROM (SELECT series_id, t FROM (SELECT DISTINCT series_id FROM z), range(128) r(t)) g JOIN tt USING (series_id) LEFT JOIN ce c ON c.series_id = g.series_id AND c.t = g.t), {BQ.kmeans(3, 3, 'x')} SELECT series_id, cluster::INTEGER AS cluster FROM a3"""


def _dct_sql(size=32, length=83, channels=4):
    whole = length * channels
    return f"WITH {Q.view(SUPPLIER)}, y AS MATERIALIZED (SELECT z.series_id, k.k, sum(z.value * cos(pi() * (z.channel * {length} + z.t + 0.5) * k.k / {whole})) AS s FROM z, range({size}) k(k) GROUP BY z.series_id, k.k), x AS MATERIALIZED (SELECT series_id, 0 AS channel, k AS t, sqrt(CASE WHEN k = 0 THEN 1.0 ELSE 2.0 END / {whole}) * s AS value FROM y), {BQ.kmeans(4, 3, 'x')} SELECT series_id, cluster::INTEGER AS cluster FROM a3"


def _fractional_assign(centroids, name):
    pairs = f"pr_{name} AS MATERIALIZED (SELECT c.series_id AS id_a, s.series_id AS id_b FROM (SELECT DISTINCT series_id FROM {centroids}) c, (SELECT DISTINCT series_id FROM z) s)"
    return f"{BQ.fractional(centroids, f'fc_{name}', 80, 0.5)}, {pairs}, {Q.sliding(f'fc_{name}', 'zf', f'pr_{name}', True, f'be_{name}')}, ds_{name} AS MATERIALIZED (SELECT id_a AS cluster, id_b AS series_id, round(1 - score, 9) AS dist FROM be_{name})"


_BAND = K.band_width(80, 10)
_assigned_joint = lambda c, a: Q.assign(c, a)
_assigned_split = lambda c, a: Q.assign(c, a, False)
_DBA_SQL = f"WITH RECURSIVE {Q.view(NATION)}, {BQ.path_clustering(3, 3, 'dtw', 2, 80, _BAND)} {BQ.assignment(3)}"
_FRACTIONAL_SQL = f"WITH RECURSIVE {Q.view(NATION)}, {BQ.fractional('z', 'zf', 80, 0.5)}, {BQ.path_clustering(3, 2, 'dtw', 2, 80, _BAND, _fractional_assign)} {BQ.assignment(2)}"
_MSM_SQL = f"WITH RECURSIVE {Q.view(NATION)}, {BQ.path_clustering(3, 2, 'msm', 2, 80, 80)} {BQ.assignment(2)}"
_LIBRARY_SQL = f"WITH RECURSIVE {Q.view(SUPPLIER)}, {BQ.refined(4, 2, BQ.eigen_centroid, _assigned_joint, _members_start(4))} {BQ.assignment(2)}"


def _by_method(view, k, rounds, method, **options):
    """The assignment after a fixed number of rounds from a start that SQL can repeat."""

    def run(spark, d):
        s = z(spark, d, view)
        found = ShapeClusterer(k, method, max_iter=rounds, **{"init": "linear"} | options, early_stop=False, force=True).fit(s).transform(s)
        return found.select("series_id", "cluster", r6(F.col("dist")).alias("dist"))

    return run


query("eigen_uni", _loop_sql(EVENTS, 3, 3, BQ.eigen_centroid, _assigned_joint))(_by_method(EVENTS, 3, 3, M.EigenCentroid()))
query("eigen_joint_split", _loop_sql(SUPPLIER, 4, 2, BQ.eigen_centroid, _assigned_joint))(_by_method(SUPPLIER, 4, 2, M.EigenCentroid()))
query("eigen_first_extension", _loop_sql(SUPPLIER, 4, 2, BQ.eigen_centroid, _assigned_split))(_by_method(SUPPLIER, 4, 2, M.EigenCentroid("split")))
query("eigen_library_extension", _LIBRARY_SQL)(_by_method(SUPPLIER, 4, 3, M.EigenCentroid(), init="members"))
query("spectral_uni", _loop_sql(EVENTS, 3, 3, BQ.spectral_centroid, BQ.spectral_assign))(_by_method(EVENTS, 3, 3, M.SpectralCentroid()))
query("spectral_multi", _loop_sql(SUPPLIER, 4, 2, BQ.spectral_centroid, BQ.spectral_assign))(_by_method(SUPPLIER, 4, 2, M.SpectralCentroid()))
query("dba_clusters", _DBA_SQL)(_by_method(NATION, 3, 3, M.Barycentre(band_pct=10)))
query("cpca", f"WITH RECURSIVE {Q.view(SUPPLIER)}, {BQ.common_pca(4, 3, 4, 83)} SELECT series_id, cluster::INTEGER AS cluster, round(dist, 6) + 0.0 AS dist FROM a3")(_by_method(SUPPLIER, 4, 3, M.CommonPCA()))
query("fractional_clusters", _FRACTIONAL_SQL)(_by_method(NATION, 3, 2, M.FractionalShape(band_pct=10)))
query("msm_subgradient", _MSM_SQL)(_by_method(NATION, 3, 2, M.SubgradientMSM()))


def _baseline(name, view, k, rounds=3):
    def run(spark, d):
        return B.registry(rounds, "linear")[name](z(spark, d, view), k, 0)

    return run


for _q, _b, _view, _k, _said in [
    ("features_kmeans", "features", SUPPLIER, 4, _features_kmeans_sql()), ("features_hierarchical", "features_hierarchical", SUPPLIER, 4, None), ("markov_field", "markov_field", NATION, 3, _markov_sql()),
    ("graph_kmeans", "graph", EVENTS, 3, _graph_kmeans_sql()), ("dct_kmeans", "dct_kmeans", SUPPLIER, 4, _dct_sql()), ("dilated_kmeans", "dilated_kmeans", SUPPLIER, 4, None),
    ("pca_kmeans", "pca_kmeans", SUPPLIER, 4, None), *[(f"learned_{m}", f"learned_{m}", SUPPLIER, 4, None) for m in learned.MODELS],
]:
    query(_q, _said)(_baseline(_b, _view, _k))


@query("fuzzy_step", _fuzzy_sql())
def fuzzy_step(spark, d):
    """Memberships after three rounds."""
    u = B.FuzzyFeatureWeighted(3, rounds=3).fit(z(spark, d, NATION))
    return u.select("series_id", F.posexplode("memberships").alias("cluster", "membership")).select("series_id", "cluster", F.round("membership", 5).alias("membership"))


def _dba_update_sql():
    first = "c0 AS MATERIALIZED (SELECT p.n AS series_id, z.channel, z.t, z.value FROM z JOIN (SELECT series_id, row_number() OVER (ORDER BY series_id) - 1 AS n FROM (SELECT DISTINCT series_id FROM z) QUALIFY n < 3) p USING (series_id))"
    given = "a0 AS MATERIALIZED (SELECT DISTINCT series_id, ((series_id * 7) % 3)::BIGINT AS cluster FROM z)"
    return f"WITH RECURSIVE {Q.view(NATION)}, {first}, {given}, {BQ.tables('c0', 't', 'dtw', 2, 80, _BAND)}, {BQ.paths('a0', 't', 'dtw', 2, 80)}, {BQ.path_mean('t', 'c1', 80)} {_CENTROID_OUT}"


@query("dba_update", _dba_update_sql())
def dba_update(spark, d):
    s = z(spark, d, NATION)
    first = {c: v for c, v in enumerate(K.znorm(preprocess.to_numpy(s.orderBy("series_id").limit(3).select("channels").toArrow().column(0).combine_chunks())))}
    return _cells(C.dba_centroid(_given(s, 3, False), first, 10))


_PAM = f"{Q.view(NATION)}, e AS MATERIALIZED (SELECT x.series_id AS a, y.series_id AS b, CASE WHEN x.series_id = y.series_id THEN 0 ELSE round(sqrt(sum((x.value - y.value) * (x.value - y.value))), 9) END AS dist FROM z x JOIN z y ON x.channel = y.channel AND x.t = y.t GROUP BY x.series_id, y.series_id), m1 AS MATERIALIZED (SELECT b FROM e GROUP BY b ORDER BY round(sum(dist), 6), b LIMIT 1)"


def _pam_step(i):
    found = " UNION ".join(f"SELECT b FROM m{j}" for j in range(1, i))
    return f"n{i} AS MATERIALIZED (SELECT a, min(dist) AS d FROM e WHERE b IN ({found}) GROUP BY a), m{i} AS MATERIALIZED (SELECT b FROM e JOIN n{i} USING (a) WHERE b NOT IN ({found}) GROUP BY b ORDER BY round(sum(least(dist, d)), 6), b LIMIT 1)"


@query("pam_build", f"WITH {_PAM}, {_pam_step(2)}, {_pam_step(3)} SELECT 1 AS nth, b AS medoid FROM m1 UNION ALL SELECT 2, b FROM m2 UNION ALL SELECT 3, b FROM m3")
def pam_build(spark, d):
    s = materialise(z(spark, d, NATION))  # read many times: the tables below it once
    found = B.pam_build(B.distance_table(s, "euclid"), s.select("series_id"), 3)
    return spark.createDataFrame(list(enumerate(found, 1)), "nth int, medoid bigint")


def _pam_swap_sql(joint):
    both = "SELECT id_a AS a, id_b AS b, round(dist, 9) AS dist FROM ends UNION ALL SELECT id_b, id_a, round(dist, 9) FROM ends UNION ALL SELECT series_id, series_id, 0.0 FROM (SELECT DISTINCT series_id FROM z)"
    return f"WITH RECURSIVE {Q.view(NATION)}, {Q.elastic('dtw', joint, 2, 80, _BAND)}, {BQ.medoids(both, 3, 10)} SELECT a AS series_id, (list_position(l, b) - 1)::INTEGER AS cluster, b AS medoid, round(dist, 6) + 0.0 AS dist FROM e, ml WHERE list_contains(l, b) QUALIFY row_number() OVER (PARTITION BY a ORDER BY dist, b) = 1"


@query("pam_swap", _pam_swap_sql(True))
def pam_swap(spark, d):
    return B.Medoids(3, band_pct=10).fit(z(spark, d, NATION)).select("series_id", "cluster", "medoid", r6(F.col("dist")).alias("dist"))


@query("pam_swap_split", _pam_swap_sql(False))
def pam_swap_split(spark, d):
    return B.Medoids(3, mode="split", band_pct=10).fit(z(spark, d, NATION)).select("series_id", "cluster", "medoid", r6(F.col("dist")).alias("dist"))


@query("features_basic", f"""WITH {Q.view(NATION, None)}, p AS (SELECT *, avg(value) OVER c AS m, stddev_pop(value) OVER c AS s, lag(value) OVER (PARTITION BY series_id, channel ORDER BY t) AS v0 FROM long WINDOW c AS (PARTITION BY series_id, channel)),
f AS (SELECT series_id, channel, any_value(m) AS f0, any_value(s) AS f1, min(value) AS f2, max(value) AS f3, coalesce(sum((value - v0) * (value - v0)), 0) AS f4, CASE WHEN any_value(s) > 1e-12 THEN coalesce(sum((value - m) * (v0 - m)), 0) / (any_value(s) * any_value(s) * 80) ELSE 0 END AS f5, count(*) FILTER ((value - m) * (v0 - m) < 0)::DOUBLE AS f6 FROM p GROUP BY 1, 2),
r AS (SELECT x.series_id, coalesce((avg(x.value * y.value) - avg(x.value) * avg(y.value)) / nullif(stddev_pop(x.value) * stddev_pop(y.value), 0), 0) AS v FROM long x JOIN long y ON x.series_id = y.series_id AND x.t = y.t AND x.channel = 0 AND y.channel = 1 GROUP BY 1),
u AS (SELECT series_id, channel * 7 + k AS i, [f0, f1, f2, f3, f4, f5, f6][k + 1] AS v FROM f, range(7) g(k) UNION ALL SELECT series_id, 14, v FROM r)
SELECT series_id, i::INTEGER AS i, round(v, 4) + 0.0 AS value FROM u""")
def features_basic(spark, d):
    f = B.series_features(S.series(spark, d, NATION))
    return f.select("series_id", F.posexplode("features").alias("i", "v")).select("series_id", "i", (F.round("v", 4) + F.lit(0.0)).alias("value"))


@query("graph_edges", f"WITH RECURSIVE {Q.view(EVENTS5)}, {_graph_sql(EVENTS5, 8, 12)} SELECT series_id, channel::INTEGER AS channel, src, dst::INTEGER AS dst, w FROM gr")
def graph_edges(spark, d):
    return B.graph_edges(z(spark, d, EVENTS5))


# 1-NN and cluster quality


def _nn1_sql(view, dist):
    return f"WITH {Q.view(view)}, lab AS (SELECT vec_id AS series_id, label FROM embeddings), {dist}, near AS (SELECT test, train FROM (SELECT *, row_number() OVER (PARTITION BY test ORDER BY dist, train) AS k FROM ds) WHERE k = 1) SELECT count(*) AS tested, count(*) FILTER (a.label = b.label) AS correct, round(avg((a.label = b.label)::INTEGER), 6) AS accuracy FROM near JOIN lab a ON a.series_id = near.test JOIN lab b ON b.series_id = near.train"


_CROSS = "pairs AS MATERIALIZED (SELECT a.series_id AS id_a, b.series_id AS id_b FROM (SELECT DISTINCT series_id FROM z WHERE series_id % 2 = 0) a, (SELECT DISTINCT series_id FROM z WHERE series_id % 2 <> 0) b)"


def _nn1(spark, d, view, name, mode="joint"):
    s = z(spark, d, view).join(S.VIEWS[view].label(spark, d), "series_id")
    train, test = D.split_even_odd(s)
    return D.nn1_accuracy(test, train, name, mode).select("tested", "correct", r6(F.col("accuracy")).alias("accuracy"))


query("nn1_euclid", _nn1_sql(EMBED, "ds AS MATERIALIZED (SELECT y.series_id AS test, x.series_id AS train, round(sqrt(sum((x.value - y.value) * (x.value - y.value))), 9) AS dist FROM z x JOIN z y ON x.t = y.t AND x.series_id % 2 = 0 AND y.series_id % 2 <> 0 GROUP BY 1, 2)"))(lambda spark, d: _nn1(spark, d, EMBED, "euclid"))
query("nn1_sliding_joint", _nn1_sql(EMBED4, f"{_CROSS}, {Q.sliding('z', 'z', 'pairs', True)}, ds AS (SELECT id_b AS test, id_a AS train, round(1 - score, 9) AS dist FROM best)"))(lambda spark, d: _nn1(spark, d, EMBED4, "sliding"))
query("nn1_sliding_split", _nn1_sql(EMBED4, f"{_CROSS}, {Q.sliding('z', 'z', 'pairs', False)}, ds AS (SELECT id_b AS test, id_a AS train, round(avg(1 - score), 9) AS dist FROM best GROUP BY 1, 2)"))(lambda spark, d: _nn1(spark, d, EMBED4, "sliding", "split"))

_PRED = "p AS (SELECT (vec_id * 7) % 10 AS cluster, label FROM embeddings), c AS (SELECT cluster, label, count(*)::DOUBLE AS n FROM p GROUP BY 1, 2), a AS (SELECT sum(n) AS n FROM c GROUP BY cluster), b AS (SELECT sum(n) AS n FROM c GROUP BY label), v AS (SELECT (SELECT sum(n * (n - 1) / 2) FROM c) AS s, (SELECT sum(n * (n - 1) / 2) FROM a) AS a, (SELECT sum(n * (n - 1) / 2) FROM b) AS b, (SELECT sum(n) FROM c) AS n, (SELECT sum(n * ln(n)) FROM c) AS h0, (SELECT sum(n * ln(n)) FROM a) AS h1, (SELECT sum(n * ln(n)) FROM b) AS h2), w AS (SELECT *, n * (n - 1) / 2 AS t FROM v)"


def _predicted(spark, d):
    return load(spark, d, "embeddings").select((F.col("vec_id") * 7 % 10).alias("cluster"), "label")


@query("rand_index", f"WITH {_PRED} SELECT round((t + 2 * s - a - b) / t, 6) AS rand_index FROM w")
def rand_index(spark, d):
    return metrics.rand_index(_predicted(spark, d)).select(r6(F.col("rand_index")).alias("rand_index"))


@query("adjusted_rand_index", f"WITH {_PRED} SELECT round((s - a * b / t) / ((a + b) / 2 - a * b / t), 6) + 0.0 AS adjusted_rand_index FROM w")
def adjusted_rand_index(spark, d):
    return metrics.adjusted_rand_index(_predicted(spark, d)).select(r6(F.col("adjusted_rand_index")).alias("adjusted_rand_index"))


@query("nmi", f"WITH {_PRED} SELECT round(2 * (ln(n) + (h0 - h1 - h2) / n) / (2 * ln(n) - (h1 + h2) / n), 6) + 0.0 AS nmi FROM w")
def nmi(spark, d):
    return metrics.normalized_mutual_info(_predicted(spark, d)).select(r6(F.col("nmi")).alias("nmi"))


# Statistics over datasets: suppliers are the datasets, return flags the methods, the mean discount the score

_SCORES = "sc AS (SELECT l_suppkey::VARCHAR AS dataset, l_returnflag AS method, round(avg(l_discount), 4) AS score FROM lineitem GROUP BY 1, 2), rk AS (SELECT *, rank() OVER (PARTITION BY dataset ORDER BY round(score, 9) DESC) AS r, count(*) OVER (PARTITION BY dataset, round(score, 9)) AS ties FROM sc), ar AS (SELECT dataset, method, score, r + (ties - 1) / 2.0 AS rank FROM rk)"


def _scores(spark, d):
    return load(spark, d, "lineitem").groupBy(F.col("l_suppkey").cast("string").alias("dataset"), F.col("l_returnflag").alias("method")).agg(F.round(F.avg("l_discount"), 4).alias("score"))


@query("win_tie_loss", f"WITH {_SCORES} SELECT a.method, count(*) FILTER (a.score > b.score) AS wins, count(*) FILTER (a.score = b.score) AS ties, count(*) FILTER (a.score < b.score) AS losses FROM sc a JOIN sc b ON a.dataset = b.dataset AND b.method = 'N' AND a.method <> 'N' GROUP BY 1")
def win_tie_loss(spark, d):
    return stats.win_tie_loss(_scores(spark, d), "N")


@query("mean_score", f"WITH {_SCORES} SELECT method, round(avg(score), 6) AS mean_score, round(avg((r = 1)::INTEGER), 6) AS share_best FROM rk GROUP BY 1")
def mean_score(spark, d):
    return stats.mean_score(_scores(spark, d)).select("method", r6(F.col("mean_score")).alias("mean_score"), r6(F.col("share_best")).alias("share_best"))


@query("friedman_ranks", f"WITH {_SCORES} SELECT method, round(avg(rank), 6) AS mean_rank, count(*) AS datasets FROM ar GROUP BY 1")
def friedman_ranks(spark, d):
    return stats.mean_ranks(_scores(spark, d)).select("method", r6(F.col("mean_rank")).alias("mean_rank"), "datasets")


@query("friedman", f"WITH {_SCORES}, m AS (SELECT method, avg(rank) AS r, count(*)::DOUBLE AS n FROM ar GROUP BY 1) SELECT count(*) AS k, max(n)::BIGINT AS n, round(12 * max(n) / (count(*) * (count(*) + 1)) * (sum(r * r) - count(*) * (count(*) + 1) * (count(*) + 1) / 4.0), 4) AS statistic FROM m")
def friedman(spark, d):
    return stats.friedman(_scores(spark, d)).select("k", "n", F.round("statistic", 4).alias("statistic"))


@query("nemenyi_cd", f"WITH {_SCORES}, m AS (SELECT method, avg(rank) AS r, count(*)::DOUBLE AS n FROM ar GROUP BY 1) SELECT a.method AS better, b.method AS other, round(b.r - a.r, 6) + 0.0 AS difference, round(2.052 * sqrt(12 / (6 * a.n)), 6) AS critical, b.r - a.r > 2.052 * sqrt(12 / (6 * a.n)) AS significant FROM m a JOIN m b ON (a.r, a.method) < (b.r, b.method)")
def nemenyi_cd(spark, d):
    return stats.nemenyi(_scores(spark, d)).select("better", "other", r6(F.col("difference")).alias("difference"), r6(F.col("critical")).alias("critical"), "significant")


@query("cd_groups", f"""WITH {_SCORES}, m AS (SELECT method, avg(rank) AS r, count(*)::DOUBLE AS n, row_number() OVER (ORDER BY avg(rank), method) AS o FROM ar GROUP BY 1),
e AS (SELECT a.o, max(b.o) AS last FROM m a JOIN m b ON b.o >= a.o AND b.r - a.r < 2.052 * sqrt(12 / (6 * a.n)) OR b.o = a.o GROUP BY 1), g AS (SELECT o, last FROM (SELECT *, lag(last) OVER (ORDER BY o) AS before FROM e) WHERE last > o AND (before IS NULL OR last > before))
SELECT row_number() OVER (ORDER BY g.o)::INTEGER - 1 AS nth, string_agg(m.method, ',' ORDER BY m.o) AS methods FROM g JOIN m ON m.o BETWEEN g.o AND g.last GROUP BY g.o""")
def cd_groups(spark, d):
    ranks = {r["method"]: r["mean_rank"] for r in stats.mean_ranks(_scores(spark, d)).collect()}
    n = _scores(spark, d).select("dataset").distinct().count()
    return spark.createDataFrame([(i, ",".join(g)) for i, g in enumerate(stats.cd_groups(ranks, stats.nemenyi_cd(len(ranks), n)))], "nth int, methods string")


@query("rank1_counts", f"WITH {_SCORES} SELECT method, count(*) FILTER (r = 1) AS rank1 FROM rk GROUP BY 1")
def rank1_counts(spark, d):
    return stats.rank1_counts(_scores(spark, d))


@query("wilcoxon_ranks", f"WITH {_SCORES}, df AS (SELECT round(a.score - b.score, 9) AS d FROM sc a JOIN sc b ON a.dataset = b.dataset AND a.method = 'A' AND b.method = 'R'), rr AS (SELECT d, rank() OVER (ORDER BY abs(d)) AS r, count(*) OVER (PARTITION BY abs(d)) AS t FROM df WHERE d <> 0) SELECT count(*) AS n, coalesce(sum(r + (t - 1) / 2.0) FILTER (d > 0), 0)::DOUBLE AS w_plus, coalesce(sum(r + (t - 1) / 2.0) FILTER (d < 0), 0)::DOUBLE AS w_minus, coalesce(sum(t * t - 1), 0)::DOUBLE AS ties FROM rr")
def wilcoxon_ranks(spark, d):
    return stats.wilcoxon_ranks(_scores(spark, d), "A", "R")


@query("wilcoxon_verdicts", f"""WITH {_SCORES}, df AS (SELECT a.method, round(a.score - b.score, 9) AS d FROM sc a JOIN sc b ON a.dataset = b.dataset AND a.method <> 'N' AND b.method = 'N'),
rr AS (SELECT *, rank() OVER (PARTITION BY method ORDER BY abs(d)) AS r, count(*) OVER (PARTITION BY method, abs(d)) AS t FROM df WHERE d <> 0),
s AS (SELECT method, count(*)::DOUBLE AS n, coalesce(sum(r + (t - 1) / 2.0) FILTER (d > 0), 0)::DOUBLE AS p, coalesce(sum(r + (t - 1) / 2.0) FILTER (d < 0), 0)::DOUBLE AS m, sum(t * t - 1)::DOUBLE AS ties FROM rr GROUP BY 1),
z AS (SELECT *, (least(p, m) - n * (n + 1) / 4) / sqrt(n * (n + 1) * (2 * n + 1) / 24 - ties / 48) AS z FROM s)
SELECT method, 'N' AS baseline, round(z, 6) AS z, CASE WHEN abs(z) < 1.959963984540054 THEN 'no difference' WHEN p > m THEN 'better' ELSE 'worse' END AS verdict FROM z""")
def wilcoxon_verdicts(spark, d):
    """The normal deviate of the smaller rank sum, and the verdict (which for up to 25 datasets without ties is exact)."""
    s = _scores(spark, d)
    out = []
    for m in ("A", "R"):
        r = stats.wilcoxon_ranks(s, m, "N").first()
        out.append((m, "N", round(stats.wilcoxon_z(r["n"], r["w_plus"], r["w_minus"], r["ties"]), 6), stats.verdict(s, m, "N")))
    return spark.createDataFrame(out, "method string, baseline string, z double, verdict string")


@query("pareto_frontier", "WITH s AS (SELECT p_brand AS method, round(avg(p_retailprice), 4) AS score, round(avg(p_size), 4) AS seconds FROM part GROUP BY 1) SELECT * FROM s a WHERE NOT EXISTS (SELECT 1 FROM s b WHERE b.score >= a.score AND b.seconds <= a.seconds AND (b.score > a.score OR b.seconds < a.seconds))")
def pareto_frontier(spark, d):
    """Brands that are dearest for their size: the frontier operator on a table of the right shape."""
    return stats.pareto(load(spark, d, "part").groupBy(F.col("p_brand").alias("method")).agg(F.round(F.avg("p_retailprice"), 4).alias("score"), F.round(F.avg("p_size"), 4).alias("seconds")))


@query("topk_outliers", f"WITH {Q.view(SUPPLIER)}, {Q.clustering(4, 2)}, k AS (SELECT DISTINCT series_id, cluster, dist FROM a2) SELECT series_id, cluster::INTEGER AS cluster, round(dist, 6) AS dist FROM (SELECT *, row_number() OVER (PARTITION BY cluster ORDER BY dist DESC, series_id) AS r FROM k) WHERE r <= 3")
def topk_outliers(spark, d):
    """The three members farthest from each centroid."""
    s = z(spark, d)
    w = Window.partitionBy("cluster").orderBy(F.desc("dist"), "series_id")
    return fit(s, 4, 2).transform(s).withColumn("r", F.row_number().over(w)).filter("r <= 3").select("series_id", "cluster", r6(F.col("dist")).alias("dist"))


@query("knn_series", f"WITH {Q.view(NATION)}, {_PAIRS.replace('a.series_id < b.series_id', 'a.series_id <> b.series_id')}, {Q.sliding('z', 'z', 'pairs', True)} SELECT series_id, ref_id, dist FROM (SELECT id_b AS series_id, id_a AS ref_id, round(1 - score, 6) + 0.0 AS dist, row_number() OVER (PARTITION BY id_b ORDER BY round(1 - score, 9), id_a) AS k FROM best) WHERE k <= 5")
def knn_series(spark, d):
    """The five nearest series of every series."""
    s = z(spark, d, NATION)
    return D.to_reference(s, s, nearest=5, skip_same=True).select("series_id", "ref_id", r6(F.col("dist")).alias("dist"))


# Functions through SQL


@query("sql_udf_sliding", _joint_sql(NATION))
def sql_udf_sliding(spark, d):
    udfs.register(spark)
    pairs(z(spark, d, NATION)).createOrReplaceTempView("nation_pairs")
    return spark.sql("SELECT id_a, id_b, round(sliding_dist(a, b), 6) + 0.0D AS dist, sliding_shift(a, b) AS shift FROM nation_pairs")


@query("sql_udf_elastic", f"WITH RECURSIVE {Q.view(NATION)}, {Q.elastic('dtw', True, 2, 80, 80)} SELECT id_a, id_b, round(dist, 6) + 0.0 AS dist FROM ends")
def sql_udf_elastic(spark, d):
    udfs.register(spark)
    pairs(z(spark, d, NATION)).createOrReplaceTempView("nation_pairs")
    return spark.sql("SELECT id_a, id_b, round(series_dtw(a, b), 6) + 0.0D AS dist FROM nation_pairs")


@query("sql_udtf_xcorr", _lags_sql("sum(x.value * y.value)"))
def sql_udtf_xcorr(spark, d):
    udfs.register(spark)
    pairs(z(spark, d, NATION)).createOrReplaceTempView("nation_pairs")
    return spark.sql("SELECT p.id_a, p.id_b, x.lag, round(x.value, 6) + 0.0D AS value FROM nation_pairs p, LATERAL xcorr_lags(p.a, p.b) x")


@query("sql_udtf_cluster", _settled_sql(NATION, 3, 16, "series_id, any_value(cluster)::INTEGER AS cluster, any_value(shift)::INTEGER AS shift, round(any_value(dist), 6) + 0.0 AS dist"))
def sql_udtf_cluster(spark, d):
    udfs.register(spark)
    S.series(spark, d, NATION).createOrReplaceTempView("nation_series")
    return spark.sql("SELECT series_id, cluster, shift, round(dist, 6) AS dist FROM cluster_series(TABLE(nation_series) WITH SINGLE PARTITION, 3)")
