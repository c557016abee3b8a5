"""Series kept as a row per channel give what wide rows give."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from shapeclust.operators import preprocess, tall
from shapeclust.operators.cluster import ShapeClusterer
from shapeclust.sources import synth


@pytest.fixture(scope="module")
def wide(spark):
    return preprocess.znorm(synth.planted(spark, length=40, n=30, channels=3, k=3, max_shift=6, level=0.3)).select("series_id", "channels").persist()


def _rows(df):
    return sorted((r["series_id"], r["cluster"], r["shift"], round(r["dist"], 6)) for r in df.collect())


@pytest.mark.parametrize("task_bytes", [1 << 28, 2500, 900])  # all at once; blocks of centroids; one by one
def test_as_wide(wide, task_bytes):
    model = ShapeClusterer(3, max_iter=3, init="linear", early_stop=False).fit(wide)
    found, centroids, rounds = tall.TallClusterer(3, max_iter=3, init="linear", early_stop=False, task_bytes=task_bytes).fit(tall.to_tall(wide))
    assert rounds == 3
    assert _rows(found) == _rows(model.transform(wide))
    got = {(r["cluster"], r["channel"]): r["values"] for r in centroids.collect()}
    assert all(np.allclose(got[c, d], model.state[c, d], atol=1e-8) for c in range(3) for d in range(3))


def test_round_trip_and_shape(wide):
    t = tall.to_tall(wide)
    assert tall.check_tall(t) == (30, 3, 40)
    back = {r["series_id"]: r["channels"] for r in tall.to_wide(t).collect()}
    assert back == {r["series_id"]: r["channels"] for r in wide.collect()}


def test_refusals(spark, wide):
    t = tall.to_tall(wide)
    with pytest.raises(ValueError, match="missing"):
        tall.check_tall(t.filter("channel <> 1 or series_id <> 3"))
    with pytest.raises(ValueError, match="missing"):
        tall.check_tall(t.withColumn("channel", F.when(F.col("channel") == 1, 0).otherwise(F.col("channel"))))
    with pytest.raises(ValueError, match="interpolate"):
        tall.check_tall(t.withColumn("values", F.transform("values", lambda x: F.when(F.col("series_id") != 5, x))))
    with pytest.raises(ValueError, match="clusters"):
        tall.TallClusterer(31).fit(t)
    found, centroids, rounds = tall.TallClusterer(2).fit(t.limit(0))
    assert (found.count(), centroids.count(), rounds) == (0, 0, 0)


def test_constant_and_kept_clusters(spark):
    rows = [(i, c, [0.0] * 8) for i in range(4) for c in range(2)]
    flat = spark.createDataFrame(rows, "series_id bigint, channel int, values array<double>")
    found, centroids, rounds = tall.TallClusterer(2, init="linear", max_iter=5).fit(flat)
    assert {(r["cluster"], r["shift"], r["dist"]) for r in found.collect()} == {(0, 0, 1.0)}  # zero norms: distance one, lowest cluster
    assert rounds == 2 and centroids.count() == 4  # the empty cluster keeps its rows
