from pyspark.ml import Pipeline

from shapeclust.operators.cluster import ShapeClusterer
from shapeclust.operators.ml import ShapeClustering
from shapeclust.operators.preprocess import znorm
from shapeclust.sources import synth


def test_stage_in_a_pipeline(spark, tmp_path):
    df = synth.planted(spark, length=32, n=24, channels=2, k=2, max_shift=3)
    stage = ShapeClustering(k=2, maxIter=10)
    out = Pipeline(stages=[stage]).fit(df).transform(df)
    assert out.columns == [*df.columns, "cluster", "shift", "dist"]
    z = znorm(df)
    want = {r["series_id"]: r["cluster"] for r in ShapeClusterer(2, max_iter=10).fit(z).transform(z).collect()}
    assert {r["series_id"]: r["cluster"] for r in out.collect()} == want
    stage.save(str(tmp_path / "stage"))
    assert ShapeClustering.load(str(tmp_path / "stage")).getOrDefault("k") == 2
