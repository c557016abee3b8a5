"""The planted source beside a given table."""

import pytest

import __spark_entry__ as entry
from shapeclust.sources.datasource import register

from .compare import connect, same

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", ["source_synth", "stream_source"])
def test_planted_sources_follow_the_table(spark, tmp_path, name):
    """A table with other keys, of which one lies far above the rest, gives other rows."""
    for sf in (SF, str(tmp_path)):
        if sf != SF:
            spark.read.parquet(f"{SF}/customer.parquet").filter("c_custkey % 5 <> 1").selectExpr("CASE WHEN c_custkey = 0 THEN 2000 ELSE c_custkey END AS c_custkey").write.parquet(f"{sf}/customer.parquet")
        con = connect(SF)
        if sf != SF:
            con.execute(f"CREATE OR REPLACE VIEW customer AS SELECT * FROM '{sf}/customer.parquet/*.parquet'")
        assert same(entry.queries()[name](spark, sf).toPandas(), con.execute(entry.oracle_sql()[name]).df()) == ""


def test_stream_source_in_several_batches(spark, tmp_path):
    register(spark)
    stream = spark.readStream.format("shape_synth").option("n", 25).option("per_batch", 10).load()
    seen = []
    at = stream.writeStream.foreachBatch(lambda df, i: seen.append([r["series_id"] for r in df.select("series_id").collect()])).option("checkpointLocation", str(tmp_path)).start()
    try:
        while at.isActive and sum(map(len, seen)) < 25:
            at.awaitTermination(1)
    finally:
        at.stop()
    assert sorted(x for s in seen for x in s) == list(range(25)) and max(map(len, seen)) <= 10
