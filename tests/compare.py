"""Runs queries beside their SQL in DuckDB: python tests/compare.py SF_DIR [NAME...]"""

import math
import sys
import time
from pathlib import Path

import duckdb
import pandas as pd

sys.path.insert(0, str(Path(__file__).parent.parent))
TABLES = ["region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"]


def connect(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return con


def _plain(v):
    if v is None or v is pd.NaT or v is pd.NA or (isinstance(v, float) and math.isnan(v)):
        return None
    if hasattr(v, "item"):
        v = v.item()
    if isinstance(v, bool):
        return v
    if isinstance(v, (int, float)) or type(v).__name__ == "Decimal":
        return round(float(v), 6) + 0.0
    return str(v)


def canonical(pdf):
    columns = sorted(pdf.columns)
    return columns, sorted((tuple(_plain(v) for v in row) for row in pdf[columns].astype(object).itertuples(index=False)), key=repr)


def same(a, b):
    """Problem text, or '' where both frames hold the same rows up to rounding."""
    (ca, ra), (cb, rb) = canonical(a), canonical(b)
    if ca != cb:
        return f"columns {ca} and {cb}"
    if len(ra) != len(rb):
        return f"{len(ra)} and {len(rb)} rows"
    bad = [(x, y) for x, y in zip(ra, rb, strict=True) if x != y and not all(u == v or (isinstance(u, float) and isinstance(v, float) and abs(u - v) <= 2e-6 * max(1, abs(u))) for u, v in zip(x, y, strict=True))]
    return f"{len(bad)} of {len(ra)} rows differ, as {bad[0]}" if bad else ""


def main(sf_dir, names):
    from pyspark.sql import SparkSession

    import __spark_entry__ as entry

    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "4g").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    con, queries, oracles, failed = connect(sf_dir), entry.queries(), entry.oracle_sql(), 0
    for n in names or list(queries):
        began = time.time()
        try:
            got = queries[n](spark, sf_dir).toPandas()
            mid = time.time()
            said = same(got, con.execute(oracles[n]).df()) if n in oracles else "rows only"
        except Exception as e:
            said, mid, got = "ERROR " + str(e).split("JVM stacktrace")[0][-700:], time.time(), []
        failed += said not in ("", "rows only")
        print(f"{n}: {said or 'same'} ({len(got)} rows, {mid - began:.1f} s, SQL {time.time() - mid:.1f} s)", flush=True)
    print(failed, "failed")


if __name__ == "__main__":
    main(sys.argv[1], sys.argv[2:])
