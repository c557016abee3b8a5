"""Series views of the tables.

A long view has the rows (series_id, channel, t, value) over a complete grid. `widen` turns it into one row per series,
channels array<array<double>> with the outer array by channel and the inner one by time: one shuffle by series.
Each view comes with the same definition in DuckDB's SQL, which the tests use.

A view covers a stated window: MONTHS from January of its first year, DAYS from its first day. Rows outside it belong to
another window, and are left out; those of the given tables all lie inside.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .tables import load

MONTHS, DAYS = 83, 30
EVENT_TYPES = ["click", "error", "purchase", "signup", "view"]
FLAGS = ["A|F", "A|O", "N|F", "N|O", "R|F", "R|O"]
LETTERS = "abcdefghijklmnopqrstuvwxyz"


def month_index(ts: Column, first_year: int = 1995) -> Column:
    return ((F.year(ts) - first_year) * 12 + F.month(ts) - 1).cast("int")


def day_index(ts: Column, first: str = "2024-01-01") -> Column:
    return F.datediff(ts, F.lit(first)).cast("int")


def complete(observed: DataFrame, length: int, channels: int) -> DataFrame:
    """Left-joins observations to the grid of every series, channel and bucket; missing values are null."""
    grid = observed.select("series_id").distinct().select("series_id", F.explode(F.sequence(F.lit(0), F.lit(channels - 1))).alias("channel")).select("series_id", "channel", F.explode(F.sequence(F.lit(0), F.lit(length - 1))).alias("t"))
    return grid.join(observed, ["series_id", "channel", "t"], "left")


def fill_zero(df: DataFrame) -> DataFrame:
    return df.withColumn("value", F.coalesce("value", F.lit(0.0)))


def fill_linear(df: DataFrame) -> DataFrame:
    """Linear between the known neighbours, the nearest known value at the ends, zero where nothing is known."""
    by = Window.partitionBy("series_id", "channel").orderBy("t")
    past, future = by.rowsBetween(Window.unboundedPreceding, 0), by.rowsBetween(0, Window.unboundedFollowing)
    at = F.when(F.col("value").isNotNull(), F.col("t"))
    near = df.select("*", F.last("value", True).over(past).alias("v0"), F.last(at, True).over(past).alias("t0"), F.first("value", True).over(future).alias("v1"), F.first(at, True).over(future).alias("t1"))
    between = F.col("v0") + (F.col("v1") - F.col("v0")) * (F.col("t") - F.col("t0")) / (F.col("t1") - F.col("t0"))
    value = F.coalesce("value", F.when(F.col("v0").isNull(), F.col("v1")).when(F.col("v1").isNull(), F.col("v0")).otherwise(between), F.lit(0.0))
    return near.select("series_id", "channel", "t", value.alias("value"))


def widen(df: DataFrame, fill: float | None = None) -> DataFrame:
    """(series_id, channels): one row per series. A series' channels are built from one sorted list of its values."""
    cells = F.array_sort(F.collect_list(F.struct("channel", "t", "value")))
    wide = df.groupBy("series_id").agg(cells.alias("c"), (F.max("channel") + 1).alias("d"))
    per = F.size("c") / F.col("d")
    return wide.select("series_id", F.transform(F.sequence(F.lit(0), F.col("d") - 1), lambda k: F.transform(F.slice("c", (k * per + 1).cast("int"), per.cast("int")), lambda x: x["value"])).alias("channels"))


def lengthen(df: DataFrame, column: str = "channels") -> DataFrame:
    """Back to (series_id, channel, t, value)."""
    return df.select("series_id", F.posexplode(column).alias("channel", "row")).select("series_id", "channel", F.posexplode("row").alias("t", "value"))


def _stack(df: DataFrame, columns: list[str]) -> DataFrame:
    """Columns become channels."""
    return df.select("series_id", "t", F.posexplode(F.array(*columns)).alias("channel", "value")).select("series_id", "channel", "t", "value")


@dataclass(frozen=True)
class View:
    name: str
    channels: int
    length: int
    build: Callable[[SparkSession, str], DataFrame]
    sql: str  # CTEs that end with long(series_id, channel, t, value)
    label: Callable[[SparkSession, str], DataFrame] | None = None


_LINEAR = """,
near AS (SELECT *, last_value(value IGNORE NULLS) OVER p AS v0, last_value(CASE WHEN value IS NOT NULL THEN t END IGNORE NULLS) OVER p AS t0,
                first_value(value IGNORE NULLS) OVER f AS v1, first_value(CASE WHEN value IS NOT NULL THEN t END IGNORE NULLS) OVER f AS t1
         FROM raw WINDOW p AS (PARTITION BY series_id, channel ORDER BY t ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW),
                         f AS (PARTITION BY series_id, channel ORDER BY t ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING)),
long AS MATERIALIZED (SELECT series_id, channel, t, coalesce(value, CASE WHEN v0 IS NULL THEN v1 WHEN v1 IS NULL THEN v0 ELSE v0 + (v1 - v0) * (t - t0)::DOUBLE / (t1 - t0) END, 0.0) AS value FROM near)"""
_ZERO = ",\nlong AS MATERIALIZED (SELECT series_id, channel, t, coalesce(value, 0.0::DOUBLE) AS value FROM raw)"


def _grid_sql(observed: str, length: int, channels: int, fill: str) -> str:
    return f"""obs AS MATERIALIZED ({observed}),
raw AS (SELECT g.series_id, g.channel, g.t, o.value FROM
          (SELECT s.series_id, c.c::INTEGER AS channel, t.t::INTEGER AS t FROM (SELECT DISTINCT series_id FROM obs) s, range({channels}) c(c), range({length}) t(t)) g
        LEFT JOIN obs o ON o.series_id = g.series_id AND o.channel = g.channel AND o.t = g.t){fill}"""


_SQL_MONTH = "((year({0}) - 1995) * 12 + month({0}) - 1)::INTEGER"


def _supplier_month(spark, d):
    items = load(spark, d, "lineitem").select(F.col("l_suppkey").alias("series_id"), month_index(F.col("l_shipdate")).alias("t"), "l_quantity", "l_extendedprice", "l_discount", "l_tax").filter(F.col("t").between(0, MONTHS - 1))
    per = items.groupBy("series_id", "t").agg(*[F.avg(c).alias(c) for c in ("l_quantity", "l_extendedprice", "l_discount", "l_tax")])
    return fill_linear(complete(_stack(per, ["l_quantity", "l_extendedprice", "l_discount", "l_tax"]), MONTHS, 4))


_SUPPLIER_SQL = _grid_sql(
    "SELECT series_id, channel, t, value FROM (SELECT l_suppkey AS series_id, " + _SQL_MONTH.format("l_shipdate") + " AS t, [avg(l_quantity), avg(l_extendedprice), avg(l_discount), avg(l_tax)] AS vs FROM lineitem GROUP BY 1, 2) q, LATERAL (SELECT unnest([0, 1, 2, 3]) AS channel, unnest(q.vs) AS value) x WHERE t BETWEEN 0 AND 82", MONTHS, 4, _LINEAR
)


def _supplier_flags(spark, d):
    items = load(spark, d, "lineitem").select(F.col("l_suppkey").alias("series_id"), month_index(F.col("l_shipdate")).alias("t"), (F.array_position(F.array(*map(F.lit, FLAGS)), F.concat_ws("|", "l_returnflag", "l_linestatus")) - 1).cast("int").alias("channel"))
    return fill_zero(complete(items.filter(F.col("t").between(0, MONTHS - 1) & (F.col("channel") >= 0)).groupBy("series_id", "channel", "t").agg(F.count(F.lit(1)).cast("double").alias("value")), MONTHS, len(FLAGS)))


def _part_month(spark, d):
    items = load(spark, d, "lineitem").select(F.col("l_partkey").alias("series_id"), F.lit(0).alias("channel"), month_index(F.col("l_shipdate")).alias("t"), "l_quantity")
    return fill_zero(complete(items.filter(F.col("t").between(0, MONTHS - 1)).groupBy("series_id", "channel", "t").agg(F.sum("l_quantity").alias("value")), MONTHS, 1))


def _customer_month(spark, d):
    o = load(spark, d, "orders").select(F.col("o_custkey").alias("series_id"), F.lit(0).alias("channel"), month_index(F.col("o_orderdate")).alias("t"), "o_totalprice")
    return fill_zero(complete(o.filter(F.col("t").between(0, 79)).groupBy("series_id", "channel", "t").agg(F.sum("o_totalprice").alias("value")), 80, 1))


def _nation_month(spark, d):
    o = load(spark, d, "orders").select("o_custkey", month_index(F.col("o_orderdate")).alias("t"), "o_totalprice").filter(F.col("t").between(0, 79))
    c = load(spark, d, "customer").select("c_custkey", F.col("c_nationkey").cast("bigint").alias("series_id"))
    per = o.join(c, F.col("o_custkey") == F.col("c_custkey")).groupBy("series_id", "t").agg(F.count(F.lit(1)).cast("double").alias("n"), F.sum("o_totalprice").alias("p"))
    return fill_zero(complete(_stack(per, ["n", "p"]), 80, 2))


def _events_multi(spark, d):
    e = load(spark, d, "events").select(F.col("user_id").alias("series_id"), (F.array_position(F.array(*map(F.lit, EVENT_TYPES)), F.col("event_type")) - 1).cast("int").alias("channel"), day_index(F.col("ts")).alias("t"), "value")
    return fill_zero(complete(e.filter(F.col("t").between(0, DAYS - 1)).groupBy("series_id", "channel", "t").agg(F.sum("value").alias("value")), DAYS, 5))


def _events_uni(spark, d):
    e = load(spark, d, "events").select(F.col("user_id").alias("series_id"), F.lit(0).alias("channel"), day_index(F.col("ts")).alias("t"), "value")
    return fill_linear(complete(e.filter(F.col("t").between(0, DAYS - 1)).groupBy("series_id", "channel", "t").agg(F.sum("value").alias("value")), DAYS, 1))


def _embeddings(width: int):
    def build(spark, d):
        e = load(spark, d, "embeddings").select(F.col("vec_id").alias("series_id"), F.posexplode("embedding").alias("i", "value"))
        return e.select("series_id", F.floor(F.col("i") / width).cast("int").alias("channel"), (F.col("i") % width).alias("t"), F.col("value").cast("double").alias("value"))

    return build


def _turns(spark, d):
    """Characters and words per turn, resampled to eight points."""
    c = load(spark, d, "conversations").select(F.col("conv_id").alias("series_id"), F.col("turn").cast("int").alias("t"), F.length("text").cast("double").alias("chars"), F.size(F.split("text", "[ \\n]+")).cast("double").alias("words"))
    return resample_long(_stack(c, ["chars", "words"]), 8)


def resample_long(df: DataFrame, length: int) -> DataFrame:
    """Linear resampling of every series and channel (t from 0 without gaps) to `length` points."""
    per = df.groupBy("series_id", "channel").agg(F.transform(F.array_sort(F.collect_list(F.struct("t", "value"))), lambda x: x["value"]).alias("v"))

    def point(i):
        at = i.cast("double") * (F.size("v") - 1) / F.lit(max(1, length - 1))
        low = F.floor(at).cast("int")
        a, b = F.get("v", low), F.coalesce(F.get("v", low + 1), F.get("v", low))
        return F.struct(i.alias("t"), (a + (b - a) * (at - low)).alias("value"))

    return per.select("series_id", "channel", F.explode(F.transform(F.sequence(F.lit(0), F.lit(length - 1)), point)).alias("p")).select("series_id", "channel", "p.t", "p.value")


def _resample_sql(observed: str, length: int) -> str:
    return f"""obs AS MATERIALIZED ({observed}),
lists AS (SELECT series_id, channel, list(value ORDER BY t) AS v FROM obs GROUP BY 1, 2),
spots AS (SELECT series_id, channel, v, i::INTEGER AS t, i::DOUBLE * (len(v) - 1) / {max(1, length - 1)} AS spot FROM lists, range({length}) r(i)),
long AS MATERIALIZED (SELECT series_id, channel, t, v[floor(spot)::INTEGER + 1] + (coalesce(v[floor(spot)::INTEGER + 2], v[floor(spot)::INTEGER + 1]) - v[floor(spot)::INTEGER + 1]) * (spot - floor(spot)) AS value FROM spots)"""


def _words(table: str, key: str, length: int):
    """Lengths of all words in order, resampled to `length` points."""

    def build(spark, d):
        text = load(spark, d, table).select(F.col(key).cast("bigint").alias("series_id"), F.lit(0).alias("channel"), F.posexplode(F.split("text", "[ \\n]+")).alias("t", "w"))
        return resample_long(text.select("series_id", "channel", "t", F.length("w").cast("double").alias("value")), length)

    return build


def _words_sql(table: str, key: str, length: int) -> str:
    return _resample_sql(f"SELECT series_id, 0 AS channel, t, length(w)::DOUBLE AS value FROM (SELECT {key}::BIGINT AS series_id, unnest(ws) AS w, unnest(range(len(ws))) AS t FROM (SELECT {key}, regexp_split_to_array(text, '[ \\n]+') AS ws FROM {table}))", length)


def _letters(spark, d):
    """Share of each of 26 letters among all 26."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:  # no other character of UTF-8 has a byte of these
            n = [np.bincount(np.frombuffer((t or "").encode(), np.uint8), minlength=256)[97:123].astype(np.float64) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.list_(pa.float64()))], names=["series_id", "n"])

    t = load(spark, d, "documents").select(F.col("doc_id").cast("bigint").alias("series_id"), F.lower("text").alias("low")).mapInArrow(count, "series_id bigint, n array<double>")
    total = F.aggregate("n", F.lit(0.0), lambda a, x: a + x)
    return t.select("series_id", F.lit(0).alias("channel"), total.alias("s"), F.posexplode("n").alias("t", "c")).select("series_id", "channel", "t", F.when(F.col("s") > 0, F.col("c") / F.col("s")).otherwise(0.0).alias("value"))


def _page_tags(spark, d):
    """Depth of nesting along the page's tags, resampled to 64 points."""
    tags = load(spark, d, "pages").select(F.col("page_id").alias("series_id"), F.posexplode(F.regexp_extract_all("html", F.lit("<(/?[a-zA-Z][a-zA-Z0-9]*)"), 1)).alias("t", "tag"))
    step = F.when(F.col("tag").startswith("/"), -1.0).otherwise(1.0)
    depth = F.sum(step).over(Window.partitionBy("series_id").orderBy("t").rowsBetween(Window.unboundedPreceding, 0))
    return resample_long(tags.select("series_id", F.lit(0).alias("channel"), "t", depth.alias("value")), 64)


def _label(table: str, key: str, column: str):
    return lambda spark, d: load(spark, d, table).select(F.col(key).cast("bigint").alias("series_id"), F.col(column).cast("string").alias("label"))


def _region_of_supplier(spark, d):
    n = load(spark, d, "nation").select("n_nationkey", "n_regionkey")
    return load(spark, d, "supplier").join(F.broadcast(n), F.col("s_nationkey") == F.col("n_nationkey")).select(F.col("s_suppkey").alias("series_id"), F.col("n_regionkey").cast("string").alias("label"))


VIEWS = {
    v.name: v
    for v in [
        View("series_events_daily_uni", 1, DAYS, _events_uni, _grid_sql("SELECT user_id AS series_id, 0 AS channel, datediff('day', DATE '2024-01-01', ts::DATE)::INTEGER AS t, sum(value) AS value FROM events WHERE ts < TIMESTAMP '2024-01-31' GROUP BY 1, 2, 3", DAYS, 1, _LINEAR)),
        View("series_events_daily_multi", 5, DAYS, _events_multi, _grid_sql("SELECT user_id AS series_id, (list_position(['click', 'error', 'purchase', 'signup', 'view'], event_type) - 1)::INTEGER AS channel, datediff('day', DATE '2024-01-01', ts::DATE)::INTEGER AS t, sum(value) AS value FROM events WHERE ts < TIMESTAMP '2024-01-31' GROUP BY 1, 2, 3", DAYS, 5, _ZERO)),
        View("series_supplier_month_multi", 4, MONTHS, _supplier_month, _SUPPLIER_SQL, _region_of_supplier),
        View("series_supplier_flags", 6, MONTHS, _supplier_flags, _grid_sql("SELECT l_suppkey AS series_id, (list_position(['A|F', 'A|O', 'N|F', 'N|O', 'R|F', 'R|O'], l_returnflag || '|' || l_linestatus) - 1)::INTEGER AS channel, " + _SQL_MONTH.format("l_shipdate") + " AS t, count(*)::DOUBLE AS value FROM lineitem GROUP BY 1, 2, 3", MONTHS, 6, _ZERO), _region_of_supplier),
        View("series_part_month", 1, MONTHS, _part_month, _grid_sql("SELECT l_partkey AS series_id, 0 AS channel, " + _SQL_MONTH.format("l_shipdate") + " AS t, sum(l_quantity) AS value FROM lineitem GROUP BY 1, 2, 3", MONTHS, 1, _ZERO), _label("part", "p_partkey", "p_type")),
        View("series_customer_month", 1, 80, _customer_month, _grid_sql("SELECT o_custkey AS series_id, 0 AS channel, " + _SQL_MONTH.format("o_orderdate") + " AS t, sum(o_totalprice) AS value FROM orders GROUP BY 1, 2, 3", 80, 1, _ZERO), _label("customer", "c_custkey", "c_mktsegment")),
        View("series_nation_month", 2, 80, _nation_month, _grid_sql("SELECT series_id, channel, t, value FROM (SELECT c_nationkey::BIGINT AS series_id, " + _SQL_MONTH.format("o_orderdate") + " AS t, [count(*)::DOUBLE, sum(o_totalprice)] AS vs FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1, 2) q, LATERAL (SELECT unnest([0, 1]) AS channel, unnest(q.vs) AS value) x", 80, 2, _ZERO), _label("nation", "n_nationkey", "n_regionkey")),
        View("series_embeddings", 1, 64, _embeddings(64), "long AS MATERIALIZED (SELECT vec_id AS series_id, 0 AS channel, unnest(range(64))::INTEGER AS t, unnest(embedding)::DOUBLE AS value FROM embeddings)", _label("embeddings", "vec_id", "label")),
        View("series_embeddings_4x16", 4, 16, _embeddings(16), "long AS MATERIALIZED (SELECT series_id, (i // 16)::INTEGER AS channel, (i % 16)::INTEGER AS t, value FROM (SELECT vec_id AS series_id, unnest(range(64))::INTEGER AS i, unnest(embedding)::DOUBLE AS value FROM embeddings))", _label("embeddings", "vec_id", "label")),
        View("series_conversation_turns", 2, 8, _turns, _resample_sql("SELECT series_id, channel, t, value FROM (SELECT conv_id AS series_id, turn::INTEGER AS t, [length(text)::DOUBLE, len(regexp_split_to_array(text, '[ \\n]+'))::DOUBLE] AS vs FROM conversations) q, LATERAL (SELECT unnest([0, 1]) AS channel, unnest(q.vs) AS value) x", 8)),
        View("series_document_words", 1, 64, _words("documents", "doc_id", 64), _words_sql("documents", "doc_id", 64), _label("documents", "doc_id", "lang")),
        View("series_document_letters", 1, 26, _letters, "long AS MATERIALIZED (SELECT series_id, 0 AS channel, t, CASE WHEN s > 0 THEN c / s ELSE 0.0::DOUBLE END AS value FROM (SELECT series_id, t, c, sum(c) OVER (PARTITION BY series_id) AS s FROM (SELECT doc_id AS series_id, k::INTEGER AS t, (length(lower(text)) - length(replace(lower(text), chr((97 + k)::INTEGER), '')))::DOUBLE AS c FROM documents, range(26) r(k))))", _label("documents", "doc_id", "lang")),
        View("series_page_tags", 1, 64, _page_tags, _resample_sql("SELECT series_id, 0 AS channel, t, sum(CASE WHEN tag LIKE '/%' THEN -1.0 ELSE 1.0 END::DOUBLE) OVER (PARTITION BY series_id ORDER BY t) AS value FROM (SELECT page_id AS series_id, unnest(tags) AS tag, unnest(range(len(tags))) AS t FROM (SELECT page_id, regexp_extract_all(html, '<(/?[a-zA-Z][a-zA-Z0-9]*)', 1) AS tags FROM pages))", 64)),
        View("series_benchmark_words", 1, 32, _words("benchmark", "item_id", 32), _words_sql("benchmark", "item_id", 32)),
    ]
}


def series(spark: SparkSession, sf_dir: str, view: str) -> DataFrame:
    """(series_id, channels) of a view."""
    return widen(VIEWS[view].build(spark, sf_dir))
