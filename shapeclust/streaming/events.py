"""Structured Streaming over event files: windows, sessions, deduplication, late rows, joins, stateful series, assignment.

Results go through foreachBatch to Parquet in the shared folder, so nothing gathers on the driver and any batch can be
written again under the same number. In update mode the newest batch of a key counts.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..sources import series as S


def read_events(spark: SparkSession, path: str, files_per_trigger: int | None = None, watermark: str = "1 day") -> DataFrame:
    """Event rows with a watermark on `at`, a timestamp in UTC."""
    schema = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"
    reader = spark.readStream.schema(schema)
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    store = where.getFileSystem(spark._jsc.hadoopConfiguration())
    if "*" not in path and store.exists(where) and store.getFileStatus(where).isFile():  # a stream reads folders
        path, name = path.rsplit("/", 1)
        reader = reader.option("pathGlobFilter", name)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(path).withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", watermark)


def run(stream: DataFrame, out: str, mode: str = "append", each: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """Processes what is there (availableNow) and gives back what was written; column `batch` numbers the batches."""
    spark = stream.sparkSession

    def write(df: DataFrame, number: int) -> None:
        (each(df) if each else df).withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{out}/batches/batch={number}")

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{out}/checkpoint").trigger(availableNow=True).foreachBatch(write).start()
    query.awaitTermination()
    written = f"{out}/batches"
    return spark.read.parquet(written)


def newest(df: DataFrame, keys: list[str]) -> DataFrame:
    """Of each key the row of its last batch."""
    others = [c for c in df.columns if c not in (*keys, "batch")]
    best = df.groupBy(*keys).agg(F.max_by(F.struct(*others), "batch").alias("x"))
    return best.select(*keys, *[F.col(f"x.{c}").alias(c) for c in others])


def tumbling(events: DataFrame, width: str = "1 day", slide: str | None = None) -> DataFrame:
    w = F.window("at", width, slide) if slide else F.window("at", width)
    return events.groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), "event_type", "n", "total")


def session_counts(events: DataFrame, gap: str = "12 hours") -> DataFrame:
    return events.groupBy("user_id", F.session_window("at", gap).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def error_then_purchase(events: DataFrame, other: DataFrame, within: str = "1 hour") -> DataFrame:
    """Inner interval join of two watermarked streams."""
    e = events.filter("event_type = 'error'").select(F.col("event_id").alias("error_id"), F.col("user_id").alias("u"), F.col("at").alias("e_at"))
    p = other.filter("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), "user_id", "at")
    return e.join(p, (F.col("u") == F.col("user_id")) & (F.col("at") > F.col("e_at")) & (F.col("at") <= F.col("e_at") + F.expr(f"INTERVAL {within}"))).select("error_id", "purchase_id")


def stateful_series(events: DataFrame, days: int = S.DAYS) -> DataFrame:
    """Per user, the running daily sums as state; each batch emits the series as known so far. State goes when a user has
    been silent for a day of event time."""

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        values, n = (np.array(state.get[0]), state.get[1]) if state.exists else (np.zeros(days), 0)
        for f in frames:
            day = f["day"].to_numpy()
            inside = (day >= 0) & (day < days)
            np.add.at(values, day[inside].astype(np.int64), f["value"].to_numpy(dtype=np.float64)[inside])
            n += len(f)
        values = values.tolist()
        state.update((values, n))
        state.setTimeoutTimestamp(state.getCurrentWatermarkMs() + 86_400_000)
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "values": [values]})

    rows = events.select("user_id", "at", S.day_index(F.col("ts")).alias("day"), "value")
    return rows.groupBy("user_id").applyInPandasWithState(step, "user_id bigint, n bigint, values array<double>", "values array<double>, n bigint", "update", GroupStateTimeout.EventTimeTimeout)


def assign_batches(model, columns: int = 5) -> Callable[[DataFrame], DataFrame]:
    """For foreachBatch: daily series of the batch's users, z-scored and assigned to the model's centroids."""
    from ..operators import preprocess

    def each(df: DataFrame) -> DataFrame:
        cells = df.select(F.col("user_id").alias("series_id"), (F.array_position(F.array(*map(F.lit, S.EVENT_TYPES)), F.col("event_type")) - 1).cast("int").alias("channel"), S.day_index(F.col("ts")).alias("t"), "value")
        long = S.fill_zero(S.complete(cells.filter(F.col("t").between(0, S.DAYS - 1)).groupBy("series_id", "channel", "t").agg(F.sum("value").alias("value")), S.DAYS, columns))
        return model.transform(preprocess.znorm(S.widen(long)))

    return each
