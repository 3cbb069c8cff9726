"""Streams of events: windows, late data, incremental states and profiles, running coefficients.

Every runner replays what is there (available-now trigger), keeps its checkpoints and results in the shared folder and
returns the final table. States are sums by batch id, so a repeated micro-batch overwrites itself.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from stcorr.functions.stats import pearson_from_sums
from stcorr.sources.store import shared_folder


def replay_folder(events: DataFrame, files: int = 10, late_day: str | None = None) -> str:
    """Writes events as files in time order; ``late_day`` comes in the last file."""
    path = f"{shared_folder(events.sparkSession)}/{uuid.uuid4().hex}"
    late = F.col("ts").cast("date") == F.lit(late_day).cast("date") if late_day else F.lit(False)
    part = F.when(late, F.lit(files)).otherwise(F.pmod(F.date_diff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")), F.lit(3650)) * files / 31)
    events.withColumn("_part", part.cast("int")).repartitionByRange(files, "_part").sortWithinPartitions("ts").drop("_part").write.parquet(path)
    return path


def event_stream(spark: SparkSession, path: str, schema, watermark: str = "1 day") -> DataFrame:
    """Events with a zoned time stamp, as watermarks need."""
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", 2).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark)


def run_to_table(stream: DataFrame, mode: str, each: Callable[[DataFrame, int, str], None]) -> DataFrame:
    """Runs the stream to its end; ``each`` writes a micro-batch below the result folder."""
    spark = stream.sparkSession
    base = f"{shared_folder(spark)}/{uuid.uuid4().hex}"
    q = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/checkpoint").foreachBatch(lambda df, i: each(df, i, f"{base}/out")).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(f"{base}/out")


def _overwrite(df: DataFrame, _i: int, out: str) -> None:
    df.write.mode("overwrite").parquet(out)


def _by_batch(df: DataFrame, i: int, out: str) -> None:
    df.write.mode("overwrite").parquet(f"{out}/batch={i}")


def windowed_counts(stream: DataFrame, length: str = "1 day", slide: str | None = None) -> DataFrame:
    """Rows and values by event type and window, complete after every micro-batch."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    agg = stream.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("s"))
    return run_to_table(agg.select(F.col("w.start").alias("start"), "event_type", "n", "s"), "complete", _overwrite)


def sessions(stream: DataFrame, gap: str = "12 hours") -> DataFrame:
    """Sessions of each user."""
    agg = stream.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return run_to_table(agg.select(F.col("w.start").alias("start"), "user_id", "n"), "complete", _overwrite)


def state_by_batch(stream: DataFrame, nations: DataFrame) -> DataFrame:
    """Mergeable states by type, day and nation; late rows simply add to their day's sums."""

    def each(df: DataFrame, i: int, out: str) -> None:
        placed = df.join(F.broadcast(nations), "user_id")
        _by_batch(placed.groupBy("event_type", F.to_date("ts").alias("day"), "nation").agg(F.count("*").alias("cnt"), F.sum("value").alias("s"), F.sum(F.col("value") * F.col("value")).alias("ss")), i, out)

    parts = run_to_table(stream, "append", each)
    return parts.groupBy("event_type", "day", "nation").agg(*[F.sum(c).alias(c) for c in ("cnt", "s", "ss")])


def postings_by_batch(stream: DataFrame, nations: DataFrame) -> DataFrame:
    """The inverted index as it grows: a micro-batch adds its distinct (unit, table) keys, lists are unions of them."""

    def each(df: DataFrame, i: int, out: str) -> None:
        placed = df.join(nations, "user_id").select(F.concat_ws("|", F.date_format("ts", "yyyy-MM-dd"), "nation").alias("unit"), F.concat(F.lit("ev_"), "event_type").alias("ds"))
        _by_batch(placed.distinct(), i, out)

    return run_to_table(stream, "append", each).groupBy("unit").agg(F.array_sort(F.collect_set("ds")).alias("tables"))


def deduplicated(stream: DataFrame) -> DataFrame:
    """Each event once within the watermark."""
    return run_to_table(stream.dropDuplicatesWithinWatermark(["event_id"]), "append", _by_batch).drop("batch")


def running_correlation(stream: DataFrame, x: str, y: str, by: str) -> DataFrame:
    """Six sums per group and micro-batch; the coefficient is refreshed from their totals."""
    cx, cy = F.col(x).cast("double"), F.col(y).cast("double")
    aggs = [F.count("*").alias("n"), F.sum(cx).alias("sx"), F.sum(cy).alias("sy"), F.sum(cx * cx).alias("sxx"), F.sum(cy * cy).alias("syy"), F.sum(cx * cy).alias("sxy")]
    parts = run_to_table(stream, "append", lambda df, i, out: _by_batch(df.where(cx.isNotNull() & cy.isNotNull()).groupBy(by).agg(*aggs), i, out))
    total = parts.groupBy(by).agg(*[F.sum(c).alias(c) for c in ("n", "sx", "sy", "sxx", "syy", "sxy")])
    return total.select(by, "n", pearson_from_sums(*(F.col(c) for c in ("n", "sx", "sy", "sxx", "syy", "sxy"))).alias("r"))
