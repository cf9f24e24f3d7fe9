"""Streams of objects: windowed counts of combinations with late data, and incremental maintenance of a leaf table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from revnn.plans.index import build_leaves, columns, encode, merge_delta


def windowed_combinations(events: DataFrame, attributes: list[str], time: str = "ts", late: str = "1 hour", width: str = "1 day", slide: str | None = None) -> DataFrame:
    """Counts of attribute combinations by event-time window; rows later than the watermark are dropped. Works on batches and streams alike."""
    window = F.window(time, width, slide) if slide else F.window(time, width)
    return events.withWatermark(time, late).groupBy(window.alias("w"), *attributes).agg(F.count("*").alias("cnt")).select(F.col("w.start").alias("window_start"), *attributes, "cnt")


def sessions(events: DataFrame, user: str, time: str = "ts", gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    return events.withWatermark(time, late).groupBy(F.session_window(time, gap).alias("w"), user).agg(F.count("*").alias("cnt")).select(user, F.col("w.start").alias("session_start"), "cnt")


def maintain_leaves(stream: DataFrame, m: int, dictionaries: list[DataFrame], path: str, checkpoint: str):
    """Starts a query that folds each micro-batch's leaves into generations of a leaf table under `path` (path/0, path/1, ...; the highest is current).

    A batch that runs again writes its own generation anew from the one before, so a retry counts nothing twice."""

    def fold(batch: DataFrame, epoch: int) -> None:
        spark = batch.sparkSession
        delta = build_leaves(encode(batch, m, dictionaries), m)
        before = spark.read.parquet(f"{path}/{epoch - 1}") if epoch else delta.limit(0)
        merge_delta(before, delta, m).select(*columns(m), "cnt").write.mode("overwrite").parquet(f"{path}/{epoch}")

    return stream.writeStream.foreachBatch(fold).option("checkpointLocation", checkpoint).start()
