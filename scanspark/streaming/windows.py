"""Point streams: windowed totals with watermarks, and mergeable bottom-k samples per window."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scanspark.functions.hashing import unit_hash


def window_totals(stream: DataFrame, ts: str = "ts", size: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Baseline and measured totals per tumbling or sliding event-time window; rows later than ``late`` are dropped and counted by Spark."""
    w = F.window(ts, size, slide) if slide else F.window(ts, size)
    return stream.withWatermark(ts, late).groupBy(w.alias("w")).agg(F.count("*").alias("n"), F.sum("b").alias("b"), F.sum("m").alias("m")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n", "b", "m")


def session_totals(stream: DataFrame, by: list[str], ts: str = "ts", gap: str = "10 minutes", late: str = "1 hour") -> DataFrame:
    """Totals per session of each key ``by``; a stream needs a key beside the session, and gives sessions once the watermark is past them."""
    w = F.session_window(ts, gap)
    return stream.withWatermark(ts, late).groupBy(*by, w.alias("w")).agg(F.count("*").alias("n"), F.sum("m").alias("m")).select(*by, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n", "m")


def distinct_points(stream: DataFrame, ts: str = "ts", late: str = "1 hour") -> DataFrame:
    return stream.withWatermark(ts, late).dropDuplicatesWithinWatermark(["pid"])


def bottom_k(points: DataFrame, k: int, salt: str, by: list[str]) -> DataFrame:
    """k rows of least hash per group. Mergeable: the bottom k of a union is that of the bottoms."""
    from pyspark.sql import Window

    w = Window.partitionBy(*by).orderBy("u", "pid")
    return points.withColumn("u", unit_hash("pid", salt)).withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).drop("rank", "u")


def sample_sink(path: str, k: int, salt: str, ts: str = "ts", size: str = "1 day") -> Callable[[DataFrame, int], None]:
    """foreachBatch function that writes each batch's bottom k per window; a batch replayed after a failure overwrites itself."""

    def write(batch: DataFrame, batch_id: int) -> None:
        keyed = batch.withColumn("start", F.window(ts, size)["start"])
        bottom_k(keyed, k, salt, ["start"]).write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return write


def merged_sample(spark, path: str, k: int, salt: str) -> DataFrame:
    """Sample of every window over all batches so far: input of a batch scan once the window is closed."""
    return bottom_k(spark.read.option("basePath", path).parquet(f"{path}/batch=*").drop("batch"), k, salt, ["start"])
