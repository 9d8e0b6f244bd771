"""Sinks: the cluster database by tick bucket, bucketed edges, and gatherings as JSON lines."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TICKS_PER_BUCKET = 64


def write_clusters(clusters: DataFrame, members: DataFrame, folder: str, ticks: int = TICKS_PER_BUCKET, mode: str = "overwrite") -> None:
    """Headers and points apart, by bucket of ticks and sorted by size, so that tick ranges and sizes prune files."""
    bucket = F.floor(F.col("tick") / ticks).cast("int")
    for name, df, order in (("clusters", clusters, ["tick_bucket", "size"]), ("members", members, ["tick_bucket", "tick", "cluster_id"])):
        df.withColumn("tick_bucket", bucket).repartition("tick_bucket").sortWithinPartitions(*order).write.mode(mode).partitionBy("tick_bucket").parquet(f"{folder}/{name}")


def read_clusters(spark: SparkSession, folder: str, first: int | None = None, last: int | None = None, ticks: int = TICKS_PER_BUCKET) -> tuple[DataFrame, DataFrame]:
    out = []
    for name in ("clusters", "members"):
        df = spark.read.parquet(f"{folder}/{name}")
        if first is not None:
            df = df.where((F.col("tick_bucket") >= first // ticks) & (F.col("tick") >= first))
        if last is not None:
            df = df.where((F.col("tick_bucket") <= last // ticks) & (F.col("tick") <= last))
        out.append(df.drop("tick_bucket"))
    return out[0], out[1]


def write_bucketed(df: DataFrame, name: str, keys: list[str], buckets: int = 64) -> None:
    """A catalogue table bucketed by ``keys``: later joins on them need no shuffle of this side."""
    df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(name)


def write_json(gatherings: DataFrame, clusters: DataFrame, folder: str) -> None:
    """One JSON object per gathering: its ticks, participators and the rectangles of its clusters in order."""
    from trajcrowd.operators.crowds import steps

    boxes = steps(gatherings.select(F.col("path").alias("crowd_id"), "path")).join(clusters, ["tick", "cluster_id"]).groupBy(F.col("crowd_id").alias("path")).agg(F.array_sort(F.collect_list(F.struct("pos", "x0", "y0", "x1", "y1"))).alias("b"))
    rows = gatherings.join(boxes, "path").select(F.to_json(F.struct("start_tick", "end_tick", F.split("participators", ",").alias("participators"), F.transform("b", lambda s: F.array(s["x0"], s["y0"], s["x1"], s["y1"])).alias("boxes"))).alias("value"))
    rows.write.mode("overwrite").text(folder)
