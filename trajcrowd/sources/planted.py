"""Planted ground truth: a slow committed jam, a dense crossing of passers-by, a travelling convoy, background noise."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trajcrowd.schema import POSITIONS, require_schema


def _noise(*parts, span: int):
    return F.pmod(F.xxhash64(*parts), F.lit(span))


def positions(spark: SparkSession, ticks: int = 40, jam: int = 12, passing: int = 12, convoy: int = 8, background: int = 60, at: tuple[int, int] = (5000, 5000), partitions: int | None = None) -> DataFrame:
    """Positions of the four groups over ``ticks`` ticks, from hashes alone: any scale, always the same.

    Ids: jam from 0, passers-by from 100,000 (``passing`` new ones each tick), convoy from 200,000, background from 300,000.
    """
    x, y = at
    r = lambda n: spark.range(0, n, 1, partitions) if partitions else spark.range(n)
    every = lambda n: r(n * ticks).select((F.col("id") % ticks).cast("int").alias("tick"), F.floor(F.col("id") / ticks).alias("i"))
    here = every(jam).select("tick", F.col("i").alias("object_id"), (x + _noise("i", "tick", F.lit(1), span=60)).alias("x"), (y + _noise("i", "tick", F.lit(2), span=60)).alias("y"))
    # a new set of objects stands at the crossing at every tick: dense, near the last one, without commitment
    cross = every(passing).select("tick", (100_000 + F.col("tick") * passing + F.col("i")).alias("object_id"), (x + 20_000 + _noise("i", "tick", F.lit(3), span=60)).alias("x"), (y + _noise("i", "tick", F.lit(4), span=60)).alias("y"))
    go = every(convoy).select("tick", (200_000 + F.col("i")).alias("object_id"), (x - 20_000 + 500 * F.col("tick") + _noise("i", "tick", F.lit(5), span=40)).alias("x"), (y + 20_000 + _noise("i", "tick", F.lit(6), span=40)).alias("y"))
    far = every(background).select("tick", (300_000 + F.col("i")).alias("object_id"), _noise("i", "tick", F.lit(7), span=100_000).alias("x"), (60_000 + _noise("i", "tick", F.lit(8), span=100_000)).alias("y"))
    rows = here.union(cross).union(go).union(far)
    return require_schema(rows.select("tick", F.col("object_id").cast("long").alias("object_id"), F.col("x").cast("long").alias("x"), F.col("y").cast("long").alias("y"), F.lit(False).alias("virtual")), POSITIONS)


def truth(spark: SparkSession, ticks: int = 40, jam: int = 12) -> DataFrame:
    return spark.range(1).select(F.lit("jam").alias("event"), F.lit(0).alias("start_tick"), F.lit(ticks - 1).alias("end_tick"), F.sequence(F.lit(0).cast("long"), F.lit(jam - 1).cast("long")).alias("objects"))


def presence(spark: SparkSession, crowds: int, length: int, objects: int, percent: int = 70) -> tuple[DataFrame, DataFrame]:
    """(crowds, members) for detection alone: ``crowds`` crowds of ``length`` clusters of one cluster a tick, where each
    of ``objects`` objects is present with ``percent`` per cent, and every tenth cluster has a third of that."""
    path = F.array_join(F.transform(F.sequence(F.lit(0), F.lit(length - 1)), lambda t: F.concat_ws(":", t.cast("string"), F.col("id").cast("string"))), ">")
    made = spark.range(crowds).select(F.substring(F.sha2(path, 256), 1, 16).alias("crowd_id"), F.lit(0).alias("start_tick"), F.lit(length - 1).alias("end_tick"), F.lit(length).alias("length"), path.alias("path"))
    grid = spark.range(crowds * length).select(F.floor(F.col("id") / length).alias("cluster_id"), (F.col("id") % length).cast("int").alias("tick"))
    every = grid.withColumn("object_id", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(objects - 1).cast("long"))))
    share = F.when(_noise("cluster_id", "tick", span=10) == 0, percent / 3).otherwise(float(percent))
    members = every.where(_noise("cluster_id", "tick", "object_id", span=100) < share)
    return made, members.select("tick", "cluster_id", "object_id", F.lit(0).cast("long").alias("x"), F.lit(0).cast("long").alias("y"))
