"""Streaming maintenance: micro-batches of samples update the stored state, and windowed views of a sample stream.

A tick is final when no sample can still change it: when the largest time seen lies more than ``max_gap`` beyond it, since
segments longer than that are not interpolated. Results attached to open crowds are provisional and replaced by the next
version.
"""

from __future__ import annotations

import json
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trajcrowd.operators import gatherings as ga
from trajcrowd.operators import incremental, snapshot, timegrid
from trajcrowd.operators.timegrid import TickGrid
from trajcrowd.schema import MEMBERS, TRAJECTORY, GatheringParams


class Keeper:
    """The state directory of one stream: versions, the samples still needed, and which batches are in."""

    def __init__(self, spark: SparkSession, folder: str, grid: TickGrid, p: GatheringParams, max_gap: int, scale: int = 1000):
        self.spark, self.folder, self.grid, self.p, self.max_gap, self.scale = spark, folder, grid, p, max_gap, scale

    def _path(self, name: str):
        return self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{self.folder}/{name}")

    def _fs(self):
        return self._path("").getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())

    def version(self) -> dict:
        """The pointer: version, last batch, last tick, times seen. A version whose pointer is not written does not exist."""
        if not self._fs().exists(self._path("pointer")):
            return {"version": 0, "batch": -1, "last_tick": -1, "late": 0}
        return json.loads(self.spark.read.text(f"{self.folder}/pointer").orderBy(F.desc("value")).first()[0].split("\t", 1)[1])

    def ingest(self, batch: DataFrame, batch_id: int) -> None:
        """One micro-batch. A batch id that is already in changes nothing; samples before the last final tick are late
        and are counted and set aside."""
        now = self.version()
        if batch_id <= now["batch"]:
            return
        at = f"{self.folder}/data/{now['version']}"
        samples = batch.select("object_id", "ts", "x", "y").where("object_id IS NOT NULL AND ts IS NOT NULL AND x IS NOT NULL AND y IS NOT NULL")
        final_us = self.grid.origin_us + now["last_tick"] * self.grid.step_us
        late = samples.where(F.unix_micros("ts") <= final_us) if now["last_tick"] >= 0 else samples.where("false")
        samples = samples.where(F.unix_micros("ts") > final_us) if now["last_tick"] >= 0 else samples
        if now["version"]:
            samples = samples.unionByName(self.spark.read.schema(TRAJECTORY).parquet(f"{at}/samples"))
        n_late, version = late.count(), now["version"] + 1
        to = f"{self.folder}/data/{version}"
        if n_late:
            late.write.mode("overwrite").parquet(f"{self.folder}/late/{batch_id}")
        samples.write.mode("overwrite").parquet(f"{to}/pending")
        samples = self.spark.read.schema(TRAJECTORY).parquet(f"{to}/pending")
        newest = samples.agg(F.max(F.unix_micros("ts"))).first()[0]
        last = now["last_tick"]
        if newest is not None:
            last = max(last, min(self.grid.n - 1, (newest - self.max_gap * 1_000_000 - self.grid.origin_us) // self.grid.step_us))
        self._advance(samples, now, last, to)
        # what later ticks need: samples after the last final tick, and each object's last one before it
        us = F.unix_micros("ts")
        cut = self.grid.origin_us + last * self.grid.step_us
        before = samples.where(us <= cut).groupBy("object_id").agg(F.max_by(F.struct("ts", "x", "y"), "ts").alias("s")).select("object_id", "s.ts", "s.x", "s.y")
        samples.where(us > cut).unionByName(before).write.mode("overwrite").parquet(f"{to}/samples")
        told = {"version": version, "batch": batch_id, "last_tick": int(last), "late": now["late"] + n_late}
        self.spark.createDataFrame([(f"{version:012d}\t{json.dumps(told)}",)], "value string").coalesce(1).write.mode("append").text(f"{self.folder}/pointer")

    def _advance(self, samples: DataFrame, now: dict, last: int, to: str) -> None:
        old = incremental.load_state(self.spark, f"{self.folder}/state", now["version"], self.p) if now["version"] else None
        pos = timegrid.interpolate(samples, self.grid, self.max_gap, self.scale).where(F.col("tick").between(now["last_tick"] + 1, last))
        members = snapshot.cluster_members(pos, self.p.eps, self.p.min_pts, mode="local")
        members.write.mode("overwrite").parquet(f"{to}/members")
        members = self.spark.read.schema(MEMBERS).parquet(f"{to}/members")
        clusters = snapshot.clusters(members)
        empty = incremental._nothing(clusters, members, self.p)
        before = old or replace(empty, open_members=members.where("false"), final_gatherings=self._none(), open_gatherings=self._none())
        after = incremental.extend_crowds(before, clusters, members, self.p, last_tick=last) if last > now["last_tick"] else before
        points = before.open_members.select(*members.columns).union(members)
        if after is before:
            found, final_g, open_g = None, before.final_gatherings, before.open_gatherings
        else:
            found = incremental.update_gatherings(before, after, before.open_gatherings.where("lo IS NOT NULL"), points, self.p)
            keep = lambda df, of: df.select("crowd_id", "lo", "hi", "participators", "path").join(of.select("crowd_id"), "crowd_id", "left_semi")
            named = found.where("lo IS NOT NULL").join(after.crowds().select("crowd_id", "path"), "crowd_id")
            open_crowds = after.open_sequences.where(F.col("length") >= self.p.k_c)
            final_g = before.final_gatherings.select("crowd_id", "lo", "hi", "participators", "path").union(keep(named, after.final_crowds))
            open_g = keep(named, open_crowds)
        from trajcrowd.operators.crowds import steps

        live = steps(after.open_sequences).select("tick", "cluster_id").distinct()
        state = replace(after, params=self.p, final_gatherings=final_g, open_gatherings=open_g, open_members=points.join(live, ["tick", "cluster_id"], "left_semi"))
        incremental.save_state(state, f"{self.folder}/state", now["version"] + 1)

    def _none(self) -> DataFrame:
        return self.spark.createDataFrame([], "crowd_id string, lo int, hi int, participators array<long>, path string")

    def state(self) -> incremental.State:
        return incremental.load_state(self.spark, f"{self.folder}/state", self.version()["version"], self.p)

    def gatherings(self) -> DataFrame:
        """All gatherings as of the last final tick; ``provisional`` marks those that an extension may still replace."""
        s = self.state()
        rows = s.final_gatherings.withColumn("provisional", F.lit(False)).unionByName(s.open_gatherings.withColumn("provisional", F.lit(True)))
        known = s.crowds().select("crowd_id", "start_tick", "end_tick", "length", "path")
        return ga._named(rows.drop("path"), known).join(rows.select("crowd_id", "provisional").distinct(), "crowd_id")


def run(stream: DataFrame, keeper: Keeper, checkpoint: str, available_now: bool = True):
    """Starts the query that feeds every micro-batch of ``stream`` (trajectory samples) to ``keeper``."""
    writer = stream.writeStream.foreachBatch(lambda df, i: keeper.ingest(df, i)).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if available_now else writer).start()


def moving_density(stream: DataFrame, cell: float, window: str, slide: str, late: str) -> DataFrame:
    """Samples per grid cell and sliding window, with a watermark."""
    return stream.withWatermark("ts", late).groupBy(F.window("ts", window, slide), F.floor(F.col("x") / cell).alias("cx"), F.floor(F.col("y") / cell).alias("cy")).agg(F.count(F.lit(1)).alias("n"))


def tick_counts(stream: DataFrame, step: str, late: str) -> DataFrame:
    """Samples and objects per tick: tumbling windows."""
    return stream.withWatermark("ts", late).groupBy(F.window("ts", step)).agg(F.count(F.lit(1)).alias("samples"), F.approx_count_distinct("object_id").alias("objects"))


def presence(stream: DataFrame, gap: str, late: str) -> DataFrame:
    """Presence spells of objects: session windows that end after a silence of ``gap``."""
    return stream.withWatermark("ts", late).groupBy("object_id", F.session_window("ts", gap)).agg(F.count(F.lit(1)).alias("samples"))


def without_repeats(stream: DataFrame, late: str) -> DataFrame:
    """The stream less samples that come again within the watermark."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["object_id", "ts"])
