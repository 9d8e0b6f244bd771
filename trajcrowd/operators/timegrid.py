"""Common time grid: ticks, interpolated positions inside lifespans, observations, as-of positions, object samples."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from trajcrowd.schema import POSITIONS, TRAJECTORY, require_schema


@dataclass(frozen=True)
class TickGrid:
    """``n`` ticks of ``step`` seconds from ``origin`` (UTC, ISO text)."""

    origin: str
    step: int
    n: int

    @property
    def origin_us(self) -> int:
        from datetime import datetime, timezone

        return int(datetime.fromisoformat(self.origin).replace(tzinfo=timezone.utc).timestamp()) * 1_000_000

    @property
    def step_us(self) -> int:
        return self.step * 1_000_000


def fixed(value: Column, scale: int = 1) -> Column:
    """Fixed-point form: the nearest whole number of ``1 / scale`` units, halves upwards."""
    return F.floor(value * scale + 0.5).cast("long")


def _offset(ts: Column, grid: TickGrid) -> Column:
    return F.unix_micros(ts) - F.lit(grid.origin_us)


def ceil_div(a: Column, b: int) -> Column:
    """a / b rounded up, exactly: the dividend is a multiple of ``b`` below 2 ** 53."""
    return ((a + F.pmod(-a, F.lit(b))) / F.lit(b)).cast("long")


def dedupe_samples(traj: DataFrame) -> DataFrame:
    """One sample per object and time: the least (x, y)."""
    return traj.groupBy("object_id", "ts").agg(F.min(F.struct("x", "y")).alias("p")).select("object_id", "ts", "p.x", "p.y")


def lifespans(traj: DataFrame) -> DataFrame:
    return traj.groupBy("object_id").agg(F.min("ts").alias("first_ts"), F.max("ts").alias("last_ts"), F.count(F.lit(1)).alias("samples"))


def segments(traj: DataFrame, grid: TickGrid, max_gap: int | None = None) -> DataFrame:
    """Each sample with the next one of its object (``t1`` null at the end of a spell), times as microseconds from the
    grid's origin. A silence of more than ``max_gap`` seconds ends a spell."""
    order = Window.partitionBy("object_id").orderBy("ts")
    ahead = F.lead(F.struct("ts", "x", "y")).over(order)
    seg = require_schema(traj, TRAJECTORY).withColumn("next", ahead).select(
        "object_id", _offset(F.col("ts"), grid).alias("t0"), "x", "y", _offset(F.col("next.ts"), grid).alias("t1"), F.col("next.x").alias("x1"), F.col("next.y").alias("y1")
    )
    if max_gap is not None:
        seg = seg.withColumn("t1", F.when(F.col("t1") - F.col("t0") <= max_gap * 1_000_000, F.col("t1")))
    return seg


def assign_ticks(traj: DataFrame, grid: TickGrid, max_gap: int | None = None) -> DataFrame:
    """Segments with the ticks that each covers: from its own sample up to, not including, the next. The last sample of
    a spell covers its tick only where it falls on it."""
    seg = segments(traj, grid, max_gap)
    first = ceil_div(F.col("t0"), grid.step_us)
    last = F.when(F.col("t1").isNotNull(), ceil_div(F.col("t1"), grid.step_us) - 1).when(F.pmod("t0", F.lit(grid.step_us)) == 0, first).otherwise(first - 1)
    return seg.withColumn("first", F.greatest(first, F.lit(0))).withColumn("last", F.least(last, F.lit(grid.n - 1)))


def interpolate(traj: DataFrame, grid: TickGrid, max_gap: int | None = None, scale: int = 1000) -> DataFrame:
    """Positions at all ticks inside each object's lifespan, sampled or linearly interpolated (``virtual``).

    One window by object and a generator: no join. Coordinates leave as fixed point with ``scale``.
    """
    seg = assign_ticks(dedupe_samples(traj), grid, max_gap).where("first <= last")
    at = seg.withColumn("tick", F.explode(F.sequence("first", "last"))).withColumn("t", F.col("tick") * F.lit(grid.step_us))
    share = (F.col("t") - F.col("t0")).cast("double")
    whole = (F.col("t1") - F.col("t0")).cast("double")
    line = lambda a, b: F.when(F.col("t") == F.col("t0"), F.col(a)).otherwise(F.col(a) + (F.col(b) - F.col(a)) * share / whole)
    return require_schema(
        at.select(F.col("tick").cast("int").alias("tick"), "object_id", fixed(line("x", "x1"), scale).alias("x"), fixed(line("y", "y1"), scale).alias("y"), (F.col("t") != F.col("t0")).alias("virtual")), POSITIONS
    )


def observed(traj: DataFrame, grid: TickGrid, pick: str = "first", scale: int = 1000) -> DataFrame:
    """Without interpolation: per object and tick interval its first sample, or the mean of its samples."""
    tick = F.floor(_offset(F.col("ts"), grid) / F.lit(grid.step_us)).cast("int")
    rows = traj.withColumn("tick", tick).where((F.col("tick") >= 0) & (F.col("tick") < grid.n))
    if pick == "first":
        rows = rows.groupBy("tick", "object_id").agg(F.min(F.struct("ts", "x", "y")).alias("p")).select("tick", "object_id", "p.x", "p.y")
    elif pick == "mean":
        rows = rows.groupBy("tick", "object_id").agg(F.avg("x").alias("x"), F.avg("y").alias("y"))
    else:
        raise ValueError("pick is first or mean")
    return rows.select("tick", "object_id", fixed(F.col("x"), scale).alias("x"), fixed(F.col("y"), scale).alias("y"), F.lit(False).alias("virtual"))


def asof(traj: DataFrame, grid: TickGrid, scale: int = 1000) -> DataFrame:
    """Positions as of each tick: an object's last sample at or before it, from its first sample to its last."""
    spans = assign_ticks(dedupe_samples(traj), grid)
    life = spans.groupBy("object_id").agg(F.min("first").alias("lo"), F.max("last").alias("hi")).where("lo <= hi")
    asked = life.select("object_id", F.explode(F.sequence("lo", "hi")).alias("tick")).select("object_id", (F.col("tick") * grid.step_us).alias("t"), F.lit(1).alias("ask"), F.lit(None).cast("struct<x:double,y:double>").alias("p"))
    told = dedupe_samples(traj).select("object_id", _offset(F.col("ts"), grid).alias("t"), F.lit(0).alias("ask"), F.struct("x", "y").alias("p"))
    order = Window.partitionBy("object_id").orderBy("t", "ask").rowsBetween(Window.unboundedPreceding, 0)
    filled = asked.unionByName(told).withColumn("p", F.last("p", ignorenulls=True).over(order)).where("ask = 1")
    return filled.select((F.col("t") / grid.step_us).cast("int").alias("tick"), "object_id", fixed(F.col("p.x"), scale).alias("x"), fixed(F.col("p.y"), scale).alias("y"))


def sample_objects(traj: DataFrame, n: int, seed: int = 0) -> DataFrame:
    """All samples of ``n`` objects drawn by a seeded hash."""
    ids = traj.select("object_id").distinct().orderBy(F.xxhash64("object_id", F.lit(seed)), "object_id").limit(n)
    return traj.join(ids, "object_id", "left_semi")


def sample_objects_share(df: DataFrame, percent: int) -> DataFrame:
    """Rows of the objects whose id modulo 100 lies below ``percent``: a draw that SQL can repeat."""
    return df.where(F.pmod("object_id", F.lit(100)) < percent)
