"""Trajectories and positions from the given tables, from files, and from rows in memory."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from trajcrowd.schema import POSITIONS, TRAJECTORY, require_schema


@dataclass(frozen=True)
class TrajectorySpec:
    """How a table's columns make a trajectory: SQL expressions."""

    object_id: str
    ts: str
    x: str
    y: str


EVENTS = TrajectorySpec("user_id", "ts", "value", "cast(get_json_object(props, '$.k') AS double)")
ORDERS = TrajectorySpec("o_custkey", "o_orderdate", "o_totalprice / 1000", "10 * day(o_orderdate)")


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def map_table(df: DataFrame, spec: TrajectorySpec) -> DataFrame:
    """A trajectory table; rows without an object, a time or a coordinate are no samples."""
    parts = {"object_id": f"cast({spec.object_id} AS bigint)", "ts": f"cast({spec.ts} AS timestamp)", "x": f"cast({spec.x} AS double)", "y": f"cast({spec.y} AS double)"}
    return df.select(*(F.expr(e).alias(c) for c, e in parts.items())).dropna()


def from_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return map_table(read_table(spark, sf_dir, "events"), EVENTS)


def from_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return map_table(read_table(spark, sf_dir, "orders"), ORDERS)


def month_tick(day: Column) -> Column:
    """Months since January 1995."""
    return ((F.year(day) - 1995) * 12 + F.month(day) - 1).cast("int")


def venues(spark: SparkSession, sf_dir: str, object_id: str = "o_custkey", venue: str = "s_nationkey") -> DataFrame:
    """One position per object and month: the venue of a line's supplier on a lattice, with a small offset in it.

    Order keys and line numbers repeat in the table, so the whole row decides which line stands for a month.
    """
    lines = read_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_suppkey", "l_partkey", "l_quantity", "l_discount", "l_shipdate")
    suppliers = read_table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    nations = read_table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey")
    joined = lines.join(suppliers, lines["l_suppkey"] == suppliers["s_suppkey"])
    joined = joined.join(F.broadcast(nations), F.col("s_nationkey") == F.col("n_nationkey"))  # 25 rows
    if object_id == "o_custkey":
        joined = joined.join(read_table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    k = F.col(venue).cast("long")
    x = 1000 * F.pmod(k, F.lit(5)) + F.floor(2 * F.col("l_quantity").cast("double") + 0.5)
    y = 1000 * F.floor(k / 5) + F.floor(1000 * F.col("l_discount").cast("double") + 0.5)
    rows = joined.select(
        month_tick(F.col("l_shipdate")).alias("tick"), F.col(object_id).cast("long").alias("object_id"),
        F.struct("l_orderkey", "l_linenumber", "l_suppkey", "l_partkey", x.cast("long").alias("x"), y.cast("long").alias("y")).alias("line"),
    )
    first = rows.groupBy("tick", "object_id").agg(F.min("line").alias("line"))
    return require_schema(first.select("tick", "object_id", F.col("line.x").alias("x"), F.col("line.y").alias("y"), F.lit(False).alias("virtual")), POSITIONS)


def from_vectors(spark: SparkSession, sf_dir: str, ticks: int = 1, scale: int = 1_000_000) -> DataFrame:
    """Positions from the first two dimensions of ``embeddings``, dealt over pseudo ticks by id."""
    e = read_table(spark, sf_dir, "embeddings")
    fixed = lambda i: F.floor(F.element_at("embedding", i).cast("double") * scale + 0.5)
    return e.select(F.pmod("vec_id", F.lit(ticks)).cast("int").alias("tick"), F.col("vec_id").cast("long").alias("object_id"), fixed(1).alias("x"), fixed(2).alias("y"), F.lit(False).alias("virtual"))


def from_csv(spark: SparkSession, path: str, header: bool = True) -> DataFrame:
    return require_schema(spark.read.schema(TRAJECTORY).csv(path, header=header), TRAJECTORY)


def from_json(spark: SparkSession, path: str) -> DataFrame:
    return require_schema(spark.read.schema(TRAJECTORY).json(path), TRAJECTORY)


def from_rows(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, TRAJECTORY)


def stream_samples(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """A stream of trajectory samples from Parquet files that arrive in ``path``."""
    return spark.readStream.schema(TRAJECTORY).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def in_box(df: DataFrame, x0, y0, x1, y1) -> DataFrame:
    """Rows inside a region of interest, bounds included."""
    return df.where(F.col("x").between(x0, x1) & F.col("y").between(y0, y1))


def day_conditions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(day, label): days in three equal groups by their share of ``error`` events, ties by day."""
    from pyspark.sql import Window

    day = F.to_date("ts")
    share = read_table(spark, sf_dir, "events").groupBy(day.alias("day")).agg((F.count_if(F.col("event_type") == "error").cast("double") / F.count(F.lit(1))).alias("share"))
    third = F.ntile(3).over(Window.orderBy("share", "day"))  # one row per day
    return share.select("day", F.element_at(F.array(*(F.lit(x) for x in ("calm", "mixed", "rough"))), third).alias("label"))
