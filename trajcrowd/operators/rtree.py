"""A packed rectangle tree per tick as a table of levels, and its traversal by one join a level."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from trajcrowd.functions.geometry import rect, sides
from trajcrowd.runtime import stored


def _tiles(entries: DataFrame, fanout: int) -> DataFrame:
    """Adds ``parent``: entries of a tick in vertical slices of equal size by x, and runs of ``fanout`` by y in each."""
    tick = Window.partitionBy("tick")
    n = F.count(F.lit(1)).over(tick)
    leaves = F.ceil(n / fanout)
    per_slice = (F.ceil(F.sqrt(leaves.cast("double"))) * fanout).cast("int")
    by_x = F.row_number().over(tick.orderBy(F.col("x0") + F.col("x1"), "node_id")) - 1
    cut = entries.withColumn("slice", F.floor(by_x / per_slice)).withColumn("per_slice", per_slice)
    by_y = F.row_number().over(Window.partitionBy("tick", "slice").orderBy(F.col("y0") + F.col("y1"), "node_id")) - 1
    per = F.ceil(F.col("per_slice") / fanout)
    return cut.withColumn("parent", (F.col("slice") * per + F.floor(by_y / fanout)).cast("long")).drop("slice", "per_slice")


def bulk_load(clusters: DataFrame, fanout: int = 16) -> DataFrame:
    """(tick, level, node_id, parent, x0, y0, x1, y1); level 0 are the clusters, every tick ends in one root.

    Trees of all ticks grow together, a level at a time; the driver reads one number a level.
    """
    if fanout < 2:
        raise ValueError("fanout is at least 2")
    level, entries, done = 0, clusters.select("tick", F.col("cluster_id").alias("node_id"), "x0", "y0", "x1", "y1"), None
    while True:
        tiled = stored(_tiles(entries, fanout).withColumn("level", F.lit(level)), f"level{level}")
        done = tiled if done is None else done.unionByName(tiled)
        up = tiled.groupBy("tick", F.col("parent").alias("node_id")).agg(F.min("x0").alias("x0"), F.min("y0").alias("y0"), F.max("x1").alias("x1"), F.max("y1").alias("y1"))
        widest = up.groupBy("tick").count().agg(F.max("count")).first()[0] or 0
        if widest <= 1:
            root = up.withColumn("level", F.lit(level + 1)).withColumn("parent", F.lit(None).cast("long"))
            return done.unionByName(root).select("tick", "level", "node_id", "parent", "x0", "y0", "x1", "y1")
        entries, level = up.select("tick", "node_id", "x0", "y0", "x1", "y1"), level + 1


def window_test(delta: int) -> Callable[[Column, Column], Column]:
    """A node counts where it meets the query rectangle enlarged by ``delta``."""
    return lambda q, m: (m["x0"] <= q["x1"] + delta) & (m["x1"] >= q["x0"] - delta) & (m["y0"] <= q["y1"] + delta) & (m["y1"] >= q["y0"] - delta)


def sides_test(delta: int) -> Callable[[Column, Column], Column]:
    """A node counts only where it meets each of the four sides enlarged by ``delta``."""

    def test(q: Column, m: Column) -> Column:
        out = F.lit(True)
        for x0, y0, x1, y1 in sides(q):
            out = out & (m["x0"] <= x1 + delta) & (m["x1"] >= x0 - delta) & (m["y0"] <= y1 + delta) & (m["y1"] >= y0 - delta)
        return out

    return test


def descend(tree: DataFrame, queries: DataFrame, test: Callable[[Column, Column], Column]) -> DataFrame:
    """(tick, query, node_id): level-0 entries that the traversal reaches; ``queries`` (tick, query, q) hold rectangles.

    From the root down, one equi-join on (tick, parent) per level with the node test as its residual.
    """
    top = tree.agg(F.max("level")).first()[0]
    if top is None:
        return queries.select("tick", "query", F.lit(None).cast("long").alias("node_id")).where("false")
    nodes = tree.withColumn("m", rect()).select("tick", "level", "node_id", "parent", "m")
    # ticks with few clusters have lower roots: each starts at its own
    held = queries.join(nodes.where("parent IS NULL"), "tick").where(test(F.col("q"), F.col("m"))).select("tick", "query", "q", "level", F.col("node_id").alias("parent"))
    for level in range(top - 1, -1, -1):
        below = nodes.where(F.col("level") == level).select("tick", F.col("level").alias("l"), F.col("node_id"), "parent", "m")
        at = held.where(F.col("level") == level + 1)
        met = at.join(below, ["tick", "parent"]).where(test(F.col("q"), F.col("m"))).select("tick", "query", "q", F.col("l").alias("level"), F.col("node_id").alias("parent"))
        held = held.where(F.col("level") <= level).union(met)
    return held.where("level = 0").select("tick", "query", F.col("parent").alias("node_id"))
