"""The cell grid that all ticks share: cell lists, inverted lists, pruning by affect regions, refinement.

Cells have side s = floor(delta / sqrt 2) in whole units. Two points of a cell are then at most ``delta`` apart, and
points of cells that are two apart in both directions are more than ``delta`` apart, so both rules are exact.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trajcrowd.functions.geometry import d2

#: Offsets of the cells that can hold a point within delta of a point of the cell: 5 x 5 without its corners.
AFFECT = tuple((i, j) for i in range(-2, 3) for j in range(-2, 3) if abs(i) + abs(j) < 4)


def side(delta: int) -> int:
    return math.isqrt(delta * delta // 2)


def cell_of(c: Column, delta: int) -> Column:
    s = F.lit(side(delta))
    return ((c - F.pmod(c, s)) / s).cast("long")


def affect(cx: Column, cy: Column, corners: bool = False) -> Column:
    """The cells around (cx, cy) as an array to explode."""
    offsets = AFFECT if not corners else tuple((i, j) for i in range(-2, 3) for j in range(-2, 3))
    return F.array(*(F.struct((cx + i).alias("cx"), (cy + j).alias("cy")) for i, j in offsets))


def with_cells(members: DataFrame, delta: int) -> DataFrame:
    return members.withColumns({"cx": cell_of(F.col("x"), delta), "cy": cell_of(F.col("y"), delta)})


def cells(members: DataFrame, delta: int) -> DataFrame:
    """(tick, cluster_id, cx, cy, n): occupied cells of every cluster. Hashed by tick and cell it is the inverted list,
    grouped by cluster the cell list."""
    return with_cells(members, delta).groupBy("tick", "cluster_id", "cx", "cy").agg(F.count(F.lit(1)).cast("int").alias("n"))


def cell_lists(cell: DataFrame) -> DataFrame:
    return cell.groupBy("tick", "cluster_id").agg(F.array_sort(F.collect_list(F.struct("cx", "cy"))).alias("cells"), F.count(F.lit(1)).alias("n_cells"))


def inverted(cell: DataFrame) -> DataFrame:
    return cell.groupBy("tick", "cx", "cy").agg(F.array_sort(F.collect_list("cluster_id")).alias("cluster_ids"))


def _one_way(asking: DataFrame, cell: DataFrame, step: int, corners: bool) -> DataFrame:
    """(tick, src, dst): clusters of ``asking`` all of whose cells have a cell of dst (``step`` ticks on) around."""
    near = asking.select(F.col("tick").alias("at"), F.col("cluster_id").alias("src"), F.col("cx").alias("sx"), F.col("cy").alias("sy"), F.explode(affect(F.col("cx"), F.col("cy"), corners)).alias("c"))
    near = near.select("at", "src", "sx", "sy", (F.col("at") + step).alias("tick"), "c.cx", "c.cy")
    met = near.join(cell.select("tick", "cx", "cy", F.col("cluster_id").alias("dst")), ["tick", "cx", "cy"]).groupBy("at", "src", "dst", "sx", "sy").agg(F.lit(1).alias("one"))
    count = met.groupBy("at", "src", "dst").agg(F.count(F.lit(1)).alias("met"))
    own = asking.groupBy(F.col("tick").alias("at"), F.col("cluster_id").alias("src")).agg(F.count(F.lit(1)).alias("n_cells"))
    return count.join(own, ["at", "src"]).where("met = n_cells").select(F.col("at").alias("tick"), "src", "dst")


def prune(cell: DataFrame, symmetric: bool = False, corners: bool = False) -> DataFrame:
    """(tick, src, dst): pairs of clusters of consecutive ticks that the grid cannot rule out.

    Relational division: every cell of src must have a cell of dst in its affect region; with ``symmetric`` also
    the other way round, which the symmetry of the distance allows.
    """
    found = _one_way(cell, cell, 1, corners)
    if symmetric:
        back = _one_way(cell, cell, -1, corners).select((F.col("tick") - 1).alias("tick"), F.col("dst").alias("src"), F.col("src").alias("dst"))
        found = found.join(back, ["tick", "src", "dst"], "left_semi")
    return found


def places(members: DataFrame) -> DataFrame:
    """(tick, cluster_id, x, y): where a cluster has points; how many objects are at a place is nothing to a distance."""
    return members.select("tick", "cluster_id", "x", "y").distinct()


def packed_cells(members: DataFrame, delta: int) -> DataFrame:
    """(tick, cluster_id, cells): the occupied cells of every cluster, each with its points, objects at one place once."""
    per = with_cells(places(members), delta).groupBy("tick", "cluster_id", "cx", "cy").agg(F.collect_list(F.struct("x", "y")).alias("points"))
    return per.groupBy("tick", "cluster_id").agg(F.collect_list(F.struct("cx", "cy", "points")).alias("cells"))


def _covered(a: Column, b: Column, delta: int) -> Column:
    """Whether each point in the cells ``a`` has one in the cells ``b`` within ``delta``: nothing to check in a cell that
    both occupy, and only points of the cells around it elsewhere."""
    around = lambda p, q: (F.abs(p["cx"] - q["cx"]) <= 2) & (F.abs(p["cy"] - q["cy"]) <= 2) & (F.abs(p["cx"] - q["cx"]) + F.abs(p["cy"] - q["cy"]) < 4)
    near = lambda s, q: F.exists(q["points"], lambda t: d2(s["x"], s["y"], t["x"], t["y"]) <= F.lit(delta * delta).cast("long"))
    return F.forall(a, lambda p: F.exists(b, lambda q: (p["cx"] == q["cx"]) & (p["cy"] == q["cy"])) | F.forall(p["points"], lambda s: F.exists(b, lambda q: around(p, q) & near(s, q))))


def refine(candidates: DataFrame, members: DataFrame, delta: int, directed: bool = False) -> DataFrame:
    """The candidates whose Hausdorff distance (with ``directed`` that from src only) is at most ``delta``: the cells of
    both sides meet in one row, equal cell lists pass without a distance, and the first point without a near one ends a
    pair."""
    packed = packed_cells(members, delta)
    c = candidates.join(packed.select("tick", F.col("cluster_id").alias("src"), F.col("cells").alias("sc")), ["tick", "src"])
    c = c.join(packed.select((F.col("tick") - 1).alias("tick"), F.col("cluster_id").alias("dst"), F.col("cells").alias("dc")), ["tick", "dst"])
    near = _covered(F.col("sc"), F.col("dc"), delta)
    return c.where(near if directed else near & _covered(F.col("dc"), F.col("sc"), delta)).select("tick", "src", "dst")


def refine_by_joins(candidates: DataFrame, cell: DataFrame, members: DataFrame, delta: int) -> DataFrame:
    """``refine`` without a row that holds a whole cluster, for clusters too large for one.

    Equal cell lists pass at once. Otherwise only points in cells that the other cluster does not occupy are
    checked, against the other's points in the cells around them; one point without a near one ends the pair.
    """
    lists = cell_lists(cell).select("tick", "cluster_id", "cells")
    c = candidates.join(lists.select("tick", F.col("cluster_id").alias("src"), F.col("cells").alias("sc")), ["tick", "src"])
    c = c.join(lists.select((F.col("tick") - 1).alias("tick"), F.col("cluster_id").alias("dst"), F.col("cells").alias("dc")), ["tick", "dst"])
    open_ = c.where("sc <> dc")
    points = with_cells(places(members), delta).select("tick", "cluster_id", "x", "y", F.struct("cx", "cy").alias("cell"))
    ahead = open_.select("tick", "src", "dst", F.lit(0).alias("way"), F.col("tick").alias("t"), F.col("src").alias("cluster_id"), (F.col("tick") + 1).alias("u"), F.col("dst").alias("other"), F.explode(F.array_except("sc", "dc")).alias("cell"))
    back = open_.select("tick", "src", "dst", F.lit(1).alias("way"), (F.col("tick") + 1).alias("t"), F.col("dst").alias("cluster_id"), F.col("tick").alias("u"), F.col("src").alias("other"), F.explode(F.array_except("dc", "sc")).alias("cell"))
    checked = ahead.union(back).join(points.withColumnRenamed("tick", "t"), ["t", "cluster_id", "cell"])
    around = checked.withColumn("c", F.explode(affect(F.col("cell.cx"), F.col("cell.cy")))).select("tick", "src", "dst", "way", "x", "y", "u", "other", F.struct("c.cx", "c.cy").alias("cell"))
    met = around.join(points.select(F.col("tick").alias("u"), F.col("cluster_id").alias("other"), "cell", F.col("x").alias("ox"), F.col("y").alias("oy")), ["u", "other", "cell"])
    near = met.where(d2(F.col("x"), F.col("y"), F.col("ox"), F.col("oy")) <= delta * delta).select("tick", "src", "dst", "way", "x", "y").distinct()
    alone = checked.select("tick", "src", "dst", "way", "x", "y").distinct().join(near, ["tick", "src", "dst", "way", "x", "y"], "left_anti")
    return candidates.join(alone.select("tick", "src", "dst").distinct(), ["tick", "src", "dst"], "left_anti")
