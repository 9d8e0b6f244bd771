"""Edges between clusters of consecutive ticks that are close in Hausdorff distance, by four ways of search.

All four give the same edges. They differ in what they rule out before exact distances: nothing (``pairwise``), pairs of
distant rectangles (``mbr_gap``), pairs with a distant side (``mbr_side``), pairs with an uncovered cell (``cell_cover``).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajcrowd.functions.geometry import hausdorff_within, mbr_gap2, mbr_side2, rect
from trajcrowd.operators import gridindex, rtree
from trajcrowd.operators.snapshot import packed
from trajcrowd.schema import EDGES, require_schema

METHODS = ("pairwise", "mbr_gap", "mbr_side", "cell_cover")


def consecutive(clusters: DataFrame) -> DataFrame:
    """(tick, src, dst, q, m): all pairs of clusters of a tick and the next, with their rectangles."""
    a = clusters.select("tick", F.col("cluster_id").alias("src"), rect().alias("q"))
    b = clusters.select((F.col("tick") - 1).alias("tick"), F.col("cluster_id").alias("dst"), rect().alias("m"))
    return a.join(b, "tick")


def _by_bucket(clusters: DataFrame, delta: int) -> DataFrame:
    """Pairs whose rectangles, one enlarged by ``delta``, share a coarse cell: an equi-join for very many clusters."""
    size = max(4 * delta, 1)
    cut = lambda c: F.floor(c / size)
    spread = lambda x0, y0, x1, y1: [F.explode(F.sequence(cut(x0), cut(x1))), F.explode(F.sequence(cut(y0), cut(y1)))]
    a = clusters.select("tick", F.col("cluster_id").alias("src"), rect().alias("q"))
    x, y = spread(F.col("q.x0") - delta, F.col("q.y0") - delta, F.col("q.x1") + delta, F.col("q.y1") + delta)
    a = a.withColumn("bx", x).withColumn("by", y)
    b = clusters.select((F.col("tick") - 1).alias("tick"), F.col("cluster_id").alias("dst"), rect().alias("m"))
    x, y = spread(F.col("m.x0"), F.col("m.y0"), F.col("m.x1"), F.col("m.y1"))
    b = b.withColumn("bx", x).withColumn("by", y)
    return a.join(b, ["tick", "bx", "by"]).select("tick", "src", "dst", "q", "m").distinct()


def candidates(clusters: DataFrame, members: DataFrame, delta: int, method: str = "cell_cover", index: str = "tree", symmetric: bool = False, leaf_bound: str = "exact") -> DataFrame:
    """(tick, src, dst): the pairs that ``method`` leaves for exact evaluation.

    The rectangle methods find them in a packed tree per tick (``index="tree"``) or through coarse cells
    (``"bucket"``). At the leaves of ``mbr_side``, ``leaf_bound`` is the test of the enlarged sides or the exact bound.
    """
    limit = delta * delta
    if method == "pairwise":
        return consecutive(clusters).select("tick", "src", "dst")
    if method == "cell_cover":
        own = members.join(clusters.select("tick", "cluster_id"), ["tick", "cluster_id"], "left_semi")
        return gridindex.prune(gridindex.cells(own, delta), symmetric)
    if method not in METHODS:
        raise ValueError(f"method is one of {METHODS}")
    gap, side = mbr_gap2(F.col("q"), F.col("m")) <= limit, mbr_side2(F.col("q"), F.col("m"), symmetric) <= limit
    if index == "bucket":
        return _by_bucket(clusters, delta).where(gap if method == "mbr_gap" else side).select("tick", "src", "dst")
    tree = rtree.bulk_load(clusters)
    queries = clusters.select((F.col("tick") + 1).alias("tick"), F.col("cluster_id").alias("query"), rect().alias("q"))
    test = rtree.window_test(delta) if method == "mbr_gap" else rtree.sides_test(delta)
    met = rtree.descend(tree, queries, test).select((F.col("tick") - 1).alias("tick"), F.col("query").alias("src"), F.col("node_id").alias("dst"))
    if method == "mbr_side" and leaf_bound == "window":
        return met
    a = clusters.select("tick", F.col("cluster_id").alias("src"), rect().alias("q"))
    b = clusters.select((F.col("tick") - 1).alias("tick"), F.col("cluster_id").alias("dst"), rect().alias("m"))
    return met.join(a, ["tick", "src"]).join(b, ["tick", "dst"]).where(gap if method == "mbr_gap" else side).select("tick", "src", "dst")


def exact(pairs: DataFrame, clusters: DataFrame, members: DataFrame, delta: int) -> DataFrame:
    """The pairs within ``delta``; each distance test stops at the first point without a near one."""
    points = packed(members, clusters)
    a = pairs.join(points.select("tick", F.col("cluster_id").alias("src"), F.col("points").alias("p")), ["tick", "src"])
    b = a.join(points.select((F.col("tick") - 1).alias("tick"), F.col("cluster_id").alias("dst"), F.col("points").alias("r")), ["tick", "dst"])
    return b.where(hausdorff_within(F.col("p"), F.col("r"), delta)).select("tick", "src", "dst")


def edges(clusters: DataFrame, members: DataFrame, delta: int, method: str = "cell_cover", dist: str = "hausdorff", **options) -> DataFrame:
    """(tick, src, dst): clusters src of a tick and dst of the next at distance at most ``delta``.

    ``dist`` may also be ``directed`` (from src only) or ``centroid``; those are searched in the grid, whatever the
    method, or on headers alone. With ``packable=False`` the grid refines by joins, so that
    no row holds a cluster.
    """
    if dist == "centroid":
        center = members.groupBy("tick", "cluster_id").agg(F.avg("x").alias("cx"), F.avg("y").alias("cy"))
        b = center.select((F.col("tick") - 1).alias("tick"), F.col("cluster_id").alias("dst"), F.col("cx").alias("dx"), F.col("cy").alias("dy"))
        near = center.withColumnRenamed("cluster_id", "src").join(b, "tick").where(((F.col("cx") - F.col("dx")) * (F.col("cx") - F.col("dx")) + (F.col("cy") - F.col("dy")) * (F.col("cy") - F.col("dy"))) <= delta * delta)
        return require_schema(near, EDGES)
    if dist == "directed":
        own = members.join(clusters.select("tick", "cluster_id"), ["tick", "cluster_id"], "left_semi")
        return require_schema(gridindex.refine(gridindex.prune(gridindex.cells(own, delta)), own, delta, directed=True), EDGES)
    if dist != "hausdorff":
        raise ValueError("dist is hausdorff, directed or centroid")
    packable = options.pop("packable", True)
    pairs = candidates(clusters, members, delta, method, **options)
    if method == "cell_cover":
        own = members.join(clusters.select("tick", "cluster_id"), ["tick", "cluster_id"], "left_semi")
        near = gridindex.refine(pairs, own, delta) if packable else gridindex.refine_by_joins(pairs, gridindex.cells(own, delta), own, delta)
        return require_schema(near, EDGES)
    return require_schema(exact(pairs, clusters, members, delta), EDGES)
