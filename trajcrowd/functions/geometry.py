"""Distances as column expressions on whole numbers: points, rectangles, packed clusters."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def d2(ax, ay, bx, by) -> Column:
    """Squared distance of two points."""
    return (ax - bx) * (ax - bx) + (ay - by) * (ay - by)


def rect(prefix: str = "") -> Column:
    return F.struct(*(F.col(f"{prefix}{c}").alias(c) for c in ("x0", "y0", "x1", "y1")))


def mbr(x: str = "x", y: str = "y") -> list[Column]:
    """Aggregates of the bounding rectangle."""
    return [F.min(x).alias("x0"), F.min(y).alias("y0"), F.max(x).alias("x1"), F.max(y).alias("y1")]


def _gap2(ax0, ay0, ax1, ay1, bx0, by0, bx1, by1) -> Column:
    zero = F.lit(0).cast("long")
    dx, dy = F.greatest(zero, bx0 - ax1, ax0 - bx1), F.greatest(zero, by0 - ay1, ay0 - by1)
    return dx * dx + dy * dy


def mbr_gap2(a: Column, b: Column) -> Column:
    """Squared least distance of two rectangles."""
    return _gap2(a["x0"], a["y0"], a["x1"], a["y1"], b["x0"], b["y0"], b["x1"], b["y1"])


def sides(a: Column) -> list[tuple[Column, Column, Column, Column]]:
    """The four sides of a rectangle as flat rectangles."""
    x0, y0, x1, y1 = a["x0"], a["y0"], a["x1"], a["y1"]
    return [(x0, y0, x1, y0), (x0, y1, x1, y1), (x0, y0, x0, y1), (x1, y0, x1, y1)]


def mbr_side2(a: Column, b: Column, symmetric: bool = False) -> Column:
    """Squared largest of the distances from the sides of ``a`` to ``b``; with ``symmetric`` also from ``b`` to ``a``."""
    box = (b["x0"], b["y0"], b["x1"], b["y1"])
    out = F.greatest(*(_gap2(*s, *box) for s in sides(a)))
    return F.greatest(out, mbr_side2(b, a)) if symmetric else out


def covered(a: Column, b: Column, delta2: Column) -> Column:
    """Whether each point of packed ``a`` has a point of packed ``b`` within the distance; stops at the first that has not."""
    return F.forall(a, lambda p: F.exists(b, lambda q: d2(p["x"], p["y"], q["x"], q["y"]) <= delta2))


def hausdorff_within(a: Column, b: Column, delta: int) -> Column:
    limit = F.lit(delta * delta).cast("long")
    return covered(a, b, limit) & covered(b, a, limit)


def hausdorff2_packed(a: Column, b: Column) -> Column:
    """Squared Hausdorff distance of two packed clusters."""
    far = lambda p, q: F.array_max(F.transform(p, lambda s: F.array_min(F.transform(q, lambda t: d2(s["x"], s["y"], t["x"], t["y"])))))
    return F.greatest(far(a, b), far(b, a))


def hausdorff(pairs: DataFrame, left: DataFrame, right: DataFrame, key: str = "pair") -> DataFrame:
    """(key, d2): squared Hausdorff distances by joins, for clusters too large to pack.

    ``pairs`` (key, a, b) names clusters; ``left`` and ``right`` are (cluster, x, y).
    """
    a = pairs.join(left.withColumnsRenamed({"cluster": "a", "x": "ax", "y": "ay"}), "a")
    both = a.join(right.withColumnsRenamed({"cluster": "b", "x": "bx", "y": "by"}), "b").withColumn("d", d2(F.col("ax"), F.col("ay"), F.col("bx"), F.col("by")))
    one = both.groupBy(key, "ax", "ay").agg(F.min("d").alias("d")).groupBy(key).agg(F.max("d").alias("d"))
    two = both.groupBy(key, "bx", "by").agg(F.min("d").alias("d")).groupBy(key).agg(F.max("d").alias("d"))
    return one.union(two).groupBy(key).agg(F.max("d").alias("d2"))


def centroid2(a: Column, b: Column) -> Column:
    """Squared distance of centroids (columns with cx, cy)."""
    return (a["cx"] - b["cx"]) * (a["cx"] - b["cx"]) + (a["cy"] - b["cy"]) * (a["cy"] - b["cy"])


def vector_d2(a: Column, b: Column) -> Column:
    """Squared distance of two number arrays of equal length, summed in order."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0).cast("double"), lambda acc, x: acc + x)


def hausdorff_nd(vectors: DataFrame, group: str, vector: str) -> DataFrame:
    """(a, b, d2): squared Hausdorff distances of all pairs of groups of vectors, a below b.

    Groups are labels, few by nature; vectors of a pair meet by a join on the pair, and only least distances go on.
    """
    v = vectors.select(F.col(group).alias("g"), F.col(vector).alias("v"), F.monotonically_increasing_id().alias("i"))
    labels = v.select("g").distinct()
    pairs = labels.select(F.col("g").alias("a")).join(labels.select(F.col("g").alias("b")), F.col("a") < F.col("b"))
    both = pairs.join(v.select(F.col("g").alias("a"), F.col("v").alias("va"), F.col("i").alias("ia")), "a").join(v.select(F.col("g").alias("b"), F.col("v").alias("vb"), F.col("i").alias("ib")), "b")
    both = both.select("a", "b", "ia", "ib", vector_d2(F.col("va"), F.col("vb")).alias("d"))
    one = both.groupBy("a", "b", "ia").agg(F.min("d").alias("d")).groupBy("a", "b").agg(F.max("d").alias("d"))
    two = both.groupBy("a", "b", "ib").agg(F.min("d").alias("d")).groupBy("a", "b").agg(F.max("d").alias("d"))
    return one.union(two).groupBy("a", "b").agg(F.max("d").alias("d2"))
