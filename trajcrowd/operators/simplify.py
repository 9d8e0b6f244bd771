"""Simplified trajectories, and which objects can be in a snapshot cluster at all, judged by their segments."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from trajcrowd.operators.timegrid import TickGrid, dedupe_samples
from trajcrowd.schema import TRAJECTORY


def kept_vertices(x: np.ndarray, y: np.ndarray, tolerance: float) -> np.ndarray:
    """Which points of a line stay so that every other one lies within ``tolerance`` of the segment that replaces it."""
    keep = np.zeros(len(x), bool)
    if not len(x):
        return keep
    keep[[0, -1]] = True
    stack = [(0, len(x) - 1)]
    while stack:
        a, b = stack.pop()
        if b - a < 2:
            continue
        dx, dy = x[b] - x[a], y[b] - y[a]
        px, py = x[a + 1 : b] - x[a], y[a + 1 : b] - y[a]
        whole = dx * dx + dy * dy
        t = np.clip((px * dx + py * dy) / whole, 0, 1) if whole > 0 else np.zeros(b - a - 1)
        off = np.hypot(px - t * dx, py - t * dy)
        k = int(np.argmax(off))
        if off[k] > tolerance:
            keep[a + 1 + k] = True
            stack += [(a, a + 1 + k), (a + 1 + k, b)]
    return keep


def simplify(traj: DataFrame, tolerance: float) -> DataFrame:
    """The kept samples of every object; the line between two of them is never farther than ``tolerance`` from what it
    replaces. One Arrow group per object."""

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("ts", ignore_index=True)
        return rows[kept_vertices(rows["x"].to_numpy(), rows["y"].to_numpy(), tolerance)]

    return dedupe_samples(traj).groupBy("object_id").applyInPandas(run, TRAJECTORY)


def segments(simple: DataFrame, grid: TickGrid, slab_ticks: int, scale: int = 1000) -> DataFrame:
    """(slab, object_id, x0, y0, x1, y1): segments of simplified trajectories in every time slab whose ticks they touch,
    in fixed-point units."""
    order = Window.partitionBy("object_id").orderBy("ts")
    ahead = F.lead(F.struct("ts", "x", "y")).over(order)
    t = lambda c: F.unix_micros(c) - F.lit(grid.origin_us)
    seg = simple.withColumn("next", F.coalesce(ahead, F.struct("ts", "x", "y"))).select("object_id", t(F.col("ts")).alias("t0"), t(F.col("next.ts")).alias("t1"), *((F.col(c) * scale).alias(n) for c, n in (("x", "x0"), ("y", "y0"), ("next.x", "x1"), ("next.y", "y1"))))
    slab = grid.step_us * slab_ticks
    return seg.withColumn("slab", F.explode(F.sequence(F.floor(F.col("t0") / slab), F.floor(F.col("t1") / slab)))).select("slab", "object_id", "x0", "y0", "x1", "y1")


def _point_segment2(px: Column, py: Column, x0: Column, y0: Column, x1: Column, y1: Column) -> Column:
    dx, dy = x1 - x0, y1 - y0
    whole = dx * dx + dy * dy
    t = F.when(whole > 0, F.greatest(F.lit(0.0), F.least(F.lit(1.0), ((px - x0) * dx + (py - y0) * dy) / whole))).otherwise(F.lit(0.0))
    return (px - x0 - t * dx) ** 2 + (py - y0 - t * dy) ** 2


def segment_distance2(a: tuple, b: tuple) -> Column:
    """Squared least distance of two segments given as four columns each."""
    ax0, ay0, ax1, ay1 = a
    bx0, by0, bx1, by1 = b
    cross = lambda ox, oy, px, py, qx, qy: (px - ox) * (qy - oy) - (py - oy) * (qx - ox)
    meet = (cross(ax0, ay0, ax1, ay1, bx0, by0) * cross(ax0, ay0, ax1, ay1, bx1, by1) < 0) & (cross(bx0, by0, bx1, by1, ax0, ay0) * cross(bx0, by0, bx1, by1, ax1, ay1) < 0)
    near = F.least(_point_segment2(ax0, ay0, *b), _point_segment2(ax1, ay1, *b), _point_segment2(bx0, by0, *a), _point_segment2(bx1, by1, *a))
    return F.when(meet, F.lit(0.0)).otherwise(near)


def segment_candidates(segs: DataFrame, reach: float, min_pts: int) -> DataFrame:
    """(slab, object_id): objects that can be in a cluster in a slab.

    ``reach`` is the neighbourhood radius plus both tolerances. An object can be core only with ``min_pts`` objects
    (itself included) whose segments come that near, and can be in a cluster only if it or one of those can be core.
    """
    cell = 2 * reach
    cut = lambda c: F.floor(c / cell)
    box = lambda pad: (F.sequence(cut(F.least("x0", "x1") - pad), cut(F.greatest("x0", "x1") + pad)), F.sequence(cut(F.least("y0", "y1") - pad), cut(F.greatest("y0", "y1") + pad)))
    ours, theirs = box(reach), box(0)
    a = segs.withColumn("cx", F.explode(ours[0])).withColumn("cy", F.explode(ours[1])).select("slab", "cx", "cy", F.col("object_id").alias("a"), *(F.col(c).alias(f"a{c}") for c in ("x0", "y0", "x1", "y1")))
    b = segs.withColumn("cx", F.explode(theirs[0])).withColumn("cy", F.explode(theirs[1])).select("slab", "cx", "cy", F.col("object_id").alias("b"), *(F.col(c).alias(f"b{c}") for c in ("x0", "y0", "x1", "y1")))
    met = a.join(b, ["slab", "cx", "cy"]).where(segment_distance2(tuple(F.col(f"a{c}") for c in ("x0", "y0", "x1", "y1")), tuple(F.col(f"b{c}") for c in ("x0", "y0", "x1", "y1"))) <= reach * reach)
    near = met.select("slab", "a", "b").distinct()
    core = near.groupBy("slab", "a").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_pts).select("slab", "a")
    return near.join(core, ["slab", "a"], "left_semi").select("slab", F.col("b").alias("object_id")).distinct()


def candidates(traj: DataFrame, grid: TickGrid, eps: int, min_pts: int, tolerance: float, slab_ticks: int, scale: int = 1000) -> DataFrame:
    """(tick, object_id) for ``snapshot.cluster_members``: clustering these objects alone gives the same clusters."""
    segs = segments(simplify(traj, tolerance), grid, slab_ticks, scale)
    found = segment_candidates(segs, eps + 2 * tolerance * scale + 2, min_pts)  # two units for rounding to fixed point
    tick = F.explode(F.sequence((F.col("slab") * slab_ticks).cast("int"), ((F.col("slab") + 1) * slab_ticks - 1).cast("int")))
    return found.select(tick.alias("tick"), "object_id")
