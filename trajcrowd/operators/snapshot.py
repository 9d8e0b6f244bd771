"""Snapshot clusters: density-based clusters of the positions of one tick.

``local`` clusters a tick in one Arrow group, ``distributed`` clusters all ticks at once by joins, for ticks too large
for a task; both give the same rows. A cluster is named by its least core object.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from trajcrowd.functions.geometry import d2, mbr
from trajcrowd.operators.graph import components
from trajcrowd.runtime import tidy
from trajcrowd.schema import MEMBERS

BORDERS = ("lowest", "nearest", "all", "none")
#: Positions of a tick up to which it is clustered in one task.
LOCAL_LIMIT = 200_000


def neighbour_pairs(positions: DataFrame, eps: int) -> DataFrame:
    """(tick, a, b, d): all ordered pairs of objects of a tick at distance at most ``eps``, each object with itself.

    One side stands in its own cell of side ``eps``, the other in the nine cells around it, so an equi-join on tick
    and cell finds every pair once and the exact distance decides.
    """
    p = positions.select("tick", "object_id", "x", "y").withColumns({"cx": F.floor(F.col("x") / eps), "cy": F.floor(F.col("y") / eps)})
    around = F.array(*(F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in (-1, 0, 1) for j in (-1, 0, 1)))
    wide = p.withColumn("o", F.explode(around)).select("tick", (F.col("cx") + F.col("o.i")).alias("cx"), (F.col("cy") + F.col("o.j")).alias("cy"), F.col("object_id").alias("a"), F.col("x").alias("ax"), F.col("y").alias("ay"))
    own = p.select("tick", "cx", "cy", F.col("object_id").alias("b"), F.col("x").alias("bx"), F.col("y").alias("by"))
    d = d2(F.col("ax"), F.col("ay"), F.col("bx"), F.col("by"))
    return wide.join(own, ["tick", "cx", "cy"]).select("tick", "a", "b", d.alias("d")).where(F.col("d") <= eps * eps)


def neighbour_counts(positions: DataFrame, eps: int) -> DataFrame:
    return neighbour_pairs(positions, eps).groupBy("tick", F.col("a").alias("object_id")).agg(F.count(F.lit(1)).alias("n"))


def core_points(positions: DataFrame, eps: int, min_pts: int) -> DataFrame:
    return neighbour_counts(positions, eps).where(F.col("n") >= min_pts).select("tick", "object_id")


def cluster_members(positions: DataFrame, eps: int, min_pts: int, border: str = "lowest", mode: str = "auto", candidates: DataFrame | None = None) -> DataFrame:
    """(tick, cluster_id, object_id, x, y): the snapshot clusters of every tick; noise is left out.

    ``border`` tells where an object goes that is near core objects without being one: to the cluster with the
    lowest id, to that of its nearest core object (then lowest id), to all of them, or nowhere. ``candidates``
    (tick, object_id) restricts the search to objects that can be in a cluster at all.
    """
    if border not in BORDERS:
        raise ValueError(f"border is one of {BORDERS}")
    if candidates is not None:
        positions = positions.join(candidates.select("tick", "object_id").distinct(), ["tick", "object_id"], "left_semi")
    if mode == "auto":
        largest = positions.groupBy("tick").count().agg(F.max("count")).first()[0] or 0
        mode = "local" if largest <= LOCAL_LIMIT else "distributed"
    if mode == "local":
        kernel = tidy(_local(int(eps), int(min_pts), border))
        return positions.select("tick", "object_id", "x", "y").groupBy("tick").applyInPandas(kernel, MEMBERS)
    if mode != "distributed":
        raise ValueError("mode is auto, local or distributed")
    return _distributed(positions, eps, min_pts, border)


def _distributed(positions: DataFrame, eps: int, min_pts: int, border: str) -> DataFrame:
    pairs = neighbour_pairs(positions, eps)
    core = pairs.groupBy("tick", F.col("a").alias("object_id")).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_pts).select("tick", "object_id")
    near_core = pairs.join(core.select("tick", F.col("object_id").alias("b")), ["tick", "b"], "left_semi")
    core_pairs = near_core.join(core.select("tick", F.col("object_id").alias("a")), ["tick", "a"], "left_semi")
    label = components(core_pairs.where("a >= b").select("tick", "a", "b"), ["tick"]).select("tick", F.col("node").alias("object_id"), F.col("component").alias("cluster_id"))
    found = label.select("tick", "cluster_id", "object_id")
    if border != "none":
        outside = near_core.join(core.select("tick", F.col("object_id").alias("a")), ["tick", "a"], "left_anti")
        reached = outside.join(label.withColumnRenamed("object_id", "b"), ["tick", "b"]).select("tick", F.col("a").alias("object_id"), "d", "cluster_id")
        if border == "all":
            chosen = reached.select("tick", "cluster_id", "object_id").distinct()
        elif border == "lowest":
            chosen = reached.groupBy("tick", "object_id").agg(F.min("cluster_id").alias("cluster_id")).select("tick", "cluster_id", "object_id")
        else:
            chosen = reached.groupBy("tick", "object_id").agg(F.min(F.struct("d", "cluster_id")).alias("m")).select("tick", F.col("m.cluster_id").alias("cluster_id"), "object_id")
        found = found.union(chosen)
    return found.join(positions.select("tick", "object_id", "x", "y"), ["tick", "object_id"]).select("tick", "cluster_id", "object_id", "x", "y")


#: Pairs of points that a task holds at once: some 60 MB.
PAIR_BLOCK = 1 << 20


def _spread(start: np.ndarray, count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(number of the run, place) of all places of runs that begin at ``start`` and are ``count`` long."""
    run = np.repeat(np.arange(len(count)), count)
    return run, np.arange(len(run)) + np.repeat(start - np.cumsum(count) + count, count)


def _blocks(weight: np.ndarray):
    """Slices of consecutive items that weigh at most ``PAIR_BLOCK`` together, or one item that alone weighs more."""
    total, lo = np.cumsum(weight), 0
    while lo < len(weight):
        hi = max(lo + 1, int(np.searchsorted(total, (total[lo - 1] if lo else 0) + PAIR_BLOCK, "right")))
        yield slice(lo, hi)
        lo = hi


def _roots(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The least node that each of ``n`` nodes reaches over edges (a, b)."""
    label = np.arange(n)
    while True:
        low, m = label.copy(), np.minimum(label[a], label[b])
        np.minimum.at(low, label[a], m)
        np.minimum.at(low, label[b], m)
        while (low != low[low]).any():
            low = low[low]
        if (low == label).all():
            return label
        label = low


class _Cells:
    """Points in cells so small that all points of one are near each other. A point has its near ones in its own cell and
    in 20 cells around it; pairs of points are only ever made a block at a time, so that crowded cells cost no memory."""

    def __init__(self, xs: np.ndarray, ys: np.ndarray, eps: int):
        side = math.isqrt(eps * eps // 2) + 1
        cx, cy = xs // side, ys // side
        cy = cy - cy.min() + 2
        width = int(cy.max()) + 3
        key = (cx - cx.min()) * width + cy
        self.xs, self.ys, self.limit = xs, ys, eps * eps
        self.order = np.argsort(key, kind="stable")
        cells, self.start, self.cell, self.count = np.unique(key[self.order], return_index=True, return_inverse=True, return_counts=True)
        back = np.empty(len(xs), np.int64)
        back[self.order] = self.cell
        self.cell = back
        a, b = [], []
        for step in (i * width + j for i in range(-2, 3) for j in range(-2, 3) if 0 < abs(i) + abs(j) < 4):
            at = np.minimum(np.searchsorted(cells, cells + step), len(cells) - 1)
            own = np.flatnonzero(cells[at] == cells + step)
            a.append(own)
            b.append(at[own])
        a, b = np.concatenate(a), np.concatenate(b)
        by = np.argsort(a, kind="stable")
        self.a, self.b = a[by], b[by]
        self.first, self.around = np.searchsorted(self.a, np.arange(len(cells))), np.bincount(self.a, minlength=len(cells))

    def near(self, points: np.ndarray):
        """Blocks (i, j) of the pairs of ``points`` with all points of other cells that are near them."""
        run, at = _spread(self.first[self.cell[points]], self.around[self.cell[points]])
        left, cell = points[run], self.b[at]
        for part in _blocks(self.count[cell]):
            run, at = _spread(self.start[cell[part]], self.count[cell[part]])
            i, j = left[part][run], self.order[at]
            close = (self.xs[i] - self.xs[j]) ** 2 + (self.ys[i] - self.ys[j]) ** 2 <= self.limit
            yield i[close], j[close]

    def reached(self, points: np.ndarray, core: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(i, j): ``points`` with the ``core`` points near them; a point that is none itself has fewer than make one."""
        parts = [(points[:0], points[:0])]
        for part in _blocks(self.count[self.cell[points]]):
            run, at = _spread(self.start[self.cell[points[part]]], self.count[self.cell[points[part]]])
            i, j = points[part][run], self.order[at]
            parts.append((i[core[j]], j[core[j]]))
        for i, j in self.near(points):
            parts.append((i[core[j]], j[core[j]]))
        return tuple(np.concatenate(c) for c in zip(*parts, strict=True))

    def joined(self, core: np.ndarray) -> np.ndarray:
        """Per cell the least cell that its ``core`` points reach over steps between near core points."""
        own = self.order[core[self.order]]  # by cell; of core points at one place one is enough
        own = own[np.lexsort((self.ys[own], self.xs[own], self.cell[own]))]
        fresh = np.ones(len(own), bool)
        fresh[1:] = (np.diff(self.cell[own]) != 0) | (np.diff(self.xs[own]) != 0) | (np.diff(self.ys[own]) != 0)
        own = own[fresh]
        x, y, n = self.xs[own], self.ys[own], np.bincount(self.cell[own], minlength=len(self.count))
        start = np.cumsum(n) - n
        held = np.flatnonzero(n)
        box = [np.zeros(len(n), np.int64) for _ in range(4)]
        if len(held):
            for b, f, v in zip(box, (np.minimum, np.maximum, np.minimum, np.maximum), (x, x, y, y), strict=True):
                b[held] = f.reduceat(v, start[held])

        def facing(a, b):
            """Points of cells ``a`` that the rectangles of ``b`` do not rule out, nearest first: (place, first, count)."""
            run, at = _spread(start[a], n[a])
            to = b[run]
            dx, dy = (np.maximum(0, np.maximum(box[k][to] - v[at], v[at] - box[k + 1][to])) for k, v in ((0, x), (2, y)))
            gap = dx * dx + dy * dy
            run, at, gap = (v[gap <= self.limit] for v in (run, at, gap))
            by = np.lexsort((gap, run))
            count = np.bincount(run, minlength=len(a))
            return at[by], np.cumsum(count) - count, count

        once = (self.a < self.b) & (n[self.a] > 0) & (n[self.b] > 0)
        a, b = self.a[once], self.b[once]
        met_a, met_b = [], []
        for part in _blocks(n[a] + n[b]):
            pa, pb = a[part], b[part]
            left, left_at, left_n = facing(pa, pb)
            right, right_at, right_n = facing(pb, pa)
            todo, done, take = np.flatnonzero((left_n > 0) & (right_n > 0)), 0, 1
            while len(todo):
                # the next points of each left cell, twice as many every time, against all of the right one
                run, at = _spread(left_at[todo] + done, np.minimum(take, left_n[todo] - done))
                pair, found = todo[run], np.zeros(len(pa), bool)
                for some in _blocks(right_n[pair]):
                    k, to = _spread(right_at[pair[some]], right_n[pair[some]])
                    i, j = left[at[some]][k], right[to]
                    found[pair[some][k[(x[i] - x[j]) ** 2 + (y[i] - y[j]) ** 2 <= self.limit]]] = True
                met_a.append(pa[found])
                met_b.append(pb[found])
                done, take = done + take, 2 * take
                todo = todo[~found[todo] & (left_n[todo] > done)]
                if len(todo):  # cells that other cells join need no answer
                    label = _roots(len(n), np.concatenate(met_a), np.concatenate(met_b))
                    todo = todo[label[pa[todo]] != label[pb[todo]]]
        return _roots(len(n), np.concatenate([held[:0], *met_a]), np.concatenate([held[:0], *met_b]))


def cluster_rows(ids: np.ndarray, xs: np.ndarray, ys: np.ndarray, eps: int, min_pts: int, border: str) -> tuple[np.ndarray, np.ndarray]:
    """(cluster ids, indices) of the members of all clusters of one point set, in memory that grows with its points and
    not with their near pairs."""
    if not len(ids):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    cells = _Cells(xs, ys, eps)
    n = cells.count[cells.cell]
    few = np.flatnonzero(n < min_pts)  # elsewhere the own cell is enough
    for i, _ in cells.near(few):
        n += np.bincount(i, minlength=len(ids))
    core = n >= min_pts
    root = cells.joined(core)[cells.cell]
    name = np.full(len(cells.count), np.iinfo(np.int64).max)
    np.minimum.at(name, root[core], ids[core])
    label = name[root]
    inner = np.flatnonzero(core)
    found = [(label[inner], inner)]
    if border != "none":
        own, reached = cells.reached(few[~core[few]], core)
        gap = (xs[own] - xs[reached]) ** 2 + (ys[own] - ys[reached]) ** 2 if border == "nearest" else np.zeros(len(own), np.int64)
        to = label[reached]
        by = np.lexsort((to, gap, own))
        own, to = own[by], to[by]
        fresh = np.ones(len(own), bool)
        fresh[1:] = (np.diff(own) != 0) | ((np.diff(to) != 0) if border == "all" else False)
        found.append((to[fresh], own[fresh]))
    return tuple(np.concatenate(c) for c in zip(*found, strict=True))


def cluster_points(ids: np.ndarray, xs: np.ndarray, ys: np.ndarray, eps: int, min_pts: int, border: str) -> list[tuple[int, int]]:
    """(cluster id, index) for the members of all clusters of one point set."""
    cluster, at = cluster_rows(ids, xs, ys, eps, min_pts, border)
    return list(zip(cluster.tolist(), at.tolist(), strict=True))


def _local(eps: int, min_pts: int, border: str):
    def run(rows: pd.DataFrame) -> pd.DataFrame:
        ids, xs, ys = (rows[c].to_numpy(np.int64) for c in ("object_id", "x", "y"))
        cluster, at = cluster_rows(ids, xs, ys, eps, min_pts, border)
        tick = int(rows["tick"].iloc[0])
        return pd.DataFrame({"tick": np.full(len(at), tick, np.int32), "cluster_id": cluster, "object_id": ids[at], "x": xs[at], "y": ys[at]})

    return run


def clusters(members: DataFrame) -> DataFrame:
    """(tick, cluster_id, size, x0, y0, x1, y1): headers of the clusters; points stay in the member table."""
    return members.groupBy("tick", "cluster_id").agg(F.count(F.lit(1)).cast("int").alias("size"), *mbr())


def packed(members: DataFrame, headers: DataFrame | None = None) -> DataFrame:
    """(tick, cluster_id, points): the points of each cluster (of ``headers``, where given) as one array."""
    if headers is not None:
        members = members.join(headers.select("tick", "cluster_id"), ["tick", "cluster_id"], "left_semi")
    return members.groupBy("tick", "cluster_id").agg(F.collect_list(F.struct("x", "y")).alias("points"))


def size_histogram(headers: DataFrame) -> DataFrame:
    return headers.groupBy("size").agg(F.count(F.lit(1)).alias("n"))


def largest(headers: DataFrame, k: int) -> DataFrame:
    """The ``k`` largest clusters of every tick."""
    rank = F.row_number().over(Window.partitionBy("tick").orderBy(F.desc("size"), "cluster_id"))
    return headers.withColumn("rank", rank).where(F.col("rank") <= k)
