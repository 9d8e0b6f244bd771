"""The patterns that gatherings are compared with: dense areas, flocks, convoys, swarms, moving clusters.

Pattern tables are (kind, pattern_id, objects, ticks, n_obj, n_ticks), lists as comma-joined text in order.
"""

from __future__ import annotations

import hashlib
import math
from collections import defaultdict

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajcrowd.operators.crowds import _paths, with_component
from trajcrowd.operators.graph import components
from trajcrowd.schema import CROWDS, PATTERNS

#: Candidate sets a search may hold before it refuses to go on.
MAX_SETS = 500_000


def dense_cells(positions: DataFrame, cell: int, min_count: int, merge: bool = False) -> DataFrame:
    """(tick, cx, cy, n): cells of a fixed grid with at least ``min_count`` objects at a tick, whoever they are; with
    ``merge`` also ``region``, the least cell of the touching dense cells it belongs to."""
    at = positions.select("tick", "object_id", F.floor(F.col("x") / cell).alias("cx"), F.floor(F.col("y") / cell).alias("cy"))
    dense = at.groupBy("tick", "cx", "cy").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_count)
    if not merge:
        return dense
    name = lambda x, y: F.struct(x.alias("cx"), y.alias("cy"))
    near = dense.select("tick", name(F.col("cx"), F.col("cy")).alias("a"), F.explode(F.array(*(name(F.col("cx") + i, F.col("cy") + j) for i in (-1, 0, 1) for j in (-1, 0, 1)))).alias("b"))
    own = dense.select("tick", name(F.col("cx"), F.col("cy")).alias("b"))
    region = components(near.join(own, ["tick", "b"]).select("tick", "a", "b"), ["tick"])
    return dense.join(region.select("tick", F.col("node.cx").alias("cx"), F.col("node.cy").alias("cy"), F.col("component").alias("region")), ["tick", "cx", "cy"])


def _rows(kind: str, found) -> pd.DataFrame:
    out = []
    for objects, ticks in sorted(found, key=lambda r: (r[1], r[0])):
        o, t = ",".join(map(str, objects)), ",".join(map(str, ticks))
        out.append((kind, hashlib.sha256(f"{o}|{t}".encode()).hexdigest()[:16], o, t, len(objects), len(ticks)))
    return pd.DataFrame(out, columns=["kind", "pattern_id", "objects", "ticks", "n_obj", "n_ticks"])


def _sets_by_tick(rows: pd.DataFrame) -> dict[int, list[frozenset]]:
    by: dict = defaultdict(lambda: defaultdict(set))
    for t, c, o in zip(rows["tick"].tolist(), rows["cluster_id"].tolist(), rows["object_id"].tolist(), strict=True):
        by[t][c].add(o)
    return {t: [frozenset(s) for s in cs.values()] for t, cs in by.items()}


def companions(by_tick: dict[int, list[frozenset]], min_o: int, k: int) -> list[tuple[tuple, tuple]]:
    """Closed companies: at least ``min_o`` objects in one set at each of at least ``k`` consecutive ticks, where neither
    more objects nor more ticks would do."""
    found: dict[tuple[int, int], set[frozenset]] = defaultdict(set)
    alive: dict[frozenset, int] = {}
    ticks = sorted(by_tick)
    for t in range(ticks[0], ticks[-1] + 2) if ticks else ():
        sets = [s for s in by_tick.get(t, ()) if len(s) >= min_o]
        ahead: dict[frozenset, int] = {}
        for group, since in alive.items():
            whole = False
            for s in sets:
                both = group & s
                if len(both) >= min_o:
                    whole |= both == group
                    ahead[both] = min(since, ahead.get(both, since))
            if not whole and t - since >= k:
                found[since, t - 1].add(group)
        for s in sets:
            ahead[s] = min(t, ahead.get(s, t))
        if len(ahead) > MAX_SETS:
            raise RuntimeError(f"{len(ahead)} candidate groups at tick {t}; raise min_o or k")
        alive = ahead
    rows = [(g, a, b) for (a, b), gs in found.items() for g in gs]
    closed = [r for r in rows if not any(r is not q and r[0] <= q[0] and q[1] <= r[1] and r[2] <= q[2] and (r[0], r[1], r[2]) != q for q in rows)]
    return [(tuple(sorted(g)), tuple(range(a, b + 1))) for g, a, b in closed]


def _linked(members: DataFrame) -> DataFrame:
    """``members`` with a component of objects that ever share a cluster: no pattern of members crosses components."""
    star = members.select("tick", "cluster_id", "object_id").join(members.groupBy("tick", "cluster_id").agg(F.min("object_id").alias("least")), ["tick", "cluster_id"])
    found = components(star.select(F.col("object_id").alias("a"), F.col("least").alias("b")).distinct(), [])
    return members.join(found.select(F.col("node").alias("object_id"), "component"), "object_id")


def convoys(members: DataFrame, min_o: int, k: int) -> DataFrame:
    """Closed convoys: objects that share clusters during ``k`` or more consecutive ticks."""

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        return _rows("convoy", companions(_sets_by_tick(rows), min_o, k))

    return _linked(members).groupBy("component").applyInPandas(run, PATTERNS)


def closed_sets(sets: dict[int, list[frozenset]], min_o: int, min_t: int) -> list[tuple[tuple, tuple]]:
    """Closed swarms: objects with all the ticks at which they share a set, neither of which can grow.

    Clusters of a tick are disjoint, so a group's ticks are the clusters that hold it. Depth first over objects in
    order; a branch ends where ticks run short, or where an earlier object could join without losing a tick.
    """
    home: dict[int, dict[int, int]] = defaultdict(dict)
    for t, groups in sets.items():
        for i, g in enumerate(groups):
            for o in g:
                home[o][t] = i
    objects = sorted(o for o in home if len(home[o]) >= min_t)
    found, seen = [], 0
    stack = [(frozenset(), o, frozenset(home[o].items()), i) for i, o in enumerate(objects)]
    while stack:
        parent, o, places, at = stack.pop()
        seen += 1
        if seen > MAX_SETS:
            raise RuntimeError("too many candidate groups; raise min_o or min_t")
        group = frozenset.intersection(*(sets[t][i] for t, i in places))
        if any(x < o and x not in parent for x in group):
            continue
        if len(group) >= min_o:
            found.append((tuple(sorted(group)), tuple(sorted(t for t, _ in places))))
        for j in range(at + 1, len(objects)):
            if objects[j] not in group:
                both = places & frozenset(home[objects[j]].items())
                if len(both) >= min_t:
                    stack.append((group, objects[j], both, j))
    return sorted(set(found))


def swarms(members: DataFrame, min_o: int, min_t: int) -> DataFrame:
    """Closed swarms: objects that share clusters at ``min_t`` or more ticks, consecutive or not."""

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        return _rows("swarm", closed_sets(_sets_by_tick(rows), min_o, min_t))

    return _linked(members).groupBy("component").applyInPandas(run, PATTERNS)


def discs(ids: list, xs: list, ys: list, radius: float, min_o: int) -> list[frozenset]:
    """Maximal groups of at least ``min_o`` objects within some disc: discs through two objects, or around one."""
    found, r2 = set(), radius * radius * (1 + 1e-9)
    cell: dict = defaultdict(list)
    for i, (x, y) in enumerate(zip(xs, ys, strict=True)):
        cell[math.floor(x / (2 * radius)), math.floor(y / (2 * radius))].append(i)
    for i in range(len(ids)):
        cx, cy = math.floor(xs[i] / (2 * radius)), math.floor(ys[i] / (2 * radius))
        near = [j for a in (-1, 0, 1) for b in (-1, 0, 1) for j in cell.get((cx + a, cy + b), ()) if (xs[i] - xs[j]) ** 2 + (ys[i] - ys[j]) ** 2 <= 4 * r2]
        if len(near) < min_o:
            continue
        centers = [(xs[i], ys[i])]
        for j in near:
            dx, dy = xs[j] - xs[i], ys[j] - ys[i]
            d = math.hypot(dx, dy)
            if j > i and d > 0:
                h = math.sqrt(max(0.0, radius * radius - d * d / 4))
                for s in (-1, 1):
                    centers.append(((xs[i] + xs[j]) / 2 - s * h * dy / d, (ys[i] + ys[j]) / 2 + s * h * dx / d))
        for x, y in centers:
            own = frozenset(ids[j] for j in near if (xs[j] - x) ** 2 + (ys[j] - y) ** 2 <= r2)
            if len(own) >= min_o:
                found.add(own)
    return [g for g in found if not any(g < h for h in found)]


def flocks(positions: DataFrame, radius: float, min_o: int, k: int) -> DataFrame:
    """Flocks: at least ``min_o`` objects within a disc of ``radius`` at each of ``k`` consecutive ticks.

    Discs are found tick by tick in Arrow groups; the groups of discs that share objects are then followed in time.
    """

    def per_tick(rows: pd.DataFrame) -> pd.DataFrame:
        groups = discs(rows["object_id"].tolist(), rows["x"].tolist(), rows["y"].tolist(), radius, min_o)
        out = [(int(rows["tick"].iloc[0]), i, o) for i, g in enumerate(sorted(groups, key=sorted)) for o in sorted(g)]
        return pd.DataFrame(out, columns=["tick", "cluster_id", "object_id"])

    found = positions.select("tick", "object_id", "x", "y").groupBy("tick").applyInPandas(per_tick, "tick int, cluster_id long, object_id long")

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        return _rows("flock", companions(_sets_by_tick(rows), min_o, k))

    return _linked(found).groupBy("component").applyInPandas(run, PATTERNS)


def overlap_edges(members: DataFrame, num: int, den: int) -> DataFrame:
    """(tick, src, dst): clusters of consecutive ticks whose common objects are at least num/den of all their objects."""
    a = members.select("tick", F.col("cluster_id").alias("src"), "object_id")
    b = members.select((F.col("tick") - 1).alias("tick"), F.col("cluster_id").alias("dst"), "object_id")
    size = members.groupBy("tick", "cluster_id").agg(F.count(F.lit(1)).alias("n"))
    common = a.join(b, ["tick", "object_id"]).groupBy("tick", "src", "dst").agg(F.count(F.lit(1)).alias("common"))
    sized = common.join(size.select("tick", F.col("cluster_id").alias("src"), F.col("n").alias("na")), ["tick", "src"]).join(size.select((F.col("tick") - 1).alias("tick"), F.col("cluster_id").alias("dst"), F.col("n").alias("nb")), ["tick", "dst"])
    return sized.where(F.col("common") * den >= num * (F.col("na") + F.col("nb") - F.col("common"))).select("tick", "src", "dst")


def moving_clusters(members: DataFrame, num: int, den: int, k: int, max_paths: int = 1_000_000) -> DataFrame:
    """Chains of at least ``k`` clusters where consecutive ones share num/den of their objects; they may drift."""
    return with_component(overlap_edges(members, num, den)).groupBy("component").applyInPandas(_paths(k, max_paths), CROWDS)


def parted(patterns: DataFrame) -> DataFrame:
    """(kind, pattern_id, tick): the ticks of each pattern."""
    return patterns.select("kind", "pattern_id", F.explode(F.split("ticks", ",").cast("array<int>")).alias("tick"))
