"""Measures: pattern counts by context, conversion, run time, speed-ups, work counters, differences between results."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajcrowd.functions.geometry import hausdorff2_packed, mbr_gap2, mbr_side2, rect
from trajcrowd.operators import gatherings as ga
from trajcrowd.operators import gridindex, rangesearch
from trajcrowd.operators.snapshot import packed
from trajcrowd.operators.timegrid import TickGrid
from trajcrowd.schema import GatheringParams

#: Hours of the day that each period covers; the hour that none covers is "uncovered".
PERIODS = {"peak": (6, 7, 8, 9, 17, 18, 19), "work": (10, 11, 12, 13, 14, 15, 16), "casual": (20, 21, 22, 23, 0, 1, 2, 3, 4)}


def period_of(hour):
    out = F.lit("uncovered")
    for label, hours in PERIODS.items():
        out = F.when(hour.isin(*hours), F.lit(label)).otherwise(out)
    return out


def spans(patterns: DataFrame, kind: str) -> DataFrame:
    """(kind, pattern_id, tick) of crowds or gatherings."""
    name = F.substring(F.sha2("path", 256), 1, 16)
    return patterns.select(F.lit(kind).alias("kind"), name.alias("pattern_id"), F.explode(F.sequence("start_tick", "end_tick")).alias("tick"))


def with_context(ticks: DataFrame, grid: TickGrid) -> DataFrame:
    """(kind, pattern_id, day, period) of every hour that a pattern's ticks cover, each once. A tick covers the time up to
    the next one."""
    us = F.lit(grid.origin_us) + F.col("tick") * F.lit(grid.step_us)
    hours = F.explode(F.sequence(F.floor(us / 3_600_000_000), F.floor((us + grid.step_us - 1) / 3_600_000_000)))
    at = ticks.select("kind", "pattern_id", hours.alias("h"))
    return at.select("kind", "pattern_id", F.date_add(F.lit("1970-01-01").cast("date"), F.floor(F.col("h") / 24).cast("int")).alias("day"), period_of(F.pmod("h", F.lit(24)).cast("int")).alias("period")).distinct()


def by_period(ticks: DataFrame, grid: TickGrid) -> DataFrame:
    """(kind, period, n, per_day): patterns that touch a period, each counted in every period it touches."""
    days = max(1, round(grid.step * grid.n / 86_400))
    n = with_context(ticks, grid).groupBy("kind", "period").agg(F.count_distinct("pattern_id").alias("n"))
    return n.withColumn("per_day", F.round(F.col("n") / days, 6))


def by_condition(ticks: DataFrame, grid: TickGrid, conditions: DataFrame) -> DataFrame:
    """(kind, label, n, days, per_day): patterns per day of each group of days; a pattern counts on every day it touches."""
    touched = with_context(ticks, grid).select("kind", "pattern_id", "day").distinct()
    n = touched.join(F.broadcast(conditions), "day").groupBy("kind", "label").agg(F.count(F.lit(1)).alias("n"))  # a row per day
    days = conditions.groupBy("label").agg(F.count(F.lit(1)).alias("days"))
    return n.join(F.broadcast(days), "label").select("kind", "label", "n", "days", F.round(F.col("n") / F.col("days"), 6).alias("per_day"))


def cube(ticks: DataFrame, grid: TickGrid, conditions: DataFrame) -> DataFrame:
    """Distinct patterns by kind, period and condition with all totals."""
    at = with_context(ticks, grid).join(F.broadcast(conditions), "day")
    return at.cube("kind", "period", "label").agg(F.count_distinct("kind", "pattern_id").alias("n")).select(F.coalesce("kind", F.lit("*")).alias("kind"), F.coalesce("period", F.lit("*")).alias("period"), F.coalesce("label", F.lit("*")).alias("label"), "n")


def conversion(counts: DataFrame, by: str) -> DataFrame:
    """Share of crowds that hold gatherings, from counts by kind and a context column."""
    wide = counts.groupBy(by).agg(F.sum(F.when(F.col("kind") == "crowd", F.col("n"))).alias("crowds"), F.sum(F.when(F.col("kind") == "gathering", F.col("n"))).alias("gatherings"))
    return wide.select(by, F.coalesce("crowds", F.lit(0)).alias("crowds"), F.coalesce("gatherings", F.lit(0)).alias("gatherings"), F.round(F.coalesce("gatherings", F.lit(0)) / F.col("crowds"), 6).alias("ratio"))


def timed(make: Callable[[], DataFrame], repeat: int = 3, warm: bool = True) -> float:
    """Median seconds of running a result into a sink that keeps nothing."""
    took = []
    for i in range(repeat + warm):
        t = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        if i or not warm:
            took.append(time.perf_counter() - t)
    return sorted(took)[len(took) // 2]


def speedup(seconds: dict[str, float], base: str) -> dict[str, float]:
    return {k: seconds[base] / v for k, v in seconds.items() if v}


def set_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows that one side has more often than the other: none where results agree."""
    b = b.select(*a.columns)
    return a.exceptAll(b).withColumn("side", F.lit("left")).union(b.exceptAll(a).withColumn("side", F.lit("right")))


def bounds(clusters: DataFrame, members: DataFrame) -> DataFrame:
    """(tick, src, dst, gap2, side2, back2, h2) for all pairs of clusters of consecutive ticks."""
    points = packed(members, clusters)
    a = clusters.select("tick", F.col("cluster_id").alias("src"), rect().alias("q")).join(points.select("tick", F.col("cluster_id").alias("src"), F.col("points").alias("p")), ["tick", "src"])
    b = clusters.select("tick", F.col("cluster_id").alias("dst"), rect().alias("m")).join(points.select("tick", F.col("cluster_id").alias("dst"), F.col("points").alias("r")), ["tick", "dst"]).withColumn("tick", F.col("tick") - 1)
    q, m = F.col("q"), F.col("m")
    return a.join(b, "tick").select("tick", "src", "dst", mbr_gap2(q, m).alias("gap2"), mbr_side2(q, m).alias("side2"), mbr_side2(m, q).alias("back2"), hausdorff2_packed(F.col("p"), F.col("r")).alias("h2"))


def bound_violations(clusters: DataFrame, members: DataFrame) -> DataFrame:
    """Pairs against least distance <= side distance <= Hausdorff distance: none."""
    return bounds(clusters, members).where((F.col("gap2") > F.col("side2")) | (F.col("side2") > F.col("h2")) | (F.col("gap2") > F.col("back2")) | (F.col("back2") > F.col("h2")))


#: Ticks between two tables that are searched together as if they were one; no method joins ticks that far apart.
STRIDE = 1 << 20


def side_by_side(tables: list[tuple[int, DataFrame]]) -> DataFrame:
    """The rows of all tables with ticks shifted so that table ``i`` stands at ``i`` strides: one plan searches them all."""
    out = None
    for i, df in tables:
        moved = df.withColumn("tick", (F.col("tick") + i * STRIDE).cast("int"))
        out = moved if out is None else out.unionByName(moved)
    return out


def range_search_cost(clusters: DataFrame, members: DataFrame, delta: int, method: str, index: str = "bucket") -> DataFrame:
    """(slot, method, pairs, candidates, exact, points, edges), one row per table that stands side by side (one, slot 0,
    where there is but one): cluster pairs of consecutive ticks, candidates after pruning, pairs for which distances are
    computed, point distances at most needed for them, and edges.

    For the grid, pairs with equal cell lists need no distance, and of the others only points of cells that one side
    alone occupies, against points in the cells around.
    """
    slot = F.floor(F.col("tick") / STRIDE).cast("int").alias("slot")
    count = lambda df, name, what=F.count(F.lit(1)): df.groupBy(slot).agg(what.alias(name))
    size = clusters.select("tick", "cluster_id", F.col("size").cast("long").alias("size"))
    # numbers of clusters per tick, not the pairs themselves
    per = size.groupBy("tick").agg(F.count(F.lit(1)).alias("n"))
    pairs = per.join(per.select((F.col("tick") - 1).alias("tick"), F.col("n").alias("m")), "tick")
    left = rangesearch.candidates(clusters, members, delta, method, **({} if method in ("pairwise", "cell_cover") else {"index": index}))
    own = members.join(clusters.select("tick", "cluster_id"), ["tick", "cluster_id"], "left_semi")
    if method == "cell_cover":
        cell = gridindex.cells(own, delta)
        edge = gridindex.refine(left, own, delta)
        lists = gridindex.cell_lists(cell)
        c = left.join(lists.select("tick", F.col("cluster_id").alias("src"), F.col("cells").alias("sc")), ["tick", "src"]).join(lists.select((F.col("tick") - 1).alias("tick"), F.col("cluster_id").alias("dst"), F.col("cells").alias("dc")), ["tick", "dst"])
        open_ = c.where("sc <> dc")
        n = cell.select("tick", "cluster_id", F.struct("cx", "cy").alias("cell"), "n")
        way = lambda df, me, you, mine, yours, step: df.select((F.col("tick") + step).alias("tick"), F.col(me).alias("cluster_id"), (F.col("tick") + 1 - step).alias("u"), F.col(you).alias("other"), F.explode(F.array_except(mine, yours)).alias("cell"))
        diff = way(open_, "src", "dst", "sc", "dc", 0).union(way(open_, "dst", "src", "dc", "sc", 1)).join(n, ["tick", "cluster_id", "cell"])
        around = diff.withColumn("c", F.explode(gridindex.affect(F.col("cell.cx"), F.col("cell.cy")))).select("tick", "n", "u", "other", F.struct("c.cx", "c.cy").alias("cell"))
        met = around.join(n.select(F.col("tick").alias("u"), F.col("cluster_id").alias("other"), "cell", F.col("n").alias("m")), ["u", "other", "cell"])
        work = count(met, "points", F.sum(F.col("n").cast("long") * F.col("m")))
        exact = count(open_, "exact")
    else:
        edge = rangesearch.exact(left, clusters, members, delta)
        sized = left.join(size.select("tick", F.col("cluster_id").alias("src"), F.col("size").alias("a")), ["tick", "src"]).join(size.select((F.col("tick") - 1).alias("tick"), F.col("cluster_id").alias("dst"), F.col("size").alias("b")), ["tick", "dst"])
        work = count(sized, "points", F.sum(F.col("a") * F.col("b")))
        exact = count(left, "exact")
    out = per.select(slot).distinct()
    for name, df in (("pairs", count(pairs, "pairs", F.sum(F.col("n") * F.col("m")))), ("candidates", count(left, "candidates")), ("exact", exact), ("points", work), ("edges", count(edge, "edges"))):
        out = out.join(F.broadcast(df), "slot", "left").withColumn(name, F.coalesce(name, F.lit(0)).cast("long"))  # a row per table
    return out.select("slot", F.lit(method).alias("method"), "pairs", "candidates", "exact", "points", "edges")


def detect_cost(crowds: DataFrame, members: DataFrame, p: GatheringParams, method: str, stop: str = "never", memo: bool = True) -> DataFrame:
    """One row: crowds, tests, words or presences touched, gatherings found."""
    found = ga.search(crowds, members, p, method, stop, memo)
    per = found.groupBy("crowd_id").agg(F.max("tests").alias("tests"), F.max("words").alias("words"), F.count("lo").alias("found"))
    return per.agg(F.count(F.lit(1)).alias("crowds"), F.sum("tests").alias("tests"), F.sum("words").alias("words"), F.sum("found").alias("found")).select(F.lit(method).alias("method"), "crowds", "tests", "words", "found")


def planted_recall(found: DataFrame, planted: DataFrame) -> DataFrame:
    """Per planted event (event, start_tick, end_tick, objects): the largest share of its ticks that a found gathering
    covers with at least one of its objects."""
    g = found.select("path", F.col("start_tick").alias("a"), F.col("end_tick").alias("b"), F.transform(F.split("participators", ","), lambda x: x.cast("long")).alias("par"))
    met = planted.join(g, (F.col("a") <= F.col("end_tick")) & (F.col("b") >= F.col("start_tick")) & F.arrays_overlap("par", "objects"), "left")
    share = (F.least("b", "end_tick") - F.greatest("a", "start_tick") + 1) / (F.col("end_tick") - F.col("start_tick") + 1)
    return met.groupBy("event").agg(F.round(F.coalesce(F.max(share), F.lit(0.0)), 6).alias("covered"))


def suggest_params(clusters: DataFrame, positions: DataFrame) -> DataFrame:
    """Approximate quartiles of cluster sizes and number of objects, as hints for thresholds."""
    size = clusters.agg(F.percentile_approx("size", F.array(F.lit(0.25), F.lit(0.5), F.lit(0.75))).alias("sizes"))
    return size.join(positions.agg(F.approx_count_distinct("object_id").alias("objects")))
