"""The experiments on the given tables. Queries return work counters, which do not depend on the machine; ``timings``
returns seconds for the same sweeps."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from trajcrowd.functions import bitvec
from trajcrowd.operators import crowds as cr
from trajcrowd.operators import gatherings as ga
from trajcrowd.operators import incremental, metrics, patterns, rangesearch, snapshot, timegrid
from trajcrowd.plans.fixtures import V, VENUE_TICKS, main_plane, venue_residents, venue_visits
from trajcrowd.runtime import kept, stored
from trajcrowd.schema import CROWDS, GatheringParams
from trajcrowd.sources import planted
from trajcrowd.sources import trajectories as src


def _sum(frames: Iterable[DataFrame]) -> DataFrame:
    out = None
    for f in frames:
        out = f if out is None else out.unionByName(f)
    return out


def preprocess(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Clusters of every tick, and how many objects they hold."""
    f, p = main_plane(sf_dir)
    return f.clusters(spark, sf_dir, p).groupBy("tick").agg(F.count(F.lit(1)).alias("clusters"), F.sum("size").alias("objects"), F.max("size").alias("largest"))


def _slots(values: list, column: str = "slot") -> Column:
    """The value that stands in each slot."""
    return F.element_at(F.array(*(F.lit(int(v)).cast("long") for v in values)), F.col(column) + 1)


def crowd_vs(spark: SparkSession, sf_dir: str, what: str, values: list, methods=rangesearch.METHODS, fixture=main_plane) -> DataFrame:
    """Counters of crowd discovery for each method and each value of ``m_c``, ``delta`` or ``n_objects`` (the share of
    objects, in per cent). Tables of several values stand side by side and are searched by one plan where the distance
    is the same for all."""
    f, base = fixture(sf_dir)
    if what == "delta":
        members, strong = f.members(spark, sf_dir, base), stored(f.supported(spark, sf_dir, base), "strong")
        rows = [metrics.range_search_cost(strong, members, v, m).withColumn("value", F.lit(int(v)).cast("long")) for v in values for m in methods]
    else:
        if what == "n_objects":
            pos = metrics.side_by_side([(i, timegrid.sample_objects_share(f.positions(spark, sf_dir), v)) for i, v in enumerate(values)])
            members = stored(snapshot.cluster_members(pos, base.eps, base.min_pts, mode="local"), "members")
            strong = stored(cr.supported(snapshot.clusters(members), base.m_c), "strong")
        elif what == "m_c":
            clusters = f.clusters(spark, sf_dir, base)
            members = stored(metrics.side_by_side([(i, f.members(spark, sf_dir, base)) for i in range(len(values))]), "members")
            strong = stored(metrics.side_by_side([(i, cr.supported(clusters, v)) for i, v in enumerate(values)]), "strong")
        else:
            raise ValueError("crowd_vs sweeps m_c, delta or n_objects")
        rows = [metrics.range_search_cost(strong, members, base.delta, m).withColumn("value", _slots(values)) for m in methods]
    return _sum(rows).drop("slot").withColumn("swept", F.lit(what))


def crowd_vs_k_c(spark: SparkSession, sf_dir: str, values: list[int], method: str = "cell_cover") -> DataFrame:
    """What ``k_c`` touches: the search of close clusters does not know it, so its counters (of one run) stand beside
    every value; the paths that are listed, and their clusters, are fewer the longer a crowd must be."""
    f, p = main_plane(sf_dir)
    strong = stored(f.supported(spark, sf_dir, p), "strong")
    edge = stored(rangesearch.edges(strong, f.members(spark, sf_dir, p), p.delta, method), "edges")
    cost = stored(metrics.range_search_cost(strong, f.members(spark, sf_dir, p), p.delta, method), "cost")
    parts = stored(cr.with_component(edge), "parts")
    rows = []
    for v in values:
        listed = parts.groupBy("component").applyInPandas(cr._paths(v, cr.MAX_PATHS), CROWDS)
        rows.append(listed.agg(F.count(F.lit(1)).alias("crowds"), F.coalesce(F.sum("length"), F.lit(0)).alias("clusters_listed")).select(F.lit(v).cast("long").alias("value"), "crowds", "clusters_listed"))
    return _sum(rows).join(F.broadcast(cost.drop("slot"))).withColumn("swept", F.lit("k_c"))  # one row of counters


#: Closed crowds that detection is measured on.
POOL = 1000


def _pool(spark: SparkSession, sf_dir: str, n: int = POOL) -> tuple[DataFrame, DataFrame, GatheringParams]:
    """At most ``n`` closed crowds drawn at random, for detection."""
    f, _ = main_plane(sf_dir)
    p = V["V3"]
    return kept(spark, ("pool", sf_dir, n), lambda: ga.sample_crowds(f.crowds(spark, sf_dir, p), n, 7)), f.members(spark, sf_dir, p), p


def _visits_pool(spark: SparkSession, sf_dir: str, n: int = POOL) -> tuple[DataFrame, DataFrame, GatheringParams]:
    f, p = venue_visits(sf_dir)
    return kept(spark, ("visits-pool", sf_dir, n), lambda: ga.sample_crowds(f.crowds(spark, sf_dir, p), n, 7)), f.members(spark, sf_dir, p), p


def detect_vs(spark: SparkSession, sf_dir: str, what: str, values: list[int], methods=ga.METHODS, pool=_pool) -> DataFrame:
    """Tests and touched words or presences of each detection method for values of ``m_p`` or ``k_p``."""
    crowds, members, base = pool(spark, sf_dir)
    return _sum(metrics.detect_cost(crowds, members, base.but(**{what: v}), m).withColumn("value", F.lit(v).cast("long")) for v in values for m in methods).withColumn("swept", F.lit(what))


def detect_vs_length(spark: SparkSession, sf_dir: str, lengths: list[int], methods=("exhaustive", "split", "split_bits")) -> DataFrame:
    """The same on the residents' crowds, cut to their first clusters, of each length, and for short ones the search
    without memory."""
    f, _ = venue_residents(sf_dir)
    p = V["V10"]
    crowds, members = f.crowds(spark, sf_dir, p), f.members(spark, sf_dir, p)
    rows = []
    for n in lengths:
        path = F.array_join(F.slice(F.split("path", ">"), 1, n), ">")
        cut = crowds.where(F.col("length") >= n).select(F.substring(F.sha2(path, 256), 1, 16).alias("crowd_id"), "start_tick", (F.col("start_tick") + n - 1).alias("end_tick"), F.lit(n).alias("length"), path.alias("path")).distinct()
        runs = [(m, "never", True) for m in methods] + ([("exhaustive", "first_length", False)] if n <= 16 else [])
        for m, stop, memo in runs:
            rows.append(metrics.detect_cost(cut, members, p.but(k_p=max(2, n // 3)), m, stop, memo).withColumn("value", F.lit(n).cast("long")).withColumn("method", F.lit(m if memo else "exhaustive_literal")))
    return _sum(rows).withColumn("swept", F.lit("length"))


def _pairs(clusters: DataFrame) -> DataFrame:
    """One row: clusters, and pairs of clusters of consecutive ticks, that a search over them starts from."""
    per = clusters.groupBy("tick").agg(F.count(F.lit(1)).alias("n"))
    met = per.join(per.select((F.col("tick") - 1).alias("tick"), F.col("n").alias("m")), "tick", "left")
    return met.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("clusters"), F.coalesce(F.sum(F.col("n") * F.col("m")), F.lit(0)).alias("pairs"))


def append_days(spark: SparkSession, sf_dir: str, batches: int = 5, fixture=main_plane, first: int | None = None) -> DataFrame:
    """After each batch of ticks: clusters and pairs of clusters that the extension and the recomputation search, counted
    on the tables that each of them reads, and the crowds that each of them then knows. The first batch may be longer."""
    f, p = fixture(sf_dir)
    c, m = f.clusters(spark, sf_dir, p), f.members(spark, sf_dir, p)
    ticks = f.grid.n if f.grid else VENUE_TICKS
    head = first or ticks // batches
    size, rows, state = (ticks - head) // (batches - 1), [], None
    for b in range(batches):
        lo, last = (0, head - 1) if b == 0 else (head + (b - 1) * size, head + b * size - 1)
        new, so_far = F.col("tick").between(lo, last), F.col("tick") <= last
        strong = cr.supported(c.where(new), p.m_c)
        read = strong if state is None else strong.select("tick", "cluster_id").union(state.last_clusters.select("tick", "cluster_id"))
        searched = _pairs(read).select(F.col("clusters").alias("clusters_extended"), F.col("pairs").alias("pairs_extended"))
        state = incremental.start(c.where(new), m.where(new), p, last_tick=last) if state is None else incremental.extend_crowds(state, c.where(new), m.where(new), p, last_tick=last)
        whole, _ = incremental.recompute_crowds(c.where(so_far), m.where(so_far), p)
        again = _pairs(cr.supported(c.where(so_far), p.m_c)).select(F.col("clusters").alias("clusters_from_scratch"), F.col("pairs").alias("pairs_from_scratch"))
        known = state.crowds().agg(F.count(F.lit(1)).alias("crowds_extended"))
        scratch = whole.agg(F.count(F.lit(1)).alias("crowds_from_scratch"))
        rows.append(searched.join(again).join(known).join(scratch).withColumn("batch", F.lit(b)))  # one row each
    return _sum(rows)


def _prefixes_of(crowds: DataFrame, share: Column, k_c: int) -> tuple[DataFrame, DataFrame]:
    """(crowds as grown from their first part, those first parts that are crowds)."""
    cut = F.floor(F.col("length") * share).cast("int")
    grown = crowds.withColumn("old_length", cut).withColumn("was_crowd", cut >= k_c).withColumn("old_id", F.col("crowd_id"))
    old = grown.where("was_crowd").select("crowd_id", "start_tick", (F.col("start_tick") + cut - 1).alias("end_tick"), F.col("old_length").alias("length"), F.array_join(F.slice(F.split("path", ">"), F.lit(1), cut), ">").alias("path"))
    return grown, old


def update_ratio(spark: SparkSession, sf_dir: str, tenths: tuple[int, ...] = (2, 4, 6, 8), fixture=venue_visits, params: GatheringParams | None = None) -> DataFrame:
    """Tests and words of an update against detection from scratch where the old crowd was r tenths of the new one. All
    searches share one stored table of signatures, of which an old crowd has the first bits."""
    f, p = fixture(sf_dir)
    p = params or p
    crowds, members = f.crowds(spark, sf_dir, p), f.members(spark, sf_dir, p)
    rows = []
    work = lambda df: df.groupBy("crowd_id").agg(F.max("tests").alias("t"), F.max("words").alias("w"), F.count("lo").alias("n")).agg(*(F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in "twn"))
    words = stored(ga.words_of(crowds, members), "words")
    whole = stored(work(ga.search_words(words, p)), "whole").withColumnsRenamed({"t": "scratch_tests", "w": "scratch_words", "n": "scratch_found"})
    for r in tenths:
        grown, old = _prefixes_of(crowds, F.lit(r / 10), p.k_c)
        known = ga.search_words(bitvec.first_rows(words, old.select("crowd_id", "length")), p).where("lo IS NOT NULL")
        fresh = work(incremental.update_search(grown, known, members, p, words)).withColumnsRenamed({"t": "update_tests", "w": "update_words", "n": "update_found"})
        rows.append(fresh.join(whole).withColumn("tenths", F.lit(r)))  # one row each
    return _sum(rows)


def incremental_equal(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Crowds and gatherings known after an update in two halves, for other thresholds than the usual ones, and rows in
    which they differ from detection from scratch (none)."""
    f, base = main_plane(sf_dir)
    half, rows = f.grid.n // 2, []
    for what, v in (("m_c", base.m_c + 2), ("delta", base.delta * 3 // 4), ("k_c", base.k_c + 1), ("m_p", base.m_p + 1), ("k_p", base.k_p - 1)):
        p = base.but(**{what: max(1, v)})
        c, m = f.clusters(spark, sf_dir, p), f.members(spark, sf_dir, p)
        before = incremental.start(c.where(F.col("tick") < half), m.where(F.col("tick") < half), p, last_tick=half - 1)
        after = incremental.extend_crowds(before, c.where(F.col("tick") >= half), m.where(F.col("tick") >= half), p, last_tick=f.grid.n - 1)
        known = ga.search(before.crowds(), m, p).where("lo IS NOT NULL")
        fresh = incremental.update_gatherings(before, after, known, m, p)
        final = known.join(before.final_crowds.select("crowd_id"), "crowd_id", "left_semi")
        got = stored(ga._named(final.unionByName(fresh).where("lo IS NOT NULL"), after.crowds()), "updated")
        crowds, want = incremental.recompute(c, m, p)
        differ = metrics.set_diff(got, want).agg(F.count(F.lit(1)).alias("differ"))
        n = after.crowds().agg(F.count(F.lit(1)).alias("crowds")).join(got.agg(F.count(F.lit(1)).alias("gatherings"))).join(differ)  # one row each
        rows.append(n.select(F.lit(what).alias("changed"), "crowds", "gatherings", "differ"))
    return _sum(rows)


def by_period(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Crowds, gatherings, swarms and convoys per day by period of the day."""
    f, p = main_plane(sf_dir)
    members = f.members(spark, sf_dir, p)
    few = patterns.swarms(members, p.m_c // 2, 4).union(patterns.convoys(members, p.m_c // 2, 3))
    ticks = metrics.spans(f.crowds(spark, sf_dir, p), "crowd").union(metrics.spans(f.gatherings(spark, sf_dir, p), "gathering")).union(patterns.parted(few))
    return metrics.by_period(ticks, f.grid)


def by_condition(spark: SparkSession, sf_dir: str) -> DataFrame:
    f, p = main_plane(sf_dir)
    members = f.members(spark, sf_dir, p)
    few = patterns.swarms(members, p.m_c // 2, 4).union(patterns.convoys(members, p.m_c // 2, 3))
    ticks = metrics.spans(f.crowds(spark, sf_dir, p), "crowd").union(metrics.spans(f.gatherings(spark, sf_dir, p), "gathering")).union(patterns.parted(few))
    return metrics.by_condition(ticks, f.grid, src.day_conditions(spark, sf_dir))


PLANTED = GatheringParams(150, 4, 6, 10, 300, 8, 5)


def case_study(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What each pattern says about a jam, a crossing of passers-by and a travelling convoy."""
    pos = kept(spark, ("planted",), lambda: planted.positions(spark))
    members = kept(spark, ("planted-members",), lambda: snapshot.cluster_members(pos, PLANTED.eps, PLANTED.min_pts, mode="local"))
    clusters = snapshot.clusters(members)
    crowds = kept(spark, ("planted-crowds",), lambda: cr.closed_crowds(clusters, members, PLANTED))
    found = ga.close(ga.detect(crowds, members, PLANTED))
    at = members.groupBy("tick", "cluster_id").agg(F.avg("x").alias("x"), F.avg("y").alias("y"))
    where = lambda df: cr.steps(df.select(F.col("path").alias("crowd_id"), "path")).where("pos = 0").join(at, ["tick", "cluster_id"])
    spot = F.when(F.col("y") > 15_000, "convoy").when(F.col("x") > 15_000, "crossing").otherwise("jam")
    dense = patterns.dense_cells(pos, 1000, 6).select((F.col("cx") * 1000).alias("x"), (F.col("cy") * 1000).alias("y"))
    companies = patterns.convoys(members, 6, 10).select(F.split("objects", ",")[0].cast("long").alias("o"))
    rows = [
        dense.where("y < 50000").select(F.lit("dense_area").alias("pattern"), F.when((F.col("y") > 15_000), "convoy").when(F.col("x") > 15_000, "crossing").otherwise("jam").alias("event")),
        where(crowds).select(F.lit("crowd").alias("pattern"), spot.alias("event")),
        where(found).select(F.lit("gathering").alias("pattern"), spot.alias("event")),
        companies.select(F.lit("convoy").alias("pattern"), F.when(F.col("o") < 100_000, "jam").when(F.col("o") < 200_000, "crossing").otherwise("convoy").alias("event")),
    ]
    return _sum(rows).groupBy("pattern", "event").agg(F.count(F.lit(1)).alias("n"))


def recall(spark: SparkSession, sf_dir: str) -> DataFrame:
    pos = kept(spark, ("planted",), lambda: planted.positions(spark))
    members = kept(spark, ("planted-members",), lambda: snapshot.cluster_members(pos, PLANTED.eps, PLANTED.min_pts, mode="local"))
    crowds = kept(spark, ("planted-crowds",), lambda: cr.closed_crowds(snapshot.clusters(members), members, PLANTED))
    return metrics.planted_recall(ga.close(ga.detect(crowds, members, PLANTED)), planted.truth(spark))


def timings(spark: SparkSession, sf_dir: str, what: str, values: list, methods=rangesearch.METHODS, repeat: int = 3) -> list[tuple]:
    """[(swept, value, method, seconds)] of edge search with supported clusters and points already stored."""
    f, base = main_plane(sf_dir)
    out = []
    for v in values:
        p = base.but(**{what: v})
        members, strong = f.members(spark, sf_dir, p), stored(f.supported(spark, sf_dir, p), "strong")
        for m in methods:
            out.append((what, v, m, metrics.timed(lambda s=strong, x=members, d=p.delta, m=m: rangesearch.edges(s, x, d, m), repeat)))
    return out


#: Values of the sweeps around the thresholds of the main fixture, and those on venues; shares of objects in per cent.
SHARES = [20, 40, 60, 80, 100]
VENUE_M_C, VENUE_DELTA = [10, 15, 20, 25], [20, 40, 60, 80]
COMMITMENT = list(range(2, 9))


def plane_m_c(sf_dir: str) -> list[int]:
    v = main_plane(sf_dir)[1].m_c
    return [v + d for d in ((-2, 0, 2, 4, 7) if v > 4 else (-1, 0, 1, 2, 4))]


def plane_delta(sf_dir: str) -> list[int]:
    v = main_plane(sf_dir)[1].delta
    return [v * k // 4 for k in (2, 3, 4, 5, 6)]


QUERIES = {
    "w0_preprocess": preprocess,
    "w2_by_condition_all_kinds": by_condition,
    "w3_crowd_vs_m_c": lambda s, d: crowd_vs(s, d, "m_c", plane_m_c(d)),
    "w3_crowd_vs_m_c_venues": lambda s, d: crowd_vs(s, d, "m_c", VENUE_M_C, fixture=venue_visits),
    "w4_crowd_vs_delta": lambda s, d: crowd_vs(s, d, "delta", plane_delta(d)),
    "w4_crowd_vs_delta_venues": lambda s, d: crowd_vs(s, d, "delta", VENUE_DELTA, fixture=venue_visits),
    "w5_crowd_vs_objects": lambda s, d: crowd_vs(s, d, "n_objects", SHARES),
    "w5_crowd_vs_objects_venues": lambda s, d: crowd_vs(s, d, "n_objects", SHARES, fixture=venue_visits),
    "w6_crowd_vs_k_c": lambda s, d: crowd_vs_k_c(s, d, [4, 8, 12]),
    "w7_detect_vs_m_p": lambda s, d: detect_vs(s, d, "m_p", COMMITMENT),
    "w7_detect_vs_m_p_visits": lambda s, d: detect_vs(s, d, "m_p", COMMITMENT, pool=_visits_pool),
    "w8_detect_vs_k_p": lambda s, d: detect_vs(s, d, "k_p", COMMITMENT),
    "w8_detect_vs_k_p_visits": lambda s, d: detect_vs(s, d, "k_p", COMMITMENT, pool=_visits_pool),
    "w9_detect_vs_length": lambda s, d: detect_vs_length(s, d, [8, 10, 16, 24, 32, 48, 64]),
    "w10_append_days": append_days,
    "w10_append_months": lambda s, d: append_days(s, d, 5, venue_visits, 43),
    "w11_update_ratio": update_ratio,
    "w11_update_ratio_residents": lambda s, d: update_ratio(s, d, fixture=venue_residents, params=V["V10"]),
    "w12_incremental_equal": incremental_equal,
    "w13_case_study": case_study,
    "w13_recall": recall,
}
