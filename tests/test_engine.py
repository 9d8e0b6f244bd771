"""The engine on fixtures: equal answers of all ways, invariants, states, streams, sinks, SQL."""

import math
import random

import pandas as pd
import pytest
from pyspark.sql import functions as F

from trajcrowd.functions import bitvec
from trajcrowd.operators import crowds as cr
from trajcrowd.operators import gatherings as ga
from trajcrowd.operators import gridindex, incremental, metrics, patterns, rangesearch, simplify, snapshot, timegrid
from trajcrowd.operators.graph import components
from trajcrowd.plans import examples, sql, workloads
from trajcrowd.plans.api import discover
from trajcrowd.plans.fixtures import V, events_plane
from trajcrowd.sources import planted, sinks
from trajcrowd.sources import trajectories as src
from trajcrowd.streaming import stream
from trajcrowd.schema import GatheringParams, SchemaError, require_schema

SF = "/root/testdata/sf0.001"


def rows(df):
    return sorted(map(tuple, df.collect()), key=str)


@pytest.fixture(scope="module")
def small(spark):
    f, p = events_plane(SF)
    return f, p, f.members(spark, SF, p), f.clusters(spark, SF, p)


def test_smoke_counts(spark, small):
    f, p, members, clusters = small
    assert (clusters.count(), cr.supported(clusters, p.m_c).count()) == (101, 64)
    assert f.crowds(spark, SF, p).count() == 10
    assert f.gatherings(spark, SF, p).count() == 10


def test_scopes(spark):
    f, p = events_plane(SF)[0], V["V7"]
    raw = f.gatherings(spark, SF, p)
    assert [ga.close(raw, s).count() for s in ("crowd", "distinct", "global")] == [5, 3, 2]


def test_distributed_clusters_are_local_clusters(spark, small):
    f, p, _, _ = small
    pos = f.positions(spark, SF)
    for border in snapshot.BORDERS:
        assert rows(snapshot.cluster_members(pos, p.eps, p.min_pts, border, "local")) == rows(snapshot.cluster_members(pos, p.eps, p.min_pts, border, "distributed"))


def test_degenerate_clusters(spark):
    same = spark.createDataFrame([(0, i, 5, 5, False) for i in range(4)] + [(1, 9, 0, 0, False)], "tick int, object_id long, x long, y long, virtual boolean")
    for mode in ("local", "distributed"):
        assert snapshot.cluster_members(same, 10, 4, mode=mode).count() == 4
        assert snapshot.cluster_members(same, 10, 1, mode=mode).count() == 5
        assert snapshot.cluster_members(same, 10, 5, mode=mode).count() == 0
        assert snapshot.cluster_members(same.where("false"), 10, 1, mode=mode).count() == 0


def test_edges_agree(spark, small):
    f, p, members, clusters = small
    strong = cr.supported(clusters, p.m_c)
    want = rows(f.edges(spark, SF, p, "pairwise"))
    assert want
    for method in rangesearch.METHODS[1:]:
        assert rows(f.edges(spark, SF, p, method)) == want
    for method in ("mbr_gap", "mbr_side"):
        assert rows(rangesearch.edges(strong, members, p.delta, method, index="bucket")) == want
    assert rows(rangesearch.edges(strong, members, p.delta, "mbr_side", leaf_bound="window")) == want
    assert rows(rangesearch.edges(strong, members, p.delta, "cell_cover", symmetric=True)) == want
    assert metrics.bound_violations(strong, members).count() == 0


def test_crowded_places_are_compared_once(spark):
    rng = random.Random(5)
    at = [(t, c, 40 * c + rng.randrange(90), rng.randrange(60)) for t in range(3) for c in range(6) for _ in range(12)]
    members = spark.createDataFrame([(t, c, 1000 * c + 100 * i + k, x, y) for k, (t, c, x, y) in enumerate(at) for i in range(5)], "tick int, cluster_id long, object_id long, x long, y long")
    packed = gridindex.packed_cells(members, 40).select(F.aggregate("cells", F.lit(0), lambda n, c: n + F.size(c["points"])).alias("n"))
    assert packed.agg(F.sum("n")).first()[0] == len(set(at))
    places = {}
    for t, c, x, y in at:
        places.setdefault((t, c), set()).add((x, y))
    far = lambda a, b: max(min((x - u) ** 2 + (y - v) ** 2 for u, v in b) for x, y in a)
    clusters = snapshot.clusters(members)
    for delta in (25, 40):
        ahead = {(t, a, b): far(p, q) <= delta**2 for (t, a), p in places.items() for (u, b), q in places.items() if u == t + 1}
        both = {(t, a, b): ok and far(places[t + 1, b], places[t, a]) <= delta**2 for (t, a, b), ok in ahead.items()}
        assert rows(rangesearch.edges(clusters, members, delta, dist="directed")) == sorted((k for k, ok in ahead.items() if ok), key=str)
        assert rows(rangesearch.edges(clusters, members, delta, packable=False)) == sorted((k for k, ok in both.items() if ok), key=str)


def test_components_both_ways(spark):
    rng = random.Random(4)
    made = [(g, rng.randrange(60), rng.randrange(60)) for g in range(3) for _ in range(40)] + [(7, i, i + 1) for i in range(40)]
    df = spark.createDataFrame(made, "g int, a long, b long")
    want = rows(components(df, ["g"]))
    assert want == rows(components(df, ["g"], local_edges=0)) and {r[2] for r in want if r[0] == 7} == {0}


def test_grid_rules_on_random_points():
    rng = random.Random(1)
    for _ in range(4000):
        delta = rng.randrange(3, 400)
        s = gridindex.side(delta)
        a, b = ((rng.randrange(-900, 900), rng.randrange(-900, 900)) for _ in range(2))
        (ax, ay), (bx, by) = ((x // s, y // s) for x, y in (a, b))
        near = (a[0] - b[0]) ** 2 + (a[1] - b[1]) ** 2 <= delta * delta
        assert near or (ax, ay) != (bx, by)
        assert not near or (bx - ax, by - ay) in gridindex.AFFECT
    assert len(gridindex.AFFECT) == 21


def test_engines_agree(spark, small):
    f, p, members, clusters = small
    want = rows(f.crowds(spark, SF, p))
    for options in ({"engine": "sweep", "block": 20}, {"engine": "sql"}, {"prune": True}):
        assert rows(cr.closed_crowds(clusters, members, p, **options)) == want


def test_explosion_is_refused(spark, small):
    f, p, _, _ = small
    with pytest.raises(Exception, match="paths in the component"):
        cr.enumerate_paths(f.edges(spark, SF, p), p.k_c, max_paths=1).collect()


def test_paths_are_listed_in_blocks(monkeypatch):
    monkeypatch.setattr(cr, "PATH_BLOCK", 100)
    full = pd.DataFrame([(t, a, b) for t in range(5) for a in range(4) for b in range(4)], columns=["tick", "src", "dst"])
    found = list(cr.path_blocks(full, 3, cr.MAX_PATHS))
    assert max(map(len, found)) <= 100 and len(set(pd.concat(found)["path"])) == sum(map(len, found)) == 4**6


def test_recursion_is_counted_first_and_has_no_row_limit(spark):
    edge = spark.range(5).select(F.col("id").cast("int").alias("tick"), F.explode(F.sequence(F.lit(0), F.lit(3))).alias("src"))
    edge = edge.withColumn("dst", F.explode(F.sequence(F.lit(0), F.lit(3)))).select("tick", F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"))
    clusters = edge.select("tick", F.col("src").alias("cluster_id")).union(edge.select(F.col("tick") + 1, "dst")).distinct()
    with pytest.raises(cr.PathExplosion, match="4096 paths in the component"):
        cr.closed_crowds_sql(edge, clusters, 3, max_paths=4095)
    before = spark.conf.get("spark.sql.cteRecursionRowLimit")
    spark.conf.set("spark.sql.cteRecursionRowLimit", "1000")
    try:
        assert rows(cr.closed_crowds_sql(edge, clusters, 3)) == rows(cr.enumerate_paths(edge, 3))
        assert spark.conf.get("spark.sql.cteRecursionRowLimit") == "1000"
    finally:
        spark.conf.set("spark.sql.cteRecursionRowLimit", before)


def test_all_crowds_are_counted_without_listing(spark, small):
    f, p, _, clusters = small
    edge, strong = f.edges(spark, SF, p), f.supported(spark, SF, p)
    for k in (2, p.k_c):
        listed = cr.all_crowds(cr.enumerate_paths(edge, k), k).groupBy("length").count()
        assert rows(cr.all_crowds_count(strong, edge, k)) == rows(listed)
    ones = cr.all_crowds_count(strong, edge, 1).where("length = 1")
    assert rows(ones) == [(1, strong.count())]
    # five clusters a tick, all close to all of the next: 5 ** n crowds of n clusters in each place, more than can be listed
    full = spark.range(29).select(F.col("id").cast("int").alias("tick"), F.explode(F.sequence(F.lit(0), F.lit(4))).alias("src"))
    full = full.withColumn("dst", F.explode(F.sequence(F.lit(0), F.lit(4))))
    some = cr.all_crowds_count(strong, full.where("tick < 9"), 3)
    assert some.dtypes == [("length", "bigint"), ("n", "bigint")] and rows(some) == sorted([(n, 5**n * (11 - n)) for n in range(3, 11)], key=str)
    many = cr.all_crowds_count(strong, full, 3)
    assert many.dtypes == [("length", "bigint"), ("n", "string")] and rows(many) == sorted([(n, str(5**n * (31 - n))) for n in range(3, 31)], key=str)


def test_empty_input(spark, small):
    f, p, members, clusters = small
    none = clusters.where("false")
    assert cr.closed_crowds(none, members.where("false"), p).count() == 0
    assert ga.detect(f.crowds(spark, SF, p).where("false"), members, p).count() == 0


def test_interpolation_stays_on_segments(spark):
    grid = timegrid.TickGrid("2024-01-01T00:00:00", 60, 10)
    made = spark.createDataFrame([(1, 30, 0.0, 0.0), (1, 150, 12.0, -6.0), (1, 150, 13.0, 0.0), (2, 60, 5.0, 5.0), (3, 61, 1.0, 1.0)], "object_id long, s int, x double, y double")
    traj = made.select("object_id", F.timestamp_micros((F.lit(grid.origin_us) + F.col("s") * 1_000_000)).alias("ts"), "x", "y")
    got = rows(timegrid.interpolate(traj, grid))
    assert got == sorted([(1, 1, 3000, -1500, True), (2, 1, 9000, -4500, True), (1, 2, 5000, 5000, False)], key=str)
    assert timegrid.interpolate(traj, grid, max_gap=60).count() == 1


def test_simplifier_tolerance():
    import numpy as np

    rng = np.random.default_rng(2)
    x, y = rng.normal(size=200).cumsum(), rng.normal(size=200).cumsum()
    keep = np.flatnonzero(simplify.kept_vertices(x, y, 2.0))
    for a, b in zip(keep[:-1], keep[1:], strict=True):
        for k in range(a, b + 1):
            dx, dy = x[b] - x[a], y[b] - y[a]
            t = min(1, max(0, ((x[k] - x[a]) * dx + (y[k] - y[a]) * dy) / (dx * dx + dy * dy)))
            assert math.hypot(x[k] - x[a] - t * dx, y[k] - y[a] - t * dy) <= 2.0 + 1e-9
    assert len(keep) < 200


def test_clusters_through_segments(spark, small):
    f, p, members, _ = small
    near = simplify.candidates(src.from_events(spark, SF), f.grid, p.eps, p.min_pts, 4.0, 4)
    assert rows(snapshot.cluster_members(f.positions(spark, SF), p.eps, p.min_pts, mode="local", candidates=near)) == rows(members)


def test_states_equal_recomputation(spark, small, tmp_path):
    f, p, members, clusters = small
    want, want_g = incremental.recompute(clusters, members, p)
    part = lambda df, a, b: df.where(F.col("tick").between(a, b))
    state = incremental.stitch([(part(clusters, a, b), part(members, a, b)) for a, b in ((0, 19), (20, 40), (41, 59))], p)
    assert rows(state.crowds()) == rows(want)
    before = incremental.start(part(clusters, 0, 29), part(members, 0, 29), p, last_tick=29)
    incremental.save_state(before, str(tmp_path), 1)
    before = incremental.load_state(spark, str(tmp_path), 1, p)
    with pytest.raises(ValueError):
        incremental.load_state(spark, str(tmp_path), 1, p.but(k_c=9))
    after = incremental.extend_crowds(before, part(clusters, 30, 59), part(members, 30, 59), p, last_tick=59)
    assert rows(after.crowds()) == rows(want)
    old = ga.search(before.crowds(), members, p).where("lo IS NOT NULL")
    fresh = incremental.update_gatherings(before, after, old, members, p)
    kept = old.join(before.final_crowds.select("crowd_id"), "crowd_id", "left_semi")
    assert rows(ga._named(kept.unionByName(fresh).where("lo IS NOT NULL"), after.crowds())) == rows(want_g)


def test_stream_equals_batch(spark, tmp_path):
    f, p = events_plane(SF)
    gap = 3 * 86_400
    traj = src.from_events(spark, SF)
    cuts = [F.lit(f"2024-01-{d:02d}").cast("timestamp") for d in (1, 11, 21, 31)]
    for i in range(3):
        traj.where((F.col("ts") >= cuts[i]) & (F.col("ts") < cuts[i + 1])).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    import os
    files = [x for x in os.listdir(tmp_path / "in") if x.endswith(".parquet")]
    first = {x: spark.read.parquet(str(tmp_path / "in" / x)).agg(F.min("ts")).first()[0] for x in files}
    for n, x in enumerate(sorted(files, key=first.get)):
        os.utime(tmp_path / "in" / x, (1_700_000_000 + n, 1_700_000_000 + n))
    keeper = stream.Keeper(spark, str(tmp_path / "state"), f.grid, p, gap)
    q = stream.run(src.stream_samples(spark, str(tmp_path / "in")), keeper, str(tmp_path / "ck"))
    q.awaitTermination()
    told = keeper.version()
    assert (told["version"], told["late"]) == (3, 0)
    pos = timegrid.interpolate(traj, f.grid, gap).where(F.col("tick") <= told["last_tick"])
    members = snapshot.cluster_members(pos, p.eps, p.min_pts, mode="local")
    want, want_g = incremental.recompute(snapshot.clusters(members), members, p)
    assert rows(keeper.state().crowds()) == rows(want)
    assert rows(keeper.gatherings().drop("provisional")) == rows(want_g)
    keeper.ingest(traj, told["batch"])  # replay
    assert keeper.version() == told
    keeper.ingest(traj.limit(5), told["batch"] + 1)
    assert keeper.version()["late"] == 5


def test_windowed_views(spark, tmp_path):
    src.from_events(spark, SF).coalesce(1).write.parquet(str(tmp_path / "in"))
    for i, view in enumerate((lambda s: stream.moving_density(s, 20.0, "6 hours", "3 hours", "1 day"), lambda s: stream.tick_counts(s, "6 hours", "1 day"), lambda s: stream.presence(s, "12 hours", "1 day"), lambda s: stream.without_repeats(s, "1 day"))):
        q = view(src.stream_samples(spark, str(tmp_path / "in"))).writeStream.format("memory").queryName(f"view{i}").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / f"ck{i}")).start()
        q.awaitTermination()
        assert spark.table(f"view{i}").count() > 0


def test_sinks(spark, small, tmp_path):
    f, p, members, clusters = small
    sinks.write_clusters(clusters, members, str(tmp_path / "db"), ticks=16)
    c, m = sinks.read_clusters(spark, str(tmp_path / "db"), 16, 40, ticks=16)
    assert rows(c.select(*clusters.columns)) == rows(clusters.where("tick BETWEEN 16 AND 40"))
    assert "PartitionFilters: [isnotnull(tick_bucket" in c._jdf.queryExecution().toString()
    sinks.write_json(f.gatherings(spark, SF, p), clusters, str(tmp_path / "json"))
    assert spark.read.json(str(tmp_path / "json")).count() == 10


def test_sql_surface(spark, small):
    f, p, members, clusters = small
    sql.register(spark)
    assert spark.sql("SELECT hamming(-1L), hamming(108L), cluster_gap(0L, 0L, 1L, 1L, 4L, 5L, 6L, 6L)").first()[:] == (64, 4, 25)
    f.positions(spark, SF).withColumns({"eps": F.lit(p.eps), "min_pts": F.lit(p.min_pts)}).createOrReplaceTempView("pos")
    assert rows(spark.sql("SELECT * FROM snapshot_clusters(TABLE(SELECT * FROM pos) PARTITION BY tick)")) == rows(members)
    cr.with_component(f.edges(spark, SF, p)).withColumn("k_c", F.lit(p.k_c)).createOrReplaceTempView("parts")
    assert rows(spark.sql("SELECT * FROM maximal_paths(TABLE(SELECT * FROM parts) PARTITION BY component)")) == rows(f.crowds(spark, SF, p))
    made, m = examples.bit_crowd(spark)
    ga.occurrences(cr.steps(made), m).withColumns({"length": F.lit(8), "k_c": F.lit(3), "k_p": F.lit(3), "m_p": F.lit(3)}).createOrReplaceTempView("occ")
    assert rows(spark.sql("SELECT lo, hi FROM split_crowd(TABLE(SELECT * FROM occ) PARTITION BY crowd_id)")) == [(0, 3)]


def test_planted_truth(spark):
    p = GatheringParams(150, 4, 6, 10, 300, 8, 5)
    pos = planted.positions(spark, ticks=16)
    members = snapshot.cluster_members(pos, p.eps, p.min_pts, mode="local").cache()
    clusters = snapshot.clusters(members)
    found = cr.closed_crowds(clusters, members, p)
    g = ga.close(ga.detect(found, members, p))
    assert metrics.planted_recall(g, planted.truth(spark, 16)).first().covered == 1.0
    # the crossing is a crowd of the same length but no gathering
    assert found.count() == 2 and g.count() == 1
    assert patterns.dense_cells(pos, 1000, 6).where("cx BETWEEN 24 AND 26").count() >= 16


def test_long_signatures(spark):
    made, members = planted.presence(spark, 3, 150, 24)
    p = GatheringParams(1, 1, 1, 5, 3, 5, 8)
    want = rows(ga.detect(made, members, p, "split"))
    assert want and rows(ga.detect(made, members, p, "split_bits")) == want == rows(ga.detect(made, members, p, "split_bits", "rounds"))


def test_updates_share_one_table_of_signatures(spark, monkeypatch):
    rng = random.Random(3)
    at = {(o, t) for o in range(40) for t in range(140) if rng.random() < (0.9 if t % 50 else 0.1)}
    members = spark.createDataFrame([(t, 1, o, 0, 0) for o, t in at], "tick int, cluster_id long, object_id long, x long, y long")
    crowd = lambda name, n: (name, 0, n - 1, n, ">".join(f"{t}:1" for t in range(n)))
    kind = "crowd_id string, start_tick int, end_tick int, length int, path string"
    whole = spark.createDataFrame([crowd("a", 140), crowd("b", 90)], kind)
    words, p = ga.words_of(whole, members), GatheringParams(1, 1, 1, 4, 3, 3, 6)
    for a, b in ((1, 63), (64, 65), (128, 90), (127, 20)):
        cut = spark.createDataFrame([crowd("a", a), crowd("b", b)], kind)
        first = bitvec.first_rows(words, cut.select("crowd_id", "length"))
        assert rows(first.select("crowd_id", "object_id", "w", "bits")) == rows(ga.words_of(cut, members).select("crowd_id", "object_id", "w", "bits"))
        assert rows(ga.search_words(first, p)) == rows(ga.search(cut, members, p))
    read, steps = [], ga.crowd_steps
    monkeypatch.setattr(ga, "crowd_steps", lambda c: read.append(1) or steps(c))
    workloads.update_ratio(spark, "/root/testdata/sf0.001", (4, 8)).collect()
    assert len(read) == 1


def test_discover(spark):
    f, p = events_plane(SF)
    found = discover(src.from_events(spark, SF), f.grid, p)
    assert found.crowds.count() == 10 and found.gatherings.count() == 10
    found.register("d_")
    assert spark.table("d_crowds").count() == 10


def test_schemas(spark):
    with pytest.raises(SchemaError):
        require_schema(spark.range(1), "object_id long")
    with pytest.raises(SchemaError):
        require_schema(spark.range(1), "id int")


def test_monotone_thresholds(spark, small):
    f, p, members, clusters = small
    strong = cr.supported(clusters, p.m_c)
    a, b = (rangesearch.edges(strong, members, d, "mbr_side", index="bucket") for d in (p.delta // 2, p.delta))
    assert a.exceptAll(b).count() == 0
    assert cr.supported(clusters, p.m_c + 2).exceptAll(strong).count() == 0


def test_crowded_ticks_take_memory_for_points_not_for_pairs(monkeypatch):
    """60 copies of every object at its place: 100 million near pairs, which once were held in one array."""
    import tracemalloc

    import numpy as np

    rng = np.random.default_rng(4)
    xs, ys = (np.tile(rng.integers(0, 200, 170), 60) for _ in "xy")
    ids = np.arange(len(xs))
    tracemalloc.start()
    cluster, at = snapshot.cluster_rows(ids, xs, ys, 400, 5, "lowest")
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert set(cluster.tolist()) == {0} and sorted(at.tolist()) == ids.tolist() and peak < 100e6
    # against plain definitions, and whatever the size of a block
    for block in (1 << 20, 5):
        monkeypatch.setattr(snapshot, "PAIR_BLOCK", block)
        for _ in range(60):
            n, eps, least = int(rng.integers(1, 40)), int(rng.integers(1, 12)), int(rng.integers(1, 7))
            ids, xs, ys = rng.permutation(99)[:n], rng.integers(-20, 20, n), rng.integers(-20, 20, n)
            gap = (xs[:, None] - xs) ** 2 + (ys[:, None] - ys) ** 2
            near = gap <= eps * eps
            core = near.sum(1) >= least
            label = np.where(core, ids, 99)
            for _ in range(n):
                label = np.where(core, np.where(near & core, label, 99).min(1), 99)
            inner = {(int(label[k]), k) for k in range(n) if core[k]}
            reach = {k: [(int(gap[k, j]), int(label[j])) for j in range(n) if near[k, j] and core[j]] for k in range(n) if not core[k]}
            want = {
                "none": inner, "all": inner | {(c, k) for k, r in reach.items() for _, c in r},
                "lowest": inner | {(min(c for _, c in r), k) for k, r in reach.items() if r}, "nearest": inner | {(min(r)[1], k) for k, r in reach.items() if r},
            }
            for border, rows_ in want.items():
                assert sorted(snapshot.cluster_points(ids, xs, ys, eps, least, border)) == sorted(rows_)


def test_workers_give_back_what_large_groups_took(spark, monkeypatch):
    """Kernels of ticks, graphs and crowds reach Spark wrapped, and a group of many rows ends with its memory given back."""
    from trajcrowd import runtime
    from trajcrowd.operators import gatherings, graph

    calls = []
    monkeypatch.setattr(runtime, "trim", lambda: calls.append(1))
    assert runtime.tidy(len)(range(runtime.LARGE_GROUP)) == runtime.LARGE_GROUP and calls == [1]
    assert runtime.tidy(len)(range(3)) == 3 and calls == [1]
    wrapped = []
    for module in (snapshot, graph, gatherings):
        monkeypatch.setattr(module, "tidy", lambda f: wrapped.append(f.__qualname__.split(".")[0]) or runtime.tidy(f))
    pos = spark.createDataFrame([(0, i, i, 0, False) for i in range(9)], "tick int, object_id long, x long, y long, virtual boolean")
    members = snapshot.cluster_members(pos, 1, 2, mode="local")
    assert len({r.cluster_id for r in members.collect()}) == 1
    graph.components(spark.createDataFrame([(1, 2)], "a long, b long"), []).collect()
    crowds = spark.createDataFrame([("x", 0, 0, 1, "0:0")], "crowd_id string, start_tick int, end_tick int, length int, path string")
    gatherings.search(crowds, members, GatheringParams(1, 2, 1, 1, 3, 1, 1))
    assert wrapped == ["_local", "_joined", "_local"]
