"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Seconds are wall time of writing a result into a sink that keeps nothing, with the inputs of a phase already stored, so
that each phase is timed by itself. ``counters`` do not depend on the machine.
"""

from __future__ import annotations

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join(x for x in (ROOT, os.environ.get("PYTHONPATH", "")) if x)


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    from trajcrowd.operators import crowds as cr
    from trajcrowd.operators import gatherings as ga
    from trajcrowd.operators import incremental, metrics, rangesearch, snapshot
    from trajcrowd.plans.fixtures import V, Fixture, events_plane, venue_visits
    from trajcrowd.schema import GatheringParams
    from trajcrowd.sources import planted

    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("OFF")
    seconds, counters = {}, {}

    def timed(name, make):
        t = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.perf_counter() - t, 3)

    f, p = events_plane(sf_dir)
    timed("warm_up", lambda: spark.range(1_000_000).groupBy((F.col("id") % 7).alias("k")).count())
    timed("interpolate", lambda: f._positions(spark, sf_dir))
    pos = f.positions(spark, sf_dir)
    timed("snapshot_local", lambda: snapshot.cluster_members(pos, p.eps, p.min_pts, mode="local"))
    members, strong = f.members(spark, sf_dir, p), f.supported(spark, sf_dir, p)
    counters["positions"], counters["supported_clusters"] = pos.count(), strong.count()
    # discovery: the three pruning ways and the plain one, on venues with many clusters a month
    g, q = venue_visits(sf_dir) if sf_dir.rstrip("/").endswith("sf0.001") else (Fixture("venue_visits", None), V["V8"])
    for name, (fx, px) in {"events": (f, p), "venues": (g, q)}.items():
        m, s = fx.members(spark, sf_dir, px), fx.supported(spark, sf_dir, px)
        for method in ("mbr_gap", "mbr_side", "cell_cover"):
            timed(f"edges_{name}_{method}", lambda m=m, s=s, px=px, method=method: rangesearch.edges(s, m, px.delta, method))
        if name == "events":
            for method in rangesearch.METHODS:
                counters[f"edges_{name}_{method}"] = metrics.range_search_cost(s, m, px.delta, method).first().asDict()
    timed("closed_crowds", lambda: cr.closed_crowds(f.clusters(spark, sf_dir, p), members, p))
    crowds = f.crowds(spark, sf_dir, p)
    for method in ga.METHODS:
        timed(f"detect_events_{method}", lambda method=method: ga.detect(crowds, members, p, method))
    made, points = planted.presence(spark, 64, 64, 120)
    made, points = made.cache(), points.cache()
    made.count(), points.count()
    pp = GatheringParams(1, 1, 1, 6, 3, 18, 60)
    for method in ga.METHODS:
        timed(f"detect_planted_{method}", lambda method=method: ga.detect(made, points, pp, method))
        counters[f"detect_planted_{method}"] = metrics.detect_cost(made, points, pp, method).first().asDict()
    # updates: five equal stretches of ticks, from the state and from scratch
    c, state = f.clusters(spark, sf_dir, p), None
    size = f.grid.n // 5
    for b in range(5):
        new, so_far = F.col("tick").between(b * size, (b + 1) * size - 1), F.col("tick") < (b + 1) * size
        t = time.perf_counter()
        state = incremental.start(c.where(new), members.where(new), p) if state is None else incremental.extend_crowds(state, c.where(new), members.where(new), p, last_tick=(b + 1) * size - 1)
        n = state.crowds().count()
        seconds[f"extend_batch_{b}"] = round(time.perf_counter() - t, 3)
        t = time.perf_counter()
        again = cr.closed_crowds(c.where(so_far), members.where(so_far), p).count()
        seconds[f"recompute_batch_{b}"] = round(time.perf_counter() - t, 3)
        counters[f"crowds_batch_{b}"] = [n, again]
    total = round(sum(v for k, v in seconds.items() if k != "warm_up"), 3)
    print(json.dumps({"metric": "headline queries, total", "value": total, "unit": "sec", "queries": seconds, "counters": counters, "sf": os.path.basename(sf_dir.rstrip("/"))}))
    spark.stop()


if __name__ == "__main__":
    main()
