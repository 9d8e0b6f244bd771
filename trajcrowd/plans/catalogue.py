"""Registered queries of the trajectory engine, each with independent SQL where SQL can say it.

Results leave with whole numbers as BIGINT, truth values as 0 and 1, lists as text, reals rounded to six places.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from trajcrowd.functions import bitvec, geometry
from trajcrowd.operators import crowds as cr
from trajcrowd.operators import gatherings as ga
from trajcrowd.operators import gridindex, incremental, metrics, patterns, rangesearch, simplify, snapshot, timegrid
from trajcrowd.plans import examples, oracles, workloads
from trajcrowd.plans.fixtures import SIX_HOURS, TWELVE_HOURS, V, Fixture, main_plane, order_plane, venue_residents, venue_visits
from trajcrowd.runtime import kept
from trajcrowd.schema import GatheringParams
from trajcrowd.sources import trajectories as src

Query = Callable[[SparkSession, str], DataFrame]
_QUERIES: dict[str, Query] = {}
_ORACLES: dict[str, str] = {}


def flat(df: DataFrame) -> DataFrame:
    kinds = {"int": "bigint", "smallint": "bigint", "boolean": "bigint"}
    return df.select(*(F.col(c).cast(kinds[t]).alias(c) if t in kinds else F.col(c) for c, t in df.dtypes))


def register(name: str, oracle: str | None = None):
    def add(f: Query) -> Query:
        _QUERIES[name] = lambda spark, sf_dir: flat(f(spark, sf_dir))
        if oracle is not None:
            _ORACLES[name] = oracle
        return f

    return add


PLANE = oracles.plane_chain()
P1 = V["V1"]
RESIDENTS = oracles.venue_chain(V["V11"], "l_suppkey", "n_regionkey")
LONG = oracles.venue_chain(V["V10"], "l_suppkey", "n_regionkey")
VISITS = oracles.venue_chain(V["V8"], "o_custkey", "s_nationkey")
big = lambda *cols: ", ".join(f"CAST({c} AS BIGINT) AS {c.split('.')[-1]}" for c in cols)


def sql(final: str, chain: dict[str, str] = PLANE) -> str:
    return oracles.query(chain, final)


# Time grid


@register("grid_positions_f1", sql(f"SELECT {big('tick', 'object_id', 'x', 'y', 'virtual')} FROM pos"))
def grid_positions(spark, sf_dir):
    return main_plane(sf_dir)[0].positions(spark, sf_dir)


@register("grid_positions_observed_f2", sql(f"SELECT {big('tick', 'object_id', 'x', 'y', 'virtual')} FROM pos", oracles.venue_positions("o_custkey", "s_nationkey")))
def observed_positions(spark, sf_dir):
    return venue_visits(sf_dir)[0].positions(spark, sf_dir)


@register("observed_mean", f"SELECT CAST((epoch_us(ts) - {SIX_HOURS.origin_us}) // {SIX_HOURS.step_us} AS BIGINT) AS tick, user_id AS object_id, count(*) AS samples FROM events WHERE (epoch_us(ts) - {SIX_HOURS.origin_us}) // {SIX_HOURS.step_us} BETWEEN 0 AND 119 GROUP BY 1, 2")
def observed_mean(spark, sf_dir):
    traj = src.from_events(spark, sf_dir)
    mean = timegrid.observed(traj, SIX_HOURS, "mean").select("tick", "object_id")
    n = traj.select(F.floor((F.unix_micros("ts") - SIX_HOURS.origin_us) / SIX_HOURS.step_us).cast("int").alias("tick"), "object_id").groupBy("tick", "object_id").agg(F.count(F.lit(1)).alias("samples"))
    return mean.join(n, ["tick", "object_id"])


@register("lifespans", "SELECT user_id AS object_id, epoch_us(min(ts)) AS first_us, epoch_us(max(ts)) AS last_us, count(*) AS samples FROM events GROUP BY user_id")
def lifespans(spark, sf_dir):
    return timegrid.lifespans(src.from_events(spark, sf_dir)).select("object_id", F.unix_micros("first_ts").alias("first_us"), F.unix_micros("last_ts").alias("last_us"), "samples")


@register("asof_positions", sql("""SELECT CAST(p.tick AS BIGINT) AS tick, p.object_id, CAST(floor(s.x * 1000 + 0.5) AS BIGINT) AS x, CAST(floor(s.y * 1000 + 0.5) AS BIGINT) AS y
    FROM pos p JOIN samples s ON s.object_id = p.object_id AND s.t = (SELECT max(q.t) FROM samples q WHERE q.object_id = p.object_id AND q.t <= p.tick * """ + str(SIX_HOURS.step_us) + ")"))
def asof_positions(spark, sf_dir):
    return timegrid.asof(src.from_events(spark, sf_dir), main_plane(sf_dir)[0].grid)


_GAP = 36 * 3600
_ORDERS = {"samples": f"SELECT object_id, t, min(struct_pack(x := x, y := y)).x AS x, min(struct_pack(x := x, y := y)).y AS y FROM (SELECT o_custkey AS object_id, epoch_us(o_orderdate) - 788918400000000 AS t, o_totalprice / 1000 AS x, CAST(10 * day(o_orderdate) AS DOUBLE) AS y FROM orders) GROUP BY object_id, t"}


@register("grid_positions_orders", sql(f"SELECT {big('tick', 'object_id', 'x', 'y', 'virtual')} FROM pos", _ORDERS | oracles.positions(order_plane("")[0].grid)))
def order_positions(spark, sf_dir):
    return order_plane(sf_dir)[0].positions(spark, sf_dir)


@register("grid_positions_max_gap", sql(f"SELECT {big('tick', 'object_id', 'x', 'y', 'virtual')} FROM pos WHERE virtual = 0 OR t1 - t0 <= {_GAP * 1_000_000}", PLANE | {"pos": PLANE["pos"].replace("AS virtual FROM", "AS virtual, t0, t1 FROM")}))
def gap_positions(spark, sf_dir):
    return timegrid.interpolate(src.from_events(spark, sf_dir), main_plane(sf_dir)[0].grid, max_gap=_GAP)


@register("sampled_objects", "SELECT user_id AS object_id, count(*) AS samples FROM events WHERE user_id % 100 < 40 GROUP BY user_id")
def sampled_objects(spark, sf_dir):
    return timegrid.sample_objects_share(src.from_events(spark, sf_dir), 40).groupBy("object_id").agg(F.count(F.lit(1)).alias("samples"))


# Snapshot clusters


@register("neighbour_counts", sql("SELECT CAST(tick AS BIGINT) AS tick, a AS object_id, count(*) AS n FROM near GROUP BY tick, a"))
def neighbour_counts(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return snapshot.neighbour_counts(f.positions(spark, sf_dir), p.eps)


@register("core_points", sql(f"SELECT {big('tick', 'object_id')} FROM core"))
def core_points(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return snapshot.core_points(f.positions(spark, sf_dir), p.eps, p.min_pts)


_MEMBERS = f"SELECT {big('tick', 'cluster_id', 'object_id', 'x', 'y')} FROM members"


@register("cluster_members", sql(_MEMBERS))
def cluster_members(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return f.members(spark, sf_dir, p)


@register("cluster_members_distributed", sql(_MEMBERS))
def cluster_members_distributed(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return f.members(spark, sf_dir, p, mode="distributed")


def _border(kind):
    @register(f"border_{kind}", sql(_MEMBERS, oracles.plane_chain(border=kind)))
    def border(spark, sf_dir):
        f, p = main_plane(sf_dir)
        return f.members(spark, sf_dir, p, border=kind)


for _kind in ("nearest", "all", "none"):
    _border(_kind)


@register("snapshot_clusters", sql(f"SELECT {big('tick', 'cluster_id', 'size', 'x0', 'y0', 'x1', 'y1')} FROM clusters"))
def snapshot_clusters(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return f.clusters(spark, sf_dir, p)


@register("cluster_size_histogram", sql("SELECT CAST(size AS BIGINT) AS size, count(*) AS n FROM clusters GROUP BY size"))
def cluster_size_histogram(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return snapshot.size_histogram(f.clusters(spark, sf_dir, p))


@register("largest_clusters", sql("SELECT CAST(tick AS BIGINT) AS tick, cluster_id, CAST(size AS BIGINT) AS size, rank FROM (SELECT tick, cluster_id, size, row_number() OVER (PARTITION BY tick ORDER BY size DESC, cluster_id) AS rank FROM clusters) WHERE rank <= 3"))
def largest_clusters(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return snapshot.largest(f.clusters(spark, sf_dir, p), 3).select("tick", "cluster_id", "size", "rank")


@register("clusters_via_segments", sql(_MEMBERS))
def clusters_via_segments(spark, sf_dir):
    f, p = main_plane(sf_dir)
    traj = src.from_events(spark, sf_dir)
    near = simplify.candidates(traj, f.grid, p.eps, p.min_pts, tolerance=4.0, slab_ticks=4)
    return snapshot.cluster_members(f.positions(spark, sf_dir), p.eps, p.min_pts, mode="local", candidates=near)


@register("simplified_trajectories", sql(f"SELECT n.object_id, n.t + {SIX_HOURS.origin_us} AS us, round(n.x, 6) AS x, round(n.y, 6) AS y FROM numbered n JOIN vertices v ON v.object_id = n.object_id AND v.i = n.i", PLANE | oracles.simplification(20.0)))
def simplified_trajectories(spark, sf_dir):
    return simplify.simplify(src.from_events(spark, sf_dir), 20.0).select("object_id", F.unix_micros("ts").alias("us"), F.round("x", 6).alias("x"), F.round("y", 6).alias("y"))


# Distances


def _bounds(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return kept(spark, ("bounds", sf_dir), lambda: metrics.bounds(f.supported(spark, sf_dir, p), f.members(spark, sf_dir, p)))


@register("hausdorff_consecutive", sql(f"SELECT {big('tick', 'src', 'dst', 'h2')}, round(sqrt(h2), 6) AS h FROM hausdorff"))
def hausdorff_consecutive(spark, sf_dir):
    return _bounds(spark, sf_dir).select("tick", "src", "dst", "h2", F.round(F.sqrt("h2"), 6).alias("h"))


@register("mbr_gap_consecutive", sql(f"SELECT CAST(a.tick AS BIGINT) AS tick, a.cluster_id AS src, b.cluster_id AS dst, CAST({oracles.rect_gap('a.x0', 'a.y0', 'a.x1', 'a.y1')} AS BIGINT) AS gap2 {oracles.PAIR}"))
def mbr_gap_consecutive(spark, sf_dir):
    return _bounds(spark, sf_dir).select("tick", "src", "dst", "gap2")


@register("mbr_side_consecutive", sql(f"SELECT CAST(a.tick AS BIGINT) AS tick, a.cluster_id AS src, b.cluster_id AS dst, CAST(greatest({', '.join(oracles.SIDES)}) AS BIGINT) AS side2 {oracles.PAIR}"))
def mbr_side_consecutive(spark, sf_dir):
    return _bounds(spark, sf_dir).select("tick", "src", "dst", "side2")


@register("bounds_violations", sql("SELECT count(*) AS pairs, CAST(0 AS BIGINT) AS violations FROM hausdorff"))
def bounds_violations(spark, sf_dir):
    wrong = (F.col("gap2") > F.col("side2")) | (F.col("side2") > F.col("h2")) | (F.col("back2") > F.col("h2")) | (F.col("gap2") > F.col("back2"))
    return _bounds(spark, sf_dir).agg(F.count(F.lit(1)).alias("pairs"), F.count_if(wrong).alias("violations"))


_VEC2 = "SELECT label, CAST(floor(CAST(embedding[1] AS DOUBLE) * 1000000 + 0.5) AS BIGINT) AS x, CAST(floor(CAST(embedding[2] AS DOUBLE) * 1000000 + 0.5) AS BIGINT) AS y FROM embeddings"
_FAR = """SELECT a, b, max(d) AS d FROM (SELECT l.label AS a, r.label AS b, l.i, min({d}) AS d FROM v l JOIN v r ON l.label < r.label GROUP BY 1, 2, 3) GROUP BY 1, 2
    UNION ALL SELECT a, b, max(d) FROM (SELECT l.label AS a, r.label AS b, r.i, min({d}) AS d FROM v l JOIN v r ON l.label < r.label GROUP BY 1, 2, 3) GROUP BY 1, 2"""


@register("hausdorff_embeddings_2d", "WITH v AS (SELECT *, row_number() OVER () AS i FROM (" + _VEC2 + ")), f AS (" + _FAR.format(d="(l.x - r.x) * (l.x - r.x) + (l.y - r.y) * (l.y - r.y)") + ") SELECT CAST(a AS BIGINT) AS a, CAST(b AS BIGINT) AS b, CAST(max(d) AS BIGINT) AS h2 FROM f GROUP BY 1, 2")
def hausdorff_embeddings_2d(spark, sf_dir):
    e = src.read_table(spark, sf_dir, "embeddings")
    fix = lambda i: timegrid.fixed(F.element_at("embedding", i).cast("double"), 1_000_000)
    points = e.select(F.col("label").cast("long").alias("cluster"), fix(1).alias("x"), fix(2).alias("y"))
    labels = points.select("cluster").distinct()
    pairs = labels.select(F.col("cluster").alias("a")).join(labels.select(F.col("cluster").alias("b")), F.col("a") < F.col("b")).withColumn("pair", F.struct("a", "b"))
    return geometry.hausdorff(pairs, points, points).select("pair.a", "pair.b", F.col("d2").alias("h2"))


@register("hausdorff_embeddings_nd", "WITH v AS (SELECT label, vec_id AS i, embedding AS e FROM embeddings), f AS (" + _FAR.format(d="list_sum(list_transform(range(1, 65), lambda k: (CAST(l.e[k] AS DOUBLE) - CAST(r.e[k] AS DOUBLE)) * (CAST(l.e[k] AS DOUBLE) - CAST(r.e[k] AS DOUBLE))))") + ") SELECT CAST(a AS BIGINT) AS a, CAST(b AS BIGINT) AS b, round(max(d), 6) AS h2 FROM f GROUP BY 1, 2")
def hausdorff_embeddings_nd(spark, sf_dir):
    e = src.read_table(spark, sf_dir, "embeddings").select(F.col("label").cast("long").alias("label"), F.col("embedding").cast("array<double>").alias("e"))
    return geometry.hausdorff_nd(e, "label", "e").select("a", "b", F.round("d2", 6).alias("h2"))


# Range search


_EDGES = f"SELECT {big('tick', 'src', 'dst')} FROM edges"


def _edges(method):
    @register(f"edges_{method}", sql(_EDGES))
    def edges(spark, sf_dir):
        f, p = main_plane(sf_dir)
        return f.edges(spark, sf_dir, p, method)


for _method in rangesearch.METHODS:
    _edges(_method)


@register("edges_mbr_side_bucket", sql(_EDGES))
def edges_bucket(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return rangesearch.edges(f.supported(spark, sf_dir, p), f.members(spark, sf_dir, p), p.delta, "mbr_side", index="bucket", symmetric=True)


@register("edges_cell_cover_joins", sql(_EDGES))
def edges_joins(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return rangesearch.edges(f.supported(spark, sf_dir, p), f.members(spark, sf_dir, p), p.delta, symmetric=True, packable=False)


@register("edges_directed", sql(f"SELECT {big('tick', 'src', 'dst')} FROM ahead WHERE h <= {P1.delta * P1.delta}"))
def edges_directed(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return rangesearch.edges(f.supported(spark, sf_dir, p), f.members(spark, sf_dir, p), p.delta, dist="directed")


@register("edges_centroid", sql(f"SELECT CAST(a.tick AS BIGINT) AS tick, a.cluster_id AS src, b.cluster_id AS dst FROM (SELECT tick, cluster_id, avg(x) AS cx, avg(y) AS cy FROM members GROUP BY 1, 2) a JOIN (SELECT tick, cluster_id, avg(x) AS cx, avg(y) AS cy FROM members GROUP BY 1, 2) b ON b.tick = a.tick + 1 WHERE (a.cx - b.cx) * (a.cx - b.cx) + (a.cy - b.cy) * (a.cy - b.cy) <= {P1.delta * P1.delta}"))
def edges_centroid(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return rangesearch.edges(f.clusters(spark, sf_dir, p), f.members(spark, sf_dir, p), p.delta, dist="centroid")


_CELLS = PLANE | oracles.cells(P1)


def _cells(spark, sf_dir):
    f, p = main_plane(sf_dir)
    own = f.members(spark, sf_dir, p).join(f.supported(spark, sf_dir, p).select("tick", "cluster_id"), ["tick", "cluster_id"], "left_semi")
    return gridindex.cells(own, p.delta)


@register("cluster_cells", sql(f"SELECT {big('tick', 'cluster_id', 'cx', 'cy', 'n')} FROM cells", _CELLS))
def cluster_cells(spark, sf_dir):
    return _cells(spark, sf_dir)


@register("inverted_lists", sql("SELECT CAST(tick AS BIGINT) AS tick, cx, cy, string_agg(CAST(cluster_id AS VARCHAR), ',' ORDER BY cluster_id) AS cluster_ids FROM cells GROUP BY 1, 2, 3", _CELLS))
def inverted_lists(spark, sf_dir):
    return gridindex.inverted(_cells(spark, sf_dir)).select("tick", "cx", "cy", F.array_join(F.transform("cluster_ids", lambda x: x.cast("string")), ",").alias("cluster_ids"))


@register("affect_candidates", sql(f"SELECT {big('tick', 'src', 'dst')} FROM left_over", _CELLS))
def affect_candidates(spark, sf_dir):
    return gridindex.prune(_cells(spark, sf_dir))


@register("affect_candidates_symmetric", sql("SELECT CAST(l.tick AS BIGINT) AS tick, l.src, l.dst FROM left_over l WHERE NOT EXISTS (SELECT 1 FROM cells a WHERE a.tick = l.tick + 1 AND a.cluster_id = l.dst AND NOT EXISTS (SELECT 1 FROM cells c WHERE c.tick = l.tick AND c.cluster_id = l.src AND abs(c.cx - a.cx) <= 2 AND abs(c.cy - a.cy) <= 2 AND abs(c.cx - a.cx) + abs(c.cy - a.cy) < 4))", _CELLS))
def affect_candidates_symmetric(spark, sf_dir):
    return gridindex.prune(_cells(spark, sf_dir), symmetric=True)


@register("prune_power", sql(oracles.search_cost(P1), _CELLS))
def prune_power(spark, sf_dir):
    f, p = main_plane(sf_dir)
    out = None
    for method in rangesearch.METHODS:
        row = metrics.range_search_cost(f.supported(spark, sf_dir, p), f.members(spark, sf_dir, p), p.delta, method).drop("slot")
        out = row if out is None else out.union(row)
    return out


# Crowds


_CROWD_COLS = f"crowd_id, {big('start_tick', 'end_tick', 'length')}, path"


@register("closed_crowds", sql(f"SELECT {_CROWD_COLS} FROM crowds"))
def closed_crowds(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return f.crowds(spark, sf_dir, p)


def _engine(name, **options):
    @register(f"closed_crowds_{name}", sql(f"SELECT {_CROWD_COLS} FROM crowds"))
    def engine(spark, sf_dir):
        f, p = main_plane(sf_dir)
        return cr.closed_crowds(f.clusters(spark, sf_dir, p), f.members(spark, sf_dir, p), p, **options)


_engine("sweep", engine="sweep", block=40)
_engine("sql", engine="sql")
_engine("pruned", prune=True)


@register("closed_crowds_residents", sql(f"SELECT {_CROWD_COLS} FROM crowds", RESIDENTS))
def closed_crowds_residents(spark, sf_dir):
    f, p = venue_residents(sf_dir)
    return f.crowds(spark, sf_dir, p)


@register("crowd_steps", sql(f"SELECT crowd_id, {big('pos', 'tick', 'cluster_id')} FROM steps"))
def crowd_steps(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return cr.steps(f.crowds(spark, sf_dir, p))


@register("crowds_by_length", sql("SELECT CAST(length AS BIGINT) AS length, count(*) AS n FROM crowds GROUP BY length"))
def crowds_by_length(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return f.crowds(spark, sf_dir, p).groupBy("length").agg(F.count(F.lit(1)).alias("n"))


@register("all_crowds_count", sql("SELECT n AS length, count(DISTINCT part) AS n FROM (SELECT hi.pos - lo.pos + 1 AS n, array_to_string(list_slice(string_split(c.path, '>'), lo.pos + 1, hi.pos + 1), '>') AS part FROM windows w JOIN crowds c ON c.crowd_id = w.crowd_id JOIN steps lo ON lo.crowd_id = w.crowd_id AND lo.pos = w.lo JOIN steps hi ON hi.crowd_id = w.crowd_id AND hi.pos = w.hi) GROUP BY 1"))
def all_crowds_count(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return cr.all_crowds_count(f.supported(spark, sf_dir, p), f.edges(spark, sf_dir, p), p.k_c)


@register("crowds_are_closed", sql("SELECT crowd_id, CAST(1 AS BIGINT) AS closed FROM crowds"))
def crowds_are_closed(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return cr.is_closed(f.crowds(spark, sf_dir, p), f.edges(spark, sf_dir, p)).select("crowd_id", "closed")


@register("crowd_summary", sql("""SELECT s.crowd_id, CAST(s.pos AS BIGINT) AS pos, CAST(c.size AS BIGINT) AS size, round(m.cx, 6) AS cx, round(m.cy, 6) AS cy FROM steps s JOIN clusters c ON c.tick = s.tick AND c.cluster_id = s.cluster_id
    JOIN (SELECT tick, cluster_id, avg(x) AS cx, avg(y) AS cy FROM members GROUP BY 1, 2) m ON m.tick = s.tick AND m.cluster_id = s.cluster_id"""))
def crowd_summary(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return cr.summary(f.crowds(spark, sf_dir, p), f.clusters(spark, sf_dir, p), f.members(spark, sf_dir, p)).select("crowd_id", "pos", "size", "cx", "cy")


@register("path_counts", sql("SELECT count(*) AS n_paths FROM walk w WHERE NOT EXISTS (SELECT 1 FROM edges e WHERE e.tick = w.tick AND e.src = w.cluster_id) AND length > 1"))
def path_counts(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return cr.path_count(f.edges(spark, sf_dir, p), 2).agg(F.coalesce(F.sum(F.col("n_paths").cast("bigint")), F.lit(0)).alias("n_paths"))


# Gatherings


def _occ(spark, sf_dir):
    f, p = main_plane(sf_dir)
    found = f.crowds(spark, sf_dir, p)
    return p, cr.steps(found), ga.occurrences(cr.steps(found), f.members(spark, sf_dir, p))


@register("participators", sql(f"SELECT crowd_id, object_id, count(*) AS n, CAST(count(*) >= {P1.k_p} AS BIGINT) AS participator FROM occ GROUP BY 1, 2"))
def participators(spark, sf_dir):
    p, _, occ = _occ(spark, sf_dir)
    return ga.participation(occ, p.k_p)


_COUNTS = f"""SELECT s.crowd_id, s.pos, count(p.object_id) AS n FROM steps s LEFT JOIN (SELECT o.crowd_id, o.pos, o.object_id FROM occ o
    JOIN (SELECT crowd_id, object_id FROM occ GROUP BY 1, 2 HAVING count(*) >= {P1.k_p}) q ON q.crowd_id = o.crowd_id AND q.object_id = o.object_id) p ON p.crowd_id = s.crowd_id AND p.pos = s.pos GROUP BY 1, 2"""


@register("crowd_is_gathering", sql(f"SELECT crowd_id, CAST(min(n) >= {P1.m_p} AS BIGINT) AS is_gathering, CAST(min(n) AS BIGINT) AS least FROM ({_COUNTS}) GROUP BY crowd_id"))
def crowd_is_gathering(spark, sf_dir):
    p, steps, occ = _occ(spark, sf_dir)
    return ga.is_gathering(steps, occ, p.k_p, p.m_p)


@register("invalid_positions", sql(f"SELECT crowd_id, CAST(pos AS BIGINT) AS pos, CAST(n AS BIGINT) AS n FROM ({_COUNTS}) WHERE n < {P1.m_p}"))
def invalid_positions(spark, sf_dir):
    p, steps, occ = _occ(spark, sf_dir)
    return ga.invalid_clusters(steps, occ, p.k_p, p.m_p)


_FOUND = f"SELECT crowd_id, {big('start_tick', 'end_tick', 'length')}, path, participators FROM "


def _detect(method):
    @register(f"gatherings_{method}", sql(_FOUND + "gatherings"))
    def detect(spark, sf_dir):
        f, p = main_plane(sf_dir)
        return f.gatherings(spark, sf_dir, p, method)


for _method in ga.METHODS:
    _detect(_method)


def _rounds(method):
    @register(f"gatherings_{method}_rounds", sql(_FOUND + "gatherings"))
    def rounds(spark, sf_dir):
        f, p = main_plane(sf_dir)
        return ga.detect(f.crowds(spark, sf_dir, p), f.members(spark, sf_dir, p), p, method, engine="rounds")


_rounds("split")
_rounds("split_bits")


@register("gatherings_global", sql(_FOUND + "closed"))
def gatherings_global(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return ga.close(f.gatherings(spark, sf_dir, p))


@register("gatherings_global_v2", sql(_FOUND + "closed", oracles.plane_chain(V["V2"])))
def gatherings_global_v2(spark, sf_dir):
    f = main_plane(sf_dir)[0]
    return ga.close(f.gatherings(spark, sf_dir, V["V2"]))


@register("gatherings_residents", sql(_FOUND + "gatherings", RESIDENTS))
def gatherings_residents(spark, sf_dir):
    f, p = venue_residents(sf_dir)
    return f.gatherings(spark, sf_dir, p)


for _method in ga.METHODS:

    def _long(method):
        @register(f"gatherings_long_{method}", sql(_FOUND + "gatherings", LONG))
        def detect(spark, sf_dir):
            f, _ = venue_residents(sf_dir)
            return f.gatherings(spark, sf_dir, V["V10"], method)

    _long(_method)


@register("gatherings_visits", sql(_FOUND + "gatherings", VISITS))
def gatherings_visits(spark, sf_dir):
    f, p = venue_visits(sf_dir)
    return f.gatherings(spark, sf_dir, p)


# Bit vectors


@register("bit_signatures", sql("SELECT crowd_id, object_id, string_agg(CAST(bits AS VARCHAR), ',' ORDER BY w) AS words FROM (SELECT crowd_id, object_id, pos // 64 AS w, bit_or(CAST(1 AS BIGINT) << CAST(pos % 64 AS BIGINT)) AS bits FROM occ GROUP BY 1, 2, 3) GROUP BY 1, 2"))
def bit_signatures(spark, sf_dir):
    _, _, occ = _occ(spark, sf_dir)
    return bitvec.signatures(occ).select("crowd_id", "object_id", F.array_join(F.transform("words", lambda w: w.cast("string")), ",").alias("words"))


_WEIGHTS = "SELECT crowd_id, object_id, CAST(count(*) AS BIGINT) AS folded, CAST(count(*) AS BIGINT) AS naive, CAST(count(*) AS BIGINT) AS built_in FROM occ GROUP BY 1, 2"


def _weights(occ):
    total = lambda count: F.aggregate("words", F.lit(0), lambda acc, w: acc + count(w))
    return bitvec.signatures(occ).select("crowd_id", "object_id", total(bitvec.fold_popcount).alias("folded"), total(bitvec.naive_popcount).alias("naive"), bitvec.weight(F.col("words")).alias("built_in"))


@register("hamming_weights", sql(_WEIGHTS))
def hamming_weights(spark, sf_dir):
    return _weights(_occ(spark, sf_dir)[2])


def _long_occ(spark, sf_dir):
    f, _ = venue_residents(sf_dir)
    p = V["V10"]
    return p, ga.occurrences(cr.steps(f.crowds(spark, sf_dir, p)), f.members(spark, sf_dir, p))


@register("hamming_weights_long", sql(_WEIGHTS, LONG))
def hamming_weights_long(spark, sf_dir):
    """Signatures of two words: the longest crowd of this fixture has 65 clusters."""
    return _weights(_long_occ(spark, sf_dir)[1])


_WORDS = "SELECT crowd_id, object_id, string_agg(CAST(bits AS VARCHAR), ',' ORDER BY w) AS words FROM (SELECT u.crowd_id, u.object_id, u.w, coalesce(bit_or(CASE WHEN o.pos % 64 = 63 THEN CAST(-9223372036854775808 AS BIGINT) ELSE CAST(1 AS BIGINT) << CAST(o.pos % 64 AS BIGINT) END) FILTER (o.pos IS NOT NULL), 0) AS bits FROM (SELECT crowd_id, object_id, unnest(range(0, max(pos) // 64 + 1)) AS w FROM occ GROUP BY 1, 2) u LEFT JOIN occ o ON o.crowd_id = u.crowd_id AND o.object_id = u.object_id AND o.pos // 64 = u.w GROUP BY 1, 2, 3) GROUP BY 1, 2"


@register("bit_signatures_long", sql(_WORDS, LONG))
def bit_signatures_long(spark, sf_dir):
    words = bitvec.signatures(_long_occ(spark, sf_dir)[1])
    return words.select("crowd_id", "object_id", F.array_join(F.transform("words", lambda w: w.cast("string")), ",").alias("words"))


@register("mask_and_long", sql("SELECT crowd_id, object_id, count(*) FILTER (pos BETWEEN 60 AND 64) AS inside FROM occ GROUP BY 1, 2", LONG))
def mask_and_long(spark, sf_dir):
    """A window over the border between two words."""
    words = bitvec.signatures(_long_occ(spark, sf_dir)[1])
    return words.select("crowd_id", "object_id", bitvec.weight_in(F.col("words"), F.lit(60), F.lit(64)).cast("bigint").alias("inside"))


@register("mask_and", sql("SELECT crowd_id, object_id, count(*) FILTER (pos BETWEEN 1 AND 3) AS inside FROM occ GROUP BY 1, 2"))
def mask_and(spark, sf_dir):
    _, _, occ = _occ(spark, sf_dir)
    return bitvec.signatures(occ).select("crowd_id", "object_id", bitvec.weight_in(F.col("words"), F.lit(1), F.lit(3)).cast("bigint").alias("inside"))


# Incremental


def _state(spark, sf_dir):
    f, p = main_plane(sf_dir)
    half = f.grid.n // 2
    c, m = f.clusters(spark, sf_dir, p), f.members(spark, sf_dir, p)
    before = incremental.start(c.where(F.col("tick") < half), m.where(F.col("tick") < half), p, last_tick=half - 1)
    return f, p, before, incremental.extend_crowds(before, c.where(F.col("tick") >= half), m.where(F.col("tick") >= half), p, last_tick=f.grid.n - 1)


@register("incremental_crowds", sql(f"SELECT {_CROWD_COLS} FROM crowds"))
def incremental_crowds(spark, sf_dir):
    return _state(spark, sf_dir)[3].crowds()


@register("open_sequences", sql(f"SELECT substr(sha256(path), 1, 16) AS seq_id, cluster_id AS end_cluster, CAST(length AS BIGINT) AS length, CAST(length >= {P1.k_c} AS BIGINT) AS is_crowd, path FROM walk WHERE tick = {SIX_HOURS.n // 2 - 1}"))
def open_sequences(spark, sf_dir):
    """The sequences that an update starts from: those that end at the last tick of the first half."""
    _, p, before, _ = _state(spark, sf_dir)
    return before.open_sequences.select(F.col("crowd_id").alias("seq_id"), F.substring_index("path", ":", -1).cast("bigint").alias("end_cluster"), "length", (F.col("length") >= p.k_c).alias("is_crowd"), "path")


@register("incremental_gatherings", sql(_FOUND + "gatherings"))
def incremental_gatherings(spark, sf_dir):
    f, p, before, after = _state(spark, sf_dir)
    m = f.members(spark, sf_dir, p)
    old = ga.search(before.crowds(), m, p)
    known = old.where("lo IS NOT NULL")
    fresh = incremental.update_gatherings(before, after, known, m, p)
    final = known.join(before.final_crowds.select("crowd_id"), "crowd_id", "left_semi")
    return ga._named(final.unionByName(fresh).where("lo IS NOT NULL"), after.crowds())


# Comparison patterns


_COMPANY = PLANE | oracles.SETS | oracles.company("convoy", 4, 3) | oracles.swarm(4, 4)


@register("convoys", sql("SELECT * FROM company", _COMPANY))
def convoys(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return patterns.convoys(f.members(spark, sf_dir, p), 4, 3)


@register("swarms", sql("SELECT * FROM swarms", _COMPANY))
def swarms(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return patterns.swarms(f.members(spark, sf_dir, p), 4, 4)


@register("flocks", sql("SELECT * FROM company", PLANE | oracles.discs(P1.eps, 4) | oracles.company("flock", 4, 3, "top_disc")))
def flocks(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return patterns.flocks(f.positions(spark, sf_dir), p.eps, 4, 3)


_CONVOY_PAIRS = PLANE | {
    "pair": "SELECT a.tick, a.object_id AS a, b.object_id AS b FROM members a JOIN members b ON a.tick = b.tick AND a.cluster_id = b.cluster_id AND a.object_id < b.object_id",
    "run": "SELECT a, b, tick, tick - row_number() OVER (PARTITION BY a, b ORDER BY tick) AS g FROM pair",
}


@register("convoy_pairs", sql("SELECT concat(a, ',', b) AS objects, CAST(min(tick) AS BIGINT) AS first_tick, count(*) AS n_ticks FROM run GROUP BY a, b, g HAVING count(*) >= 4", _CONVOY_PAIRS))
def convoy_pairs(spark, sf_dir):
    """Convoys of two objects, whether or not a third goes along: every pair's stretches in one cluster."""
    f, p = main_plane(sf_dir)
    m = f.members(spark, sf_dir, p).select("tick", "cluster_id", "object_id")
    pair = m.withColumnRenamed("object_id", "a").join(m.withColumnRenamed("object_id", "b"), ["tick", "cluster_id"]).where("a < b")
    run = pair.withColumn("g", F.col("tick") - F.row_number().over(Window.partitionBy("a", "b").orderBy("tick")))
    return run.groupBy("a", "b", "g").agg(F.min("tick").alias("first_tick"), F.count(F.lit(1)).alias("n_ticks")).where("n_ticks >= 4").select(F.concat_ws(",", "a", "b").alias("objects"), "first_tick", "n_ticks")


@register("moving_clusters", sql(f"""SELECT {_CROWD_COLS} FROM moving""", PLANE | {
    "common": "SELECT a.tick, a.cluster_id AS src, b.cluster_id AS dst, count(*) AS n FROM members a JOIN members b ON b.tick = a.tick + 1 AND b.object_id = a.object_id GROUP BY 1, 2, 3",
    "edges": "SELECT c.tick, c.src, c.dst FROM common c JOIN clusters a ON a.tick = c.tick AND a.cluster_id = c.src JOIN clusters b ON b.tick = c.tick + 1 AND b.cluster_id = c.dst WHERE 3 * c.n >= 1 * (a.size + b.size - c.n)",
    "strong": "SELECT * FROM clusters",
    "moving": "SELECT substr(sha256(path), 1, 16) AS crowd_id, start_tick, tick AS end_tick, length, path FROM walk w WHERE length >= 3 AND NOT EXISTS (SELECT 1 FROM edges e WHERE e.tick = w.tick AND e.src = w.cluster_id)",
}))
def moving_clusters(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return patterns.moving_clusters(f.members(spark, sf_dir, p), 1, 3, 3)


_DENSE = "SELECT CAST(tick AS BIGINT) AS tick, CAST(floor(x / 20000.0) AS BIGINT) AS cx, CAST(floor(y / 20000.0) AS BIGINT) AS cy, count(*) AS n FROM pos GROUP BY 1, 2, 3 HAVING count(*) >= 8"


@register("dense_cells", sql(_DENSE))
def dense_cells(spark, sf_dir):
    return patterns.dense_cells(main_plane(sf_dir)[0].positions(spark, sf_dir), 20_000, 8)


@register("dense_regions", sql("SELECT tick, cx, cy, n, concat(min(tx * 1000000 + ty) // 1000000, '/', min(tx * 1000000 + ty) % 1000000) AS region FROM (SELECT d.tick, d.cx, d.cy, d.n, t.tx, t.ty FROM dense d JOIN together t ON t.tick = d.tick AND t.cx = d.cx AND t.cy = d.cy) GROUP BY 1, 2, 3, 4", PLANE | {
    "dense": _DENSE,
    "together": "SELECT tick, cx, cy, cx AS tx, cy AS ty FROM dense UNION SELECT t.tick, t.cx, t.cy, d.cx, d.cy FROM together t JOIN dense d ON d.tick = t.tick AND abs(d.cx - t.tx) <= 1 AND abs(d.cy - t.ty) <= 1",
}))
def dense_regions(spark, sf_dir):
    found = patterns.dense_cells(main_plane(sf_dir)[0].positions(spark, sf_dir), 20_000, 8, merge=True)
    return found.select("tick", "cx", "cy", "n", F.concat_ws("/", "region.cx", "region.cy").alias("region"))


@register("dense_cells_pointset", "SELECT CAST(0 AS BIGINT) AS tick, CAST(floor(x / 100000.0) AS BIGINT) AS cx, CAST(floor(y / 100000.0) AS BIGINT) AS cy, count(*) AS n FROM (" + _VEC2 + ") GROUP BY 1, 2, 3 HAVING count(*) >= 5")
def dense_pointset(spark, sf_dir):
    return patterns.dense_cells(src.from_vectors(spark, sf_dir), 100_000, 5)




# Contexts


_HOURS = f"""SELECT kind, pattern_id, CAST(h // 24 AS INTEGER) + DATE '1970-01-01' AS day, CASE WHEN h % 24 IN (6, 7, 8, 9, 17, 18, 19) THEN 'peak' WHEN h % 24 BETWEEN 10 AND 16 THEN 'work' WHEN h % 24 = 5 THEN 'uncovered' ELSE 'casual' END AS period
    FROM (SELECT DISTINCT kind, pattern_id, unnest(range(({SIX_HOURS.origin_us} + tick * {SIX_HOURS.step_us}) // 3600000000, ({SIX_HOURS.origin_us} + (tick + 1) * {SIX_HOURS.step_us} - 1) // 3600000000 + 1)) AS h
    FROM (SELECT kind, pattern_id, unnest(range(start_tick, end_tick + 1)) AS tick FROM found))"""
_CONTEXT = PLANE | {
    "found": "SELECT 'crowd' AS kind, substr(sha256(path), 1, 16) AS pattern_id, start_tick, end_tick FROM crowds UNION SELECT 'gathering', substr(sha256(path), 1, 16), start_tick, end_tick FROM gatherings",
    "hours": _HOURS,
    "conditions": "SELECT day, ['calm', 'mixed', 'rough'][ntile(3) OVER (ORDER BY share, day)] AS label FROM (SELECT CAST(ts AS DATE) AS day, count(*) FILTER (event_type = 'error') / CAST(count(*) AS DOUBLE) AS share FROM events GROUP BY 1)",
}


def _ticks(spark, sf_dir):
    f, p = main_plane(sf_dir)
    return f.grid, metrics.spans(f.crowds(spark, sf_dir, p), "crowd").union(metrics.spans(f.gatherings(spark, sf_dir, p), "gathering")).distinct()


@register("patterns_by_period", sql("SELECT kind, period, count(DISTINCT pattern_id) AS n, round(count(DISTINCT pattern_id) / 30.0, 6) AS per_day FROM hours GROUP BY 1, 2", _CONTEXT))
def patterns_by_period(spark, sf_dir):
    grid, ticks = _ticks(spark, sf_dir)
    return metrics.by_period(ticks, grid)


@register("patterns_by_condition", sql("SELECT h.kind, c.label, count(*) AS n, d.days, round(count(*) / CAST(d.days AS DOUBLE), 6) AS per_day FROM (SELECT DISTINCT kind, pattern_id, day FROM hours) h JOIN conditions c ON c.day = h.day JOIN (SELECT label, count(*) AS days FROM conditions GROUP BY 1) d ON d.label = c.label GROUP BY 1, 2, d.days", _CONTEXT))
def patterns_by_condition(spark, sf_dir):
    grid, ticks = _ticks(spark, sf_dir)
    return metrics.by_condition(ticks, grid, src.day_conditions(spark, sf_dir))


@register("patterns_cube", sql("SELECT coalesce(kind, '*') AS kind, coalesce(period, '*') AS period, coalesce(label, '*') AS label, count(DISTINCT concat(kind, pattern_id)) AS n FROM hours h JOIN conditions c ON c.day = h.day GROUP BY CUBE (kind, period, label)", _CONTEXT))
def patterns_cube(spark, sf_dir):
    grid, ticks = _ticks(spark, sf_dir)
    return metrics.cube(ticks, grid, src.day_conditions(spark, sf_dir))


@register("conversion_by_period", sql("SELECT period, count(DISTINCT pattern_id) FILTER (kind = 'crowd') AS crowds, count(DISTINCT pattern_id) FILTER (kind = 'gathering') AS gatherings, round(count(DISTINCT pattern_id) FILTER (kind = 'gathering') / CAST(count(DISTINCT pattern_id) FILTER (kind = 'crowd') AS DOUBLE), 6) AS ratio FROM hours GROUP BY 1", _CONTEXT))
def conversion_by_period(spark, sf_dir):
    grid, ticks = _ticks(spark, sf_dir)
    return metrics.conversion(metrics.by_period(ticks, grid), "period")


_ALL_KINDS = _CONTEXT | oracles.SETS | oracles.company("convoy", P1.m_c // 2, 3) | oracles.swarm(P1.m_c // 2, 4) | {
    "kinds": _CONTEXT["found"],
    "others": "SELECT DISTINCT kind, pattern_id, CAST(unnest(string_split(ticks, ',')) AS BIGINT) AS tick FROM (SELECT * FROM company UNION ALL SELECT * FROM swarms)",
    "found": "SELECT kind, pattern_id, start_tick, end_tick FROM kinds UNION ALL SELECT kind, pattern_id, tick, tick FROM others",
}


@register("effectiveness_all_kinds", sql("SELECT kind, period, count(DISTINCT pattern_id) AS n, round(count(DISTINCT pattern_id) / 30.0, 6) AS per_day FROM hours GROUP BY 1, 2", _ALL_KINDS))
def effectiveness(spark, sf_dir):
    return workloads.by_period(spark, sf_dir)


# General surface


@register("topk_longest", sql("SELECT rank, crowd_id, CAST(length AS BIGINT) AS length FROM (SELECT row_number() OVER (ORDER BY length DESC, path) AS rank, crowd_id, length FROM crowds) WHERE rank <= 10"))
def topk_longest(spark, sf_dir):
    f, p = main_plane(sf_dir)
    top = f.crowds(spark, sf_dir, p).orderBy(F.desc("length"), "path").limit(10)
    return top.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("length"), "path"))).select("rank", "crowd_id", "length")  # ten rows


@register("density_sliding", sql("SELECT a.tick, a.cx, a.cy, sum(b.n) AS recent FROM dense a JOIN dense b ON b.cx = a.cx AND b.cy = a.cy AND b.tick BETWEEN a.tick - 3 AND a.tick GROUP BY 1, 2, 3".replace("sum(b.n)", "CAST(sum(b.n) AS BIGINT)"), PLANE | {"dense": _DENSE}))
def density_sliding(spark, sf_dir):
    dense = patterns.dense_cells(main_plane(sf_dir)[0].positions(spark, sf_dir), 20_000, 8)
    recent = Window.partitionBy("cx", "cy").orderBy("tick").rangeBetween(-3, 0)
    return dense.select("tick", "cx", "cy", F.sum("n").over(recent).alias("recent"))


@register("presence_sessions", """SELECT object_id, CAST(session AS BIGINT) AS session, count(*) AS samples, min(t) AS first_us, max(t) AS last_us FROM (SELECT object_id, t, sum(fresh) OVER (PARTITION BY object_id ORDER BY t) AS session FROM
    (SELECT user_id AS object_id, epoch_us(ts) AS t, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) <= 43200000000 THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY 1, 2""")
def presence_sessions(spark, sf_dir):
    order = Window.partitionBy("object_id").orderBy("t")
    s = src.from_events(spark, sf_dir).select("object_id", F.unix_micros("ts").alias("t"))
    fresh = F.when(F.col("t") - F.lag("t").over(order) <= 43_200_000_000, 0).otherwise(1)
    at = s.withColumn("fresh", fresh).withColumn("session", F.sum("fresh").over(order))
    return at.groupBy("object_id", "session").agg(F.count(F.lit(1)).alias("samples"), F.min("t").alias("first_us"), F.max("t").alias("last_us"))


for _name, (_make, _sql) in examples.QUERIES.items():
    register(_name, _sql)(_make)


# The jobs of the worked examples on the given tables


_R = V["V11"]
#: Months of the first batch.
FIRST_MONTHS = 42


@register("worked_example_1", sql(f"SELECT crowd_id, CAST(pos AS BIGINT) AS pos, CAST(n AS BIGINT) AS n FROM ({_COUNTS.replace(f'>= {P1.k_p}', f'>= {_R.k_p}')})", RESIDENTS))
def counted_participators(spark, sf_dir):
    """Participators in every cluster of the residents' crowds."""
    f, p = venue_residents(sf_dir)
    steps = cr.steps(f.crowds(spark, sf_dir, p))
    return ga.counts(steps, ga.occurrences(steps, f.members(spark, sf_dir, p)), p.k_p)


@register("worked_example_2", sql(f"SELECT {big('start_tick', 'end_tick', 'length')}, path FROM crowds", RESIDENTS | {"every_pos": RESIDENTS["pos"], "pos": f"SELECT * FROM every_pos WHERE tick < {FIRST_MONTHS}"}))
def first_crowds(spark, sf_dir):
    """Closed crowds of the first months."""
    f, p = venue_residents(sf_dir)
    first = F.col("tick") < FIRST_MONTHS
    return cr.closed_crowds(f.clusters(spark, sf_dir, p).where(first), f.members(spark, sf_dir, p).where(first), p).select("start_tick", "end_tick", "length", "path")


@register("worked_example_3", sql(f"SELECT {big('start_tick', 'end_tick', 'length')}, path, participators FROM gatherings", RESIDENTS))
def residents_gatherings(spark, sf_dir):
    """The gatherings of the residents' crowds."""
    f, p = venue_residents(sf_dir)
    return ga.detect(f.crowds(spark, sf_dir, p), f.members(spark, sf_dir, p), p).select("start_tick", "end_tick", "length", "path", "participators")


_PARTS = RESIDENTS | {
    "spans": "SELECT crowd_id, 0 AS lo, length - 2 AS hi FROM crowds UNION ALL SELECT crowd_id, 1, length - 1 FROM crowds UNION ALL SELECT crowd_id, 0, length - 1 FROM crowds",
    "taking_part": f"SELECT w.crowd_id, w.lo, w.hi, o.object_id FROM spans w JOIN occ o ON o.crowd_id = w.crowd_id AND o.pos BETWEEN w.lo AND w.hi GROUP BY 1, 2, 3, 4 HAVING count(*) >= {_R.k_p}",
    "there": "SELECT p.crowd_id, p.lo, p.hi, o.pos, count(*) AS n FROM taking_part p JOIN occ o ON o.crowd_id = p.crowd_id AND o.object_id = p.object_id AND o.pos BETWEEN p.lo AND p.hi GROUP BY 1, 2, 3, 4",
    "spots": "SELECT w.crowd_id, w.lo, w.hi, coalesce(t.n, 0) AS n FROM spans w JOIN steps s ON s.crowd_id = w.crowd_id AND s.pos BETWEEN w.lo AND w.hi LEFT JOIN there t ON t.crowd_id = w.crowd_id AND t.lo = w.lo AND t.hi = w.hi AND t.pos = s.pos",
}


@register("worked_example_5", sql(f"SELECT concat(crowd_id, '/', lo, '-', hi) AS crowd_id, CAST(min(n) >= {_R.m_p} AS BIGINT) AS is_gathering, CAST(min(n) AS BIGINT) AS least FROM spots GROUP BY crowd_id, lo, hi", _PARTS))
def whole_and_parts(spark, sf_dir):
    """Whether each of the residents' crowds is a gathering as a whole, without its last and without its first cluster."""
    f, p = venue_residents(sf_dir)
    n, span = F.col("length"), lambda lo, hi: F.struct(lo.cast("int").alias("lo"), hi.cast("int").alias("hi"))
    at = f.crowds(spark, sf_dir, p).withColumn("w", F.explode(F.array(span(F.lit(0), n - 2), span(F.lit(1), n - 1), span(F.lit(0), n - 1))))
    long = F.col("w.hi") - F.col("w.lo") + 1
    cut = at.select(F.concat("crowd_id", F.lit("/"), "w.lo", F.lit("-"), "w.hi").alias("crowd_id"), F.array_join(F.slice(F.split("path", ">"), F.col("w.lo") + 1, long), ">").alias("path"))
    steps = cr.steps(cut)
    return ga.is_gathering(steps, ga.occurrences(steps, f.members(spark, sf_dir, p)), p.k_p, p.m_p)


_FOLDED = {
    "byte": "SELECT user_id, bit_or(CAST(1 AS BIGINT) << CAST(epoch_us(ts) // 3600000000 % 8 AS BIGINT)) AS w FROM events GROUP BY 1",
    "fold1": "SELECT user_id, (w & 85) + ((w >> 1) & 85) AS a FROM byte",
    "fold2": "SELECT user_id, a, (a & 51) + ((a >> 2) & 51) AS b FROM fold1",
    "fold3": "SELECT user_id, a, b, (b & 15) + ((b >> 4) & 15) AS c FROM fold2",
}


@register("worked_example_6", sql("SELECT user_id AS object_id, lpad(bin(a), 8, '0') AS step1, lpad(bin(b), 8, '0') AS step2, lpad(bin(c), 8, '0') AS step3, CAST(c AS BIGINT) AS weight FROM fold3", _FOLDED))
def folded_hours(spark, sf_dir):
    """The three folding steps of an eight-bit word of every object: the hours, modulo eight, at which it was seen."""
    bit = F.expr("shiftleft(1L, cast(pmod(floor(unix_micros(ts) / 3600000000), 8) AS int))")
    word = src.from_events(spark, sf_dir).groupBy("object_id").agg(F.bit_or(bit).alias("word"))
    stages = bitvec.fold_stages(F.col("word"), 8)
    text = lambda c: F.lpad(F.conv(c.cast("string"), 10, 2), 8, "0")
    return word.select("object_id", *(text(s).alias(f"step{i + 1}") for i, s in enumerate(stages)), stages[-1].alias("weight"))


_THREE = [sql("SELECT kind, objects, ticks FROM company", _COMPANY), sql("SELECT kind, objects, ticks FROM swarms", _COMPANY), sql("SELECT kind, objects, ticks FROM company", PLANE | oracles.discs(P1.eps, 4) | oracles.company("flock", 4, 3, "top_disc"))]


@register("worked_example_7", oracles.stacked(_THREE))
def companies(spark, sf_dir):
    """Flocks, convoys and swarms of the event plane side by side."""
    f, p = main_plane(sf_dir)
    members = f.members(spark, sf_dir, p)
    found = patterns.flocks(f.positions(spark, sf_dir), p.eps, 4, 3).union(patterns.convoys(members, 4, 3)).union(patterns.swarms(members, 4, 4))
    return found.select("kind", "objects", "ticks")


def _sweep(swept: str, sets: list[tuple[int, dict[str, str], GatheringParams]]) -> str:
    """Counters of the search for every (value, expressions, thresholds); nothing where no cluster is large enough."""
    return oracles.stacked([sql(oracles.search_cost(p, f", CAST({v} AS BIGINT) AS value, '{swept}' AS swept"), chain | oracles.cells(p)) for v, chain, p in sets])


def _venues(p: GatheringParams) -> dict[str, str]:
    return oracles.venue_chain(p, "o_custkey", "s_nationkey")


def _detection(swept: str, make, base: GatheringParams, values: list[int]) -> str:
    parts = []
    for v in values:
        p = base.but(**{swept: v})
        parts.append(sql(oracles.detect_cost(f", CAST({v} AS BIGINT) AS value, '{swept}' AS swept"), oracles.drawn(make(p), workloads.POOL, 7) | oracles.division(p)))
    return oracles.stacked(parts)


def _batches(chain: dict[str, str], p: GatheringParams, ends: list[int]) -> str:
    """Clusters and pairs within reach of each batch, and in all ticks up to its end."""
    rows = []
    inside = lambda a, b: f"(SELECT count(*) FROM strong WHERE tick BETWEEN {a} AND {b})"
    pairs = lambda a, b: f"(SELECT count(*) {oracles.PAIR} WHERE a.tick >= {a} AND b.tick <= {b})"
    for i, end in enumerate(ends):
        lo = ends[i - 1] if i else 0
        crowds = f"({oracles.as_of(p, end)})"
        rows.append(f"SELECT CAST({i} AS BIGINT) AS batch, {inside(lo, end)} AS clusters_extended, {pairs(lo, end)} AS pairs_extended, {inside(0, end)} AS clusters_from_scratch, {pairs(0, end)} AS pairs_from_scratch, {crowds} AS crowds_extended, {crowds} AS crowds_from_scratch")
    return sql(" UNION ALL ".join(rows), chain)


def _updates(chain: dict[str, str], p: GatheringParams, tenths=(2, 4, 6, 8)) -> str:
    return oracles.stacked([sql(final, chain | more) for more, final in (oracles.update_cost(p, r) for r in tenths)])


_PLANE_V = lambda what, values: [(v, oracles.plane_chain(P1.but(**{what: v})), P1.but(**{what: v})) for v in values]
_VENUE_V = lambda what, values: [(v, _venues(V["V8"].but(**{what: v})), V["V8"].but(**{what: v})) for v in values]
_K_C = " UNION ALL ".join(f"SELECT CAST({k} AS BIGINT) AS value, (SELECT count(*) FROM crowds WHERE length >= {k}) AS crowds, (SELECT CAST(coalesce(sum(length), 0) AS BIGINT) FROM crowds WHERE length >= {k}) AS clusters_listed, c.*, 'k_c' AS swept FROM cost c" for k in (4, 8, 12))
_CHANGED = {"m_c": P1.m_c + 2, "delta": P1.delta * 3 // 4, "k_c": P1.k_c + 1, "m_p": P1.m_p + 1, "k_p": P1.k_p - 1}
_SIZE = "sf0.01"
_WORKLOAD_SQL = {
    "w0_preprocess": sql("SELECT CAST(tick AS BIGINT) AS tick, count(*) AS clusters, CAST(sum(size) AS BIGINT) AS objects, CAST(max(size) AS BIGINT) AS largest FROM clusters GROUP BY 1"),
    "w2_by_condition_all_kinds": sql("SELECT h.kind, c.label, count(*) AS n, d.days, round(count(*) / CAST(d.days AS DOUBLE), 6) AS per_day FROM (SELECT DISTINCT kind, pattern_id, day FROM hours) h JOIN conditions c ON c.day = h.day JOIN (SELECT label, count(*) AS days FROM conditions GROUP BY 1) d ON d.label = c.label GROUP BY 1, 2, d.days", _ALL_KINDS),
    "w3_crowd_vs_m_c": _sweep("m_c", _PLANE_V("m_c", workloads.plane_m_c(_SIZE))),
    "w3_crowd_vs_m_c_venues": _sweep("m_c", _VENUE_V("m_c", workloads.VENUE_M_C)),
    "w4_crowd_vs_delta": _sweep("delta", _PLANE_V("delta", workloads.plane_delta(_SIZE))),
    "w4_crowd_vs_delta_venues": _sweep("delta", _VENUE_V("delta", workloads.VENUE_DELTA)),
    "w5_crowd_vs_objects": _sweep("n_objects", [(v, oracles.sampled(PLANE, v), P1) for v in workloads.SHARES]),
    "w5_crowd_vs_objects_venues": _sweep("n_objects", [(v, oracles.sampled(VISITS, v), V["V8"]) for v in workloads.SHARES]),
    "w6_crowd_vs_k_c": sql(_K_C, _CELLS | {"cost": oracles.search_cost(P1, methods=("cell_cover",))}),
    "w7_detect_vs_m_p": _detection("m_p", oracles.plane_chain, V["V3"], workloads.COMMITMENT),
    "w7_detect_vs_m_p_visits": _detection("m_p", _venues, V["V8"], workloads.COMMITMENT),
    "w8_detect_vs_k_p": _detection("k_p", oracles.plane_chain, V["V3"], workloads.COMMITMENT),
    "w8_detect_vs_k_p_visits": _detection("k_p", _venues, V["V8"], workloads.COMMITMENT),
    "w10_append_days": _batches(PLANE, P1, [23, 47, 71, 95, 119]),
    "w10_append_months": _batches(VISITS, V["V8"], [42, 52, 62, 72, 82]),
    "w11_update_ratio": _updates(VISITS, V["V8"]),
    "w11_update_ratio_residents": _updates(LONG, V["V10"]),
    "w12_incremental_equal": oracles.stacked([sql(f"SELECT '{k}' AS changed, (SELECT count(*) FROM crowds) AS crowds, (SELECT count(*) FROM gatherings) AS gatherings, CAST(0 AS BIGINT) AS differ", oracles.plane_chain(P1.but(**{k: v}))) for k, v in _CHANGED.items()]),
}
for _name, _make in workloads.QUERIES.items():
    register(_name, _WORKLOAD_SQL.get(_name))(_make)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What ``entry`` shows: gatherings of half-day ticks, under thresholds for its fifteen objects."""
    return flat(Fixture("events_plane", TWELVE_HOURS).gatherings(spark, sf_dir, V["V6"]))


def queries() -> dict[str, Query]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_ORACLES)
