"""Closed crowds: maximal paths of the layered graph of close clusters at consecutive ticks.

Whether a candidate can be extended depends on its last cluster alone, so all edges are found at once and a closed crowd
is a path from a cluster without a predecessor to one without a successor, at least ``k_c`` long.
"""

from __future__ import annotations

import hashlib
import itertools
from collections import defaultdict
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajcrowd.operators import rangesearch
from trajcrowd.operators.graph import components
from trajcrowd.runtime import stored
from trajcrowd.schema import CROWDS, GatheringParams

#: Paths of one component beyond which enumeration refuses to start: their texts alone take some 10 GB. Memory sets no limit.
MAX_PATHS = 10_000_000
#: Paths that a task holds at once: some 4 MB.
PATH_BLOCK = 4096


class PathExplosion(RuntimeError):
    pass


def supported(clusters: DataFrame, m_c: int) -> DataFrame:
    return clusters.where(F.col("size") >= m_c)


def node(tick, cluster):
    return F.concat_ws(":", F.col(tick).cast("string") if isinstance(tick, str) else tick.cast("string"), F.col(cluster).cast("string"))


def crowd_id(path: str) -> str:
    return hashlib.sha256(path.encode()).hexdigest()[:16]


def sources(edges: DataFrame, clusters: DataFrame) -> DataFrame:
    """Clusters that no cluster of the tick before reaches: where candidates start."""
    reached = edges.select((F.col("tick") + 1).alias("tick"), F.col("dst").alias("cluster_id")).distinct()
    return clusters.join(reached, ["tick", "cluster_id"], "left_anti")


def sinks(edges: DataFrame, clusters: DataFrame) -> DataFrame:
    return clusters.join(edges.select("tick", F.col("src").alias("cluster_id")).distinct(), ["tick", "cluster_id"], "left_anti")


def prune_short(edges: DataFrame, k_c: int) -> DataFrame:
    """Edges on some path of at least ``k_c`` clusters. Chains are followed for ``k_c`` - 1 rounds each way at most."""
    ends = edges.select("tick", F.col("src").alias("c")).union(edges.select(F.col("tick") + 1, "dst")).distinct()
    depth = {}
    for way in ("back", "ahead"):
        level = ends.withColumn("d", F.lit(1))
        for _ in range(k_c - 1):
            if way == "back":
                step = edges.join(level.withColumnRenamed("c", "src"), ["tick", "src"]).select((F.col("tick") + 1).alias("tick"), F.col("dst").alias("c"), (F.col("d") + 1).alias("d"))
            else:
                step = edges.join(level.select((F.col("tick") - 1).alias("tick"), F.col("c").alias("dst"), "d"), ["tick", "dst"]).select("tick", F.col("src").alias("c"), (F.col("d") + 1).alias("d"))
            level = stored(level.union(step).groupBy("tick", "c").agg(F.least(F.max("d"), F.lit(k_c)).alias("d")), "depth")
        depth[way] = level.withColumnRenamed("d", way)
    long = depth["back"].join(depth["ahead"], ["tick", "c"]).where(F.col("back") + F.col("ahead") - 1 >= k_c).select("tick", "c")
    kept = edges.join(long.withColumnRenamed("c", "src"), ["tick", "src"], "left_semi")
    return kept.join(long.select((F.col("tick") - 1).alias("tick"), F.col("c").alias("dst")), ["tick", "dst"], "left_semi").select("tick", "src", "dst")


def with_component(edges: DataFrame) -> DataFrame:
    """``edges`` with the name of their weakly connected component."""
    pairs = edges.select(node("tick", "src").alias("a"), node(F.col("tick") + 1, "dst").alias("b"))
    found = components(pairs, [])
    return edges.withColumn("node", node("tick", "src")).join(found, "node").select("component", "tick", "src", "dst")


def _graph(rows: pd.DataFrame):
    ahead, back = defaultdict(list), set()
    for t, a, b in sorted(zip(rows["tick"].tolist(), rows["src"].tolist(), rows["dst"].tolist(), strict=True)):
        ahead[t, a].append((t + 1, b))
        back.add((t + 1, b))
    nodes = sorted(set(ahead) | back)
    return nodes, ahead, [n for n in nodes if n not in back]


def count_paths(nodes, ahead, starts, k_c: int) -> int:
    """Number of maximal paths with at least ``k_c`` nodes, without listing them: per node, paths on by their length."""
    ways: dict = {}
    for n in reversed(nodes):
        if not ahead.get(n):
            ways[n] = {1: 1}
        else:
            own: dict = defaultdict(int)
            for m in ahead[n]:
                for length, c in ways[m].items():
                    own[min(length + 1, k_c)] += c
            ways[n] = dict(own)
    return sum(c for n in starts for length, c in ways[n].items() if length >= k_c)


def list_paths(nodes, ahead, starts, k_c: int):
    """Maximal paths of at least ``k_c`` nodes in depth-first order; ways that can only end shorter are not entered."""
    reach: dict = {}
    for n in reversed(nodes):
        reach[n] = 1 + max((reach[m] for m in ahead.get(n, ())), default=0)
    for s in starts:
        stack = [(s, 1)] if reach[s] >= k_c else []
        path: list = []
        while stack:
            n, depth = stack.pop()
            del path[depth - 1 :]
            path.append(n)
            onward = ahead.get(n, ())
            if not onward:
                yield list(path)
            stack.extend((m, depth + 1) for m in reversed(onward) if depth + reach[m] >= k_c)


def path_blocks(rows: pd.DataFrame, k_c: int, max_paths: int) -> Iterator[pd.DataFrame]:
    """The paths of one component, ``PATH_BLOCK`` at a time, so that their number costs no memory."""
    nodes, ahead, starts = _graph(rows)
    if (n := count_paths(nodes, ahead, starts, k_c)) > max_paths:
        raise PathExplosion(f"{n} paths in the component of {nodes[0]}; tighten the thresholds or raise max_paths")
    paths = list_paths(nodes, ahead, starts, k_c)
    while some := list(itertools.islice(paths, PATH_BLOCK)):
        texts = [">".join(f"{t}:{c}" for t, c in path) for path in some]
        out = [(crowd_id(text), path[0][0], path[-1][0], len(path), text) for path, text in zip(some, texts, strict=True)]
        yield pd.DataFrame(out, columns=["crowd_id", "start_tick", "end_tick", "length", "path"])


def _paths(k_c: int, max_paths: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        yield from path_blocks(pd.concat(list(batches)), k_c, max_paths)

    return run


def path_count(edges: DataFrame, k_c: int = 1) -> DataFrame:
    """(component, n_paths as text of a whole number of any size)."""

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"component": [rows["component"].iloc[0]], "n_paths": [str(count_paths(*_graph(rows), k_c))]})

    return with_component(edges).groupBy("component").applyInPandas(run, "component string, n_paths string")


def enumerate_paths(edges: DataFrame, k_c: int, max_paths: int = MAX_PATHS) -> DataFrame:
    """Maximal paths with at least ``k_c`` clusters, one Arrow group per component; counted before they are listed."""
    return with_component(edges).groupBy("component").applyInPandas(_paths(k_c, max_paths), CROWDS)


def single(clusters: DataFrame, edges: DataFrame) -> DataFrame:
    """Paths of one cluster: those without a neighbour on either side."""
    lone = sinks(edges, sources(edges, clusters)).withColumn("path", node("tick", "cluster_id"))
    return lone.select(F.substring(F.sha2("path", 256), 1, 16).alias("crowd_id"), F.col("tick").alias("start_tick"), F.col("tick").alias("end_tick"), F.lit(1).alias("length"), "path")


def closed_crowds(clusters: DataFrame, members: DataFrame, p: GatheringParams, method: str = "cell_cover", engine: str = "dag", prune: bool = False, max_paths: int = MAX_PATHS, block: int = 12) -> DataFrame:
    """All closed crowds: ``engine`` is ``dag`` (all at once), ``sweep`` (tick block by tick block) or ``sql`` (a
    recursive query). Sequences that are long enough when the data end count as well."""
    if engine == "sweep":
        from trajcrowd.operators.incremental import sweep

        return sweep(clusters, members, p, method, block)
    strong = supported(clusters, p.m_c)
    edge = stored(rangesearch.edges(strong, members, p.delta, method), "edges")
    if engine == "sql":
        return closed_crowds_sql(edge, strong, p.k_c, max_paths)
    if engine != "dag":
        raise ValueError("engine is dag, sweep or sql")
    found = enumerate_paths(prune_short(edge, p.k_c) if prune else edge, p.k_c, max_paths) if not prune else _pruned(edge, p, max_paths)
    return found.union(single(strong, edge)) if p.k_c == 1 else found


def _pruned(edge: DataFrame, p: GatheringParams, max_paths: int) -> DataFrame:
    """Pruning removes whole short paths only, so that sources and sinks of what is left are those of the graph."""
    return enumerate_paths(prune_short(edge, p.k_c), p.k_c, max_paths).join(
        edge.select(node(F.col("tick") + 1, "dst").alias("first")).distinct(), F.substring_index("path", ">", 1) == F.col("first"), "left_anti"
    ).join(edge.select(node("tick", "src").alias("last")).distinct(), F.substring_index("path", ">", -1) == F.col("last"), "left_anti")


def closed_crowds_sql(edges: DataFrame, clusters: DataFrame, k_c: int, max_paths: int = MAX_PATHS) -> DataFrame:
    """The same by a recursive query: paths grow from sources edge by edge and are kept where no edge goes on. They are
    counted first, short ones as well since the query walks them, and then no row limit of Spark's ends the recursion."""
    spark = edges.sparkSession
    most = path_count(edges).orderBy(F.desc(F.length("n_paths")), F.desc("n_paths")).first()
    if most and int(most["n_paths"]) > max_paths:
        raise PathExplosion(f"{most['n_paths']} paths in the component of {most['component']}; tighten the thresholds or raise max_paths")
    names = {"crowd_edges": edges, "crowd_sources": sources(edges, clusters), "crowd_sinks": sinks(edges, clusters)}
    for name, df in names.items():
        df.createOrReplaceTempView(name)
    text = f"""
        WITH RECURSIVE walk(start_tick, tick, cluster_id, length, path) MAX RECURSION LEVEL 100000 AS (
            SELECT tick, tick, cluster_id, 1, concat_ws(':', tick, cluster_id) FROM crowd_sources
            UNION ALL
            SELECT w.start_tick, w.tick + 1, e.dst, w.length + 1, concat(w.path, '>', concat_ws(':', w.tick + 1, e.dst))
            FROM walk w JOIN crowd_edges e ON e.tick = w.tick AND e.src = w.cluster_id)
        SELECT substring(sha2(path, 256), 1, 16) AS crowd_id, start_tick, tick AS end_tick, length, path
        FROM walk LEFT SEMI JOIN crowd_sinks s ON s.tick = walk.tick AND s.cluster_id = walk.cluster_id
        WHERE length >= {int(k_c)}"""
    limit = "spark.sql.cteRecursionRowLimit"
    before = spark.conf.get(limit)
    spark.conf.set(limit, "-1")
    try:
        return stored(spark.sql(text), "walk")
    finally:
        spark.conf.set(limit, before)


def steps(crowds: DataFrame) -> DataFrame:
    """(crowd_id, pos, tick, cluster_id)."""
    at = crowds.select("crowd_id", F.posexplode(F.split("path", ">")).alias("pos", "s"))
    return at.select("crowd_id", F.col("pos").cast("int").alias("pos"), F.substring_index("s", ":", 1).cast("int").alias("tick"), F.substring_index("s", ":", -1).cast("long").alias("cluster_id"))


def all_crowds(crowds: DataFrame, k_c: int) -> DataFrame:
    """Every crowd, closed or not: all contiguous parts of at least ``k_c`` clusters, each once."""
    part = crowds.select("start_tick", F.split("path", ">").alias("s"), "length")
    lo = part.withColumn("lo", F.explode(F.sequence(F.lit(0), F.col("length") - k_c)))
    hi = lo.withColumn("n", F.explode(F.sequence(F.lit(k_c), F.col("length") - F.col("lo"))))
    text = hi.select((F.col("start_tick") + F.col("lo")).alias("start_tick"), F.col("n").alias("length"), F.array_join(F.slice("s", F.col("lo") + 1, F.col("n")), ">").alias("path")).distinct()
    return text.select(F.substring(F.sha2("path", 256), 1, 16).alias("crowd_id"), "start_tick", (F.col("start_tick") + F.col("length") - 1).alias("end_tick"), "length", "path")


def count_parts(rows: pd.DataFrame) -> dict[int, int]:
    """{length: number of paths with that many clusters, closed or not} of the edges ``rows``, without listing them: per
    cluster of the tick at hand, paths that end there by their length. Lengths from two on."""
    total: dict = defaultdict(int)
    before, last = {}, None
    for tick, at in rows.groupby("tick"):
        ways: dict = {}
        for a, b in zip(at["src"].tolist(), at["dst"].tolist(), strict=True):
            own, led = ways.setdefault(b, [1]), before.get(a, [1]) if last == tick - 1 else [1]
            own += [0] * (len(led) + 1 - len(own))
            for i, c in enumerate(led):
                own[i + 1] += c
        for own in ways.values():
            for i, c in enumerate(own[1:]):
                total[i + 2] += c
        before, last = ways, tick
    return dict(total)


#: Largest count that SQL's type holds.
BIGINT = str((1 << 63) - 1)


def all_crowds_count(clusters: DataFrame, edges: DataFrame, k_c: int) -> DataFrame:
    """(length, n): how many crowds, closed or not, have each length. Every path of at least ``k_c`` clusters is part of a
    closed crowd, so paths are counted and neither they nor the closed crowds are listed. ``n`` is a bigint, or, where a
    count passes that, text of a whole number."""

    def part(rows: pd.DataFrame) -> pd.DataFrame:
        found = [(n, str(c)) for n, c in count_parts(rows).items() if n >= k_c]
        return pd.DataFrame(found, columns=["length", "n"])

    def whole(rows: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"length": [rows["length"].iloc[0]], "n": [str(sum(map(int, rows["n"])))]})

    kind = "length long, n string"
    found = with_component(edges).groupBy("component").applyInPandas(part, kind).groupBy("length").applyInPandas(whole, kind)
    if k_c == 1:
        found = found.union(clusters.agg(F.count(F.lit(1)).alias("n")).where("n > 0").select(F.lit(1).cast("long"), F.col("n").cast("string")))
    found = stored(found, "counts")
    large = (F.length("n") > len(BIGINT)) | (F.length("n") == len(BIGINT)) & (F.col("n") > BIGINT)
    return found if not found.where(large).isEmpty() else found.select("length", F.col("n").cast("long").alias("n"))


def is_closed(crowds: DataFrame, edges: DataFrame) -> DataFrame:
    """Adds ``closed``: whether no edge leads into the first cluster and none out of the last."""
    into = edges.select(node(F.col("tick") + 1, "dst").alias("first"), F.lit(True).alias("into")).distinct()
    out = edges.select(node("tick", "src").alias("last"), F.lit(True).alias("out")).distinct()
    at = crowds.withColumns({"first": F.substring_index("path", ">", 1), "last": F.substring_index("path", ">", -1)})
    return at.join(into, "first", "left").join(out, "last", "left").withColumn("closed", F.col("into").isNull() & F.col("out").isNull()).drop("first", "last", "into", "out")


def contains(longer, shorter):
    """Whether one path text holds another as a contiguous part."""
    wrap = lambda c: F.concat(F.lit(">"), c, F.lit(">"))
    return F.contains(wrap(longer), wrap(shorter))


def summary(crowds: DataFrame, clusters: DataFrame, members: DataFrame) -> DataFrame:
    """Per step of each crowd: size, rectangle and centroid of its cluster, and the centroid's shift since the last."""
    from pyspark.sql import Window

    center = members.groupBy("tick", "cluster_id").agg(F.avg("x").alias("cx"), F.avg("y").alias("cy"))
    s = steps(crowds).join(clusters, ["tick", "cluster_id"]).join(center, ["tick", "cluster_id"])
    order = Window.partitionBy("crowd_id").orderBy("pos")
    shift = F.sqrt((F.col("cx") - F.lag("cx").over(order)) ** 2 + (F.col("cy") - F.lag("cy").over(order)) ** 2)
    return s.select("crowd_id", "pos", "tick", "cluster_id", "size", "x0", "y0", "x1", "y1", F.round("cx", 6).alias("cx"), F.round("cy", 6).alias("cy"), F.round(shift, 6).alias("shift"))
