"""Maintenance when new ticks arrive: crowds are extended from sequences that end at the last tick, gatherings are
updated right of the right-most cluster that stays invalid."""

from __future__ import annotations

import json
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trajcrowd.functions import bitvec
from trajcrowd.operators import crowds as cr
from trajcrowd.operators import gatherings as ga
from trajcrowd.operators import rangesearch
from trajcrowd.runtime import stored
from trajcrowd.schema import CROWDS, GatheringParams

_EMPTY = {"final_crowds": CROWDS, "open_sequences": CROWDS}


@dataclass
class State:
    """What an update needs and yields.

    ``final_crowds`` end before the last tick and never change. ``open_sequences`` end at it, long enough to be crowds or
    not. ``last_clusters`` and ``last_members`` are the clusters of the last tick. Gatherings are kept per crowd: those
    of final crowds for good, those of open crowds until the next update.
    """

    last_tick: int
    final_crowds: DataFrame
    open_sequences: DataFrame
    last_clusters: DataFrame
    last_members: DataFrame
    final_gatherings: DataFrame | None = None
    open_gatherings: DataFrame | None = None
    open_members: DataFrame | None = None
    params: GatheringParams | None = field(default=None, repr=False)

    def crowds(self) -> DataFrame:
        """All closed crowds as of the last tick."""
        return self.final_crowds.union(self.open_sequences.where(F.col("length") >= self.params.k_c))

    def gatherings(self) -> DataFrame:
        return self.final_gatherings.union(self.open_gatherings)


def _empty(spark: SparkSession, ddl: str) -> DataFrame:
    return spark.createDataFrame([], ddl)


def _nothing(clusters: DataFrame, members: DataFrame, p: GatheringParams) -> State:
    spark = clusters.sparkSession
    tables = {k: _empty(spark, v) for k, v in _EMPTY.items()}
    return State(-1, **tables, last_clusters=clusters.where("false"), last_members=members.where("false"), params=p)


def extend_crowds(state: State, clusters: DataFrame, members: DataFrame, p: GatheringParams, method: str = "cell_cover", max_paths: int = cr.MAX_PATHS, last_tick: int | None = None) -> State:
    """The state after the ticks of ``clusters``, which all lie after ``state.last_tick``.

    Only the new ticks and the clusters of the last old tick are searched. Paths in that part which start at the old
    tick continue the open sequences that end there; the others are new.
    """
    if state.params is not None and state.params != p:
        raise ValueError(f"the state was made with {state.params}, not {p}")
    strong = cr.supported(clusters, p.m_c)
    now = last_tick if last_tick is not None else clusters.agg(F.max("tick")).first()[0]
    if now is None or now <= state.last_tick:
        return state
    joined = stored(state.last_clusters.select(*strong.columns).union(strong), "joined")
    points = state.last_members.select(*members.columns).union(members.join(strong.select("tick", "cluster_id"), ["tick", "cluster_id"], "left_semi").select(*members.columns))
    edge = stored(rangesearch.edges(joined, points, p.delta, method), "edges")
    paths = cr.enumerate_paths(edge, 1, max_paths).union(cr.single(joined, edge))
    resumed = paths.where(F.col("start_tick") == state.last_tick).withColumn("first", F.substring_index("path", ">", 1))
    fresh = paths.where(F.col("start_tick") > state.last_tick)
    old = state.open_sequences.select(F.col("start_tick").alias("s0"), F.col("length").alias("l0"), F.col("path").alias("p0")).withColumn("first", F.substring_index("p0", ">", -1))
    text = F.concat(F.col("p0"), F.substring(F.col("path"), F.length("first") + 1, F.length("path")))
    grown = old.join(resumed, "first").select(F.substring(F.sha2(text, 256), 1, 16).alias("crowd_id"), F.col("s0").alias("start_tick"), "end_tick", (F.col("l0") + F.col("length") - 1).alias("length"), text.alias("path"))
    every = stored(grown.union(fresh.select(*grown.columns)), "sequences")
    return State(
        now,
        state.final_crowds.union(every.where((F.col("end_tick") < now) & (F.col("length") >= p.k_c))),
        every.where(F.col("end_tick") == now),
        joined.where(F.col("tick") == now),
        points.where(F.col("tick") == now),
        params=p,
    )


def start(clusters: DataFrame, members: DataFrame, p: GatheringParams, method: str = "cell_cover", last_tick: int | None = None) -> State:
    return extend_crowds(_nothing(clusters, members, p), clusters, members, p, method, last_tick=last_tick)


def sweep(clusters: DataFrame, members: DataFrame, p: GatheringParams, method: str = "cell_cover", block: int = 12) -> DataFrame:
    """Closed crowds by going through the ticks in order, ``block`` ticks at a time."""
    bounds = clusters.agg(F.min("tick"), F.max("tick")).first()
    state = _nothing(clusters, members, p)
    if bounds[0] is not None:
        for lo in range(bounds[0], bounds[1] + 1, block):
            hi = min(lo + block - 1, bounds[1])
            inside = F.col("tick").between(lo, hi)
            state = extend_crowds(state, clusters.where(inside), members.where(inside), p, method, last_tick=hi)
    return state.crowds()


def recompute_crowds(clusters: DataFrame, members: DataFrame, p: GatheringParams, method: str = "cell_cover") -> tuple[DataFrame, DataFrame]:
    """(crowds, edges) from scratch."""
    strong = cr.supported(clusters, p.m_c)
    edge = stored(rangesearch.edges(strong, members, p.delta, method), "edges")
    found = cr.enumerate_paths(edge, p.k_c)
    return stored(found.union(cr.single(strong, edge)) if p.k_c == 1 else found, "crowds"), edge


def recompute(clusters: DataFrame, members: DataFrame, p: GatheringParams, method: str = "cell_cover") -> tuple[DataFrame, DataFrame]:
    """(crowds, gatherings per crowd) from scratch."""
    found = stored(cr.closed_crowds(clusters, members, p, method), "crowds")
    return found, ga.detect(found, members, p)


def update_one(ids, rows, old: list[tuple[int, int, list[int]]] | None, old_length: int, length: int, p: GatheringParams):
    """Gatherings of a grown crowd: ([(lo, hi, participators)], tests, words).

    ``ids`` and ``rows`` are its signatures, ``old`` the gatherings of its first ``old_length`` clusters, or None where
    these were too short to be a crowd. A cluster that is invalid in the grown crowd and lies at or before the first
    new one cuts it: what was found left of it stays, what lies right of it is searched. Without such a cluster the
    whole is searched.
    """
    live, invalid = ga.test_rows(rows, 0, length - 1, p.k_p, p.m_p)
    cuts = invalid[invalid <= old_length]
    words = len(ids) * rows.shape[1]
    if old is None or not len(cuts):
        # the test above was that of the whole
        if not len(invalid):
            return ([(0, length - 1, np.sort(ids[live]).tolist())] if length >= p.k_c else []), 1, words
        parts = ga.runs(0, length - 1, invalid.tolist(), p.k_c)
        kept = []
    else:
        cut = int(cuts[-1])
        kept = [r for r in old if r[1] < cut]
        parts = [r for r in ga.runs(0, length - 1, invalid.tolist(), p.k_c) if r[0] > cut]
    tests = 1
    ids, rows = ids[live], rows[live]
    for a, b in parts:
        found, n, w = ga.divide_rows(ids, rows, a, b, p.k_c, p.k_p, p.m_p)
        kept, tests, words = kept + found, tests + n, words + w
    return kept, tests, words


def _updated(p: GatheringParams):
    def run(sigs: pa.Table, old: pa.Table) -> pa.Table:
        if not sigs.num_rows:
            return ga.FOUND_SCHEMA.empty_table()
        one = {c: sigs.column(c)[0].as_py() for c in ("crowd_id", "length", "old_length", "was_crowd")}
        known = None
        if one["was_crowd"]:
            known = [(r["lo"], r["hi"], r["participators"]) for r in old.to_pylist()]
        return ga.found_table(one["crowd_id"], *update_one(*ga.matrix(sigs, one["length"]), known, one["old_length"], one["length"], p))

    return run


def update_search(grown: DataFrame, old_found: DataFrame, members: DataFrame, p: GatheringParams, words: DataFrame | None = None) -> DataFrame:
    """As ``gatherings.search`` for crowds that grew: ``grown`` is crowds with old_id, old_length, was_crowd (nulls where
    a crowd is new), ``old_found`` (crowd_id, lo, hi, participators) the gatherings of the old crowds, ``words`` the signatures of the grown ones where
    these are there already (``gatherings.words_of``)."""
    told = grown.select("crowd_id", "length", F.coalesce("old_length", F.lit(0)).alias("old_length"), F.coalesce("was_crowd", F.lit(False)).alias("was_crowd"))
    if words is None:
        occ = cr.steps(grown).join(told, "crowd_id").join(members.select("tick", "cluster_id", "object_id"), ["tick", "cluster_id"])
        at = bitvec.word_rows(occ, "length", "old_length", "was_crowd")
    else:
        at = words.drop("length").join(told, "crowd_id")
    # one old crowd may have grown into several: its gatherings go to each
    known = grown.where("was_crowd").select("crowd_id", "old_id").join(old_found.withColumnRenamed("crowd_id", "old_id"), "old_id").select(F.col("crowd_id").alias("grown_id"), "lo", "hi", "participators")
    return at.groupBy("crowd_id").cogroup(known.groupBy("grown_id")).applyInArrow(_updated(p), ga.FOUND)


def prefixes(grown: DataFrame, old_open: DataFrame, k_c: int) -> DataFrame:
    """Adds old_id, old_length and was_crowd to crowds: the open sequence that each one continues."""
    old = old_open.select(F.col("crowd_id").alias("old_id"), F.col("length").alias("old_length"), F.col("path").alias("p0"), (F.col("length") >= k_c).alias("was_crowd"), F.substring_index("path", ">", 1).alias("first"))
    at = grown.withColumn("first", F.substring_index("path", ">", 1)).join(old, "first")
    mine = at.where(F.startswith(F.concat("path", F.lit(">")), F.concat("p0", F.lit(">")))).select("crowd_id", "old_id", "old_length", "was_crowd")
    return grown.join(mine, "crowd_id", "left")


def update_gatherings(before: State, after: State, old_found: DataFrame, members: DataFrame, p: GatheringParams) -> DataFrame:
    """What ``gatherings.search`` would find in the crowds of ``after`` that end after ``before``; ``members`` has the
    points of all their clusters."""
    changed = after.crowds().where(F.col("end_tick") > before.last_tick)
    still = before.open_sequences.where(F.col("length") >= p.k_c)
    # sequences that ended exactly at the old tick without growing keep their gatherings as they are
    ended = after.crowds().where(F.col("end_tick") == before.last_tick).join(still.select("crowd_id"), "crowd_id", "left_semi")
    fresh = update_search(stored(prefixes(changed, before.open_sequences, p.k_c), "grown"), old_found, members, p)
    return fresh.unionByName(old_found.join(ended.select("crowd_id"), "crowd_id", "left_semi").select("crowd_id", "lo", "hi", "participators", F.lit(0).cast("long").alias("tests"), F.lit(0).cast("long").alias("words")))


def stitch(chunks: list[tuple[DataFrame, DataFrame]], p: GatheringParams, method: str = "cell_cover") -> State:
    """The state over consecutive chunks (clusters, members) of ticks; no job spans more than one chunk."""
    state = None
    for clusters, members in chunks:
        state = start(clusters, members, p, method) if state is None else extend_crowds(state, clusters, members, p, method)
    return state


_TABLES = ("final_crowds", "open_sequences", "last_clusters", "last_members", "final_gatherings", "open_gatherings", "open_members")


def save_state(state: State, folder: str, version: int) -> str:
    """Writes ``folder/v=<version>``; its params file comes last and marks the version as whole."""
    spark = state.final_crowds.sparkSession
    at = f"{folder}/v={version}"
    for name in _TABLES:
        if (df := getattr(state, name)) is not None:
            df.write.mode("overwrite").parquet(f"{at}/{name}")
    text = json.dumps({"last_tick": state.last_tick, "params": vars(state.params), "tables": [n for n in _TABLES if getattr(state, n) is not None]})
    spark.createDataFrame([(text,)], "value string").coalesce(1).write.mode("overwrite").text(f"{at}/params")
    return at


def load_state(spark: SparkSession, folder: str, version: int, p: GatheringParams | None = None) -> State:
    at = f"{folder}/v={version}"
    told = json.loads(spark.read.text(f"{at}/params").first()[0])
    params = GatheringParams(**told["params"])
    if p is not None and p != params:
        raise ValueError(f"the state was made with {params}, not {p}")
    tables = {n: spark.read.parquet(f"{at}/{n}") for n in told["tables"]}
    return State(told["last_tick"], params=params, **tables)
