"""Fixtures of the experiments on the given tables: grids, thresholds per size, and their tables, made once a session."""

from __future__ import annotations

import os
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trajcrowd.operators import crowds, gatherings, rangesearch, snapshot, timegrid
from trajcrowd.operators.timegrid import TickGrid
from trajcrowd.runtime import kept
from trajcrowd.schema import GatheringParams
from trajcrowd.sources import trajectories as src

SIX_HOURS = TickGrid("2024-01-01T00:00:00", 6 * 3600, 120)
TWELVE_HOURS = TickGrid("2024-01-01T00:00:00", 12 * 3600, 60)
THIRTY_DAYS = TickGrid("1995-01-01T00:00:00", 30 * 86_400, 84)


def plane(eps: float, min_pts: int, m_c: int, k_c: int, delta: float, k_p: int, m_p: int) -> GatheringParams:
    """Thresholds in units of the event plane, whose fixed point has three decimals."""
    return GatheringParams(round(eps * 1000), min_pts, m_c, k_c, round(delta * 1000), k_p, m_p)


#: Months of the venue fixtures.
VENUE_TICKS = 83

#: Parameter sets by name.
V = {
    "V1": plane(6, 4, 8, 4, 20, 3, 3), "V2": plane(5, 4, 8, 4, 30, 3, 3), "V3": plane(6, 5, 8, 4, 30, 3, 3), "V4": plane(6, 4, 8, 4, 40, 3, 3), "V5": plane(8, 5, 10, 6, 20, 3, 3),
    "V6": plane(20, 3, 4, 4, 40, 3, 2), "V7": plane(15, 3, 3, 3, 40, 3, 2), "V13": plane(2, 5, 12, 4, 7, 2, 3), "V14": plane(1.7, 5, 10, 4, 10, 3, 3),
    "V8": GatheringParams(30, 5, 15, 6, 40, 2, 3), "V9": GatheringParams(30, 5, 12, 6, 50, 8, 6), "V10": GatheringParams(40, 4, 8, 5, 50, 2, 3), "V11": GatheringParams(30, 5, 12, 6, 50, 8, 6), "V12": GatheringParams(40, 4, 6, 4, 60, 2, 2),
}


def size_of(sf_dir: str) -> str:
    return os.path.basename(sf_dir.rstrip("/"))


@dataclass(frozen=True)
class Fixture:
    """Positions of one kind with the grid they lie on."""

    name: str
    grid: TickGrid | None

    def positions(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return kept(spark, ("positions", self.name, self.grid, sf_dir), lambda: self._positions(spark, sf_dir))

    def _positions(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        if self.name == "events_plane":
            return timegrid.interpolate(src.from_events(spark, sf_dir), self.grid)
        if self.name == "order_plane":
            return timegrid.interpolate(src.from_orders(spark, sf_dir), self.grid)
        if self.name == "venue_visits":
            return src.venues(spark, sf_dir, "o_custkey", "s_nationkey")
        if self.name == "venue_residents":
            return src.venues(spark, sf_dir, "l_suppkey", "n_regionkey")
        raise ValueError(self.name)

    def members(self, spark: SparkSession, sf_dir: str, p: GatheringParams, border: str = "lowest", mode: str = "local") -> DataFrame:
        make = lambda: snapshot.cluster_members(self.positions(spark, sf_dir), p.eps, p.min_pts, border, mode)
        return kept(spark, ("members", self.name, self.grid, sf_dir, p.eps, p.min_pts, border, mode), make)

    def clusters(self, spark: SparkSession, sf_dir: str, p: GatheringParams) -> DataFrame:
        return kept(spark, ("clusters", self.name, self.grid, sf_dir, p.eps, p.min_pts), lambda: snapshot.clusters(self.members(spark, sf_dir, p)))

    def supported(self, spark: SparkSession, sf_dir: str, p: GatheringParams) -> DataFrame:
        return crowds.supported(self.clusters(spark, sf_dir, p), p.m_c)

    def edges(self, spark: SparkSession, sf_dir: str, p: GatheringParams, method: str = "cell_cover") -> DataFrame:
        make = lambda: rangesearch.edges(self.supported(spark, sf_dir, p), self.members(spark, sf_dir, p), p.delta, method)
        return kept(spark, ("edges", self.name, self.grid, sf_dir, p.eps, p.min_pts, p.m_c, p.delta, method), make)

    def crowds(self, spark: SparkSession, sf_dir: str, p: GatheringParams) -> DataFrame:
        def make():
            edge = self.edges(spark, sf_dir, p)
            found = crowds.enumerate_paths(edge, p.k_c)
            return found.union(crowds.single(self.supported(spark, sf_dir, p), edge)) if p.k_c == 1 else found

        return kept(spark, ("crowds", self.name, self.grid, sf_dir, p.eps, p.min_pts, p.m_c, p.delta, p.k_c), make)

    def gatherings(self, spark: SparkSession, sf_dir: str, p: GatheringParams, method: str = "split_bits") -> DataFrame:
        make = lambda: gatherings.detect(self.crowds(spark, sf_dir, p), self.members(spark, sf_dir, p), p, method)
        return kept(spark, ("gatherings", self.name, self.grid, sf_dir, *vars(p).values(), method), make)


def main_plane(sf_dir: str) -> tuple[Fixture, GatheringParams]:
    """The main fixture as the queries' SQL has it: one grid and one set of thresholds, whatever the input."""
    return Fixture("events_plane", SIX_HOURS), V["V1"]


def events_plane(sf_dir: str) -> tuple[Fixture, GatheringParams]:
    """Thresholds by the size of the test data, for the tests and the bench; no query may depend on it."""
    if size_of(sf_dir) == "sf0.001":
        return Fixture("events_plane", TWELVE_HOURS), V["V6"]
    return Fixture("events_plane", SIX_HOURS), V["V13" if size_of(sf_dir) == "sf0.1" else "V1"]


def venue_visits(sf_dir: str) -> tuple[Fixture, GatheringParams]:
    return Fixture("venue_visits", None), V["V8"]


def venue_residents(sf_dir: str) -> tuple[Fixture, GatheringParams]:
    return Fixture("venue_residents", None), V["V11"]


def order_plane(sf_dir: str) -> tuple[Fixture, GatheringParams]:
    return Fixture("order_plane", THIRTY_DAYS), V["V1"]


def last_objects(df: DataFrame) -> int:
    return df.agg(F.count_distinct("object_id")).first()[0]
