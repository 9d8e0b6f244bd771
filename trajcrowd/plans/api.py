"""The whole way from trajectories to closed gatherings."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajcrowd.operators import crowds as cr
from trajcrowd.operators import gatherings as ga
from trajcrowd.operators import rangesearch, snapshot, timegrid
from trajcrowd.operators.timegrid import TickGrid
from trajcrowd.runtime import stored
from trajcrowd.schema import GatheringParams

#: Clusters per tick, on average, up to which pairs behind rectangle bounds beat the grid's two shuffles.
FEW_CLUSTERS = 50


@dataclass
class Discovery:
    positions: DataFrame
    members: DataFrame
    clusters: DataFrame
    edges: DataFrame
    crowds: DataFrame
    gatherings: DataFrame

    def register(self, prefix: str = "") -> None:
        """Temporary views of all tables, for SQL."""
        for name, df in vars(self).items():
            df.createOrReplaceTempView(prefix + name)


def choose_method(clusters: DataFrame) -> str:
    n = clusters.agg(F.count(F.lit(1)), F.count_distinct("tick")).first()
    return "mbr_side" if n[0] <= FEW_CLUSTERS * max(1, n[1]) else "cell_cover"


def discover(traj: DataFrame, grid: TickGrid, p: GatheringParams, method: str = "auto", detector: str = "split_bits", engine: str = "local", scope: str = "global", border: str = "lowest", mode: str = "auto", max_gap: int | None = None, scale: int = 1000) -> Discovery:
    """Closed gatherings of ``traj``. Members, edges and crowds are stored once; the rest stays lazy."""
    positions = timegrid.interpolate(traj, grid, max_gap, scale)
    members = stored(snapshot.cluster_members(positions, p.eps, p.min_pts, border, mode), "members")
    clusters = snapshot.clusters(members)
    strong = stored(cr.supported(clusters, p.m_c), "strong")
    how = choose_method(strong) if method == "auto" else method
    options = {"index": "bucket"} if method == "auto" and how == "mbr_side" else {}
    edge = stored(rangesearch.edges(strong, members, p.delta, how, **options), "edges")
    found = cr.enumerate_paths(edge, p.k_c)
    found = stored(found.union(cr.single(strong, edge)) if p.k_c == 1 else found, "crowds")
    return Discovery(positions, members, clusters, edge, found, ga.close(ga.detect(found, members, p, detector, engine), scope))


def top_k(crowds: DataFrame, k: int) -> DataFrame:
    """The longest sequences."""
    return crowds.orderBy(F.desc("length"), "path").limit(k)


def top_k_per_day(crowds: DataFrame, grid: TickGrid, k: int) -> DataFrame:
    from pyspark.sql import Window

    day = F.to_date(F.timestamp_micros(F.lit(grid.origin_us) + F.col("start_tick") * F.lit(grid.step_us)))
    rank = F.rank().over(Window.partitionBy("day").orderBy(F.desc("length"), "path"))
    return crowds.withColumn("day", day).withColumn("rank", rank).where(F.col("rank") <= k)
