"""SQL surface: table functions over partitioned tables, and scalar functions as temporary SQL functions."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from trajcrowd.functions.bitvec import fold_masks
from trajcrowd.operators import gatherings as ga


@udtf(returnType="tick int, cluster_id bigint, object_id bigint, x bigint, y bigint")
class SnapshotClusters:
    """snapshot_clusters(TABLE(SELECT tick, object_id, x, y, eps, min_pts ...) PARTITION BY tick)"""

    def __init__(self):
        self.rows, self.at = [], None

    def eval(self, row):
        self.rows.append((row["object_id"], row["x"], row["y"]))
        self.at = (row["tick"], row["eps"], row["min_pts"])

    def terminate(self):
        import numpy as np

        from trajcrowd.operators.snapshot import cluster_points

        if self.at is None:
            return
        ids, xs, ys = (np.array([r[i] for r in self.rows], np.int64) for i in range(3))
        tick, eps, min_pts = self.at
        for c, k in cluster_points(ids, xs, ys, int(eps), int(min_pts), "lowest"):
            yield tick, int(c), int(ids[k]), int(xs[k]), int(ys[k])


@udtf(returnType="crowd_id string, lo int, hi int, participators array<bigint>")
class SplitCrowd:
    """split_crowd(TABLE(SELECT crowd_id, pos, object_id, length, k_c, k_p, m_p ...) PARTITION BY crowd_id)"""

    def __init__(self):
        self.bits, self.at = {}, None

    def eval(self, row):
        self.bits[row["object_id"]] = self.bits.get(row["object_id"], 0) | (1 << row["pos"])
        self.at = row["crowd_id"], row["length"], row["k_c"], row["k_p"], row["m_p"]

    def terminate(self):
        if self.at is None:
            return
        name, length, k_c, k_p, m_p = self.at
        for a, b, par in ga.divide(self.bits, 0, length - 1, k_c, k_p, m_p, ga.test_bits)[0]:
            yield name, a, b, par


@udtf(returnType="crowd_id string, start_tick int, end_tick int, length int, path string")
class MaximalPaths:
    """maximal_paths(TABLE(SELECT component, tick, src, dst, k_c ...) PARTITION BY component)"""

    def __init__(self):
        self.rows, self.k_c = [], 1

    def eval(self, row):
        self.rows.append((row["tick"], row["src"], row["dst"]))
        self.k_c = row["k_c"]

    def terminate(self):
        import pandas as pd

        from trajcrowd.operators.crowds import MAX_PATHS, path_blocks

        if self.rows:
            for found in path_blocks(pd.DataFrame(self.rows, columns=["tick", "src", "dst"]), self.k_c, MAX_PATHS):
                yield from found.itertuples(index=False, name=None)


def register(spark: SparkSession) -> None:
    """Registers ``snapshot_clusters``, ``split_crowd``, ``maximal_paths``, ``hamming`` and ``cluster_gap``."""
    spark.udtf.register("snapshot_clusters", SnapshotClusters)
    spark.udtf.register("split_crowd", SplitCrowd)
    spark.udtf.register("maximal_paths", MaximalPaths)
    for shift, mask in fold_masks(64):
        a, b = f"(x & ({mask}L))", f"(shiftrightunsigned(x, {shift}) & ({mask}L))"
        total = f"({a} ^ {b}) | shiftleft({a} & {b}, 1)" if shift == 1 else f"{a} + {b}"
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION fold_{shift}(x BIGINT) RETURNS BIGINT RETURN {total}")
    nested = "x"
    for shift, _ in fold_masks(64):
        nested = f"fold_{shift}({nested})"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION hamming(x BIGINT) RETURNS INT RETURN CAST({nested} AS INT)")
    spark.sql("""CREATE OR REPLACE TEMPORARY FUNCTION cluster_gap(ax0 BIGINT, ay0 BIGINT, ax1 BIGINT, ay1 BIGINT, bx0 BIGINT, by0 BIGINT, bx1 BIGINT, by1 BIGINT) RETURNS BIGINT
        RETURN greatest(0L, bx0 - ax1, ax0 - bx1) * greatest(0L, bx0 - ax1, ax0 - bx1) + greatest(0L, by0 - ay1, ay0 - by1) * greatest(0L, by0 - ay1, ay0 - by1)""")
