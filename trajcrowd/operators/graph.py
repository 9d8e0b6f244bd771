"""Connected components of many graphs at once, by joins."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajcrowd.runtime import stored, tidy


#: Edges up to which one task joins them: some 20 MB, where rounds would cost many small jobs.
LOCAL_EDGES = 200_000


def _joined(group: list[str]):
    def run(rows: pd.DataFrame) -> pd.DataFrame:
        parent: dict = {}

        def root(x):
            while parent.setdefault(x, x) != x:
                parent[x] = parent[parent[x]]
                x = parent[x]
            return x

        keys = list(zip(*(rows[c].tolist() for c in group), strict=True)) if group else [()] * len(rows)
        for key, a, b in zip(keys, rows["a"].tolist(), rows["b"].tolist(), strict=True):
            x, y = root((*key, a)), root((*key, b))
            if x != y:
                parent[max(x, y)] = min(x, y)
        found = [(*x[:-1], x[-1], root(x)[-1]) for x in list(parent)]
        return pd.DataFrame(found, columns=[*group, "node", "component"])

    return run


def components(edges: DataFrame, group: list[str], max_rounds: int = 64, local_edges: int = LOCAL_EDGES) -> DataFrame:
    """(*group, node, component): the least node reachable over undirected edges (*group, a, b) of the same group.

    Every round hangs each node's larger neighbours, then its smaller ones, on the least node near it; the rounds
    needed grow with the logarithm of the longest chain. A round is a stored table, and the driver reads two numbers. Up to
    ``local_edges`` edges are joined in one task instead. Loops (a = b) make lone nodes known.
    """
    nodes = edges.select(*group, F.explode(F.array("a", "b")).alias("node")).distinct()
    now = stored(edges.where("a <> b").select(*group, F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    kinds = dict(now.dtypes)
    if kinds["a"] in ("bigint", "int", "string") and now.count() <= local_edges:
        out = ", ".join([*(f"{c} {kinds[c]}" for c in group), f"node {kinds['a']}", f"component {kinds['a']}"])
        hung = now.withColumn("_one", F.lit(0)).groupBy("_one").applyInPandas(tidy(_joined(group)), out)  # at most local_edges rows
        return nodes.join(hung, [*group, "node"], "left").select(*group, "node", F.coalesce("component", "node").alias("component"))
    mark = None
    for _ in range(max_rounds):
        both = now.union(now.select(*group, F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy(*group, "a").agg(F.min("b").alias("m")).select(*group, "a", F.least("a", "m").alias("m"))
        large = both.where("b > a").join(low, [*group, "a"]).select(*group, F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        least = large.groupBy(*group, "a").agg(F.min("b").alias("m"))
        hung = large.join(least, [*group, "a"]).where("b <> m").select(*group, F.col("b").alias("a"), F.col("m").alias("b"))
        now = stored(hung.union(least.select(*group, "a", F.col("m").alias("b"))).where("a <> b").distinct(), "round")
        seen = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64(*group, "a", "b").cast("decimal(38,0)"))).first()
        if seen == mark:
            break
        mark = seen
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    hung = now.select(*group, F.col("a").alias("node"), F.col("b").alias("component"))
    return nodes.join(hung, [*group, "node"], "left").select(*group, "node", F.coalesce("component", "node").alias("component"))
