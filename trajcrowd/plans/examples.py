"""Small worked examples with known answers, as tables. The queries of these names do the same jobs on the given tables
(``catalogue``); what is made here checks the operators in the tests."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trajcrowd.functions import bitvec
from trajcrowd.operators import crowds as cr
from trajcrowd.operators import gatherings as ga
from trajcrowd.operators import incremental, patterns, snapshot
from trajcrowd.schema import CROWDS, MEMBERS, GatheringParams

#: Objects of five clusters, two sequences over them.
SETS = {1: (1, 2, 3, 5), 2: (1, 2, 4), 3: (3, 5, 6), 4: (2, 3, 4)}
SEQUENCES = {"a": (1, 2, 4), "b": (1, 3, 4)}
#: Clusters by tick and the row they lie in; clusters in the same or adjacent rows are near.
ROWS = {
    1: {1: 2}, 2: {1: 2, 2: 3}, 3: {1: 1, 2: 3}, 4: {1: 1}, 5: {1: 1, 2: 2, 3: 3}, 6: {1: 0, 2: 4, 3: 5}, 7: {1: 4}, 8: {1: 4},
    9: {1: 2, 2: 4}, 10: {1: 0, 2: 2}, 11: {1: 1}, 12: {1: 1},
}
#: Presence of six objects in eight clusters, from the first cluster on.
BITS = {1: "01101100", 2: "11110011", 3: "11010111", 4: "10111111", 5: "01110000", 6: "00001100"}
#: Four clusters of which only the whole sequence passes.
WHOLE = {1: (1, 2, 3), 2: (1, 2, 4), 3: (1, 3, 4), 4: (2, 3, 4)}


def members_of(spark: SparkSession, sets: dict[int, tuple], name: int = 0) -> list[tuple]:
    return [(t, name, o, 0, 0) for t, objects in sets.items() for o in objects]


def one_crowd(spark: SparkSession, sequences: dict[str, list[tuple[int, int]]]) -> DataFrame:
    rows = [(name, s[0][0], s[-1][0], len(s), ">".join(f"{t}:{c}" for t, c in s)) for name, s in sequences.items()]
    return spark.createDataFrame(rows, CROWDS)


def sequences(spark: SparkSession) -> tuple[DataFrame, DataFrame]:
    """Two sequences of three clusters each; ticks 1 to 3, clusters by their number."""
    rows, named = [], {}
    for name, s in SEQUENCES.items():
        named[name] = [(i + 1, c) for i, c in enumerate(s)]
        rows += [(i + 1, c, o, 0, 0) for i, c in enumerate(s) for o in SETS[c]]
    return one_crowd(spark, named), spark.createDataFrame(sorted(set(rows)), MEMBERS)


def layered(spark: SparkSession, ticks: range, row: int = 1000) -> tuple[DataFrame, DataFrame]:
    """Clusters of three points each, much smaller than the distance between two rows."""
    rows = [(t, c, 100 * t + 10 * c + k, 10 * k, row * y) for t in ticks for c, y in ROWS[t].items() for k in range(3)]
    members = spark.createDataFrame(rows, MEMBERS)
    return snapshot.clusters(members), members


LAYERED = GatheringParams(50, 2, 3, 4, 1000, 1, 1)


def bit_crowd(spark: SparkSession, bits: dict[int, str] | None = None) -> tuple[DataFrame, DataFrame]:
    bits = bits or BITS
    n = len(next(iter(bits.values())))
    rows = [(t + 1, 1, o, 0, 0) for o, b in bits.items() for t in range(n) if b[t] == "1"]
    return one_crowd(spark, {"x": [(t + 1, 1) for t in range(n)]}), spark.createDataFrame(rows, MEMBERS)


def example_1(spark, sf_dir):
    """Participators per cluster of both sequences."""
    made, members = sequences(spark)
    steps = cr.steps(made)
    return ga.counts(steps, ga.occurrences(steps, members), 2)


def example_2(spark, sf_dir):
    """Closed crowds of the first eight ticks."""
    clusters, members = layered(spark, range(1, 9))
    return cr.closed_crowds(clusters, members, LAYERED).select("start_tick", "end_tick", "length", "path")


def example_3(spark, sf_dir):
    """The gathering of the eight-cluster crowd."""
    made, members = bit_crowd(spark)
    return ga.detect(made, members, GatheringParams(1, 1, 3, 3, 3, 3, 3)).select("start_tick", "end_tick", "length", "path", "participators")


def example_4(spark, sf_dir):
    """Crowds and open sequences after four more ticks, from the state of the first eight."""
    clusters, members = layered(spark, range(1, 13))
    first = F.col("tick") <= 8
    before = incremental.start(clusters.where(first), members.where(first), LAYERED)
    after = incremental.extend_crowds(before, clusters.where(~first), members.where(~first), LAYERED)
    final = after.final_crowds.select(F.lit("final").alias("state"), "length", "path")
    return final.union(after.open_sequences.select(F.lit("open"), "length", "path"))


def example_5(spark, sf_dir):
    """Which windows of the four-cluster sequence are gatherings."""
    rows = spark.createDataFrame(members_of(spark, WHOLE, 1), MEMBERS)
    windows = {f"{a}-{b}": [(t, 1) for t in range(a, b + 1)] for a, b in ((1, 3), (2, 4), (1, 4))}
    steps = cr.steps(one_crowd(spark, windows))
    return ga.is_gathering(steps, ga.occurrences(steps, rows), 3, 2)


def example_6(spark, sf_dir):
    """The words of the three folding steps of an eight-bit word, first bit on the left."""
    word = F.lit(int(BITS[1], 2)).cast("long")
    stages = bitvec.fold_stages(word, 8)
    text = lambda c: F.lpad(F.conv(c.cast("string"), 10, 2), 8, "0")
    return spark.range(1).select(*(text(s).alias(f"step{i + 1}") for i, s in enumerate(stages)), stages[-1].alias("weight"))


#: Our own layout: five objects of which 2, 3, 4 are close for three ticks, 5 is chained to them, and 1 joins at the
#: first and last tick.
COMPANY = {
    1: {1: (-150, 0), 2: (0, 0), 3: (100, 0), 4: (50, 80), 5: (250, 0)},
    2: {1: (5000, 5000), 2: (1000, 0), 3: (1100, 0), 4: (1050, 80), 5: (1250, 0)},
    3: {1: (1850, 0), 2: (2000, 0), 3: (2100, 0), 4: (2050, 80), 5: (2250, 0)},
}


def company(spark: SparkSession) -> DataFrame:
    rows = [(t, o, x, y, False) for t, at in COMPANY.items() for o, (x, y) in at.items()]
    return spark.createDataFrame(rows, "tick int, object_id long, x long, y long, virtual boolean")


def example_7(spark, sf_dir):
    """A flock misses the chained companion, a convoy has it, a swarm also finds the one who left for a tick."""
    pos = company(spark)
    members = snapshot.cluster_members(pos, 160, 2, mode="local")
    found = patterns.flocks(pos, 70, 3, 3).union(patterns.convoys(members, 4, 3)).union(patterns.swarms(members, 5, 2))
    return found.select("kind", "objects", "ticks")


QUERIES = {
    "worked_example_4": (example_4, "SELECT state, CAST(n AS BIGINT) AS length, path FROM (VALUES ('final', 5, '1:1>2:1>3:1>4:1>5:2'), ('final', 6, '1:1>2:1>3:1>4:1>5:1>6:1'), ('final', 5, '5:3>6:2>7:1>8:1>9:2'), ('final', 4, '6:3>7:1>8:1>9:2'), ('open', 4, '9:1>10:2>11:1>12:1'), ('open', 3, '10:1>11:1>12:1')) t(state, n, path)"),
}
