"""Worked examples and kernels with known answers."""

import math
import random

import numpy as np

import pytest
from pyspark.sql import functions as F

from trajcrowd.functions import bitvec
from trajcrowd.operators import gatherings as ga
from trajcrowd.operators import incremental as inc
from trajcrowd.operators import patterns
from trajcrowd.operators.crowds import count_paths, list_paths
from trajcrowd.plans import examples
from trajcrowd.schema import GatheringParams
from trajcrowd.sources import trajectories as src_tables


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_participators_per_cluster(spark):
    assert rows(examples.example_1(spark, "")) == [("a", 0, 3), ("a", 1, 3), ("a", 2, 3), ("b", 0, 3), ("b", 1, 2), ("b", 2, 2)]


def test_closed_crowds_of_layers(spark):
    assert rows(examples.example_2(spark, ""))[0][3] == "1:1>2:1>3:1>4:1>5:2"
    assert len(rows(examples.example_2(spark, ""))) == 3


def test_divide_on_bits_and_lists(spark):
    want = [(1, 4, 4, "1:1>2:1>3:1>4:1", "2,3,4,5")]
    assert rows(examples.example_3(spark, "")) == want
    made, members = examples.bit_crowd(spark)
    p = GatheringParams(1, 1, 3, 3, 3, 3, 3)
    for method, engine in (("split", "local"), ("exhaustive", "local"), ("split", "rounds"), ("split_bits", "rounds")):
        assert rows(ga.detect(made, members, p, method, engine).select("start_tick", "end_tick", "length", "path", "participators")) == want
    sigs = {o: int(b[::-1], 2) for o, b in examples.BITS.items()}
    live, invalid = ga.test_bits(sigs, 0, 7, 3, 3)
    assert sorted(live) == [1, 2, 3, 4, 5] and invalid == [4]
    assert ga.runs(0, 7, invalid, 3) == [(0, 3), (5, 7)]
    assert sorted(ga.test_bits(live, 0, 3, 3, 3)[0]) == [2, 3, 4, 5]
    assert ga.test_bits(live, 5, 7, 3, 3)[1] == [5, 6, 7]


def test_extension_of_layers(spark):
    got = rows(examples.example_4(spark, ""))
    assert [r[2] for r in got if r[0] == "open"] == ["10:1>11:1>12:1", "9:1>10:2>11:1>12:1"]
    assert len([r for r in got if r[0] == "final"]) == 4


def test_whole_passes_where_parts_fail(spark):
    assert {r[0]: r[1] for r in rows(examples.example_5(spark, ""))} == {"1-3": False, "2-4": False, "1-4": True}


def test_folding(spark):
    assert rows(examples.example_6(spark, "")) == [("01011000", "00100010", "00000100", 4)]
    for n in (2, 7, 8, 9, 33, 64):
        assert bitvec.fold_steps(n) == len(bitvec.fold_masks(n)) == math.ceil(math.log2(n))


def test_patterns_tell_apart(spark):
    assert rows(examples.example_7(spark, "")) == [("convoy", "2,3,4,5", "1,2,3"), ("flock", "2,3,4", "1,2,3"), ("swarm", "1,2,3,4,5", "1,3")]


def test_popcounts_and_masks(spark):
    random.seed(5)
    words = [0, -1, 1, -(2**63), 2**63 - 1] + [random.getrandbits(64) - 2**63 for _ in range(50)]
    df = spark.createDataFrame([(w,) for w in words], "w long")
    for r in df.select("w", bitvec.fold_popcount(F.col("w")).alias("f"), bitvec.naive_popcount(F.col("w")).alias("n")).collect():
        assert r.f == r.n == (r.w & (2**64 - 1)).bit_count()
    for lo, hi in ((0, 0), (0, 63), (60, 70), (64, 127), (5, 130), (127, 127)):
        got = spark.range(1).select(bitvec.range_mask(F.lit(lo), F.lit(hi), F.lit(3)).alias("m")).first().m
        assert bitvec.to_int(got) == ((1 << (hi - lo + 1)) - 1) << lo


def random_places(rng, n_objects, length):
    return {o: sorted(rng.sample(range(length), rng.randrange(1, length + 1))) for o in range(n_objects)}


@pytest.mark.parametrize("seed", range(30))
def test_divide_equals_exhaustive(seed):
    rng = random.Random(seed)
    for _ in range(20):
        length, k_c, k_p, m_p = rng.randrange(3, 14), rng.randrange(1, 5), rng.randrange(1, 6), rng.randrange(1, 4)
        places = random_places(rng, rng.randrange(1, 8), length)
        sigs = {o: sum(1 << p for p in ps) for o, ps in places.items()}
        a = ga.divide(sigs, 0, length - 1, k_c, k_p, m_p, ga.test_bits)[0]
        b = ga.divide(places, 0, length - 1, k_c, k_p, m_p, ga.test_lists, drop=False)[0]
        c = ga.exhaust(places, length, k_c, k_p, m_p, "never", True)[0]
        assert a == b == c
        first = ga.exhaust(places, length, k_c, k_p, m_p, "first_length", True)[0]
        assert len(first) == min(1, len(a)) and (not a or first[0][1] - first[0][0] == max(y - x for x, y, _ in a))


@pytest.mark.parametrize("seed", range(30))
def test_update_equals_detection(seed):
    rng = random.Random(100 + seed)
    for _ in range(20):
        length = rng.randrange(4, 16)
        old_length = rng.randrange(1, length)
        p = GatheringParams(1, 1, 1, rng.randrange(1, 5), 3, rng.randrange(1, 6), rng.randrange(1, 4))
        places = random_places(rng, rng.randrange(1, 8), length)
        sigs = {o: sum(1 << x for x in ps) for o, ps in places.items()}
        old = ga.divide(sigs, 0, old_length - 1, p.k_c, p.k_p, p.m_p, ga.test_bits)[0] if old_length >= p.k_c else None
        ids, rows = as_rows(sigs, length)
        got, _, _ = inc.update_one(ids, rows, old, old_length, length, p)
        assert sorted(got, key=lambda r: r[:2]) == ga.divide(sigs, 0, length - 1, p.k_c, p.k_p, p.m_p, ga.test_bits)[0]
        before = set(ga.test_bits(sigs, 0, old_length - 1, p.k_p, p.m_p)[1])
        assert {x for x in ga.test_bits(sigs, 0, length - 1, p.k_p, p.m_p)[1] if x < old_length} <= before


def as_rows(sigs, length):
    ids = np.array(sorted(sigs), np.int64)
    words = bitvec.n_words(length)
    return ids, np.array([[sigs[o] >> 64 * i & (1 << 64) - 1 for i in range(words)] for o in ids.tolist()], np.uint64).reshape(-1, words)


def test_rows_of_words_are_the_same_bits():
    rng = random.Random(12)
    for _ in range(200):
        length, k_c, k_p, m_p = rng.randrange(1, 200), rng.randrange(1, 8), rng.randrange(1, 20), rng.randrange(1, 6)
        places = {o: [p for p in range(length) if rng.random() < 0.4 + 0.05 * o] for o in range(rng.randrange(1, 10))}
        sigs = {o: sum(1 << x for x in ps) for o, ps in places.items()}
        want = ga.divide(sigs, 0, length - 1, k_c, k_p, m_p, ga.test_bits)[:2]
        ids, rows = as_rows(sigs, length)
        assert ga.divide_rows(ids, rows, 0, length - 1, k_c, k_p, m_p)[:2] == want
        objects, at = np.array([o for o in places for _ in places[o]], np.int64), np.array([x for o in places for x in places[o]], np.int64)
        assert ga.divide_presences(ids, objects, at, 0, length - 1, k_c, k_p, m_p)[:2] == want


def test_path_counting():
    rng = random.Random(3)
    for _ in range(50):
        ahead, nodes = {}, [(t, c) for t in range(6) for c in range(3)]
        for t, c in nodes:
            ahead[t, c] = [(t + 1, d) for d in range(3) if t < 5 and rng.random() < 0.4]
        into = {m for n in nodes for m in ahead[n]}
        starts = [n for n in nodes if n not in into]
        for k in (1, 2, 4):
            found = list(list_paths(nodes, ahead, starts, k))
            assert len(found) == count_paths(nodes, ahead, starts, k)
            assert all(len(x) >= k and not ahead[x[-1]] for x in found)


def test_literal_search_refuses_long_crowds():
    with pytest.raises(ValueError):
        ga.exhaust({1: [0]}, 30, 2, 1, 1, "first_length", False)


def test_swarms_against_brute_force():
    from itertools import combinations

    rng = random.Random(9)
    for _ in range(30):
        sets = {}
        for t in range(6):
            objects = list(range(7))
            rng.shuffle(objects)
            cut = rng.randrange(0, 8)
            sets[t] = [frozenset(x) for x in (objects[:cut], objects[cut:]) if x]
        support = lambda g: tuple(t for t in sorted(sets) if any(set(g) <= s for s in sets[t]))
        want = []
        for n in range(2, 8):
            for g in combinations(range(7), n):
                ts = support(g)
                if len(ts) >= 2 and not any(support((*g, o)) == ts for o in range(7) if o not in g):
                    want.append((g, ts))
        assert patterns.closed_sets(sets, 2, 2) == sorted((tuple(sorted(g)), t) for g, t in want)


def test_params_are_checked():
    with pytest.raises(ValueError):
        GatheringParams(1, 1, 1, 0, 10, 1, 1)
    with pytest.raises(ValueError):
        GatheringParams(1, 1, 1, 1, 2, 1, 1)


MOVED = ["worked_example_1", "worked_example_2", "worked_example_3", "worked_example_5", "worked_example_6", "worked_example_7", "w9_detect_vs_length"]


@pytest.mark.parametrize("name", MOVED)
def test_examples_read_given_tables(spark, name):
    """They once made their data up."""
    from trajcrowd.plans import catalogue
    from trajcrowd.runtime import forget

    sf = "/root/testdata/sf0.01"
    forget(spark)
    source = catalogue.queries()[name]
    seen = []
    read = src_tables.read_table
    src_tables.read_table = lambda s, d, t: seen.append(t) or read(s, d, t)
    try:
        got = source(spark, sf)
    finally:
        src_tables.read_table = read
    assert {"events", "lineitem"} & set(seen)
    found = rows(got)
    assert found
    if name in catalogue.oracle_sql():
        duckdb = pytest.importorskip("duckdb")
        db = duckdb.connect()
        for t in ("events", "lineitem", "supplier", "nation", "orders"):
            db.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
        assert found == sorted(map(tuple, db.execute(catalogue.oracle_sql()[name]).fetchall()))
