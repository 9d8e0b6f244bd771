"""Closed gatherings inside closed crowds: exhaustive search, test and divide by counting, test and divide on bits."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from trajcrowd.functions import bitvec
from trajcrowd.operators.crowds import steps as crowd_steps
from trajcrowd.runtime import stored, tidy
from trajcrowd.schema import GatheringParams

METHODS = ("exhaustive", "split", "split_bits")
#: Longest crowd for the exhaustive search that forgets what it has tested.
LITERAL_LIMIT = 24
FOUND = "crowd_id string, lo int, hi int, participators array<long>, tests long, words long"


def occurrences(steps: DataFrame, members: DataFrame) -> DataFrame:
    """(crowd_id, pos, object_id)."""
    return steps.join(members.select("tick", "cluster_id", "object_id"), ["tick", "cluster_id"]).select("crowd_id", "pos", "object_id").distinct()


def participation(occ: DataFrame, k_p: int) -> DataFrame:
    """(crowd_id, object_id, n, participator): presences of each object, consecutive or not."""
    n = occ.groupBy("crowd_id", "object_id").agg(F.count(F.lit(1)).cast("int").alias("n"))
    return n.withColumn("participator", F.col("n") >= k_p)


def counts(steps: DataFrame, occ: DataFrame, k_p: int) -> DataFrame:
    """(crowd_id, pos, n): participators in each cluster, 0 where there are none."""
    par = participation(occ, k_p).where("participator").select("crowd_id", "object_id")
    met = occ.join(par, ["crowd_id", "object_id"], "left_semi").groupBy("crowd_id", "pos").agg(F.count(F.lit(1)).cast("int").alias("n"))
    return steps.select("crowd_id", "pos").join(met, ["crowd_id", "pos"], "left").select("crowd_id", "pos", F.coalesce("n", F.lit(0)).alias("n"))


def is_gathering(steps: DataFrame, occ: DataFrame, k_p: int, m_p: int) -> DataFrame:
    return counts(steps, occ, k_p).groupBy("crowd_id").agg((F.min("n") >= m_p).alias("is_gathering"), F.min("n").alias("least"))


def invalid_clusters(steps: DataFrame, occ: DataFrame, k_p: int, m_p: int) -> DataFrame:
    """(crowd_id, pos, n) of the clusters with too few participators."""
    return counts(steps, occ, k_p).where(F.col("n") < m_p)


# Kernels on one crowd: objects as integers whose bit p says presence in cluster p.


def test_bits(sigs: dict[int, int], lo: int, hi: int, k_p: int, m_p: int) -> tuple[dict[int, int], list[int]]:
    """(participators of lo..hi with their bits inside it, positions with too few of them)."""
    mask = ((1 << (hi - lo + 1)) - 1) << lo
    live = {o: s for o, b in sigs.items() if (s := b & mask).bit_count() >= k_p}
    if len(live) < m_p:
        return live, list(range(lo, hi + 1))
    width = (hi >> 3) + 1
    grid = np.unpackbits(np.frombuffer(b"".join(s.to_bytes(width, "little") for s in live.values()), np.uint8).reshape(len(live), width), axis=1, bitorder="little")
    n = grid.sum(axis=0, dtype=np.int64)[lo : hi + 1]
    return live, (np.flatnonzero(n < m_p) + lo).tolist()


def test_lists(places: dict[int, list[int]], lo: int, hi: int, k_p: int, m_p: int) -> tuple[dict[int, list[int]], list[int]]:
    """The same by counting presences, which are cut anew for every part."""
    live, n = {}, [0] * (hi - lo + 1)
    for o, ps in places.items():
        own = [p for p in ps if lo <= p <= hi]
        if len(own) >= k_p:
            live[o] = own
    for own in live.values():
        for p in own:
            n[p - lo] += 1
    return live, [p + lo for p, c in enumerate(n) if c < m_p]


def runs(lo: int, hi: int, invalid: list[int], k_c: int) -> list[tuple[int, int]]:
    """Stretches of lo..hi between invalid positions, at least ``k_c`` long."""
    out, a = [], lo
    for p in [*invalid, hi + 1]:
        if p - a >= k_c:
            out.append((a, p - 1))
        a = p + 1
    return out


def divide(objects, lo: int, hi: int, k_c: int, k_p: int, m_p: int, test, drop: bool = True):
    """Test and divide: ([(lo, hi, participators)], number of tests, rows or words touched).

    A stretch with invalid clusters cannot hold a gathering over any of them, so it falls into the runs between them;
    with ``drop``, objects that do not take part in a stretch are not looked at in its parts.
    """
    found, tests, touched, stack = [], 0, 0, [(lo, hi, objects)]
    while stack:
        a, b, own = stack.pop()
        if b - a + 1 < k_c:
            continue
        tests += 1
        touched += sum(len(x) if isinstance(x, list) else (x.bit_length() + 63) // 64 for x in own.values())
        live, invalid = test(own, a, b, k_p, m_p)
        if not invalid:
            found.append((a, b, sorted(live)))
        else:
            stack += [(c, d, live if drop else own) for c, d in runs(a, b, invalid, k_c)]
    return sorted(found, key=lambda r: r[:2]), tests, touched


def test_rows(rows: np.ndarray, lo: int, hi: int, k_p: int, m_p: int) -> tuple[np.ndarray, np.ndarray]:
    """``test_bits`` on a matrix of signatures, a row of 64-bit words per object: (which rows take part in lo..hi,
    positions with too few of them). Words outside lo..hi are not touched, and the two outer ones are masked."""
    first, last = lo >> 6, hi >> 6
    inside = rows[:, first : last + 1].copy()
    inside[:, 0] &= np.uint64(((1 << 64) - 1) << (lo & 63) & ((1 << 64) - 1))
    inside[:, -1] &= np.uint64((1 << ((hi & 63) + 1)) - 1)
    live = np.bitwise_count(inside).sum(axis=1, dtype=np.int64) >= k_p
    inside = inside[live]
    if len(inside) < m_p:
        return live, np.arange(lo, hi + 1)
    n = np.unpackbits(inside.view(np.uint8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return live, np.flatnonzero(n[lo - 64 * first : hi + 1 - 64 * first] < m_p) + lo


def divide_rows(ids: np.ndarray, rows: np.ndarray, lo: int, hi: int, k_c: int, k_p: int, m_p: int):
    """``divide`` on a matrix of signatures: ([(lo, hi, participators)], tests, words touched)."""
    found, tests, touched, stack = [], 0, 0, [(lo, hi, ids, rows)]
    while stack:
        a, b, own, bits = stack.pop()
        if b - a + 1 < k_c:
            continue
        tests += 1
        touched += len(own) * ((b >> 6) - (a >> 6) + 1)
        live, invalid = test_rows(bits, a, b, k_p, m_p)
        if not len(invalid):
            found.append((a, b, np.sort(own[live]).tolist()))
        elif (parts := runs(a, b, invalid.tolist(), k_c)):
            own, bits = own[live], bits[live]
            stack += [(c, d, own, bits) for c, d in parts]
    return sorted(found, key=lambda r: r[:2]), tests, touched


def divide_presences(ids: np.ndarray, objects: np.ndarray, places: np.ndarray, lo: int, hi: int, k_c: int, k_p: int, m_p: int):
    """``divide`` by counting presences (object number, position) anew for every part."""
    found, tests, touched, stack = [], 0, 0, [(lo, hi)]
    while stack:
        a, b = stack.pop()
        if b - a + 1 < k_c:
            continue
        tests += 1
        touched += len(places)
        inside = (places >= a) & (places <= b)
        live = np.bincount(objects[inside], minlength=len(ids)) >= k_p
        n = np.bincount(places[inside & live[objects]] - a, minlength=b - a + 1)
        invalid = np.flatnonzero(n < m_p) + a
        if not len(invalid):
            found.append((a, b, np.sort(ids[live]).tolist()))
        else:
            stack += runs(a, b, invalid.tolist(), k_c)
    return sorted(found, key=lambda r: r[:2]), tests, touched


def exhaust(places: dict[int, list[int]], length: int, k_c: int, k_p: int, m_p: int, stop: str, memo: bool):
    """Exhaustive search from the whole down: all windows of n - 1 clusters, and so on.

    ``stop="first_length"`` ends with the first gathering, as the plain baseline does; ``"never"`` goes on and keeps
    the maximal ones. Without ``memo`` windows are tested again on every way that leads to them.
    """
    found, tests, touched, seen = [], 0, 0, set()
    if not memo and length > LITERAL_LIMIT:
        raise ValueError(f"a search without memory over {length} clusters does not end; the limit is {LITERAL_LIMIT}")
    stack = [(0, length - 1)]
    at = 0
    while at < len(stack):
        a, b = stack[at]
        at += 1
        if b - a + 1 < k_c or (memo and (a, b) in seen):
            continue
        seen.add((a, b))
        if stop == "never" and any(c <= a and b <= d for c, d, _ in found):
            continue
        tests += 1
        touched += sum(len(x) for x in places.values())
        live, invalid = test_lists(places, a, b, k_p, m_p)
        if not invalid:
            found.append((a, b, sorted(live)))
            if stop == "first_length":
                break
        else:
            stack += [(a, b - 1), (a + 1, b)]
    return sorted(found, key=lambda r: r[:2]), tests, touched


FOUND_SCHEMA = pa.schema([("crowd_id", pa.string()), ("lo", pa.int32()), ("hi", pa.int32()), ("participators", pa.list_(pa.int64())), ("tests", pa.int64()), ("words", pa.int64())])


def found_table(name: str, found: list, tests: int, words: int) -> pa.Table:
    """Rows of ``FOUND``; a crowd without gatherings has one with null bounds."""
    rows = found or [(None, None, None)]
    columns = [[name] * len(rows), *([r[i] for r in rows] for i in range(3)), [tests] * len(rows), [words] * len(rows)]
    return pa.table([pa.array(c, f.type) for c, f in zip(columns, FOUND_SCHEMA, strict=True)], schema=FOUND_SCHEMA)


def matrix(table: pa.Table, length: int) -> tuple[np.ndarray, np.ndarray]:
    """(ids, signatures) of rows (object_id, w, bits)."""
    ids, at = np.unique(table.column("object_id").to_numpy(), return_inverse=True)
    rows = np.zeros((len(ids), bitvec.n_words(length)), np.uint64)
    rows[at, table.column("w").to_numpy()] = table.column("bits").to_numpy().view(np.uint64)
    return ids, rows


def _local(p: GatheringParams, method: str, stop: str, memo: bool):
    def run(table: pa.Table) -> pa.Table:
        name, length = table.column("crowd_id")[0].as_py(), table.column("length")[0].as_py()
        if method == "split_bits":
            return found_table(name, *divide_rows(*matrix(table, length), 0, length - 1, p.k_c, p.k_p, p.m_p))
        ids, objects = np.unique(table.column("object_id").to_numpy(), return_inverse=True)
        places = table.column("pos").to_numpy().astype(np.int64)
        if method == "split":
            return found_table(name, *divide_presences(ids, objects, places, 0, length - 1, p.k_c, p.k_p, p.m_p))
        own = {int(o): [] for o in ids}
        for o, x in zip(ids[objects].tolist(), places.tolist(), strict=True):
            own[o].append(x)
        return found_table(name, *exhaust(own, length, p.k_c, p.k_p, p.m_p, stop, memo))

    return run


def search(crowds: DataFrame, members: DataFrame, p: GatheringParams, method: str = "split_bits", stop: str = "never", memo: bool = True) -> DataFrame:
    """(crowd_id, lo, hi, participators, tests, words): what a method finds in each crowd, and its work. A crowd
    without gatherings has one row with null bounds.

    ``split_bits`` sends a row per object and 64 clusters to the crowd's group, the others a row per presence.
    """
    if method not in METHODS:
        raise ValueError(f"method is one of {METHODS}")
    if method == "split_bits":
        return search_words(words_of(crowds, members), p)
    return _presences(crowds, members).distinct().groupBy("crowd_id").applyInArrow(tidy(_local(p, method, stop, memo)), FOUND)


def _presences(crowds: DataFrame, members: DataFrame) -> DataFrame:
    at = crowd_steps(crowds).join(crowds.select("crowd_id", "length"), "crowd_id")
    return at.join(members.select("tick", "cluster_id", "object_id"), ["tick", "cluster_id"]).select("crowd_id", "length", "pos", "object_id")


def words_of(crowds: DataFrame, members: DataFrame) -> DataFrame:
    """(crowd_id, length, object_id, w, bits): the signatures that ``search_words`` takes, for several searches at once."""
    return bitvec.word_rows(_presences(crowds, members), "length")


def search_words(words: DataFrame, p: GatheringParams) -> DataFrame:
    """``search`` by ``split_bits`` on signatures that are there already."""
    return words.groupBy("crowd_id").applyInArrow(tidy(_local(p, "split_bits", "never", True)), FOUND)


def _named(found: DataFrame, crowds: DataFrame) -> DataFrame:
    at = found.join(crowds.select("crowd_id", F.col("start_tick").alias("t0"), F.split("path", ">").alias("s")), "crowd_id")
    length = F.col("hi") - F.col("lo") + 1
    return at.select(
        "crowd_id", (F.col("t0") + F.col("lo")).alias("start_tick"), (F.col("t0") + F.col("hi")).alias("end_tick"), length.alias("length"),
        F.array_join(F.slice("s", F.col("lo") + 1, length), ">").alias("path"), F.array_join(F.transform(F.array_sort("participators"), lambda x: x.cast("string")), ",").alias("participators"),
    )


def detect(crowds: DataFrame, members: DataFrame, p: GatheringParams, method: str = "split_bits", engine: str = "local", stop: str = "never", memo: bool = True) -> DataFrame:
    """(crowd_id, start_tick, end_tick, length, path, participators): gatherings that are maximal in their crowd.

    ``engine="local"`` works on a crowd in one Arrow group; ``"rounds"`` divides all crowds together by joins, for
    crowds with more objects than a task should hold.
    """
    if engine == "rounds":
        if method == "exhaustive":
            raise ValueError("the exhaustive search has no rounds")
        return _named(_rounds(crowds, members, p, method), crowds)
    return _named(search(crowds, members, p, method, stop, memo).where("lo IS NOT NULL"), crowds)


def _rounds(crowds: DataFrame, members: DataFrame, p: GatheringParams, method: str) -> DataFrame:
    occ = occurrences(crowd_steps(crowds), members)
    if method == "split_bits":
        own = stored(bitvec.signatures(occ), "signatures")
        hits = lambda seg: seg.join(own, "crowd_id").select("crowd_id", "lo", "hi", "object_id", bitvec.and_words(F.col("words"), bitvec.range_mask(F.col("lo"), F.col("hi"), F.size("words"))).alias("w")).where(bitvec.weight(F.col("w")) >= p.k_p).select("crowd_id", "lo", "hi", "object_id", F.explode(bitvec.positions(F.col("w"))).alias("pos"))
    else:
        own = stored(occ, "occurrences")

        def hits(seg):
            inside = seg.join(own, "crowd_id").where("pos BETWEEN lo AND hi")
            live = inside.groupBy("crowd_id", "lo", "hi", "object_id").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= p.k_p).drop("n")
            return inside.join(live, ["crowd_id", "lo", "hi", "object_id"], "left_semi").select("crowd_id", "lo", "hi", "object_id", "pos")

    todo = crowds.select("crowd_id", F.lit(0).alias("lo"), (F.col("length") - 1).alias("hi")).where(F.col("length") >= p.k_c)
    done = None
    segment = ["crowd_id", "lo", "hi"]
    while True:
        hit = stored(hits(todo), "hits")
        n = hit.groupBy(*segment, "pos").agg(F.count(F.lit(1)).alias("n"))
        every = todo.withColumn("pos", F.explode(F.sequence("lo", "hi"))).join(n, [*segment, "pos"], "left").withColumn("bad", (F.coalesce("n", F.lit(0)) < p.m_p).cast("int"))
        every = every.withColumn("run", F.sum("bad").over(Window.partitionBy(*segment).orderBy("pos"))).withColumn("any_bad", F.max("bad").over(Window.partitionBy(*segment)))
        every = stored(every, "tested")
        good = every.where("any_bad = 0").select(*segment).distinct()
        par = hit.join(good, segment, "left_semi").groupBy(*segment).agg(F.collect_set("object_id").alias("participators"))
        done = par if done is None else done.union(par)
        todo = stored(every.where("any_bad = 1 AND bad = 0").groupBy("crowd_id", "lo", "hi", "run").agg(F.min("pos").alias("a"), F.max("pos").alias("b")).where(F.col("b") - F.col("a") + 1 >= p.k_c).select("crowd_id", F.col("a").alias("lo"), F.col("b").alias("hi")), "segments")
        if todo.isEmpty():
            return done


def close(gatherings: DataFrame, scope: str = "global") -> DataFrame:
    """``crowd`` leaves the rows of each crowd as they are; ``distinct`` names a sequence found in several crowds once;
    ``global`` also drops sequences that are part of a longer gathering of another crowd."""
    if scope == "crowd":
        return gatherings
    once = gatherings.groupBy("path").agg(F.min("crowd_id").alias("crowd_id"), F.first("start_tick").alias("start_tick"), F.first("end_tick").alias("end_tick"), F.first("length").alias("length"), F.min("participators").alias("participators"))
    once = once.select("crowd_id", "start_tick", "end_tick", "length", "path", "participators")
    if scope == "distinct":
        return once
    if scope != "global":
        raise ValueError("scope is crowd, distinct or global")
    # a longer gathering shares the first cluster: an equi-join on that node, then the text test
    from trajcrowd.operators.crowds import contains

    nodes = once.select(F.col("path").alias("longer"), F.col("length").alias("n"), F.explode(F.split("path", ">")).alias("first"))
    inside = once.select("path", "length", F.substring_index("path", ">", 1).alias("first")).join(nodes, "first").where((F.col("n") > F.col("length")) & contains(F.col("longer"), F.col("path"))).select("path").distinct()
    return once.join(inside, "path", "left_anti").select(*gatherings.columns)


def sample_crowds(crowds: DataFrame, n: int = 1000, seed: int = 0) -> DataFrame:
    """``n`` crowds drawn at random: the least by a hash of id and seed, so that the draw is the same anywhere."""
    return crowds.orderBy(F.sha2(F.concat_ws("/", "crowd_id", F.lit(str(seed))), 256)).limit(n)
