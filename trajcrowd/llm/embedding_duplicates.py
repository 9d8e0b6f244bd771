"""Near-duplicate vectors with a pivot-permutation index.

A vector is described by its nearest reference points (pivots) in order of nearness. Inverted lists lead from a pivot
to the vectors that rank it; two vectors are candidates when enough pivots are shared, and candidates are verified by
their cosine in double precision. Every vector is indexed; only the pivots come from a bounded sample, drawn for each
vector length by itself. The vectors of a rare length need no pivots: they form one list, compared directly.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajcrowd.llm.common import components, hot_join, table, trimmed, written

#: Pivots ranked per vector, and how many of them two candidates share at least.
RANKED, SHARED = 8, 4
#: Pivots at least, and bytes of them at most (they go to every worker); between, they grow as the square root of the vectors.
LEAST_PIVOTS, PIVOT_BYTES = 64, 64 << 20
#: Pivots are at least this far apart (cosine at most): near copies then rank the same pivots in nearly the same order,
#: where many pivots among themselves would put noise first.
APART = 0.8
#: Vectors of a home that are verified in one block (four times as many short entries of a list).
BLOCK = 2048


def _clean():
    """(vec_id, unit vector in double precision or null, two hashes of the given components)."""
    import xxhash

    schema = pa.schema([("vec_id", pa.int64()), ("k1", pa.int64()), ("k2", pa.int64()), ("unit", pa.binary())])

    def run(batches):
        for batch in batches:
            out: dict[str, list] = {c: [] for c in schema.names}
            for vec_id, value in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                unit = None
                if vec_id is not None and value.is_valid and len(value.values) and not value.values.null_count:
                    x = value.values.to_numpy(zero_copy_only=False).astype(np.float64)
                    top = np.abs(x).max()
                    if np.isfinite(top) and top > 0:
                        x = x / top
                        unit = x / math.sqrt(float(x @ x))
                out["vec_id"].append(vec_id)
                k1, k2 = np.frombuffer(xxhash.xxh3_128_digest(value.values.to_numpy(zero_copy_only=False).astype(np.float64).tobytes()), np.int64).tolist() if unit is not None else (0, 0)
                out["k1"].append(k1)
                out["k2"].append(k2)
                out["unit"].append(None if unit is None else unit.tobytes())
            yield pa.RecordBatch.from_pydict(out, schema=schema)

    return run


def spread_out(points: np.ndarray, apart: float = APART) -> np.ndarray:
    """The points, in their order, less those whose cosine with one kept before them exceeds ``apart``."""
    kept = points[:0]
    for i in range(0, len(points), 1024):
        part = points[i : i + 1024]
        if len(kept):
            part = part[np.concatenate([(part[k : k + 64] @ kept.T).max(axis=1) for k in range(0, len(part), 64)]) <= apart]
        near, alive = part @ part.T > apart, np.ones(len(part), bool)
        for k in range(len(part)):
            if alive[k]:
                alive[k + 1 :] &= ~near[k, k + 1 :]
        kept = np.concatenate((kept, part[alive]))
    return kept


def describe(units: np.ndarray, pivots: np.ndarray, ranked: int) -> np.ndarray:
    """The numbers of the ``ranked`` nearest pivots, nearest first; ties by number."""
    top, out = min(ranked, len(pivots)), []
    step = max(1, (1 << 22) // len(pivots))
    for i in range(0, len(units), step):
        near = units[i : i + step] @ pivots.T
        best = np.argpartition(-near, top - 1, axis=1)[:, :top] if top < len(pivots) else np.broadcast_to(np.arange(top), near.shape)
        best = np.sort(best, axis=1)
        order = np.argsort(-np.take_along_axis(near, best, 1), axis=1, kind="stable")
        out.append(np.take_along_axis(best, order, 1))
    return np.concatenate(out).astype(np.int32)


def _permutations(pivots, ranked: int):
    """(node, dim, home, block, ranked): each vector's nearest pivots; rows of rare lengths have one list for all of them."""

    def run(batches):
        for batch in batches:
            raw, n = batch.column("unit"), batch.num_rows
            if not n:
                continue
            dims, lists = batch.column("dim").to_numpy(), [[0]] * n
            for dim in np.unique(dims):
                if dim in pivots.value:
                    own = np.flatnonzero(dims == dim)
                    units = np.stack([np.frombuffer(raw[int(i)].as_buffer(), np.float64) for i in own])
                    for i, row in zip(own.tolist(), describe(units.astype(np.float32), pivots.value[dim], ranked).tolist(), strict=True):
                        lists[i] = row
            homes = pa.array([x[0] for x in lists], pa.int32())
            yield pa.RecordBatch.from_arrays([batch.column("node"), batch.column("dim"), homes, pa.array(lists, pa.list_(pa.int32()))], names=["node", "dim", "home", "ranked"])

    return run


def shared_pairs(lists: list[list[int]], left: np.ndarray, right: np.ndarray, least: int, same: bool) -> tuple[np.ndarray, np.ndarray]:
    """Rows (a, b), a of ``left`` and b of ``right``, that share ``least`` pivots or more, each pair once (a < b where the
    sides are the ``same``). Inverted lists are walked: a pair is counted once for every pivot in both its lists."""
    flat = np.fromiter((p for k in right for p in lists[k]), np.int64)
    owner = np.repeat(np.arange(len(right)), [len(lists[k]) for k in right])
    order = np.argsort(flat, kind="stable")
    flat, owner = flat[order], owner[order]
    outs = []
    step = max(1, (1 << 21) // max(1, len(right)))
    for i in range(0, len(left), step):
        part = left[i : i + step]
        asked = np.fromiter((p for k in part for p in lists[k]), np.int64)
        who = np.repeat(np.arange(len(part)), [len(lists[k]) for k in part])
        lo, hi = np.searchsorted(flat, asked, "left"), np.searchsorted(flat, asked, "right")
        n = hi - lo
        met = owner[np.repeat(lo, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)]
        counts = np.bincount(np.repeat(who, n) * len(right) + met, minlength=len(part) * len(right)).reshape(len(part), len(right))
        enough = counts >= least
        if same:
            enough &= part[:, None] < right[None, :]
        a, b = np.nonzero(enough)
        outs.append((part[a], right[b]))
    return tuple(np.concatenate(x) for x in zip(*outs, strict=True)) if outs else (np.empty(0, np.int64),) * 2


def _partners(ranked: int, shared: int):
    """For one block pair of an inverted list: which block of which home each vector has a candidate in.

    A pair is handled in the list of the least pivot that both have; vectors bring their pivots from there on, and a
    vector whose pivots are alike in home and block asks once for all that are like it.
    """
    schema = pa.schema([("node", pa.int64()), ("home", pa.int32()), ("block", pa.int32()), ("with_home", pa.int32()), ("with_block", pa.int32())])

    def run(table):
        bi, bj = table.column("bi")[0].as_py(), table.column("bj")[0].as_py()
        nodes, homes, blocks, side = (table.column(c).to_numpy() for c in ("node", "home", "block", "part"))
        lists = table.column("rest").to_pylist()
        like: dict[tuple, int] = {}
        kind = np.fromiter((like.setdefault((h, b, s, *x), len(like)) for h, b, s, x in zip(homes.tolist(), blocks.tolist(), side.tolist(), lists, strict=True)), np.int64, len(lists))
        kinds = list(like)
        at = np.array([k[:3] for k in kinds], np.int64).reshape(-1, 3)
        rest = [k[3:] for k in kinds]
        left, right = np.flatnonzero(at[:, 2] == bi), np.flatnonzero(at[:, 2] == bj)
        a, b = shared_pairs(rest, left, right, shared - 1, bi == bj)
        if bi == bj:  # vectors of one kind are candidates of each other
            many = np.flatnonzero((np.bincount(kind, minlength=len(kinds)) > 1) & np.fromiter((len(x) >= shared - 1 for x in rest), bool, len(rest)))
            a, b = np.concatenate((a, many)), np.concatenate((b, many))
        asks = np.unique(np.concatenate((np.column_stack((a, at[b, :2])), np.column_stack((b, at[a, :2])))), axis=0)
        by_kind = np.argsort(kind, kind="stable")
        first, n = np.searchsorted(kind[by_kind], asks[:, 0], "left"), np.bincount(kind, minlength=len(kinds))[asks[:, 0]]
        who = by_kind[np.repeat(first, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)]
        return pa.table([pa.array(nodes[who]), pa.array(homes[who]), pa.array(blocks[who]), pa.array(np.repeat(asks[:, 1], n).astype(np.int32)), pa.array(np.repeat(asks[:, 2], n).astype(np.int32))], schema=schema)

    return run


def _verify(threshold: float, shared: int):
    """Links between two blocks of homes: pivots are counted first, and only pairs that share enough are verified."""
    schema = pa.schema([("node", pa.int64()), ("links", pa.int64()), ("other", pa.int64())])

    def run(table):
        nodes = table.column("node").to_numpy()
        order = np.argsort(nodes, kind="stable")
        nodes, copies = nodes[order], table.column("copies").to_numpy()[order]
        raw, lists = table.column("unit"), table.column("ranked").to_pylist()
        units = np.stack([np.frombuffer(raw[int(i)].as_buffer(), np.float64) for i in order])
        lists = [lists[i] for i in order]
        home, block = table.column("home").to_numpy()[order], table.column("block").to_numpy()[order]
        one = {c: table.column(c)[0].as_py() for c in ("h1", "b1", "h2", "b2")}
        left = np.flatnonzero((home == one["h1"]) & (block == one["b1"]))
        right = np.flatnonzero((home == one["h2"]) & (block == one["b2"]))
        same = (one["h1"], one["b1"]) == (one["h2"], one["b2"])
        a, b = shared_pairs(lists, left, right, min(shared, max(map(len, lists))), same)  # all of a length have equally many
        near = np.empty(len(a), bool)
        for i in range(0, len(a), 1 << 16):
            near[i : i + (1 << 16)] = np.einsum("ij,ij->i", units[a[i : i + (1 << 16)]], units[b[i : i + (1 << 16)]]) >= threshold
        a, b = a[near], b[near]
        links = np.zeros(len(nodes), np.int64)
        np.add.at(links, a, copies[b])
        np.add.at(links, b, copies[a])
        parent, edges = list(range(len(nodes))), []

        def root(i):
            while parent[i] != i:
                parent[i] = parent[parent[i]]
                i = parent[i]
            return i

        for i, j in zip(a.tolist(), b.tolist(), strict=True):
            x, y = root(i), root(j)
            if x != y:
                parent[max(x, y)] = min(x, y)
                edges.append((int(nodes[i]), 0, int(nodes[j])))
        rows = [(int(nodes[i]), int(links[i]), None) for i in np.flatnonzero(links)] + edges
        return pa.table([pa.array([r[c] for r in rows], pa.int64()) for c in range(3)], schema=schema)

    return run


def similar_vectors(vectors: DataFrame, threshold: float = 0.95, ranked: int = RANKED, shared: int = SHARED, block: int = BLOCK, pivots: int | None = None) -> DataFrame:
    """(vec_id, n_links, component_id, kept) for every row of ``vectors`` (vec_id, embedding, ...).

    ``n_links`` counts the other vectors linked directly (found, and cosine at least ``threshold``), equal vectors
    included. Rows without a vec_id and vectors that are null, empty, zero or hold null or non-finite components link
    with nothing; vectors of different lengths are not compared. Rows that repeat a vec_id are answered each, a cosine
    just at the threshold links, the length of a vector is not limited. An empty table gives an empty result; other
    columns are ignored.

    Equal vectors are one entry of the index with their number, so a vector that a third of all rows repeat is
    compared once. Inverted lists hold numbers and pivots only. They tell, by counts of shared pivots, in which other
    home (the vectors with the same nearest pivot, in blocks) a vector has candidates; vectors without any are not
    looked at again. The others travel, once for every home that they ask for, to be verified. A group returns counts
    and a spanning forest of its links, never the links themselves.
    """
    spark = vectors.sparkSession
    clean = written(vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("embedding")).mapInArrow(trimmed(_clean()), "vec_id long, k1 long, k2 long, unit binary"), "vectors")
    whole = clean.where("unit IS NOT NULL").groupBy("k1", "k2").agg(F.min("vec_id").alias("id"), F.count(F.lit(1)).alias("copies"), F.first("unit").alias("unit"))
    distinct = written(whole.withColumn("dim", (F.length("unit") / 8).cast("int")).withColumn("node", F.monotonically_increasing_id()), "distinct-vectors")
    told = distinct.groupBy("dim").agg(F.count(F.lit(1)).alias("n"), F.sum("copies").alias("rows")).collect()  # one row per vector length
    long = {r.dim: r.n for r in told if r.n > max(block, ranked)}
    total, rows = sum(long.values()), sum(r["rows"] for r in told)
    points = {}
    for dim, c in long.items():
        wanted = pivots or int(min(PIVOT_BYTES // (4 * dim), max(LEAST_PIVOTS, 4 * math.sqrt(total))))
        sample = distinct.where(F.col("dim") == dim).select("unit", F.xxhash64("k1", "k2").alias("h")).orderBy("h").limit(max(ranked, wanted * c // total)).collect()  # bounded: the pivots
        points[dim] = spread_out(np.stack([np.frombuffer(bytes(r.unit), np.float64) for r in sample]).astype(np.float32))
    held = spark.sparkContext.broadcast({d: x for d, x in points.items() if len(x) > shared})
    described = distinct.select("node", "dim", "unit").mapInArrow(trimmed(_permutations(held, ranked)), "node long, dim int, home int, ranked array<int>")
    indexed = written(described, "permutations")
    homes = written(_cut(indexed, ["dim", "home"], block, "block"), "homes")
    # a vector stands in the list of each pivot that leaves enough others after it
    ordered = F.array_sort("ranked")
    entries = homes.withColumn("s", ordered).select("dim", "home", "block", "node", F.explode(F.transform(F.sequence(F.lit(1), F.greatest(F.lit(1), F.size("s") - (shared - 1))), lambda i: F.struct(F.element_at("s", i).alias("pivot"), F.slice("s", i + 1, F.lit(ranked)).alias("rest")))).alias("e"))
    # a length with fewer pivots apart than two candidates share has one home or few: compared directly as rare lengths are
    indexed_lengths = [d for d, x in points.items() if len(x) > shared]
    single = F.col("dim").isin(*indexed_lengths) if indexed_lengths else F.lit(False)
    lists = _cut(entries.where(single).select("dim", "home", "block", "node", "e.pivot", "e.rest"), ["dim", "pivot"], 4 * block, "part")
    paired = lists.withColumn("with", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).withColumns({"bi": F.least("part", "with"), "bj": F.greatest("part", "with")})
    asked = paired.groupBy("dim", "pivot", "bi", "bj").applyInArrow(_partners(ranked, shared), "node long, home int, block int, with_home int, with_block int")
    # rare lengths: one home whose blocks all ask for each other
    rare = homes.where(~single).withColumn("with", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).select("node", "home", "block", F.col("home").alias("with_home"), F.col("with").alias("with_block"))
    mine, other = F.struct(F.col("home").alias("h"), F.col("block").alias("b")), F.struct(F.col("with_home").alias("h"), F.col("with_block").alias("b"))
    wanted_in = written(asked.union(rare).select("node", F.least(mine, other).alias("x"), F.greatest(mine, other).alias("y")).distinct(), "partners")
    body = distinct.select("node", "dim", "copies", "unit").join(homes.select("node", "home", "block", "ranked"), "node")
    shipped = wanted_in.join(body, "node").select("dim", F.col("x.h").alias("h1"), F.col("x.b").alias("b1"), F.col("y.h").alias("h2"), F.col("y.b").alias("b2"), "node", "copies", "unit", "home", "block", "ranked")
    found = written(shipped.groupBy("dim", "h1", "b1", "h2", "b2").applyInArrow(_verify(threshold, shared), "node long, links long, other long"), "vector-links")
    label = components(found.where("other IS NOT NULL").select(F.col("node").alias("a"), F.col("other").alias("b")), "vectors")
    links = found.groupBy("node").agg(F.sum("links").alias("links"))
    named = distinct.select("node", "id", "copies", "k1", "k2").join(label, "node", "left").withColumn("component", F.coalesce("component", "node"))
    least = named.groupBy("component").agg(F.min("id").alias("component_id"))
    by_class = named.join(least, "component").join(links, "node", "left").select("k1", "k2", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), "component_id", "copies")
    usable = hot_join(clean.where("unit IS NOT NULL").select("vec_id", "k1", "k2"), by_class, ["k1", "k2"], rows, "copies").select("vec_id", "n_links", "component_id")
    lone = clean.where("unit IS NULL").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return usable.union(lone).select("vec_id", "n_links", "component_id", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)).alias("kept"))


def _cut(rows: DataFrame, keys: list[str], size: int, name: str) -> DataFrame:
    """Adds ``name``: the block, of about ``size`` rows, of the key that a row is dealt to, and ``parts``, their number."""
    n = rows.groupBy(*keys).agg(F.ceil(F.count(F.lit(1)) / size).cast("int").alias("parts"))
    # keys are pivots, whose number is bounded
    many = n.where("parts > 1")
    return rows.join(F.broadcast(many), keys, "left").withColumn("parts", F.coalesce("parts", F.lit(1))).withColumn(name, F.pmod(F.xxhash64("node"), F.col("parts")).cast("int"))


def op10_embedding_near_duplicates(spark, sf_dir):
    return similar_vectors(table(spark, sf_dir, "embeddings"))
