"""Near-duplicate documents: circulant MinHash signatures, banding, exact Jaccard verification, components.

Two permutations make the whole signature. The first scatters shingle numbers over a circle of positions; coordinate k
is the least value of the second permutation, shifted by k, over the scattered positions. So a shingle's contribution to
all coordinates is one run of consecutive entries of the second permutation.

Only one document per distinct shingle set takes part, and no bucket emits its pairs: members are first compared with
the bucket's least document. Buckets whose members then still lie in different components are joined into regions, and
in a region the documents outside its largest component are compared, block against block, with all others. A block
pair returns a forest of the links it finds. No pair that could join two components is left out.
"""

from __future__ import annotations

import functools

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajcrowd.llm.common import components, hot_join, table, trimmed, written

#: Bands of rows: a pair at Jaccard 0.8 shares no band with probability (1 - 0.8 ** 6) ** 48 = 5e-7.
BANDS, ROWS = 48, 6
CIRCLE = 1 << 20
SEED = 20240229
#: Candidate ids that go to all workers as a set (8 bytes each); above it they are joined by a shuffle.
BROADCAST_IDS = 1 << 20
#: Shingles of a block of documents that is compared with another block in one task.
BLOCK_SHINGLES = 1 << 20


class _Hashes(dict):
    """64-bit hashes of words, remembered while they are few."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > 1 << 18:
            self.clear()
        self[word] = value = xxhash.xxh3_64_intdigest(word)
        return value


_WORDS = _Hashes()
_MIX = (np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F))


def forget_words() -> None:
    _WORDS.clear()


def word_hashes(text: str | None) -> np.ndarray:
    own = text.encode().lower().split() if text else []  # bytes: only A-Z change, only ASCII white space separates
    return np.fromiter(map(_WORDS.__getitem__, own), np.uint64, len(own))


def shingle_set(text: str | None, width: int = 2) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word shingles; a shorter text is one shingle, a wordless one has none."""
    h = word_hashes(text)
    if not len(h):
        return h
    size = min(width, len(h))
    code = np.full(len(h) - size + 1, np.uint64(size))
    for i in range(size):
        code = (code ^ (h[i : len(h) - size + 1 + i] + _MIX[0])) * _MIX[1]
        code ^= code >> np.uint64(29)
    return np.unique(code)


@functools.cache
def _circle(coordinates: int) -> np.ndarray:
    """Runs of the second permutation: row p holds its values at positions p, p + 1, ..."""
    values = np.random.default_rng(SEED).permutation(CIRCLE).astype(np.uint32)
    return np.lib.stride_tricks.sliding_window_view(np.concatenate((values, values[:coordinates])), coordinates)


def signature(shingles: np.ndarray, coordinates: int) -> np.ndarray:
    # the first permutation: a bijective mix of the 64-bit number, cut to the circle
    x = (shingles ^ (shingles >> np.uint64(31))) * _MIX[0]
    at = (x >> np.uint64(44)).astype(np.int64)
    circle, low = _circle(coordinates), None
    for i in range(0, len(at), 4096):
        part = circle[at[i : i + 4096]].min(axis=0)
        low = part if low is None else np.minimum(low, part)
    return low


def _signed(bands: int, rows: int, width: int):
    schema = pa.schema([("doc_id", pa.int64()), ("n", pa.int64()), ("k1", pa.int64()), ("k2", pa.int64()), ("bands", pa.list_(pa.int64()))])

    def signed(batch):
        out: dict[str, list] = {c: [] for c in schema.names}
        for doc_id, text in zip(batch.column(0), batch.column(1), strict=True):
            s = shingle_set(text.as_py(), width)
            out["doc_id"].append(doc_id.as_py())
            out["n"].append(len(s))
            k1, k2 = np.frombuffer(xxhash.xxh3_128_digest(s.tobytes()), np.int64).tolist()
            out["k1"].append(k1)
            out["k2"].append(k2)
            keys = []
            if len(s):
                sig = signature(s, bands * rows)
                keys = [xxhash.xxh3_64_intdigest(sig[b * rows : (b + 1) * rows].tobytes(), seed=b) - (1 << 63) for b in range(bands)]
            out["bands"].append(keys)
        return pa.RecordBatch.from_pydict(out, schema=schema)

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 1000):
                yield signed(batch.slice(at, 1000))

    return run


def _sets(width: int, wanted=None):
    """(node, shingles) of the distinct sets that are wanted: {doc_id: [(k1, k2, node)]}, or columns k1, k2, node of a row.

    A row is asked by its doc_id and answers only if its own set is meant, for one id may stand on several texts.
    """

    def run(batches):
        for batch in (whole.slice(at, 1000) for whole in batches for at in range(0, whole.num_rows, 1000)):
            nodes, blobs = [], []
            asked = zip(*(batch.column(i).to_pylist() for i in (2, 3, 4)), strict=True) if wanted is None else None
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                means = [next(asked)] if wanted is None else wanted.value.get(doc_id, ())
                if means:
                    own = shingle_set(text.as_py(), width)
                    k1, k2 = np.frombuffer(xxhash.xxh3_128_digest(own.tobytes()), np.int64).tolist()
                    for a, b, node in means:
                        if (a, b) == (k1, k2):
                            nodes.append(node)
                            blobs.append(own.tobytes())
            yield pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array(blobs, pa.binary())], names=["id", "shingles"])

    return run


def _verified(percent: int):
    def run(batches):
        for batch in batches:
            a, b, left, right = (batch.column(i) for i in range(4))
            keep = []
            for i in range(batch.num_rows):
                x, y = (np.frombuffer(c[i].as_buffer(), np.uint64) for c in (left, right))
                both = len(x) + len(y) - len(np.union1d(x, y))
                keep.append(100 * both >= percent * (len(x) + len(y) - both))
            yield pa.RecordBatch.from_arrays([a, b], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return run


def near_duplicates(docs: DataFrame, width: int = 5, percent: int = 80, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) for every row of ``docs`` (doc_id, text, ...).

    Links join documents whose shingle sets have 100 * intersection >= ``percent`` * union, confirmed on the full
    sets of whole texts. ``component_id`` is the smallest doc_id reachable, ``kept`` marks it. Null, empty and wordless
    texts have no shingles and are linked with nothing; so are rows without a doc_id, which are kept. Rows that repeat a
    doc_id are answered each, by their own text. An empty table gives none; other columns are ignored.
    """
    spark = docs.sparkSession
    text = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    signed = written(text.mapInArrow(trimmed(_signed(bands, rows, width)), "doc_id long, n long, k1 long, k2 long, bands array<long>"), "signed")
    # one representative per distinct set, with a number of its own; copies only ever cost this aggregate
    least = signed.where("n > 0 AND doc_id IS NOT NULL").groupBy("k1", "k2").agg(F.min("doc_id").alias("doc_id"), F.min("n").alias("n"), F.count(F.lit(1)).alias("copies"), F.first("bands").alias("bands"))
    least = written(least.withColumn("id", F.monotonically_increasing_id()), "distinct-sets")
    members = least.select("id", "n", F.explode("bands").alias("bucket"))
    buckets = members.groupBy("bucket").agg(F.min("id").alias("rep"), F.count(F.lit(1)).alias("size")).where("size > 1")
    shared = written(members.join(buckets.drop("size"), "bucket"), "buckets")
    pairs = shared.where("id <> rep").groupBy("id").agg(F.min("rep").alias("rep")).select(F.col("rep").alias("a"), F.col("id").alias("b"))
    wanted = written(least.select("doc_id", "k1", "k2", "id").join(shared.select("id").distinct(), "id", "left_semi").select("doc_id", "k1", "k2", F.col("id").alias("node")), "candidates")
    if wanted.count() <= BROADCAST_IDS:
        means: dict[int, list] = {}
        for r in wanted.toLocalIterator():  # at most BROADCAST_IDS
            means.setdefault(r.doc_id, []).append((r.k1, r.k2, r.node))
        sets = text.mapInArrow(trimmed(_sets(width, spark.sparkContext.broadcast(means))), "id long, shingles binary")
    else:
        sets = text.join(wanted, "doc_id").select("doc_id", "text", "k1", "k2", "node").mapInArrow(trimmed(_sets(width)), "id long, shingles binary")
    sets = written(sets, "sets").dropDuplicates(["id"])  # rows of one id with one text give one set
    linked = written(verify(pairs, sets, percent), "links")
    label = components(linked, "near")
    late = written(_between_components(shared, label, sets, percent), "links")
    if not late.isEmpty():
        label = components(label.select(F.col("node").alias("a"), F.col("component").alias("b")).union(late), "near")
    # only sets that are linked, or stand on several rows, say anything that a row does not know itself
    named = least.select("id", "doc_id", "k1", "k2", "copies").join(label, F.col("id") == F.col("node"), "left").withColumn("component", F.coalesce("component", "id"))
    first = named.where("node IS NOT NULL").groupBy("component").agg(F.min("doc_id").alias("component_id"))
    by_set = named.join(first, "component", "left").select("k1", "k2", F.coalesce("component_id", "doc_id").alias("component_id"), "copies")
    own = signed.select("doc_id", "n", "k1", "k2")
    total = own.count()
    out = hot_join(own.where("n > 0 AND doc_id IS NOT NULL"), by_set, ["k1", "k2"], total, "copies").select("doc_id", "n", "component_id")
    lone = own.where("n = 0 OR doc_id IS NULL").select("doc_id", "n", F.col("doc_id").alias("component_id"))
    return out.union(lone).select("doc_id", F.col("n").alias("n_shingles"), "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)).alias("kept"))


def _between_components(shared: DataFrame, label: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Links (a, b) that join different components of ``label`` among documents that share a bucket."""
    placed = shared.select("bucket", "id", "n").join(label, F.col("id") == F.col("node"), "left").select("bucket", "id", "n", F.coalesce("component", "id").alias("component"))
    placed = written(placed, "placed")
    mixed = placed.groupBy("bucket").agg(F.min("component").alias("lo"), F.max("component").alias("hi"), F.min("id").alias("rep")).where("lo <> hi").select("bucket", "rep")
    live = written(placed.join(mixed, "bucket").select("id", "n", "component", "rep").distinct(), "mixed")
    region = components(live.select(F.col("id").alias("a"), F.col("rep").alias("b")), "regions")
    docs = written(_with_region(live, region), "regions")
    per = docs.groupBy("region", "component").agg(F.count(F.lit(1)).alias("docs"), F.sum("n").alias("n"))
    whole = per.groupBy("region").agg(F.max(F.struct("docs", "component", "n")).alias("m"), F.sum("n").alias("n"))
    blocks = lambda n: F.greatest(F.lit(1), F.ceil(n / BLOCK_SHINGLES)).cast("int")
    cut = whole.select("region", F.col("m.component").alias("main"), blocks(F.col("m.n")).alias("inner"), blocks(F.col("n") - F.col("m.n")).alias("outer"))
    at = docs.join(cut, "region").withColumn("out", F.col("component") != F.col("main"))
    at = at.withColumn("block", F.pmod(F.xxhash64("id"), F.when(F.col("out"), F.col("outer")).otherwise(F.col("inner"))).cast("int"))
    others = F.transform(F.sequence(F.lit(0), F.col("outer") - 1), lambda j: F.struct(F.lit(0).alias("kind"), F.least("block", j).alias("i"), F.greatest("block", j).alias("j"), F.col("block").alias("side")))
    mains = F.transform(F.sequence(F.lit(0), F.col("inner") - 1), lambda j: F.struct(F.lit(1).alias("kind"), F.col("block").alias("i"), j.alias("j"), F.lit(0).alias("side")))
    inner = F.transform(F.sequence(F.lit(0), F.col("outer") - 1), lambda j: F.struct(F.lit(1).alias("kind"), j.alias("i"), F.col("block").alias("j"), F.lit(1).alias("side")))
    units = at.select("region", "id", "component", F.explode(F.when(F.col("out"), F.concat(others, mains)).otherwise(inner)).alias("u")).select("region", "id", "component", "u.*")
    return units.join(sets, "id").groupBy("region", "kind", "i", "j").applyInArrow(_compared(percent), "a long, b long")


def _with_region(live: DataFrame, region: DataFrame) -> DataFrame:
    own = live.select("id", "n", "component").distinct()
    return own.join(region.select(F.col("node").alias("id"), F.col("component").alias("region")), "id")


def _compared(percent: int):
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def run(table_):
        kind, i, j = (table_.column(c)[0].as_py() for c in ("kind", "i", "j"))
        ids, component, side = (table_.column(c).to_numpy() for c in ("id", "component", "side"))
        sets = [np.frombuffer(x.as_buffer(), np.uint64) for x in table_.column("shingles")]
        left = np.flatnonzero(side == (i if kind == 0 else 0))
        right = np.flatnonzero(side == (j if kind == 0 else 1))
        if not len(left) or not len(right):
            return pa.table([pa.array([], pa.int64())] * 2, schema=schema)
        size = np.array([len(x) for x in sets], np.int64)
        # inverted lists of the right side: shingles in order, and the document that each stands in
        shingles = np.concatenate([sets[k] for k in right])
        owner = np.repeat(np.arange(len(right)), size[right])
        order = np.argsort(shingles, kind="stable")
        shingles, owner = shingles[order], owner[order]
        parent: dict[int, int] = {}

        def root(x: int) -> int:
            while parent.setdefault(x, x) != x:
                parent[x] = parent[parent[x]]
                x = parent[x]
            return x

        edges = []
        for k in left:
            lo, hi = np.searchsorted(shingles, sets[k], "left"), np.searchsorted(shingles, sets[k], "right")
            n = hi - lo
            hits = owner[np.repeat(lo, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)]
            both = np.bincount(hits, minlength=len(right))
            close = (100 * both >= percent * (size[k] + size[right] - both)) & (component[right] != component[k])
            for m in np.flatnonzero(close):
                a, b = root(int(component[k])), root(int(component[right[m]]))
                if a != b:
                    parent[max(a, b)] = min(a, b)
                    edges.append((int(ids[k]), int(ids[right[m]])))
        return pa.table([pa.array([e[0] for e in edges], pa.int64()), pa.array([e[1] for e in edges], pa.int64())], schema=schema)

    return run


def verify(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The (a, b) whose full sets are similar enough."""
    both = pairs.join(sets.select(F.col("id").alias("a"), F.col("shingles").alias("left")), "a").join(sets.select(F.col("id").alias("b"), F.col("shingles").alias("right")), "b")
    return both.select("a", "b", "left", "right").mapInArrow(trimmed(_verified(percent)), "a long, b long")


def without_near_duplicates(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """The rows of ``docs`` with all their columns, less all but one of every group of near copies: the row whose id names
    the group stays, and of rows that repeat an id with one text one. Rows without an id, words or text stay; an empty
    table gives an empty one."""
    kept = near_duplicates(docs, width, percent).where("kept AND doc_id IS NOT NULL").select(F.col("doc_id").alias("_kept_id")).distinct()
    rest = docs.join(kept, docs["doc_id"].cast("long") == kept["_kept_id"], "left_semi")
    ids = docs.agg(F.count("doc_id"), F.count_distinct("doc_id")).first()
    if ids[0] != ids[1]:  # a repeated row is a copy of itself
        rest = rest.dropDuplicates(["doc_id", "text"])
    return rest.unionByName(docs.where(docs["doc_id"].isNull()))


def op7_minhash_near_duplicates(spark, sf_dir):
    return near_duplicates(table(spark, sf_dir, "documents"), width=2)
