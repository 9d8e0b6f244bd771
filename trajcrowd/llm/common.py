"""What the operators share: where tables are cut, ranks without a hot task, components, null-safe columns."""

from __future__ import annotations

import atexit
import ctypes
import shutil
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

_LOCAL: dict[str, str] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share (``spark.checkpoint.dir``), with this application's own subfolder.

    Where the setting is absent the session must be a single JVM (tests); a temporary folder serves then.
    """
    app = spark.sparkContext.applicationId
    if app not in _LOCAL:
        base = spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
        if base is None:
            if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
                raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
            base = tempfile.mkdtemp(prefix="trajcrowd-")
            atexit.register(shutil.rmtree, base, True)
        path = f"{base.rstrip('/')}/trajcrowd-{app}"
        jvm = spark.sparkContext._jvm
        hadoop = jvm.org.apache.hadoop.fs.Path(path)
        fs = hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
        fs.mkdirs(hadoop)
        fs.deleteOnExit(hadoop)
        _LOCAL[app] = path
    return _LOCAL[app]


def written(df: DataFrame, tag: str, **options: str) -> DataFrame:
    """``df`` as a table in the shared folder: computed once, lineage cut, safe when executors are lost."""
    path = f"{shared_dir(df.sparkSession)}/{tag}-{uuid.uuid4().hex[:12]}"
    df.write.options(**options).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def discard(df: DataFrame) -> None:
    """Deletes a table made by ``written`` that nothing reads any more."""
    spark = df.sparkSession
    root = shared_dir(spark)
    for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        if "/trajcrowd-" in folder and folder.split("/trajcrowd-")[1].split("/")[0] in root:
            path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
            path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def slices(spark: SparkSession) -> int:
    """Buckets for salting: as many as there are shuffle partitions, and at least 64."""
    return max(64, int(spark.conf.get("spark.sql.shuffle.partitions")))


def ranked(df: DataFrame, keys: list[str], order: list[str], name: str) -> DataFrame:
    """Adds ``name``: the 0-based position of a row within ``keys``, gapless, without gathering a key in one task.

    Rows of a key are dealt over buckets by a hash of ``order``; a bucket counts its rows, and the running total of
    the counts of earlier buckets of the key is where its own positions begin. ``order`` must tell rows apart.
    """
    n = slices(df.sparkSession)
    cut = df.withColumn("_bucket", F.pmod(F.xxhash64(*order), F.lit(n)).cast("int"))
    per = cut.groupBy(*keys, "_bucket").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy(*keys).orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    base = per.select(*keys, "_bucket", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_base"))
    inside = Window.partitionBy(*keys, "_bucket").orderBy(*order)
    return (
        cut.withColumn("_at", F.row_number().over(inside) - 1)
        .join(base, [*keys, "_bucket"])
        .withColumn(name, F.col("_base") + F.col("_at"))
        .drop("_bucket", "_at", "_base")
    )


#: A key with more than one row in so many is joined by broadcast: there are fewer such keys than this number.
HOT_SHARE = 1000


def hot_join(left: DataFrame, right: DataFrame, keys: list[str], total: int, weight: str) -> DataFrame:
    """Inner join on ``keys``, which are unique in ``right``; ``weight`` (dropped) says how many rows of ``left`` a key has.

    A key that more than one in ``HOT_SHARE`` of the ``total`` rows of ``left`` carry would fill a task. There are at
    most ``HOT_SHARE`` such keys, so they are broadcast; only the others are dealt by key.
    """
    hot = F.col(weight) * HOT_SHARE > total
    heavy = right.where(hot).select(*keys, F.struct(*(c for c in right.columns if c not in keys and c != weight)).alias("_hot"))
    marked = left.join(F.broadcast(heavy), keys, "left")
    carried = [c for c in right.columns if c not in keys and c != weight]
    names = [*left.columns, *(c for c in carried)]
    fast = marked.where("_hot IS NOT NULL").select(*left.columns, *(F.col(f"_hot.{c}").alias(c) for c in carried))
    slow = marked.where("_hot IS NULL").drop("_hot").join(right.where(~hot).drop(weight).hint("merge"), keys).select(*names)
    return fast.union(slow)


#: Edges up to which one task finds all components: some 200 MB of a worker, where rounds cost the driver plans and broadcasts.
LOCAL_EDGES = 1 << 21


def least_reachable(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct nodes of the edges (a, b), in order, and the least node that each reaches."""
    nodes, at = np.unique(np.concatenate((a, b)), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    label = np.arange(len(nodes))
    while True:
        left, right = label[x], label[y]
        apart = left != right
        if not apart.any():
            return nodes, nodes[label]
        x, y, left, right = x[apart], y[apart], left[apart], right[apart]
        np.minimum.at(label, np.maximum(left, right), np.minimum(left, right))
        while (label != (up := label[label])).any():
            label = up


def _in_one_task(batches):
    parts = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches]
    if parts:
        nodes, least = least_reachable(*(np.concatenate(x) for x in zip(*parts, strict=True)))
        for at in range(0, len(nodes), 1 << 16):
            yield pa.RecordBatch.from_arrays([pa.array(c[at : at + (1 << 16)], pa.int64()) for c in (nodes, least)], names=["node", "component"])
    trim()


def components(edges: DataFrame, tag: str, max_rounds: int = 64, local_edges: int | None = None) -> DataFrame:
    """(node, component): the smallest node reachable over undirected ``edges`` (a, b); nodes without edges are absent.

    Up to ``local_edges`` distinct edges (``LOCAL_EDGES``) are joined in one task; more take rounds of joins.
    Large-star and small-star rounds: every round links a node's larger (then smaller) neighbours to the least node
    near it, so that a chain shortens geometrically and a star is already done. A node with very many neighbours is
    aggregated by minimum, which is combined before the shuffle, and its edges meet that minimum by broadcast (see
    ``hot_join``), so that no task holds a hub. Each round is a written table; the driver reads three numbers.
    """
    current = written(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct(), f"{tag}-edges")
    seen, total = None, current.count()
    let_go(current.sparkSession)
    if total <= (LOCAL_EDGES if local_edges is None else local_edges):
        long = current.select(F.col("a").cast("long"), F.col("b").cast("long"))
        found = written(long.repartition(1).mapInArrow(_in_one_task, "node long, component long"), tag)
        discard(current)
        let_go(current.sparkSession)
        return found
    for _ in range(max_rounds if total else 0):
        both = current.union(current.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.min("b").alias("m"), F.count(F.lit(1)).alias("w")).select("a", F.least("a", "m").alias("m"), "w")
        large = hot_join(both.where("b > a"), low, ["a"], total, "w").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        least = large.groupBy("a").agg(F.min("b").alias("m"), F.count(F.lit(1)).alias("w"))
        small = hot_join(large, least, ["a"], total, "w")
        after = (
            small.where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
            .union(least.select("a", F.col("m").alias("b")))
            .where("a <> b").distinct()
        )
        after = written(after, f"{tag}-round")
        mark = after.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        discard(current)
        current, total = after, mark[0]
        let_go(current.sparkSession)
        if mark == seen:
            break
        seen = mark
    else:
        if total:
            raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    roots = current.select(F.col("b").alias("node")).distinct()
    return current.select(F.col("a").alias("node"), F.col("b").alias("component")).union(roots.select("node", F.col("node").alias("component")))


def unsigned_crc32(text: Column) -> Column:
    """CRC-32 of the UTF-8 bytes, 0 to 2**32-1, as a long."""
    return F.crc32(text.cast("binary"))


def fold(doc_id: Column, parts: int) -> Column:
    """The remainder of the CRC-32 of the id's decimal text."""
    return F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(parts))


def trim() -> None:
    """Gives memory that a worker has freed back to the system: workers live on and serve other operators."""
    pa.default_memory_pool().release_unused()
    if hasattr(libc := ctypes.CDLL(None), "malloc_trim"):
        libc.malloc_trim(0)


def let_go(spark: SparkSession) -> None:
    """Has the driver's JVM collect what earlier jobs left: broadcast tables and shuffles of plans that nothing refers to
    any more are only taken out of memory once their handles are collected, which short jobs by themselves never cause."""
    spark.sparkContext._jvm.System.gc()


def trimmed(run):
    """``run`` over Arrow batches, followed by ``trim`` after every batch of the input."""

    def each(batches):
        for batch in batches:
            yield batch
            trim()

    def out(batches):
        yield from run(each(batches))
        trim()

    return out


def batched(rows, n: int):
    """Lists of at most ``n`` of ``rows``."""
    out = []
    for x in rows:
        out.append(x)
        if len(out) == n:
            yield out
            out = []
    if out:
        yield out
