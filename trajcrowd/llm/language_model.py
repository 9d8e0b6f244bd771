"""Interpolated modified Kneser-Ney language model: counted in Spark, kept as sorted hash arrays, mapped by workers.

Counting. A worker reduces its texts to distinct n-grams with counts and sends them on in one block per bucket. A bucket
is chosen by the context and a few bits of the last word, so that no context fills a bucket. A bucket's blocks are merged
by sorting; the merged arrays are the stored model of that bucket, and the bucket sends on what the next lower order
counts (how many distinct words precede a gram) and what contexts need (how many grams continue them, by count).

Storage. Each bucket is one file: sorted 64-bit hashes, then their numbers. Where the shared folder is a mounted file
system, workers write these files there and map them in place; elsewhere Spark stores and distributes them, and each
executor maps its own copy.
"""

from __future__ import annotations

import functools
import os
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trajcrowd.llm.common import fold, shared_dir, table, trimmed, written
from trajcrowd.llm.near_duplicates import word_hashes

#: Hashes of the marks before and after a text; words are hashed, and a clash with these is as rare as any other.
BEGIN, END = np.uint64(0x1D8AF066F4E5C2A7), np.uint64(0x7A5662E5D3D94F1B)
#: Tokens reduced at once in a worker, UTF-8 bytes of text per bucket, buckets at least, parts of a context.
TOKENS_AT_ONCE, BUCKET_BYTES, LEAST_BUCKETS, SPREAD = 1 << 21, 8 << 20, 64, 16
#: Numbers of a block or file are 4 bytes wide, or 8 where one of them does not fit.
NARROW, WIDE = 4, 8
ROWS = "kind string, level int, bucket int, n long, stats array<long>, data binary"
_C = (np.uint64(0xFF51AFD7ED558CCD), np.uint64(0xC4CEB9FE1A85EC53), np.uint64(0x9E3779B97F4A7C15))
COUNT = {"gram": 1, "word": 2, "context": 4}


def _width(numbers: list[np.ndarray]) -> int:
    return WIDE if any(len(x) and int(x.max()) >= 1 << 32 for x in numbers) else NARROW


def _whole(width: int) -> type:
    return np.uint64 if width == WIDE else np.uint32


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(33))) * _C[0]
    x = (x ^ (x >> np.uint64(29))) * _C[1]
    return x ^ (x >> np.uint64(32))


def gram_keys(columns: list[np.ndarray]) -> np.ndarray:
    """A 64-bit hash of the words of each gram; of the empty gram where there are no columns."""
    key = np.uint64(1)
    for c in columns:
        key = _mix(c + key * _C[2])
    return key


def bucket_of(columns: list[np.ndarray], buckets: int) -> np.ndarray:
    if len(columns) == 1:
        return (gram_keys(columns) % np.uint64(buckets)).astype(np.int64)
    # a frequent context is followed by very many words: it is dealt over more buckets the more there are
    part = columns[-1] % np.uint64(max(SPREAD, buckets // 8))
    return (_mix(gram_keys(columns[:-1]) + part * _C[2]) % np.uint64(buckets)).astype(np.int64)


def token_columns(texts: list[str | None], order: int) -> tuple[list[np.ndarray], np.ndarray]:
    """Columns of word hashes, one gram of ``order`` words ending at each token; and tokens per text (words and end)."""
    own = [word_hashes(t) for t in texts]
    begin, end = np.full(order - 1, BEGIN), np.array([END])
    stream = np.concatenate([x for h in own for x in (begin, h, end)]) if own else np.empty(0, np.uint64)
    counts = np.array([len(h) + 1 for h in own], np.int64)
    last = np.concatenate([np.arange(c) for c in counts]) if len(counts) else np.empty(0, np.int64)
    last = last + np.repeat(np.cumsum(counts + order - 1) - counts, counts)
    return [stream[last - (order - 1 - i)] for i in range(order)], counts


def _reduced(columns, uses, cont):
    """Distinct grams in order of their keys, with summed numbers."""
    key = gram_keys(columns)
    order = np.argsort(key, kind="stable")
    key = key[order]
    head = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1]))) if len(key) else np.empty(0, np.int64)
    total = lambda x: np.add.reduceat(x[order], head) if len(head) else x[:0]
    first = order[head]
    return key[head], [c[first] for c in columns], total(uses), total(cont)


def _blocks(kind: str, level: int, columns, numbers, buckets: int, bucket) -> Iterator[tuple]:
    """Rows of a block per bucket, sorted by the first column, whose repeats then compress well."""
    order = np.lexsort((columns[0], bucket))
    bucket = bucket[order]
    cuts = np.searchsorted(bucket, np.arange(buckets + 1))
    columns, numbers = [c[order] for c in columns], [x[order] for x in numbers]
    for b in range(buckets):
        lo, hi = int(cuts[b]), int(cuts[b + 1])
        if hi > lo:
            own = [x[lo:hi] for x in numbers]
            width = _width(own)
            data = b"".join(c[lo:hi].tobytes() for c in columns) + b"".join(x.astype(_whole(width)).tobytes() for x in own)
            yield (kind, level, b, hi - lo, [-width], data)


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = (pa.string(), pa.int32(), pa.int32(), pa.int64(), pa.list_(pa.int64()), pa.binary())
    names = ("kind", "level", "bucket", "n", "stats", "data")
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(kinds)], names=names)


def _count(order: int, buckets: int):
    def run(batches):
        held, size = [], 0

        def out():
            columns, _ = token_columns(held, order)
            one = np.ones(len(columns[0]), np.int64)
            _, distinct, uses, _ = _reduced(columns, one, one)
            rows = list(_blocks("gram", order, distinct, [uses], buckets, bucket_of(distinct, buckets)))
            for i in range(0, len(rows), 32):
                yield _batch(rows[i : i + 32])

        for batch in batches:
            for text in batch.column(0):
                t = text.as_py()
                held.append(t)
                size += len(t or "") // 6 + 1
                if size >= TOKENS_AT_ONCE:
                    yield from out()
                    held, size = [], 0
        if held:
            yield from out()

    return run


def _file(folder: str, kind: str, level: int, bucket: int) -> str:
    return os.path.join(folder, f"{kind}-{level}-{bucket}.bin")


def _stored(folder: str | None, kind: str, level: int, bucket: int, key: np.ndarray, numbers: list[np.ndarray]) -> bytes | None:
    """A width, the sorted keys, their numbers: as a file of the folder, or as bytes where there is none."""
    width = _width(numbers)
    data = np.uint64(width).tobytes() + key.tobytes() + b"".join(x.astype(_whole(width)).tobytes() for x in numbers)
    if folder is None:
        return data
    name = _file(folder, kind, level, bucket)
    with open(part := f"{name}.{uuid.uuid4().hex}", "wb") as f:
        f.write(data)
    os.replace(part, name)  # a task that runs twice writes the same bytes
    return None


def _merge(order: int, buckets: int, folder: str | None):
    """Merges the blocks of one bucket of one kind; rows that are done pass through."""

    def run(rows):
        kind, level, bucket = rows.column("kind")[0].as_py(), rows.column("level")[0].as_py(), rows.column("bucket")[0].as_py()
        if kind == "done":
            return rows
        parts = [(n.as_py(), -w.as_py()[0], memoryview(d.as_buffer())) for n, w, d in zip(rows.column("n"), rows.column("stats"), rows.column("data"), strict=True)]
        n_cols = 1 if kind == "context" else level
        n_numbers = 4 if kind == "context" else 1 if level == order else 2
        column = lambda i: np.concatenate([np.frombuffer(d, np.uint64, n, 8 * n * i) for n, _, d in parts])
        number = lambda i: np.concatenate([np.frombuffer(d, _whole(w), n, 8 * n * n_cols + w * n * i).astype(np.int64) for n, w, d in parts])
        out: list[tuple] = []
        if kind == "context":
            key = column(0)
            order_ = np.argsort(key, kind="stable")
            key = key[order_]
            head = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
            sums = [np.add.reduceat(number(i)[order_], head) for i in range(4)]
            data = _stored(folder, "context", level, bucket, key[head], sums)
            out.append(("done", level, bucket, len(head), [1], data))
        else:
            columns = [column(i) for i in range(level)]
            uses = number(0)
            cont = uses if level == order else number(1)
            key, columns, uses, cont = _reduced(columns, uses, cont)
            stats = [0, *(int((cont == k).sum()) for k in (1, 2, 3, 4)), int(cont.sum()), int(uses.sum()), len(key)]
            name, numbers = ("word", [cont, uses]) if level == 1 else ("gram", [cont])
            data = _stored(folder, name, level, bucket, key, numbers)
            out.append(("done", level, bucket, len(key), stats, data))
            if level > 1:
                context = gram_keys(columns[:-1])
                by = np.argsort(context, kind="stable")
                head = np.flatnonzero(np.concatenate(([True], context[by][1:] != context[by][:-1])))
                sums = [np.add.reduceat(x[by].astype(np.int64), head) for x in (cont, cont == 1, cont == 2, cont >= 3)]
                context = context[by][head]
                out += _blocks("context", level, [context], sums, buckets, (context % np.uint64(buckets)).astype(np.int64))
                _, lower, lower_uses, lower_cont = _reduced(columns[1:], uses, np.ones(len(key), np.int64))
                out += _blocks("gram", level - 1, lower, [lower_uses, lower_cont], buckets, bucket_of(lower, buckets))
        return pa.Table.from_batches([_batch(out)])

    return run


class Model:
    """Where a model lies, and the few numbers of it that are not per gram."""

    def __init__(self, folder: str, files: str | None, order: int, buckets: int, discounts: dict[int, tuple[float, float, float]], words: int, tokens: int, continuations: int, lowest: tuple[int, int, int]):
        self.folder, self.files, self.order, self.buckets, self.discounts = folder, files, order, buckets, discounts
        self.words, self.tokens, self.continuations, self.lowest = words, tokens, continuations, lowest


def discounts(n1: int, n2: int, n3: int, n4: int) -> tuple[float, float, float]:
    """The three discounts from numbers of grams seen once to four times; plain values where those are too few."""
    if not (n1 and n2):
        return 0.5, 0.75, 0.9
    y = n1 / (n1 + 2 * n2)
    d1 = 1 - 2 * y * n2 / n1
    d2 = 2 - 3 * y * n3 / n2
    d3 = 3 - 4 * y * n4 / n3 if n3 else d2
    return max(0.05, min(d1, 1.0)), max(0.05, min(d2, 2.0)), max(0.05, min(d3, 3.0))


def train(texts: DataFrame, order: int = 2) -> Model:
    """Counts ``texts`` (column text; null is empty) and stores the model in the shared folder."""
    spark = texts.sparkSession
    total = texts.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets = max(LEAST_BUCKETS, -(-total // BUCKET_BYTES))
    place = f"{shared_dir(spark)}/model-{uuid.uuid4().hex[:12]}"
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(place)
    fs = hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    mounted = fs.getUri().getScheme() == "file"
    folder = hadoop.toUri().getPath() if mounted else None
    if mounted:
        fs.mkdirs(hadoop)
    rows = texts.select("text").mapInArrow(trimmed(_count(order, buckets)), ROWS)
    for _ in range(order + 1):  # orders from the highest to single words, and the contexts of the lowest but one
        rows = rows.groupBy("kind", "level", "bucket").applyInArrow(_merge(order, buckets, folder), ROWS)
    if mounted:
        done = rows.select("level", "stats").where(F.col("stats")[0] == 0)
    else:
        kept = written(rows, "model")
        place = kept.inputFiles()[0].rsplit("/", 1)[0] if not kept.isEmpty() else place
        spark.sparkContext.addFile(place, recursive=True)
        done = kept.select("level", "stats").where(F.col("stats")[0] == 0)
    per = {r[0]: r[1:] for r in done.groupBy("level").agg(*(F.sum(F.col("stats")[i]) for i in range(1, 8))).collect()}  # a row per order
    own = {k: discounts(*v[:4]) for k, v in per.items()}
    word = per.get(1, (0,) * 7)
    return Model(folder or place, None if mounted else os.path.basename(place), order, buckets, own, word[6], word[5], word[4], (word[0], word[1], word[6] - word[0] - word[1]))


class Reader:
    """Looks keys up in the mapped arrays of a model."""

    def __init__(self, model: Model):
        self.model = model
        self.folder = model.folder if model.files is None else _unpacked(model)
        self.mapped = functools.lru_cache(maxsize=4096)(self._map)

    def _map(self, kind: str, level: int, bucket: int):
        try:
            raw = np.memmap(_file(self.folder, kind, level, bucket), np.uint8, "r")
        except (FileNotFoundError, ValueError):  # no grams in the bucket
            return None
        width, raw, numbers = int(raw[:8].view(np.uint64)[0]), raw[8:], COUNT[kind]
        n = len(raw) // (8 + width * numbers)
        return raw[: 8 * n].view(np.uint64), [raw[8 * n + width * n * i : 8 * n + width * n * (i + 1)].view(_whole(width)) for i in range(numbers)]

    def numbers(self, kind: str, level: int, keys: np.ndarray, bucket: np.ndarray) -> list[np.ndarray]:
        """The numbers of each key, 0 where it is absent; equal keys are looked up once."""
        distinct, first, back = np.unique(keys, return_index=True, return_inverse=True)
        at = bucket[first]
        order = np.argsort(at, kind="stable")
        cuts = np.searchsorted(at[order], np.arange(self.model.buckets + 1))
        out = [np.zeros(len(distinct), np.float64) for _ in range(COUNT[kind])]
        for b in np.flatnonzero(np.diff(cuts)):
            found = self.mapped(kind, level, int(b))
            if found is None or not len(found[0]):
                continue
            own = order[cuts[b] : cuts[b + 1]]
            place = np.minimum(np.searchsorted(found[0], distinct[own]), len(found[0]) - 1)
            hit = found[0][place] == distinct[own]
            for x, values in zip(out, found[1], strict=True):
                x[own[hit]] = values[place[hit]]
        return [x[back] for x in out]

    def score(self, texts: list[str | None]) -> list[np.ndarray]:
        """Per text: tokens, known tokens, base score, score."""
        m = self.model
        columns, counts = token_columns(texts, m.order)
        word = [columns[-1]]
        cont, uses = self.numbers("word", 1, gram_keys(word), bucket_of(word, m.buckets))
        base = np.log10((uses + 1) / (m.tokens + (m.words + 1)))
        uniform = 1 / (m.words + 1)
        if m.continuations:
            d = (0.0, *m.discounts[1])
            left = (d[1] * m.lowest[0] + d[2] * m.lowest[1] + d[3] * m.lowest[2]) / m.continuations
            p = np.maximum(cont - np.take(d, np.minimum(cont, 3).astype(int)), 0) / m.continuations + left * uniform
        else:
            p = np.full(len(cont), uniform)
        for level in range(2, m.order + 1):
            own = columns[m.order - level :]
            context = gram_keys(own[:-1])
            context = np.broadcast_to(context, len(own[-1]))
            total, n1, n2, n3 = self.numbers("context", level, context, (context % np.uint64(m.buckets)).astype(np.int64))
            (seen,) = self.numbers("gram", level, gram_keys(own), bucket_of(own, m.buckets))
            d = (0.0, *m.discounts.get(level, (0.5, 0.75, 0.9)))
            kept = np.maximum(seen - np.take(d, np.minimum(seen, 3).astype(int)), 0)
            p = np.where(total > 0, (kept + (d[1] * n1 + d[2] * n2 + d[3] * n3) * p) / np.maximum(total, 1), p)
        first = np.cumsum(counts) - counts
        sums = lambda x: np.add.reduceat(x, first) if len(first) else np.empty(0)
        return [counts, sums((uses > 0).astype(np.int64)), sums(base), sums(np.log10(p))]


def _unpacked(model: Model) -> str:
    """The model's arrays as files beside this executor's copy of the stored table."""
    import fcntl

    import pyarrow.dataset as ds
    from pyspark import SparkFiles

    source = SparkFiles.get(model.files)
    folder = f"{source}-arrays"
    with open(f"{source}.lock", "w") as lock:
        fcntl.flock(lock, fcntl.LOCK_EX)
        if not os.path.exists(os.path.join(folder, "complete")):
            os.makedirs(folder, exist_ok=True)
            for batch in ds.dataset(source, format="parquet", exclude_invalid_files=True).to_batches(batch_size=16):
                for r in batch.to_pylist():
                    kind = "context" if r["stats"] == [1] else "word" if r["level"] == 1 else "gram"
                    with open(_file(folder, kind, r["level"], r["bucket"]), "wb") as f:
                        f.write(r["data"])
            open(os.path.join(folder, "complete"), "w").close()
    return folder


_READERS: dict[str, Reader] = {}


def reader(model: Model) -> Reader:
    if model.folder not in _READERS:
        _READERS.clear()
        _READERS[model.folder] = Reader(model)
    return _READERS[model.folder]


def _scored(held):
    schema = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("n_known", pa.int64()), ("base_score", pa.float64()), ("score", pa.float64())])

    def run(batches):
        for batch in batches:
            look, ids = reader(held.value), batch.column(0)
            part, size, at = [], 0, 0
            for i, text in enumerate(batch.column(1)):
                t = text.as_py()
                part.append(t)
                size += len(t or "") // 6 + 1
                if size >= TOKENS_AT_ONCE // 2 or i == batch.num_rows - 1:
                    n, known, base, score = look.score(part)
                    yield pa.RecordBatch.from_arrays([ids.slice(at, len(part)), pa.array(n), pa.array(known), pa.array(base), pa.array(score)], schema=schema)
                    part, size, at = [], 0, i + 1

    return run


def score_texts(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, n_tokens, n_known, base_score, score) for every row of ``docs`` (doc_id, text, ...).

    A null text is an empty one: one token, the end. Scores are log10 probabilities of whole texts of any length; the
    perplexity is 10 ** (-score / n_tokens). Repeated rows are scored each, equal texts alike; an empty table gives an
    empty result; other columns are ignored.
    """
    held = docs.sparkSession.sparkContext.broadcast(model)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(trimmed(_scored(held)), "doc_id long, n_tokens long, n_known long, base_score double, score double")


def op4_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = train(docs.where(F.coalesce(fold(F.col("doc_id"), 7), F.lit(0)) != 2))
    found = score_texts(docs, model)
    held_out = F.coalesce(fold(F.col("doc_id"), 7) == 2, F.lit(False))
    return found.select("doc_id", held_out.alias("held_out"), "n_tokens", "n_known", F.lit(model.tokens).cast("long").alias("train_tokens"), "base_score", "score", F.pow(F.lit(10.0), -F.col("score") / F.col("n_tokens")).alias("perplexity"))
