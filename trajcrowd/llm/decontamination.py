"""Benchmark decontamination with a positional inverted index over the training documents.

The index is partitioned by document: a shard holds some thousand documents, whose words are numbered through, and for
each distinct word the sorted list of its positions. Test windows go to every shard in blocks of bounded size. In a
shard, a window's lists are intersected from its rarest word on, each list moved back by the word's offset in the window;
what survives all words is an exact occurrence. Proximity matches use the same lists with a tolerance.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajcrowd.llm.common import table, trimmed, written

#: Words in a shard of the index before it is closed, and test windows searched at once (about 80 bytes each).
SHARD_WORDS, BLOCK_WINDOWS = 1 << 17, 1 << 18
#: Bytes of lower-case words (digits, a-z, all above ASCII), capitals folded; others become spaces.
_FOLD = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c >= 128 else 32 for c in range(256))


def words(text: str | None) -> list[bytes]:
    return text.encode().translate(_FOLD).split() if text else []


def windows_of(item: list[bytes], size: int) -> Iterator[tuple[bytes, ...]]:
    """All windows of ``size`` consecutive words; a shorter item that has words is one window."""
    for i in range(max(1, len(item) - size + 1) if item else 0):
        yield tuple(item[i : i + size])


#: A row holds a whole shard: pages are closed by size and not after a hundred rows.
_PAGES = {"parquet.page.size.row.check.min": "1", "parquet.page.size.row.check.max": "4"}
SHARD = "doc_ids array<long>, doc_keys array<long>, doc_starts array<long>, doc_words array<long>, terms array<binary>, list_ends array<long>, postings binary"
#: Candidate positions looked at together in a shard.
CANDIDATES = 1 << 18
#: How far apart the words of a proximity match may stand in the registered query.
SLOP = 12


def _index(gap: int):
    kinds = {"doc_ids": pa.list_(pa.int64()), "doc_keys": pa.list_(pa.int64()), "doc_starts": pa.list_(pa.int64()), "doc_words": pa.list_(pa.int64()), "terms": pa.list_(pa.binary()), "list_ends": pa.list_(pa.int64()), "postings": pa.binary()}
    schema = pa.schema(list(kinds.items()))

    def shard(docs, numbers, flat):
        tokens = np.concatenate(flat) if flat else np.empty(0, np.int32)
        order = np.argsort(tokens, kind="stable").astype(np.uint32)
        n_gap = int((tokens == 0).sum())  # the separators between documents have number 0
        ends = np.cumsum(np.bincount(tokens, minlength=len(numbers) + 1)[1:])
        ids, keys, starts, sizes = ([d[i] for d in docs] for i in range(4))
        row = {"doc_ids": ids, "doc_keys": keys, "doc_starts": starts, "doc_words": sizes, "terms": list(numbers), "list_ends": ends.tolist(), "postings": order[n_gap:].tobytes()}
        return pa.RecordBatch.from_pylist([row], schema=schema)

    def run(batches):
        docs, numbers, flat, at = [], {}, [], 0
        for batch in batches:
            for doc_id, key, text in zip(*batch.columns, strict=True):
                own = words(text.as_py())
                docs.append((doc_id.as_py(), key.as_py(), at, len(own)))
                number = numbers.setdefault
                a = np.fromiter((number(w, len(numbers) + 1) for w in own), np.int32, len(own))
                flat += [a, np.zeros(gap, np.int32)]
                at += len(own) + gap
                if at >= SHARD_WORDS:
                    yield shard(docs, numbers, flat)
                    docs, numbers, flat, at = [], {}, [], 0
        if docs:
            yield shard(docs, numbers, flat)

    return run


def text_key(text):
    """Tells rows of one doc_id with different texts apart; equal rows have equal answers."""
    return F.xxhash64(F.coalesce(text, F.lit("")))


def build_index(docs: DataFrame, gap: int = 16) -> DataFrame:
    """Index shards of ``docs`` (doc_id, text, ...), one row each, as a written table.

    Documents in a shard are ``gap`` or more positions apart, so that no match of up to ``gap`` words crosses them.
    A null or wordless text takes part with no positions; a text longer than a shard is a shard of its own.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_key(F.col("text")).alias("key"), "text")
    return written(rows.mapInArrow(trimmed(_index(gap)), SHARD), "postings", **_PAGES)


class _Shard:
    """The lists of a shard as one sorted array of (term, position): a list is a run of it, and whether a term stands at
    a position, or which position of it comes next, is a binary search."""

    def __init__(self, row: dict):
        self.starts = np.asarray(row["doc_starts"], np.int64)
        self.sizes = np.asarray(row["doc_words"], np.int64)
        self.numbers = {w: i + 1 for i, w in enumerate(row["terms"])}
        self.ends = np.concatenate(([0, 0], np.asarray(row["list_ends"], np.int64)))
        self.lists = np.frombuffer(row["postings"], np.uint32).astype(np.int64)
        self.keys = (np.repeat(np.arange(1, len(self.ends) - 1), np.diff(self.ends[1:])) << 32) | self.lists

    def frequency(self, term):
        return self.ends[term + 1] - self.ends[term]

    def candidates(self, rare, offset):
        """For each window, the positions of its rarest word moved back to the window's start: (window, start)."""
        n = self.frequency(rare)
        window = np.repeat(np.arange(len(rare)), n)
        inside = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        start = self.lists[np.repeat(self.ends[rare], n) + inside] - offset[window]
        return window[start >= 0], start[start >= 0]

    def next(self, term, position):
        """The least position of ``term`` from ``position`` on, or one beyond all where there is none."""
        asked = (term << 32) | np.maximum(position, 0)
        at = np.minimum(np.searchsorted(self.keys, asked), max(0, len(self.keys) - 1))
        found = self.keys[at]
        return np.where((found >= asked) & (found >> 32 == term), found & 0xFFFFFFFF, 1 << 40)


class Windows:
    """Test windows as numbers of their distinct words; width is that of the longest, 0 stands for no word."""

    def __init__(self, windows: list[list[bytes]], width: int):
        number: dict[bytes, int] = {}
        for w in windows:
            for x in w:
                number.setdefault(x, len(number) + 1)
        self.words, self.width = list(number), width
        self.table = np.array([[number[x] for x in w] + [0] * (width - len(w)) for w in windows], np.int64).reshape(-1, width)
        self.lengths = (self.table > 0).sum(axis=1)

    def in_shard(self, shard: _Shard) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(which windows have all their words in the shard, the shard's numbers of these words, their places by rarity)."""
        get = shard.numbers.get
        own = np.fromiter((get(w, -1) for w in self.words), np.int64, len(self.words))
        terms = np.concatenate((np.zeros(1, np.int64), own))[self.table]
        live = np.flatnonzero((terms >= 0).all(axis=1))
        terms = terms[live]
        often = np.where(terms > 0, shard.frequency(np.maximum(terms, 1)), np.iinfo(np.int64).max)
        return live, terms, np.argsort(often, axis=1, kind="stable")


def _portions(shard: _Shard, rare: np.ndarray):
    """Runs of windows whose rarest words have about ``CANDIDATES`` positions together."""
    total = np.cumsum(shard.frequency(rare)) // CANDIDATES
    cuts = np.concatenate(([0], np.flatnonzero(np.diff(total)) + 1, [len(rare)]))
    return zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True)


def search_shard(shard: _Shard, windows: Windows, slop: int | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(window, start) of every exact occurrence, and (window, position of its rarest word) of every proximity match.

    The list of a window's rarest word gives the candidates. For an exact match they are intersected with the lists of
    the other words, rarest first, each moved back by the word's offset; for proximity every other word must stand
    within ``slop`` positions of the rarest one, in any order (``slop`` is at most the gap between documents).
    """
    live, terms, by_rarity = windows.in_shard(shard)
    out: list[list[np.ndarray]] = [[], [], [], []]
    if len(live) and len(shard.keys):
        first = by_rarity[:, 0]
        rare = terms[np.arange(len(terms)), first]
        for lo, hi in _portions(shard, rare):
            begin, start = shard.candidates(rare[lo:hi], first[lo:hi])
            begin = begin + lo
            exact, at = begin, start
            for k in range(1, windows.width):
                offset = by_rarity[exact, k]
                wanted = terms[exact, offset]
                keep = (wanted == 0) | (shard.next(wanted, at + offset) == at + offset)
                exact, at = exact[keep], at[keep]
            out[0].append(live[exact])
            out[1].append(at)
            if slop is not None:
                near, pos = begin, start + first[begin]
                for k in range(1, windows.width):
                    wanted = terms[near, by_rarity[near, k]]
                    keep = (wanted == 0) | (shard.next(wanted, pos - slop) <= pos + slop)
                    near, pos = near[keep], pos[keep]
                out[2].append(live[near])
                out[3].append(pos)
    return tuple(np.concatenate(x) if x else np.empty(0, np.int64) for x in out)


def _search(block, width: int, slop: int | None):
    """Per document: covered positions as runs, matched items, and items matched by proximity."""
    kinds = {"doc_id": pa.int64(), "key": pa.int64(), "shard": pa.int64(), "place": pa.int32(), "n_words": pa.int64(), "runs": pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())])), "items": pa.list_(pa.string()), "near_items": pa.list_(pa.string())}
    schema = pa.schema(list(kinds.items()))

    def named(owners, bounds, window, at):
        of = np.searchsorted(bounds, at, "right") - 1
        items: dict[int, set] = {}
        for d, w in set(zip(of.tolist(), window.tolist(), strict=True)):
            items.setdefault(d, set()).update(owners[w])
        return items

    def run(batches):
        texts, owners = block.value
        windows = Windows(texts, width)
        for batch in batches:
            for i in range(batch.num_rows):
                row = {c: batch.column(j)[i].as_py() for j, c in enumerate(batch.schema.names)}
                shard = _Shard(row)
                window, start, near, pos = search_shard(shard, windows, slop)
                items, near_items = named(owners, shard.starts, window, start), named(owners, shard.starts, near, pos)
                size = int(shard.starts[-1] + shard.sizes[-1]) if len(shard.starts) else 0
                edge = np.zeros(size + 1, np.int32)
                np.add.at(edge, start, 1)
                np.add.at(edge, start + windows.lengths[window], -1)
                hit = np.cumsum(edge)[:-1] > 0
                out = []
                for d in range(len(shard.starts)):
                    runs = []
                    if d in items:
                        own = hit[shard.starts[d] : shard.starts[d] + shard.sizes[d]].astype(np.int8)
                        step = np.diff(np.concatenate(([0], own, [0])))
                        runs = [{"start": i, "end": j} for i, j in zip(np.flatnonzero(step == 1).tolist(), np.flatnonzero(step == -1).tolist(), strict=True)]
                    out.append({"doc_id": row["doc_ids"][d], "key": row["doc_keys"][d], "shard": row["shard"], "place": d, "n_words": row["doc_words"][d], "runs": runs, "items": sorted(items.get(d, ())), "near_items": sorted(near_items.get(d, ()))})
                yield pa.RecordBatch.from_pylist(out, schema=schema)

    return run


def _covered(spans):
    """Words in the union of sorted ``spans``: each adds what lies beyond the furthest end before it."""
    begin = F.struct(F.lit(0).cast("long").alias("end"), F.lit(0).cast("long").alias("total"))

    def add(state, span):
        fresh = span["end"] - F.greatest(span["start"], state["end"])
        return F.struct(F.greatest(state["end"], span["end"]).alias("end"), (state["total"] + F.greatest(fresh, F.lit(0))).alias("total"))

    return F.aggregate(spans, begin, add, lambda state: state["total"])


def _windows(size: int):
    def run(batches):
        for batch in batches:
            for item, text in zip(batch.column(0), batch.column(1), strict=True):
                own = sorted(set(windows_of(words(text.as_py()), size)))
                for i in range(0, len(own), 4096):
                    part = own[i : i + 4096]
                    yield pa.RecordBatch.from_arrays([pa.array([item.as_py()] * len(part), pa.string()), pa.array(part, pa.list_(pa.binary()))], names=["item", "window"])

    return run


def benchmark_windows(benchmark: DataFrame, size: int) -> DataFrame:
    """(window, items): the distinct windows of the benchmark, with the items that each comes from, as a written table."""
    items = benchmark.where("item_id IS NOT NULL").select(F.col("item_id").cast("string").alias("item"), "text")
    found = items.mapInArrow(trimmed(_windows(size)), "item string, window array<binary>")
    return written(found.groupBy("window").agg(F.array_sort(F.collect_set("item")).alias("items")), "windows")


def find_leaks(docs: DataFrame, benchmark: DataFrame, size: int = 10, slop: int | None = None, block_windows: int = BLOCK_WINDOWS) -> DataFrame:
    """(doc_id, key, n_words, n_hit, items, n_near, runs) for every row of ``docs``; ``key`` is a hash of the text.

    ``n_hit`` counts the words inside any occurrence of a benchmark window, ``runs`` bounds them by word numbers (sorted;
    runs of different blocks of windows may overlap),
    ``items`` lists the items with occurring windows as sorted strings, and ``n_near`` counts items of which a window
    has all its words within ``slop`` positions of its rarest one (0 without ``slop``; of words equally rare the first
    counts as rarest). Null texts have no words, texts may be of any length; items without words or id have no
    windows; repeated rows are answered each; an empty side gives zero hits.

    The index is stored. Windows are made in Spark, and blocks of about ``block_windows`` of them, chosen by hash, go to
    the workers one after another, whatever the size of the benchmark; each block searches the stored lists once.
    """
    spark, gap = docs.sparkSession, max(size, slop or 0)
    found_schema = "doc_id long, key long, shard long, place int, n_words long, runs array<struct<start:long,end:long>>, items array<string>, near_items array<string>"
    lists = ["runs", "items", "near_items"]
    windows = benchmark_windows(benchmark, size)
    blocks = max(1, -(-windows.count() // block_windows))
    index = build_index(docs, gap).withColumn("shard", F.monotonically_increasing_id())
    parts = None
    for i in range(blocks):
        rows = windows.where(F.pmod(F.xxhash64("window"), F.lit(blocks)) == i).collect()  # bounded: one block
        block = spark.sparkContext.broadcast(([list(map(bytes, r["window"])) for r in rows], [r["items"] for r in rows]))
        found = index.mapInArrow(trimmed(_search(block, size, slop)), found_schema)
        parts = found if blocks == 1 else written(found, "hits") if parts is None else parts.union(written(found, "hits"))
    if blocks > 1:
        parts = parts.groupBy("shard", "place", "doc_id", "key", "n_words").agg(*(F.flatten(F.collect_list(c)).alias(c) for c in lists))  # a row per block
    merged = parts.withColumns({c: F.array_sort(F.array_distinct(c)) for c in lists})
    return merged.select("doc_id", "key", "n_words", _covered(F.col("runs")).alias("n_hit"), "items", F.size("near_items").cast("long").alias("n_near"), "runs")


def without_leaks(docs: DataFrame, benchmark: DataFrame, size: int = 10) -> DataFrame:
    """The rows of ``docs``, all columns, that hold no benchmark window; rows that share an id with a leaking one are
    judged by their own text."""
    leaking = find_leaks(docs, benchmark, size).where("n_hit > 0").select(F.col("doc_id").alias("_id"), F.col("key").alias("_key")).distinct()
    return docs.join(leaking, docs["doc_id"].cast("long").eqNullSafe(leaking["_id"]) & (text_key(docs["text"]) == leaking["_key"]), "left_anti")


def op1_decontamination(spark, sf_dir):
    found = find_leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"), size=10, slop=SLOP)
    return found.select(
        "doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"), "n_near",
    )


def items_digest(items: list[str]) -> str:
    return hashlib.sha256(",".join(sorted(items)).encode()).hexdigest()
