"""Best-two-fit packing of token pieces into sequences of a fixed length.

Pieces of the same length are interchangeable, so the packing is planned on the histogram of lengths (at most
``capacity`` rows, whatever the corpus) and each planned slot is then handed to a piece by its rank among the pieces
of its length. A plan row stands for many equal sequences at once.
"""

from __future__ import annotations

import functools
import re
import zlib
from bisect import bisect_left, bisect_right, insort

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajcrowd.llm.common import ranked, trimmed, written

LATIN_ONLY = re.compile("[^\x00-ɏ]")


class Encoder:
    """Ids as the ``tokenizers`` file gives them, without special tokens added.

    Text in the Latin blocks goes through ``tiktoken`` with the same vocabulary (equal ids there, four times as
    fast; ``tests/llm`` compares them); any other text goes through the library itself.
    """

    def __init__(self, file: str, ranks_file: str | None):
        import base64
        import json

        import tiktoken
        from tokenizers import Tokenizer

        from trajcrowd.llm.tokens import PATTERN

        self.library = Tokenizer.from_file(file)
        self.library.no_truncation()
        self.library.no_padding()
        self.fast = None
        if ranks_file:
            with open(ranks_file, "rb") as f:
                ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
            with open(file, encoding="utf-8") as f:
                special = {x["content"]: x["id"] for x in json.load(f)["added_tokens"]}
            self.fast = tiktoken.Encoding("given", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens=special)

    def ids(self, text: str) -> np.ndarray:
        if self.fast is not None and not LATIN_ONLY.search(text):
            return self.fast.encode_to_numpy(text, allowed_special="all")
        return np.asarray(self.library.encode(text, add_special_tokens=False).ids, dtype=np.uint32)


@functools.cache
def encoder(file: str, ranks_file: str | None) -> Encoder:
    return Encoder(file, ranks_file)


def _pieces(file: str, ranks_file: str | None, capacity: int, end_id: int, keep_ids: bool):
    def run(batches):
        enc = encoder(file, ranks_file)
        for batch in batches:
            cols: dict[str, list] = {k: [] for k in ("doc_id", "piece", "start", "length", "ids_crc32", "ids")}
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                ids = np.append(enc.ids(text or ""), end_id).astype("<u4")
                start, k = 0, 0
                while start < len(ids):
                    length = (len(ids) - start - 1) % capacity + 1 if k == 0 else capacity
                    part = ids[start : start + length]
                    cols["doc_id"].append(doc_id)
                    cols["piece"].append(k)
                    cols["start"].append(start)
                    cols["length"].append(length)
                    cols["ids_crc32"].append(zlib.crc32(part.tobytes()))
                    cols["ids"].append(part.astype(np.int32) if keep_ids else None)
                    start, k = start + length, k + 1
            kinds = {"doc_id": pa.int64(), "piece": pa.int32(), "start": pa.int64(), "length": pa.int64(), "ids_crc32": pa.int64(), "ids": pa.list_(pa.int32())}
            names = [c for c in kinds if keep_ids or c != "ids"]
            yield pa.RecordBatch.from_arrays([pa.array(cols[c], kinds[c]) for c in names], names=names)

    return run


def plan_two_fit(histogram: dict[int, int], capacity: int) -> list[tuple[int, list[int]]]:
    """[(how many equal sequences, lengths in them)] that uses every piece of ``histogram`` {length: count}.

    Sequences are opened with the longest length left and filled greedily with the longest length that still fits.
    Then, where room is left, the shortest length in the sequence may give way to two unpacked lengths that fill
    the widened gap further; it goes back to the unpacked ones. The same decision is applied to as many sequences at
    once as the counts allow, so the work follows the number of lengths and not the number of pieces.
    """
    left = {k: n for k, n in histogram.items() if n > 0}
    if any(k < 1 or k > capacity for k in left):
        raise ValueError("lengths must lie between 1 and the capacity")
    keys = sorted(left)
    plan: list[tuple[int, list[int]]] = []

    def add(length: int, n: int) -> None:
        if length not in left:
            left[length] = 0
            insort(keys, length)
        left[length] += n
        if not left[length]:
            del left[length]
            keys.pop(bisect_left(keys, length))

    while keys:
        taken, room = [], capacity
        use: dict[int, int] = {}
        while room and keys:
            i = bisect_right(keys, room) - 1
            while i >= 0 and left[keys[i]] <= use.get(keys[i], 0):
                i -= 1
            if i < 0:
                break
            length = keys[i]
            taken.append(length)
            use[length] = use.get(length, 0) + 1
            room -= length
        if room and len(taken) > 1:
            out = taken[-1]
            gap, best = room + out, (out, ())
            spare = lambda x: left.get(x, 0) - use.get(x, 0) + (x == out)
            lo, hi = 0, bisect_right(keys, gap - 1) - 1
            while lo <= hi:
                a, b = keys[lo], keys[hi]
                if a + b > gap:
                    hi -= 1
                    continue
                if a + b > best[0] and spare(a) >= 1 + (a == b) and spare(b) >= 1:
                    best = (a + b, (a, b))
                    if a + b == gap:
                        break
                lo += 1
            if best[1]:
                taken[-1:] = sorted(best[1], reverse=True)
                use = {}
                for x in taken:
                    use[x] = use.get(x, 0) + 1
        times = min(left[x] // n for x, n in use.items())
        for x, n in use.items():
            add(x, -n * times)
        plan.append((times, taken))
    return plan


def pack(docs: DataFrame, file: str, ranks_file: str | None = None, capacity: int = 1024, end_id: int = 2, keep_ids: bool = False) -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset (and ids with ``keep_ids``).

    A document is its ids and ``end_id``; a null text is an empty one, so it still has its end. Documents longer
    than ``capacity`` are cut so that all pieces but the first are full. Repeated doc_ids are packed like others;
    an empty table gives no rows; further columns are ignored. No token is dropped or padded.
    """
    spark = docs.sparkSession
    schema = "doc_id long, piece int, start long, length long, ids_crc32 long" + (", ids array<int>" if keep_ids else "")
    pieces = written(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(trimmed(_pieces(file, ranks_file, capacity, end_id, keep_ids)), schema).withColumn("row", F.monotonically_increasing_id()), "pieces")
    histogram = {r.length: r["count"] for r in pieces.groupBy("length").count().collect()}  # at most `capacity` rows
    slots, first_sequence, used = [], 0, {}
    for times, lengths in plan_two_fit(histogram, capacity):
        at = 0
        for length in lengths:
            lo = used.get(length, 0)
            slots.append((length, lo, lo + times, first_sequence - lo, at))
            used[length] = lo + times
            at += length
        first_sequence += times
    # A length's slots cover its ranks without gaps: find a rank's slot by counting the slots that began before it.
    by_length: dict[int, list] = {}
    for s in slots:
        by_length.setdefault(s[0], []).append(s)
    plan = {length: tuple(np.array([s[i] for s in group], np.int64) for i in (1, 3, 4)) for length, group in by_length.items()}
    # a plan row uses up at least one length's count, so the plan is bounded by the capacity, not by the corpus
    placed = ranked(pieces, ["length"], ["row"], "rank")
    return placed.mapInArrow(_place([f.name for f in pieces.schema if f.name != "row"], spark.sparkContext.broadcast(plan)), schema + ", sequence_id long, offset long")


def _place(names: list[str], plans):
    def run(batches):
        for batch in batches:
            n = batch.num_rows
            rank = batch.column(batch.schema.get_field_index("rank")).to_numpy()
            sequence, offset = np.empty(n, np.int64), np.empty(n, np.int64)
            length = batch.column(batch.schema.get_field_index("length")).to_numpy()
            for x in np.unique(length):
                own = np.flatnonzero(length == x)
                plan = plans.value[int(x)]  # first ranks of the slots, what to add to a rank, offsets
                k = np.searchsorted(plan[0], rank[own], "right") - 1
                sequence[own], offset[own] = rank[own] + plan[1][k], plan[2][k]
            kept = [batch.column(batch.schema.get_field_index(c)) for c in names]
            yield pa.RecordBatch.from_arrays([*kept, pa.array(sequence), pa.array(offset)], names=[*names, "sequence_id", "offset"])

    return run
