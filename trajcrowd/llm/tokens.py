"""Token counts: pieces are counted once per distinct pre-token and joined to per-document pre-token frequencies.

Pre-tokens are the pieces of text that byte-level BPE never merges across. Their spellings repeat heavily, so the
tokenizer runs on each distinct spelling of the corpus once. Ids are never materialised.
"""

from __future__ import annotations

import functools
import json
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajcrowd.llm.common import batched, trimmed, written

#: Fixed value: the public pattern by which the byte-level vocabularies cut text into pre-tokens.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: Text with other characters is cut by the library itself, whose Unicode tables may differ from Python's.
BEYOND_LATIN = re.compile("[^\x00-ɏ]")
#: Spellings in the dictionary that every worker holds, and the longest of them in characters.
HEAD, HEAD_CHARS = 1 << 17, 64
#: Distinct spellings counted in a worker before they are passed on.
FLUSH = 1 << 20


def path(name: str) -> str:
    """Where a public vocabulary file lies on this machine."""
    from trajcrowd import _tokenizer_assets

    return _tokenizer_assets.path(name)


class PreTokens:
    """Cuts a text at special strings and into pre-tokens, exactly as the tokenizer of a ``.json`` file does."""

    def __init__(self, file: str):
        import regex
        from tokenizers import Tokenizer

        with open(file, encoding="utf-8") as f:
            spec = json.load(f)
        self.library = Tokenizer.from_file(file)
        self.library.no_truncation()
        self.library.no_padding()
        pre = spec.get("pre_tokenizer") or {}
        self.byte_level = spec.get("normalizer") is None and pre.get("type") == "ByteLevel" and not pre.get("add_prefix_space") and pre.get("use_regex", True)
        added = sorted((x["content"] for x in spec.get("added_tokens", ())), key=len, reverse=True)
        plain = not any(x.get("lstrip") or x.get("rstrip") or x.get("single_word") for x in spec.get("added_tokens", ()))
        self.exact = self.byte_level and plain
        self.special = re.compile("(" + "|".join(map(re.escape, added)) + ")") if added else None
        self.find = regex.compile(PATTERN).findall

    def cut(self, text: str) -> tuple[list[str], int]:
        """The pre-tokens, and how many special strings stood between them."""
        parts, specials = [text], 0
        if self.special is not None and self.special.search(text):
            split = self.special.split(text)
            parts, specials = split[::2], len(split) // 2
        out: list[str] = []
        for x in parts:
            if not BEYOND_LATIN.search(x):
                out += self.find(x)
            elif x:
                out += [x[a:b] for a, b in self._spans(x)]
        return out, specials

    def _spans(self, text: str) -> Iterator[tuple[int, int]]:
        """Pre-tokens of any script; one character spread over byte pieces never straddles two of them."""
        for _, span in self.library.pre_tokenizer.pre_tokenize_str(text):
            yield span

    def pieces(self, spellings: list[str]) -> list[int]:
        return [len(x) for x in self.library.encode_batch(spellings, add_special_tokens=False)]


@functools.cache
def pre_tokens(file: str) -> PreTokens:
    return PreTokens(file)


def _spelling_counts(file: str):
    def run(batches):
        cut, seen = pre_tokens(file).cut, Counter()

        def out():
            rows = pa.RecordBatch.from_pydict({"spelling": pa.array(list(seen), pa.string()), "n": pa.array(list(seen.values()), pa.int64())})
            seen.clear()
            return rows

        for batch in batches:
            for text in batch.column(0):
                if text.is_valid:
                    seen.update(cut(text.as_py())[0])
                    if len(seen) >= FLUSH:
                        yield out()
        yield out()

    return run


def _count_pieces(file: str):
    def run(batches):
        t = pre_tokens(file)
        for batch in batches:
            spellings = batch.column(0).to_pylist()
            n = [k for part in batched(spellings, 2000) for k in t.pieces(part)]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(n, pa.int32())], names=["spelling", "n", "pieces"])

    return run


def _split(file: str, head):
    """Per document: the pieces of frequent spellings, summed; the other spellings with their frequencies."""
    schema = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("known", pa.int64()), ("tail", pa.list_(pa.struct([("spelling", pa.string()), ("freq", pa.int32())])))])

    def run(batches):
        cut, get = pre_tokens(file).cut, head.value.get
        for batch in batches:
            rows = []
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                known, tail = 0, []
                if text:
                    found, known = cut(text)
                    for spelling, freq in Counter(found).items():
                        if (k := get(spelling)) is None:
                            tail.append({"spelling": spelling, "freq": freq})
                        else:
                            known += k * freq
                rows.append({"doc_id": doc_id, "n_bytes": len(text.encode()) if text else 0, "known": known, "tail": tail})
            yield pa.RecordBatch.from_pylist(rows, schema=schema)

    return run


def count_tokens(docs: DataFrame, file: str, limit: int = 512, head: int = HEAD) -> DataFrame:
    """(doc_id, n_bytes, n_tokens, over_limit) for every row of ``docs`` (doc_id, text, ...).

    A null text counts as empty: 0 bytes, 0 tokens. Rows are kept as they are, repeated ids included; further
    columns of ``docs`` are ignored. An empty table gives an empty result. ``file`` is a ``tokenizers`` JSON file
    with a byte-level pre-tokenizer.

    The ``head`` most frequent spellings (at most ``HEAD_CHARS`` characters each, so a bounded few MB) go to all
    workers, where their share of a document is summed at once. All other spellings are joined to the table of
    distinct spellings by a shuffle; none of those is frequent, so no key is hot.
    """
    spark = docs.sparkSession
    if not pre_tokens(file).exact:
        raise ValueError("count_tokens needs a byte-level tokenizer without a normaliser")
    keyed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    vocabulary = written(
        keyed.select("text").mapInArrow(trimmed(_spelling_counts(file)), "spelling string, n long")
        .groupBy("spelling").agg(F.sum("n").alias("n")).mapInArrow(trimmed(_count_pieces(file)), "spelling string, n long, pieces int"),
        "spellings",
    )
    frequent = vocabulary.where(F.length("spelling") <= HEAD_CHARS).orderBy(F.desc("n"), "spelling").limit(head).select("spelling", "pieces")
    known = spark.sparkContext.broadcast({r.spelling: r.pieces for r in frequent.toLocalIterator()})
    # a row of its own number keeps repeated ids apart while their spellings are away
    parted = written(keyed.mapInArrow(trimmed(_split(file, known)), "doc_id long, n_bytes long, known long, tail array<struct<spelling:string,freq:int>>").withColumn("row", F.monotonically_increasing_id()), "parted")
    rare = parted.select("row", F.explode("tail").alias("t")).select("row", "t.spelling", "t.freq")
    rest = rare.join(vocabulary.select("spelling", "pieces"), "spelling").groupBy("row").agg(F.sum(F.col("freq") * F.col("pieces")).alias("rest"))
    total = F.col("known") + F.coalesce("rest", F.lit(0))
    return parted.drop("tail").join(rest, "row", "left").select("doc_id", "n_bytes", total.alias("n_tokens"), (total > limit).alias("over_limit"))
