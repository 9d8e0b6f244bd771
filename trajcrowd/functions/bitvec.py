"""Bit-vector signatures as arrays of 64-bit words: building, masks, Hamming weights."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WORD = 64


def _signed(x: int) -> int:
    return x - (1 << 64) if x >= 1 << 63 else x


def n_words(length: int) -> int:
    return -(-length // WORD)


def word_rows(occurrences: DataFrame, *carried: str) -> DataFrame:
    """(crowd_id, *carried, object_id, w, bits): the words of every signature that are not zero.

    One scan: bits of a word are or-ed before the shuffle, so a word and not a row per presence travels.
    """
    bit = F.expr("shiftleft(1L, pos % 64)")
    return occurrences.groupBy("crowd_id", *carried, "object_id", F.floor(F.col("pos") / WORD).cast("int").alias("w")).agg(F.bit_or(bit).alias("bits"))


def first_rows(rows: DataFrame, lengths: DataFrame) -> DataFrame:
    """``word_rows`` of the first ``length`` clusters of each crowd of ``lengths`` (crowd_id, length)."""
    n = F.col("length") - F.col("w") * WORD
    ones = F.call_function("shiftrightunsigned", F.lit(-1).cast("long"), (WORD - F.least(n, F.lit(WORD))).cast("int"))
    at = rows.drop("length").join(lengths, "crowd_id").where(n > 0)
    return at.withColumn("bits", F.col("bits").bitwiseAND(ones)).where("bits <> 0")


def signatures(occurrences: DataFrame) -> DataFrame:
    """(crowd_id, object_id, words): bit p of an object says that it is in cluster p of the crowd."""
    words = word_rows(occurrences)
    per = words.groupBy("crowd_id", "object_id").agg(F.map_from_entries(F.collect_list(F.struct("w", "bits"))).alias("m"))
    top = F.array_max(F.map_keys("m"))
    return per.select("crowd_id", "object_id", F.transform(F.sequence(F.lit(0), top), lambda i: F.coalesce(F.try_element_at("m", i), F.lit(0).cast("long"))).alias("words"))


def fold_masks(width: int) -> list[tuple[int, int]]:
    """(shift, mask) of every folding step of a ``width``-bit word."""
    out, s = [], 1
    while s < width:
        mask = sum(1 << i for i in range(64) if (i // s) % 2 == 0)
        out.append((s, _signed(mask)))
        s *= 2
    return out


def fold_steps(n: int) -> int:
    return math.ceil(math.log2(n)) if n > 1 else 0


def fold_stages(x: Column, width: int = WORD) -> list[Column]:
    """The word after each step: counts of neighbouring fields are added pairwise until one field is left."""
    out = []
    for shift, mask in fold_masks(width):
        m = F.lit(mask).cast("long")
        a, b = x.bitwiseAND(m), F.shiftrightunsigned(x, shift).bitwiseAND(m)
        # two ones in the top field reach the sign bit: the first sum is made of its digits and carries
        x = a.bitwiseXOR(b).bitwiseOR(F.shiftleft(a.bitwiseAND(b), 1)) if shift == 1 else a + b
        out.append(x)
    return out


def fold_popcount(x: Column, width: int = WORD) -> Column:
    stages = fold_stages(x, width)
    return (stages[-1] if stages else x).cast("int")


def naive_popcount(x: Column, width: int = WORD) -> Column:
    """Bit by bit; for contrast."""
    return F.aggregate(F.sequence(F.lit(0), F.lit(width - 1)), F.lit(0), lambda acc, i: acc + F.call_function("shiftrightunsigned", x, i).bitwiseAND(F.lit(1).cast("long")).cast("int"))


def range_mask(lo: Column, hi: Column, words: Column) -> Column:
    """Words with ones at positions lo..hi of ``words`` words in all."""

    def word(i):
        a, b = F.greatest(lo - i * WORD, F.lit(0)), F.least(hi - i * WORD, F.lit(WORD - 1))
        ones = F.call_function("shiftrightunsigned", F.lit(-1).cast("long"), (WORD - 1 - (b - a)).cast("int"))
        return F.when(a <= b, F.call_function("shiftleft", ones, a.cast("int"))).otherwise(F.lit(0).cast("long"))

    return F.transform(F.sequence(F.lit(0), words - 1), word)


def and_words(a: Column, b: Column) -> Column:
    return F.transform(F.zip_with(a, b, lambda x, y: F.coalesce(x, F.lit(0).cast("long")).bitwiseAND(F.coalesce(y, F.lit(0).cast("long")))), lambda x: x)


def weight(words: Column) -> Column:
    return F.aggregate(words, F.lit(0), lambda acc, w: acc + F.bit_count(w))


def weight_in(words: Column, lo: Column, hi: Column) -> Column:
    """Ones of a signature inside lo..hi: one AND and one count per word, no copy of the signature."""
    return weight(and_words(words, range_mask(lo, hi, F.size(words))))


def positions(words: Column) -> Column:
    """The positions of the ones, ascending."""
    bit = lambda w, i: F.filter(F.sequence(F.lit(0), F.lit(WORD - 1)), lambda k: F.call_function("shiftrightunsigned", w, k).bitwiseAND(F.lit(1).cast("long")) == 1)
    return F.flatten(F.transform(words, lambda w, i: F.transform(bit(w, i), lambda k: k + i * WORD)))


def append(old: Column, new: Column) -> Column:
    """The signature of a crowd that grew: the words of both or-ed, the shorter one taken as zero beyond its end. ``new``
    has the bits of the added clusters at their positions in the whole crowd."""
    zero = F.lit(0).cast("long")
    none = F.expr("cast(array() AS array<bigint>)")
    return F.zip_with(F.coalesce(old, none), F.coalesce(new, none), lambda a, b: F.coalesce(a, zero).bitwiseOR(F.coalesce(b, zero)))


def bits_text(words: Column, length: int) -> Column:
    """Zeros and ones from position 0 on, for display."""
    return F.array_join(F.transform(F.sequence(F.lit(0), F.lit(length - 1)), lambda p: F.call_function("shiftrightunsigned", F.element_at(words, (F.floor(p / WORD) + 1).cast("int")), (p % WORD).cast("int")).bitwiseAND(F.lit(1).cast("long")).cast("string")), "")


def to_int(words) -> int:
    """One Python integer of a signature's words (in kernels)."""
    out = 0
    for i, w in enumerate(words):
        out |= (int(w) & ((1 << WORD) - 1)) << (WORD * i)
    return out
