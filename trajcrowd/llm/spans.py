"""Spans of pattern matches in code points, from built-in functions alone."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

ROW = "struct<start:int,end:int,order:int,kind:string,value:string>"
#: Matches whose positions are summed in one go: a text with n matches costs n * BLOCK and (n / BLOCK) ** 2 steps.
BLOCK = 128


def nothing(row: str = ROW) -> Column:
    return F.expr(f"cast(array() AS array<{row}>)")


def bound(value: Column, use: Callable[[Column], Column]) -> Column:
    """``use(value)`` with ``value`` computed once, however often and in whatever lambda it is used."""
    return F.transform(F.array(value), use)[0]


def spans(text: Column, pattern: str, kind: str, order: int, check: Callable[[Column], Column], group: int = 0, glance: str | None = None, context: int = 0) -> Column:
    """array<struct<start, end, order, kind, value>>: leftmost non-overlapping matches whose value passes ``check``.

    The pieces between matches come from ``split`` and the matches from ``regexp_extract_all``; running lengths of
    both give the positions, since Spark has no function that returns them. ``value`` is the match, or its ``group``.
    With ``context``, ``left`` and ``right`` hold up to that many characters around the match, as far as the matches
    before and after it. Only texts in which ``glance`` (or the pattern) occurs are split at all.
    """
    row = ROW if not context else ROW[:-1] + ",left:string,right:string>"
    pieces = F.split(text, pattern, -1)
    whole = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    value = whole if group == 0 else F.regexp_extract_all(text, F.lit(pattern), F.lit(group))

    def zipped(p):
        columns = [F.transform(p, F.length), whole, value]
        if context:
            columns += [F.transform(p, lambda x: F.right(x, F.lit(context))), F.transform(F.slice(p, 2, F.greatest(F.size(p) - 1, F.lit(1))), lambda x: F.left(x, F.lit(context)))]
        return F.arrays_zip(*columns)

    length = lambda x: x["0"] + F.coalesce(F.length(x["1"]), F.lit(0))

    def step(acc, x):
        begin = acc["at"] + x["0"]
        end = acc["at"] + length(x)
        fields = [begin.alias("start"), end.alias("end"), F.lit(order).alias("order"), F.lit(kind).alias("kind"), x["2"].alias("value")]
        one = F.struct(*fields, *((F.coalesce(x["3"], F.lit("")).alias("left"), F.coalesce(x["4"], F.lit("")).alias("right")) if context else ()))
        passed = x["1"].isNotNull() & F.coalesce(check(x["2"]), F.lit(False))
        return F.struct(end.alias("at"), F.when(passed, F.concat(acc["out"], F.array(one))).otherwise(acc["out"]).alias("out"))

    def blocks(z):
        return F.transform(F.sequence(F.lit(0), F.floor((F.size(z) - 1) / BLOCK).cast("int")), lambda i: F.slice(z, i * BLOCK + 1, F.lit(BLOCK)))

    def begins(cut):
        total = F.transform(cut, lambda part: F.aggregate(part, F.lit(0), lambda acc, x: acc + length(x)))
        return F.aggregate(total, F.expr("struct(0 AS at, cast(array() AS array<int>) AS out)"), lambda acc, n: F.struct((acc["at"] + n).alias("at"), F.concat(acc["out"], F.array(acc["at"])).alias("out")), lambda acc: acc["out"])

    def placed(cut):
        inside = lambda part, at: F.aggregate(part, F.struct(at.alias("at"), nothing(row).alias("out")), step, lambda acc: acc["out"])
        return bound(begins(cut), lambda first: F.flatten(F.transform(cut, lambda part, i: inside(part, F.element_at(first, i + 1)))))

    found = bound(pieces, lambda p: bound(zipped(p), lambda z: bound(blocks(z), placed)))
    return F.when(F.regexp_like(text, F.lit(glance or pattern)), found).otherwise(nothing(row))


def listed(found: Column, by_kind: bool = False) -> Column:
    """``kind:start:end`` comma-joined, by start and then kind as listed, or by kind first."""
    first, second = ("order", "start") if by_kind else ("start", "order")
    keyed = F.transform(found, lambda x: F.struct(x[first], x[second], x["end"], x["kind"], x["start"].alias("from")))
    return F.array_join(F.transform(F.array_sort(keyed), lambda x: F.concat_ws(":", x["kind"], x["from"].cast("string"), x["end"].cast("string"))), ",")


def of_kind(found: Column, kind: str) -> Column:
    return F.size(F.filter(found, lambda x: x["kind"] == kind)).cast("long")
