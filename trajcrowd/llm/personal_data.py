"""Personal data spans by weak supervision, in DataFrame functions only.

Candidate spans come from patterns. Regex, gazetteer and context labelers vote on each (1 for, -1 against, 0 silent).
Expectation-maximisation over the table of vote patterns, which has a bounded number of rows whatever the corpus,
estimates how reliable each labeler is. Its posteriors are the soft labels of a final span classifier (naive Bayes over
kind, length, shape and neighbouring characters), fitted by one aggregate and applied as an expression.
"""

from __future__ import annotations

import math
from itertools import chain

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trajcrowd.llm.common import table, written
from trajcrowd.llm.spans import listed, nothing, of_kind, spans


def digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def luhn(value: Column) -> Column:
    """Whether the digits of ``value`` pass the Luhn check."""
    n = F.length(digits(value))
    place = F.transform(F.split(digits(value), ""), lambda d, i: F.when((n - i) % 2 == 0, d.cast("int") * 2).otherwise(d.cast("int")))
    return F.aggregate(place, F.lit(0), lambda acc, x: acc + F.when(x > 9, x - 9).otherwise(x)) % 10 == 0


def _ip(value: Column) -> Column:
    return F.forall(F.split(value, r"\."), lambda part: part.cast("double") <= 255)


def _card(value: Column) -> Column:
    n = F.length(digits(value))
    return F.when((n >= 16) & (n <= 19), luhn(value)).otherwise(F.lit(False))


def _phone(value: Column) -> Column:
    n = F.length(digits(value))
    return (n >= 8) & (n <= 15)


def _always(value: Column) -> Column:
    return F.lit(True)


#: Base kinds as listed, with patterns equal to the contract's. ``\G`` and the look-behind let a match
#: start only where a run starts or the last match ended: an inner start succeeds only if the run's start does, and
#: without them a long run would be tried from each of its characters. Possessive repetition keeps Java's stack flat.
BASE = (
    ("email", r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++", _always, None),
    ("ip", r"(?:(?<![0-9])|\G)[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++", _ip, None),
    ("card", r"(?:(?<![0-9])|\G)[0-9](?:[\x20-]?+[0-9])++", _card, r"[0-9](?:[\x20-]?[0-9]){15}"),
    ("phone", r"\+[0-9][\x20().0-9-]+[0-9]", _phone, None),
)
#: Candidates that only the classifier can admit: identity numbers and account numbers in their public formats.
CANDIDATES = (
    ("identity", r"(?<![0-9A-Za-z-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9A-Za-z-])", _always, None),
    ("account", r"(?<![0-9A-Za-z])[A-Z]{2}[0-9]{2}[A-Z0-9]{11,30}+(?![0-9A-Za-z])", _always, None),
    ("local_phone", r"(?<![0-9A-Za-z+(. -])\(?[0-9]{3}\)?[ .-][0-9]{3}[.-][0-9]{4}(?![0-9A-Za-z-])", _always, None),
)
#: Gazetteer: words that announce personal data, and words that announce other numbers.
ANNOUNCE = "mail|e-mail|contact|write|tel|phone|call|mobile|fax|card|visa|credit|account|iban|ssn|social|passport|ip|address|host"
OTHER = "order|invoice|version|isbn|issn|doi|page|item|ref|serial|build|port|figure|table|section"
NAMES = "example|test|localhost|invalid|sample|dummy|noreply|no-reply"
CONTEXT = 24


def find_candidates(text: Column) -> tuple[Column, Column]:
    """Base spans and candidates, each with what stands around it up to the next match of its kind."""
    base = F.concat(*(spans(text, p, k, i, check, 0, glance, CONTEXT) for i, (k, p, check, glance) in enumerate(BASE)))
    more = F.concat(*(spans(text, p, k, len(BASE) + i, check, 0, glance, CONTEXT) for i, (k, p, check, glance) in enumerate(CANDIDATES)))
    return base, more


#: name -> vote of the labeler for a candidate with columns kind, value, left, right.
def labelers() -> dict[str, Column]:
    kind, value, left, right = (F.col(c) for c in ("kind", "value", "left", "right"))
    n = F.length(digits(value))
    vote = lambda yes, no: F.when(yes, F.lit(1)).when(no, F.lit(-1)).otherwise(F.lit(0)).cast("int")
    strict = {
        "email": F.regexp_like(value, F.lit(r"^[A-Za-z0-9][A-Za-z0-9._%+-]*@[A-Za-z0-9.-]+\.[A-Za-z]{2,24}$")),
        "ip": F.regexp_like(value, F.lit(r"^([1-9][0-9]?[0-9]?)(\.(0|[1-9][0-9]?[0-9]?)){3}$")),
        "card": F.regexp_like(digits(value), F.lit(r"^[3-6]")),
        "phone": (n >= 10) & (n <= 13),
        "identity": ~F.regexp_like(value, F.lit(r"^(000|666|9)|-00-|-0000$")),
        "account": n >= 12,
        "local_phone": F.regexp_like(digits(value), F.lit("^[2-9]")),
    }
    shape = F.coalesce(*(F.when(kind == k, c) for k, c in strict.items()))
    return {
        "format": vote(shape, ~shape),
        "edges": vote(~F.regexp_like(left, F.lit("[A-Za-z0-9]$")) & ~F.regexp_like(right, F.lit("^[A-Za-z0-9]")), F.lit(True)),
        "announced": vote(F.regexp_like(F.lower(left), F.lit(rf"(?:{ANNOUNCE})[^a-z0-9]{{1,8}}$")), F.regexp_like(F.lower(left), F.lit(rf"(?:{OTHER})[^a-z0-9]{{1,8}}$"))),
        "place_holder": vote(F.lit(False), F.regexp_like(F.lower(value), F.lit(NAMES)) | F.regexp_like(value, F.lit(r"([0-9])\1{6}|123456|0\.0\.0\.0|127\.0\.0\.1"))),
        "spread": vote(F.length(F.array_join(F.array_distinct(F.split(digits(value), "")), "")) >= 4, (n > 6) & (F.length(F.array_join(F.array_distinct(F.split(digits(value), "")), "")) <= 2)),
    }


def reliabilities(patterns: list[tuple[tuple[int, ...], float]], rounds: int = 50) -> tuple[float, list[dict[int, tuple[float, float]]]]:
    """Expectation-maximisation over (votes, count): the prior, and per labeler {vote: (P(vote | personal), P(vote | not))}.

    Starts from a labeler being right in 4 of 5 cases; add-one smoothing; the first class stays "personal" since the
    labelers start on that side. Without patterns the start values come back.
    """
    width = len(patterns[0][0]) if patterns else 0
    prior, tables = 0.7, [{1: (0.6, 0.15), 0: (0.25, 0.25), -1: (0.15, 0.6)} for _ in range(width)]
    total = sum(n for _, n in patterns)
    for _ in range(rounds if total else 0):
        weight = [posterior(votes, prior, tables) for votes, _ in patterns]
        mass = sum(w * n for w, (_, n) in zip(weight, patterns, strict=True))
        prior = min(0.99, max(0.01, (mass + 1) / (total + 2)))
        fresh = []
        for j in range(width):
            yes = {v: 1 + sum(w * n for w, (x, n) in zip(weight, patterns, strict=True) if x[j] == v) for v in (1, 0, -1)}
            no = {v: 1 + sum((1 - w) * n for w, (x, n) in zip(weight, patterns, strict=True) if x[j] == v) for v in (1, 0, -1)}
            fresh.append({v: (yes[v] / (mass + 3), no[v] / (total - mass + 3)) for v in (1, 0, -1)})
        tables = fresh
    return prior, tables


def posterior(votes, prior, tables) -> float:
    yes, no = math.log(prior), math.log(1 - prior)
    for v, t in zip(votes, tables, strict=True):
        yes, no = yes + math.log(t[v][0]), no + math.log(t[v][1])
    return 1 / (1 + math.exp(min(700.0, no - yes)))


def features() -> dict[str, Column]:
    """A few discrete features of a span; every one has a bounded number of values."""
    kind, value, left, right = (F.col(c) for c in ("kind", "value", "left", "right"))
    return {
        "kind": kind,
        "length": F.concat_ws("/", kind, F.least(F.length(value), F.lit(40)).cast("string")),
        "shape": F.concat_ws("/", kind, F.substring(F.regexp_replace(F.regexp_replace(F.regexp_replace(value, "[0-9]+", "9"), "[A-Z]+", "A"), "[a-z]+", "a"), 1, 12)),
        "before": F.when(F.length(left) == 0, F.lit("^")).otherwise(F.regexp_replace(F.regexp_replace(F.right(left, F.lit(1)), r"[\p{L}]", "a"), "[^a :=(\\[<\"']", "?")),
        "after": F.when(F.length(right) == 0, F.lit("$")).otherwise(F.regexp_replace(F.regexp_replace(F.left(right, F.lit(1)), r"[\p{L}]", "a"), "[^a .,;)\\]>\"']", "?")),
    }


#: Shapes are free text of up to 12 signs: the most frequent ones are features, the others share one.
SHAPES = 512


def detect(docs: DataFrame) -> DataFrame:
    """All rows of ``docs`` (doc_id, text): doc_id, ``base`` spans, ``added`` spans that the classifier admits.

    A null text is an empty one and has no spans; long texts cost in proportion to their matches. Repeated ids stay
    apart, further columns are ignored, and an empty table gives an empty result. Base spans always stay; the classifier decides on the other candidates.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    base, more = find_candidates(text)
    kept = written(
        docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").select("doc_id", text.alias("text"))
        .select("doc_id", base.alias("base"), more.alias("more"))
        .withColumn("row", F.monotonically_increasing_id()),
        "personal",
    )
    exploded = kept.where((F.size("base") > 0) | (F.size("more") > 0)).select("row", (F.size("base")).alias("n_base"), F.explode(F.concat("base", "more")).alias("s")).select("row", "s.*")
    votes = labelers()
    voted = exploded.select("row", "start", "end", "order", "kind", "value", *(c.alias(f"vote_{k}") for k, c in votes.items()), *(c.alias(f"f_{k}") for k, c in features().items()))
    names = [f"vote_{k}" for k in votes]
    # at most 3 ** labelers rows come to the driver
    patterns = [(tuple(r[n] for n in names), float(r["count"])) for r in voted.groupBy(*names).count().collect()]
    if not patterns:
        return kept.select("doc_id", _bare(F.col("base")).alias("base"), nothing().alias("added"))
    prior, tables = reliabilities(patterns)
    soft = F.lit(math.log(prior / (1 - prior)))
    for name, t in zip(names, tables, strict=True):
        soft = soft + F.when(F.col(name) == 1, F.lit(math.log(t[1][0] / t[1][1]))).when(F.col(name) == 0, F.lit(math.log(t[0][0] / t[0][1]))).otherwise(F.lit(math.log(t[-1][0] / t[-1][1])))
    weight = F.lit(1.0) / (1 + F.exp(-soft))
    shape_counts = voted.groupBy("f_shape").count().orderBy(F.desc("count"), "f_shape").limit(SHAPES).collect()
    shapes = F.array(*(F.lit(r["f_shape"]) for r in shape_counts)) if shape_counts else F.expr("cast(array() AS array<string>)")
    featured = voted.withColumn("f_shape", F.when(F.array_contains(shapes, F.col("f_shape")), F.col("f_shape")).otherwise(F.lit("other")))
    stacked = featured.select(weight.alias("w"), F.explode(F.array(*(F.concat_ws("=", F.lit(k), F.col(f"f_{k}")) for k in features()))).alias("feature"))
    fitted = {r["feature"]: (r["yes"], r["n"] - r["yes"]) for r in stacked.groupBy("feature").agg(F.sum("w").alias("yes"), F.count(F.lit(1)).alias("n")).collect()}
    yes = sum(v[0] for k, v in fitted.items() if k.startswith("kind="))
    no = sum(v[1] for k, v in fitted.items() if k.startswith("kind="))
    weights = {k: math.log((a + 1) / (yes + 2)) - math.log((b + 1) / (no + 2)) for k, (a, b) in fitted.items()}
    lookup = F.create_map(*chain.from_iterable((F.lit(k), F.lit(w)) for k, w in sorted(weights.items())))
    score = F.lit(math.log((yes + 1) / (no + 1)))
    for k in features():
        score = score + F.coalesce(F.try_element_at(lookup, F.concat_ws("=", F.lit(k), F.col(f"f_{k}"))), F.lit(0.0))
    admitted = featured.where(F.col("order") >= len(BASE)).where(score >= 0).groupBy("row").agg(F.collect_list(F.struct("start", "end", "order", "kind", "value")).alias("added"))
    return kept.join(admitted, "row", "left").select("doc_id", _bare(F.col("base")).alias("base"), F.coalesce("added", nothing()).alias("added"))


def _bare(found: Column) -> Column:
    return F.transform(found, lambda s: F.struct(*(s[c].alias(c) for c in ("start", "end", "order", "kind", "value"))))


def op9_personal_data(spark, sf_dir):
    found = detect(table(spark, sf_dir, "documents"))
    return found.select(
        "doc_id", *(of_kind(F.col("base"), k).alias(f"n_{k}") for k, *_ in BASE),
        F.sha2(listed(F.col("base"), by_kind=True), 256).alias("base_sha256"), listed(F.concat("base", "added"), by_kind=True).alias("spans"),
    )
