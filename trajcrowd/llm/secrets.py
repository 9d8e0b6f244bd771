"""Secret scans with corpus-wide ownership frequency, in DataFrame functions only.

Candidates are found by pattern. Each candidate value is hashed; its distinct repositories (``source``) and distinct
owners (texts that are not near copies of each other) over the whole corpus tell whether it is a widely copied example or
a credential that belongs to one owner. Those of the latter that look live become spans of their own.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trajcrowd.llm.common import hot_join, table, written
from trajcrowd.llm.spans import bound, listed, nothing, of_kind, spans

#: Kinds in their listed order, Java patterns, the group that holds the value, the least length of it.
#: Possessive repetition is iterative in Java and cannot overflow its stack on long runs; nothing follows the runs,
#: so it matches what plain repetition does. Runs shorter than the least length would be dropped, and a later start
#: in the same run is shorter still, so those two kinds ask for the length in the pattern.
KINDS = (
    ("assign", r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]++)""", 1, 8),
    ("access", r"AKIA[A-Z0-9]{12,}+", 0, 16),
    ("hex", r"(?<![0-9a-f])[0-9a-f]{32,}+", 0, 32),
)
#: Candidates that ownership alone can admit: public prefixes of credentials, and long opaque tokens.
EXTRA = (
    ("prefixed", r"(?<![A-Za-z0-9_-])(?:gh[pousr]_|sk-|xox[abpr]-|glpat-)[A-Za-z0-9_-]{16,}+", 0, 20),
    ("opaque", r"(?<![A-Za-z0-9_=+/-])(?=[A-Za-z_-]{0,40}[0-9])(?=[0-9_-]{0,40}[A-Za-z])[A-Za-z0-9_-]{24,}+", 0, 24),
)
#: Words that show a value to be made up, and how many different characters a credential has at least.
MADE_UP, VARIED = "example|sample|dummy|changeme|placeholder|your|xxxx|12345678|abcdefgh|test", 6
#: Sketches of a text that tell its owner; of the numbers of owners by each, the second least counts.
SKETCHES = 4


def _kind_spans(text: Column, kinds, first: int = 0) -> Column:
    at_least = lambda n: lambda value: F.length(value) >= n
    return F.concat(*(spans(text, pattern, kind, first + i, at_least(n), group) for i, (kind, pattern, group, n) in enumerate(kinds)))


def find_spans(docs: DataFrame, extra=EXTRA) -> DataFrame:
    """Adds ``base`` and ``added`` (arrays of spans) to ``docs``; a null text is an empty one."""
    text = F.coalesce(F.col("text"), F.lit(""))
    return docs.withColumns({"base": _kind_spans(text, KINDS), "added": _kind_spans(text, extra, len(KINDS))})


def owner_sketches(text: Column, n: int = SKETCHES) -> Column:
    """array<long>: for each seed the least hash of three consecutive words, which near copies mostly share.

    The table names no owners. Texts that are copies of each other but for a few words count as one owner; a text of
    fewer words is hashed whole.
    """
    def of(words):
        shingle = lambda i, k: F.xxhash64(F.element_at(words, i), F.element_at(words, i + 1), F.element_at(words, i + 2), F.lit(k))
        every = F.sequence(F.lit(1), F.size(words) - 2)
        return F.when(F.size(words) >= 3, F.array(*(F.array_min(F.transform(every, lambda i, k=k: shingle(i, k))) for k in range(n)))).otherwise(F.array(*(F.xxhash64(F.array_join(words, " "), F.lit(k)) for k in range(n))))

    return bound(F.split(text, r"[\x09-\x0D\x20]+"), of)


def looks_live(value: Column) -> Column:
    """Letters and digits, varied, and nothing that shows it to be made up."""
    varied = F.size(F.array_distinct(F.split(value, ""))) >= VARIED
    return varied & F.regexp_like(value, F.lit("[A-Za-z]")) & F.regexp_like(value, F.lit("[0-9]")) & ~F.regexp_like(F.lower(value), F.lit(MADE_UP))


def ownership(candidates: DataFrame, copied_owners: int = 3, copied_repositories: int = 2, wide: int = 10) -> DataFrame:
    """One row per distinct value hash: value, repositories, owners, uses, and ``status``.

    ``candidates``: (hash, value, repository, owners), ``owners`` being the sketches of the text. Rows are first reduced
    on the map side, so a value that a third of the corpus repeats costs a row per repository and per owner, and the
    distinct counts are then partial aggregates. A value is ``copied`` where at least ``copied_owners`` owners in
    ``copied_repositories`` repositories have it, or where ``wide`` repositories do; others are ``live`` if they look
    so, or ``plain``. A null repository counts as one of its own.
    """
    by_repository = candidates.groupBy("hash", "repository").agg(F.first("value").alias("value"), F.count(F.lit(1)).alias("uses"))
    repositories = by_repository.groupBy("hash").agg(F.first("value").alias("value"), F.count(F.lit(1)).alias("repositories"), F.sum("uses").alias("uses"))
    sketched = candidates.select("hash", F.posexplode("owners").alias("k", "owner")).groupBy("hash", "k", "owner").agg(F.lit(1).alias("one"))
    counted = sketched.groupBy("hash", "k").agg(F.count(F.lit(1)).alias("n")).groupBy("hash").agg(F.element_at(F.array_sort(F.collect_list("n")), 2).alias("owners"))
    copied = ((F.col("owners") >= copied_owners) & (F.col("repositories") >= copied_repositories)) | (F.col("repositories") >= wide)
    status = F.when(copied, F.lit("copied")).when(looks_live(F.col("value")), F.lit("live")).otherwise(F.lit("plain"))
    return repositories.join(counted.hint("merge"), "hash").withColumn("status", status)


def scan(docs: DataFrame, extra=EXTRA) -> tuple[DataFrame, DataFrame]:
    """(documents with their spans and what ownership says of them, table of values with ownership).

    The first has all rows of ``docs`` (doc_id, text, source): doc_id, ``key`` (a hash of the text), ``base``, ``added``
    (spans that ownership admits: ``live`` ones inside the base spans whose value is owner-specific and looks live, and
    candidates of ``extra`` of which the same holds), and ``live`` / ``copied``: how many of its values are
    owner-specific and live-looking / widely copied. Null texts have no spans, long ones cost in proportion to their
    matches, repeated ids stay apart, an empty table gives empty results, and other columns are ignored.
    """
    if "source" not in docs.columns:
        docs = docs.withColumn("source", F.lit(None).cast("string"))
    found = find_spans(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.col("source").cast("string").alias("source")), extra)
    any_span = (F.size("base") > 0) | (F.size("added") > 0)
    owners = F.when(any_span, owner_sketches(F.col("text")))
    kept = written(found.select("doc_id", F.xxhash64(F.coalesce("text", F.lit(""))).alias("key"), owners.alias("owners"), F.coalesce("source", F.lit("")).alias("repository"), "base", F.col("added").alias("more")).withColumn("row", F.monotonically_increasing_id()), "spans")
    each = kept.where((F.size("base") > 0) | (F.size("more") > 0)).select("row", "owners", "repository", F.explode(F.concat("base", "more")).alias("s"))
    uses = each.select("row", "owners", "repository", "s.*").withColumn("hash", F.xxhash64("value"))
    owned = written(ownership(uses), "values")
    total = uses.count()
    told = hot_join(uses.select("row", "start", "end", "order", "kind", "value", "hash"), owned.select("hash", "status", "uses"), ["hash"], total, "uses")
    live = F.col("status") == "live"
    # the value stands at the end of its match
    inside = F.struct((F.col("end") - F.length("value")).alias("start"), "end", F.lit(len(KINDS) + len(extra)).alias("order"), F.lit("live").alias("kind"), "value")
    own = F.struct("start", "end", "order", "kind", "value")
    per = told.groupBy("row").agg(
        F.count_distinct(F.when(live, F.col("hash"))).alias("live"), F.count_distinct(F.when(F.col("status") == "copied", F.col("hash"))).alias("copied"),
        F.collect_list(F.when(live, F.when(F.col("order") < len(KINDS), inside).otherwise(own))).alias("added"),
    )
    docs_out = kept.join(per.hint("merge"), "row", "left").select("doc_id", "key", "base", F.coalesce("added", nothing()).alias("added"), F.coalesce("live", F.lit(0)).alias("live"), F.coalesce("copied", F.lit(0)).alias("copied"))
    return docs_out, owned


def cut_out(text: Column, found: Column, mark: str) -> Column:
    """``text`` with ``mark`` in place of the spans, overlapping ones as one."""
    def step(acc, s):
        piece = F.concat(acc["out"], F.when(s["start"] >= acc["at"], F.concat(F.substring(text, acc["at"] + 1, s["start"] - acc["at"]), F.lit(mark))).otherwise(F.lit("")))
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), piece.alias("out"))

    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))
    return F.aggregate(F.array_sort(found), start, step, lambda acc: F.concat(acc["out"], F.substring(text, acc["at"] + 1, F.length(text))))


def redact(docs: DataFrame, mark: str = "[secret]") -> DataFrame:
    """``docs`` with all rows and columns; what ownership calls live is replaced by ``mark`` at the places found.

    Widely copied examples and values that do not look live stay, as do the same characters inside longer words.
    ``n_chars``, where there is such a column, follows the text. Rows that share an id are told apart by their texts;
    null texts and empty tables stay as they are.
    """
    found, _ = scan(docs)
    per = found.where("live > 0").select(F.col("doc_id").alias("_id"), F.col("key").alias("_key"), F.col("added").alias("_live")).dropDuplicates(["_id", "_key"])
    joined = docs.join(per, docs["doc_id"].cast("long").eqNullSafe(per["_id"]) & (F.xxhash64(F.coalesce(docs["text"], F.lit(""))) == per["_key"]), "left")
    text = F.when(F.col("_live").isNull(), docs["text"]).otherwise(cut_out(docs["text"], F.col("_live"), mark))
    columns = [text.alias("text") if c == "text" else F.when(F.col("_live").isNull(), docs[c]).otherwise(F.length(text).cast(docs.schema[c].dataType)).alias(c) if c == "n_chars" else docs[c] for c in docs.columns]
    return joined.select(*columns)


def op5_secret_scan(spark, sf_dir):
    found, _ = scan(table(spark, sf_dir, "documents"))
    return found.select(
        "doc_id", *(of_kind(F.col("base"), k).alias(f"n_{k}") for k, *_ in KINDS),
        F.sha2(listed(F.col("base")), 256).alias("base_sha256"), listed(F.concat("base", "added")).alias("spans"),
        F.col("live").alias("n_live"), F.col("copied").alias("n_copied"),
    )

