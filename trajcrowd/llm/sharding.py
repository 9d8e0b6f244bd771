"""Sharding by balanced label propagation, in DataFrame functions only.

A link table (row, hub) says which documents belong together: rows of a hub are neighbours, a plain edge is a hub of two
rows, and here a hub is a text that several documents have. In each round the rows of a hub vote for the shards they lie
in, every row joins the votes of its hubs, and rows move towards the shard that most of their neighbours are in, as far as
the quotas of the shards allow. Large hubs are stars of parts: their votes are counted per part, then per hub, and come
back to the rows by broadcast, so that no task holds a hub. Documents without links fill what the quotas leave, so that
the numbers of documents of any two shards differ by one at most.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from trajcrowd.llm.common import discard, hot_join, slices, table, unsigned_crc32, written

SHARDS = 24
ROUNDS = 10


def _by_shard(values: list) -> Column:
    return F.array(*(F.lit(v) for v in values))


def edge_links(edges: DataFrame) -> DataFrame:
    """The link table of plain edges (a, b): each is a hub of its own; loops and repeated edges count once or not at all."""
    each = edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a <> b").distinct()
    return each.select(F.explode(F.array("a", "b")).alias("row"), F.col("a").alias("k1"), F.col("b").alias("k2"))


def admitted(load: list[int], wants: dict[tuple[int, int], int], quotas: list[int]) -> dict[tuple[int, int], float]:
    """The share of the moves from shard i to j that may happen so that no shard ends above its quota, or above its load
    where that is more already. Departures make room: a full shard can take what it sends away."""
    x = {m: float(n) for m, n in wants.items()}
    k, limit = range(len(load)), [max(q, n) for q, n in zip(quotas, load, strict=True)]
    for _ in range(200):
        worst = 0.0
        for j in k:
            coming, going = sum(x.get((i, j), 0.0) for i in k), sum(x.get((j, i), 0.0) for i in k)
            if coming and load[j] + coming - going > limit[j] + 1e-9:
                shrink = max(0.0, (limit[j] - load[j] + going) / coming)
                worst = max(worst, (1 - shrink) * coming)
                for i in k:
                    if (i, j) in x:
                        x[i, j] *= shrink
        if worst < 1e-6:
            return {m: x[m] / n if n else 0.0 for m, n in wants.items()}
    # departures that were counted on were cut again and again: allow only what fits without them
    out = {}
    for j in k:
        coming = sum(n for (_, t), n in wants.items() if t == j)
        out |= {(i, t): min(1.0, max(0, limit[j] - load[j]) / coming) if coming else 0.0 for (i, t) in wants if t == j}
    return out


def propagate(links: DataFrame, quotas: list[int], rounds: int = ROUNDS) -> DataFrame:
    """(row, shard) of every row of ``links`` (row, k1, k2), a table of rows and the hubs they share.

    Rows are dealt by hash first. In a round the votes of each hub are counted by shard, rows join the votes of their
    hubs and ask for the shard with most of them (ties are broken alike for all rows of a hub). The driver sees the
    numbers of rows per present and wanted shard, and answers with the share of them that may move; rows draw lots, all
    rows of a small group the same one. A shard that is full and had to turn rows away is left alone until it has room.
    Each round is a written table. It ends when no row asks, or after ``rounds``.
    """
    k = len(quotas)
    shards = F.sequence(F.lit(0), F.lit(k - 1))
    links = links.select("row", "k1", "k2").distinct()
    hubs = written(links.groupBy("k1", "k2").agg(F.count(F.lit(1)).alias("n")), "hubs")
    told = hubs.agg(F.sum("n"), F.max("n")).first()
    total = told[0] or 0
    if not total:
        return links.select("row", F.lit(0).alias("shard"))
    degree = links.groupBy("row").agg(F.count(F.lit(1)).alias("degree"), F.min(F.struct("k1", "k2")).alias("first"))
    one_hub = degree.where("degree > 1").isEmpty()
    led = links.withColumn("lead", F.lit(True)) if one_hub else links.join(degree.hint("merge"), "row").withColumn("lead", F.struct("k1", "k2") == F.col("first")).drop("degree", "first")
    sized = hot_join(led, hubs.withColumn("w", F.col("n")), ["k1", "k2"], total, "w")
    state = written(sized.withColumn("shard", F.pmod(F.xxhash64("row", F.lit(1)), F.lit(k)).cast("int")), "labels")
    jammed = [False] * k
    for step in range(rounds):
        tally = state.groupBy("k1", "k2", "shard").agg(F.count(F.lit(1)).alias("c"))
        votes = tally.groupBy("k1", "k2").agg(F.sum("c").alias("w"), F.array(*(F.sum(F.when(F.col("shard") == s, F.col("c")).otherwise(0)) for s in range(k))).alias("votes"))
        met = hot_join(state, votes, ["k1", "k2"], total, "w")
        open_ = _by_shard([not j for j in jammed])
        pull = lambda v, s: F.struct(F.element_at(v, s + 1).alias("c"), F.xxhash64("k1", "k2", s).alias("h"), s.alias("s"))
        best = lambda v: F.array_max(F.transform(F.filter(shards, lambda s: F.element_at(open_, s + 1) | (s == F.col("shard"))), lambda s: pull(v, s)))["s"]
        if one_hub:
            asked = met.withColumn("goal", best(F.col("votes"))).drop("votes")
        else:
            # a row's own voice is in the votes of each of its hubs, and counts once
            heard = met.groupBy("row", "shard").agg(F.min(F.struct("k1", "k2")).alias("first"), F.array(*(F.sum(F.element_at("votes", s + 1)) - F.when(F.col("shard") == s, F.count(F.lit(1)) - 1).otherwise(0) for s in range(k))).alias("votes"))
            goal = heard.select("row", "shard", "first.k1", "first.k2", "votes").withColumn("goal", best(F.col("votes"))).select("row", "goal")
            asked = state.join(goal.hint("merge"), "row")
        asked = written(asked, "asked")
        discard(state)
        flows = {(r.shard, r.goal): r["count"] for r in asked.where("lead").groupBy("shard", "goal").count().collect()}  # at most shards squared
        wants = {m: n for m, n in flows.items() if m[0] != m[1]}
        load = [sum(n for (i, _), n in flows.items() if i == s) for s in range(k)]
        if not wants:
            state = asked
            break
        rate = admitted(load, wants, quotas)
        coming = [sum(n for (_, j), n in wants.items() if j == s) for s in range(k)]
        let_in = [sum(n * rate[i, j] for (i, j), n in wants.items() if j == s) for s in range(k)]
        gone = [sum(n * rate[i, j] for (i, j), n in wants.items() if i == s) for s in range(k)]
        full = [n + x - y >= 0.97 * q for n, x, y, q in zip(load, let_in, gone, quotas, strict=True)]
        jammed = [f and (j or x < 0.999 * c) for f, j, c, x in zip(full, jammed, coming, let_in, strict=True)]
        chance = F.element_at(F.element_at(F.array(*(_by_shard([rate.get((i, j), 0.0) for j in range(k)]) for i in range(k))), F.col("shard") + 1), F.col("goal") + 1)
        alike = F.col("n") * 64 <= min(quotas)
        draw = F.when(alike & F.lit(one_hub), F.xxhash64("k1", "k2", F.lit(step))).otherwise(F.xxhash64("row", F.lit(step)))
        moves = F.pmod(draw, F.lit(1 << 30)) / float(1 << 30) < (chance if one_hub else 0.8 * chance)  # neighbours must not swap for ever
        state = asked.withColumn("shard", F.when(moves, F.col("goal")).otherwise(F.col("shard"))).drop("goal")
        state = state.select("k1", "k2", "row", "lead", "n", "shard")
    return state.where("lead").select("row", "shard")


def assign(docs: DataFrame, shards: int = SHARDS, rounds: int = ROUNDS) -> DataFrame:
    """(doc_id, size, text_crc32, law, shard, slot, grown_shard, linked) for every row of ``docs``.

    The law is ``rows``: numbers of documents per shard differ by one at most. ``size`` is the UTF-8 bytes of the
    text plus 8, a null text has none (and the CRC of nothing, 0). Documents with equal texts are linked; null texts are
    not linked to anything, empty ones are equal texts like others, and texts may be of any length. ``slot`` is gapless
    from 0 within a shard. Repeated doc_ids are rows like others; an empty table gives an empty result.
    """
    raw = F.coalesce(F.col("text"), F.lit("")).cast("binary")
    rows = written(
        docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").select(
            "doc_id", (F.length(raw).cast("long") + 8).alias("size"), unsigned_crc32(F.coalesce(F.col("text"), F.lit(""))).alias("text_crc32"),
            F.xxhash64("text").alias("k1"), F.xxhash64(F.lit(11), F.col("text"), F.length(raw)).alias("k2"), F.col("text").isNotNull().alias("has_text"),
        ).withColumn("row", F.monotonically_increasing_id()),
        "rows",
    )
    total = rows.count()
    quotas = [total // shards + (s < total % shards) for s in range(shards)]
    groups = written(rows.where("has_text").groupBy("k1", "k2").agg(F.count(F.lit(1)).alias("n")).where("n > 1"), "groups")
    links = written(hot_join(rows.where("has_text").select("row", "k1", "k2"), groups, ["k1", "k2"], total, "n"), "links")
    label = propagate(links, quotas, rounds).withColumnRenamed("shard", "to")
    free_home = F.pmod(F.xxhash64("row", F.lit(3)), F.lit(shards)).cast("int")
    homes = rows.join(label.hint("merge"), "row", "left").select("doc_id", "size", "text_crc32", "row", "k1", "k2", F.col("to").isNotNull().alias("linked"), F.coalesce("to", free_home).alias("home"))
    return _level(written(homes, "homes"), quotas)


def _level(homes: DataFrame, quotas: list[int]) -> DataFrame:
    """Exact evening out: the surplus of a shard, unlinked rows first, goes to the shards that lack rows."""
    shards, n = len(quotas), slices(homes.sparkSession)
    cut = homes.withColumn("bucket", F.pmod(F.xxhash64("row", F.lit(5)), F.lit(n)).cast("int"))
    per = written(cut.groupBy("home", "linked", "bucket").agg(F.count(F.lit(1)).alias("c")), "home-parts")
    before = Window.partitionBy("home", "linked").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    base = per.select("home", "linked", "bucket", F.coalesce(F.sum("c").over(before), F.lit(0)).alias("base"))
    inside = Window.partitionBy("home", "linked", "bucket").orderBy("row")
    ranked = cut.withColumn("at", F.row_number().over(inside) - 1).join(base, ["home", "linked", "bucket"]).withColumn("rank", F.col("base") + F.col("at"))
    counts = {(r.home, r.linked): r.c for r in per.groupBy("home", "linked").agg(F.sum("c").alias("c")).collect()}  # two rows per shard
    keep_linked, keep_free, moved, lack = [], [], [], []
    for s, quota in enumerate(quotas):
        linked, free = counts.get((s, True), 0), counts.get((s, False), 0)
        keep_linked.append(min(linked, quota))
        keep_free.append(min(free, quota - keep_linked[-1]))
        moved.append((linked - keep_linked[-1], free - keep_free[-1]))
        lack.append(quota - keep_linked[-1] - keep_free[-1])
    start, moved_linked, moved_free = 0, [], []
    for a, b in moved:
        moved_linked.append(start)
        moved_free.append(start + a)
        start += a + b
    ends, end = [], 0
    for x in lack:
        end += x
        ends.append(end)
    at = lambda values: F.element_at(_by_shard([int(v) for v in values]), F.col("home") + 1)
    kept = F.when(F.col("linked"), at(keep_linked)).otherwise(at(keep_free))
    ordinal = F.when(F.col("linked"), at(moved_linked)).otherwise(at(moved_free)) + F.col("rank") - kept
    stays = F.col("rank") < kept
    # the shard whose stretch of lacking rows holds the ordinal
    to = F.size(F.filter(_by_shard([int(e) for e in ends]), lambda e: e <= F.col("ordinal")))
    own_slot = F.when(F.col("linked"), F.col("rank")).otherwise(at(keep_linked) + F.col("rank"))
    goal = F.col("shard") + 1
    filled = _by_shard([int(a + b) for a, b in zip(keep_linked, keep_free, strict=True)])
    begins = _by_shard([int(e - x) for e, x in zip(ends, lack, strict=True)])
    out = ranked.withColumn("ordinal", F.when(~stays, ordinal)).withColumn("shard", F.when(stays, F.col("home")).otherwise(to).cast("int"))
    slot = F.when(stays, own_slot).otherwise(F.element_at(filled, goal) + F.col("ordinal") - F.element_at(begins, goal))
    return out.select(
        "doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", slot.cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"), "linked",
    )


def cut_of(placed: DataFrame) -> DataFrame:
    """(cut, links): pairs of rows of a hub that lie in different shards, and all pairs, from (k1, k2, shard) of every
    link; counted per hub and shard, never listed."""
    per = placed.groupBy("k1", "k2", "shard").agg(F.count(F.lit(1)).alias("c"))
    pairs = per.groupBy("k1", "k2").agg(F.sum("c").alias("n"), F.sum(F.expr("c * (c - 1) DIV 2")).alias("inside"))
    return pairs.agg(F.sum(F.expr("n * (n - 1) DIV 2 - inside")).alias("cut"), F.sum(F.expr("n * (n - 1) DIV 2")).alias("links"))


def cut_edges(assigned: DataFrame) -> DataFrame:
    """The cut of a result of ``assign`` over the links between equal texts."""
    return cut_of(assigned.where("linked").select(F.col("text_crc32").alias("k1"), F.col("size").alias("k2"), "shard"))


def op6_label_propagation_shards(spark, sf_dir):
    return assign(table(spark, sf_dir, "documents")).drop("linked")
