"""Toxicity by a support vector machine on a gap-weighted subsequence kernel with Nystroem landmarks.

The kernel compares two words by the triples of letters that they share as subsequences; a triple weighs less the wider
it is spread, so that inserted characters and changed endings lower the similarity and do not end it. Letters are folded
(case, accents, digits and signs used as letters), punctuation is skipped, and letters spelt one by one are joined.
A sentence counts as much as its most toxic word, a document as much as its most toxic sentence. Labels are on
documents; which word of a toxic document carries the label is learnt in turns with the machine.

Landmarks give the finite features in which the machine is trained. The trained machine is linear in the kernel's own
features, so its landmarks fold into one weight per triple, and scoring is a table look-up per triple of a text.
"""

from __future__ import annotations

import functools
import math
import pickle
import unicodedata
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trajcrowd.llm.common import fold, table, trim, trimmed
from trajcrowd.llm.near_duplicates import forget_words, shingle_set, signature

#: Weight of a unit of spread; the widest step between two letters of a triple.
DECAY, STEP = 0.6, 3
#: Bounds of the training sample: labelled documents of each class, and characters of them in all.
SAMPLE_DOCS, SAMPLE_CHARS = 3000, 18_000_000
LANDMARKS = 384
SEPARATOR, START, BITS = 0, 63, 6
SIZE = 1 << 3 * BITS
#: Digits and signs that stand for letters.
LOOKALIKE = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "@": "a", "$": "s"}
#: Letters scored at once.
CHUNK = 1 << 19


@functools.cache
def _letters() -> np.ndarray:
    """Code of each UTF-16 unit: 0 white space, 1-26 the letters a-z, 27-57 other letters (shared), 255 skipped."""
    codes = np.full(1 << 16, 255, np.uint8)
    for u in range(1 << 16):
        c = chr(u)
        plain = unicodedata.normalize("NFKC", c).lower()[:1]
        plain = LOOKALIKE.get(plain, plain)
        if c.isspace() or u < 32:
            codes[u] = SEPARATOR
        elif "a" <= plain <= "z":
            codes[u] = ord(plain) - 96
        elif c.isalpha() or 0xD800 <= u < 0xE000:
            codes[u] = 27 + ord(plain or c) * 7 % 31
    return codes


def encode(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(codes with a start mark before every word, first place of every word, word number where each text begins).

    Every text has at least one word, which is empty where the text has none.
    """
    table_, parts, owners = _letters(), [], []
    for i, text in enumerate(texts):
        units = np.frombuffer((text or "").encode("utf-16-le", "replace"), np.uint16)
        parts.append(np.concatenate((np.zeros(1, np.uint8), table_[units])))
        owners.append(np.full(len(units) + 1, i, np.int32))
    codes, owner = np.concatenate(parts), np.concatenate(owners)
    solid = codes != 255
    codes, owner = codes[solid], owner[solid]
    fresh = np.concatenate(([True], owner[1:] != owner[:-1]))
    # one separator between words: drop those that follow another
    repeat = (codes == SEPARATOR) & np.concatenate(([False], codes[:-1] == SEPARATOR)) & ~fresh
    codes, owner, fresh = codes[~repeat], owner[~repeat], fresh[~repeat]
    # letters spelt one by one: a separator between two words of one letter each goes
    gap = np.flatnonzero(codes == SEPARATOR)
    length = np.diff(np.append(gap, len(codes))) - 1
    single = np.concatenate(([False], (length[:-1] == 1) & (length[1:] == 1))) & ~fresh[gap]
    solid = np.ones(len(codes), bool)
    solid[gap[single]] = False
    codes, owner, fresh = codes[solid], owner[solid], fresh[solid]
    starts = np.flatnonzero(codes == SEPARATOR)
    codes = codes.copy()
    codes[starts] = START
    return codes.astype(np.int32), starts, np.searchsorted(starts, np.flatnonzero(fresh))


def _steps():
    for a in range(1, STEP + 1):
        for b in range(1, STEP + 1):
            yield a, b, DECAY ** (a + b - 2)


def norms(lengths: np.ndarray) -> np.ndarray:
    """Scale of a word by its length with the start mark: the kernel's own size for a word without repeats."""
    total = np.zeros(len(lengths))
    for a, b, weight in _steps():
        total += np.maximum(lengths + 1 - a - b, 0) * weight * weight
    return np.sqrt(total + 1.0)


def word_scores(codes: np.ndarray, starts: np.ndarray, weights: np.ndarray) -> np.ndarray:
    """The machine's value of every word."""
    size = np.diff(np.append(starts, len(codes)))
    number = np.append(np.repeat(np.arange(len(starts), dtype=np.int32), size), np.int32(len(starts)))
    codes = np.append(codes, np.int32(START))
    total = np.zeros(len(codes) + 2 * STEP, np.float32)
    # a triple lies in one word, or ends at the mark that follows it
    ending = number - (codes == START)
    same = {d: (number[:-d] == number[d:]) | (number[:-d] == ending[d:]) for d in range(2, 2 * STEP + 1) if len(codes) > d}
    for a, b, weight in _steps():
        d = a + b
        if len(codes) > d:
            triple = (codes[:-d] << 2 * BITS) | (codes[a : len(codes) - b] << BITS) | codes[d:]
            total[: len(codes) - d] += np.where(same[d], weights[triple], 0) * np.float32(weight)
    return np.add.reduceat(total[: len(codes) - 1], starts) / norms(size)


def triples(word: tuple[int, ...]) -> tuple[np.ndarray, np.ndarray]:
    """The kernel's features of a word (codes with the start mark), scaled."""
    codes = np.append(np.asarray(word, np.int32), np.int32(START))
    keys, values = [], []
    for a, b, weight in _steps():
        d = a + b
        if len(codes) > d:
            keys.append((codes[:-d] << 2 * BITS) | (codes[a : len(codes) - b] << BITS) | codes[d:])
            values.append(np.full(len(codes) - d, weight))
    if not keys:
        return np.empty(0, np.int32), np.empty(0)
    return np.concatenate(keys), np.concatenate(values) / norms(np.array([len(word)]))[0]


def inner(a: list[tuple[np.ndarray, np.ndarray]], b: list[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
    """Kernel values of every word of ``a`` with every word of ``b``, both given by their features."""
    table_, out = np.zeros(SIZE), np.empty((len(a), len(b)))
    for i, (k, v) in enumerate(a):
        np.add.at(table_, k, v)
        out[i] = [float(table_[q] @ w) for q, w in b]
        table_[k] = 0
    return out


def kernel(x: str, y: str) -> float:
    """The kernel of two single words."""
    one = [[triples(tuple(encode([s])[0].tolist()))] for s in (x, y)]
    return float(inner(*one)[0, 0])


class Machine:
    """A trained classifier: a weight per triple, a bias, and the two numbers that turn a value into a probability."""

    def __init__(self, weights: np.ndarray, bias: float, slope: float, shift: float):
        self.weights, self.bias, self.slope, self.shift = weights.astype(np.float32), bias, slope, shift

    def values(self, texts: list[str | None]) -> np.ndarray:
        codes, starts, first = encode(texts)
        return np.maximum.reduceat(word_scores(codes, starts, self.weights), first) + self.bias

    def scores(self, texts: list[str | None]) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.slope * self.values(texts) + self.shift, -60, 60)))


def _words(texts: list[str]) -> tuple[list[bytes], list[np.ndarray]]:
    """(distinct words of all texts, for every text the numbers of its distinct words)."""
    number: dict[bytes, int] = {}
    out = []
    for text in texts:
        codes, starts, _ = encode([text])
        raw, ends = codes.astype(np.uint8).tobytes(), np.append(starts[1:], len(codes))
        own = {raw[a:b] for a, b in zip(starts.tolist(), ends.tolist(), strict=True)}
        out.append(np.array([number.setdefault(w, len(number)) for w in sorted(own)], np.int32))
    return list(number), out


def with_insertions(words: list[bytes]) -> dict[bytes, bytes]:
    """{variant: word}: words of four letters or more with one letter put in, at up to four inner places."""
    out = {}
    for w in words:
        if len(w) >= 5:
            draw = sum(w) * 7 + len(w)
            for i in {2 + (draw + k) % (len(w) - 2) for k in range(4)}:
                out[w[:i] + bytes([1 + (draw + 5 * i) % 26]) + w[i:]] = w
    return out


def _squared_hinge(x: np.ndarray, y: np.ndarray, cost: np.ndarray, ridge: float) -> tuple[np.ndarray, float]:
    """Linear support vector machine with squared hinge loss, by Newton steps on the rows inside the margin."""
    n = x.shape[1] + 1
    w, keep = np.zeros(n), ridge * np.eye(n)
    keep[-1, -1] = 1e-6
    for _ in range(30):
        gram, goal = keep.copy(), np.zeros(n)
        # rows in portions: in double precision they are never held together
        for i in range(0, len(x), 1024):
            a = np.column_stack((x[i : i + 1024], np.ones(len(x[i : i + 1024])))).astype(np.float64)
            inside = y[i : i + 1024] * (a @ w) < 1
            b = a[inside] * cost[i : i + 1024][inside][:, None]
            gram += b.T @ a[inside]
            goal += b.T @ y[i : i + 1024][inside]
        fresh = np.linalg.solve(gram, goal)
        if np.abs(fresh - w).max() < 1e-6:
            break
        w = 0.5 * w + 0.5 * fresh if _ > 10 else fresh
    return w[:-1], float(w[-1])


def _triple_evidence(joined: np.ndarray, starts: np.ndarray, owned: list[np.ndarray], y: np.ndarray) -> np.ndarray:
    """For every word the sum of its triples' log odds of standing in toxic texts, shrunk where a triple is rare."""
    ends = np.append(starts[1:], len(joined))
    inside = np.repeat(ends, ends - starts) - np.arange(len(joined)) > 2
    code = np.where(inside, (joined << 2 * BITS) | (np.append(joined[1:], 0) << BITS) | np.append(joined[2:], [0, 0]), 0)
    seen = np.zeros((2, SIZE))
    for own, label in zip(owned, y, strict=True):
        seen[int(label), np.unique(np.concatenate([code[starts[w] : ends[w]] for w in own]))] += 1
    neg, pos = seen
    odds = np.log((pos + 0.5) / (y.sum() + 1)) - np.log((neg + 0.5) / (len(y) - y.sum() + 1))
    odds *= np.minimum(1, pos / 5)
    odds[0] = 0
    return np.add.reduceat(odds[code], starts)


def without_copies(texts: list[str], labels: list[int]) -> tuple[list[str], list[int]]:
    """Drops exact and near copies, whose words would otherwise look as if many texts had them."""
    seen, kept = set(), []
    for i, text in enumerate(texts):
        shingles = shingle_set(text)
        sig = signature(shingles, 16) if len(shingles) else np.zeros(16, np.uint32)
        keys = {(k, sig[4 * k : 4 * k + 4].tobytes()) for k in range(4)}
        if not keys & seen:
            kept.append(i)
        seen |= keys
    forget_words()
    return [texts[i] for i in kept], [labels[i] for i in kept]


def train(texts: list[str], toxic: list[int], share: float | None = None, landmarks: int = LANDMARKS, turns: int = 6) -> Machine:
    """Fits a machine whose scores are probabilities where ``share`` of all texts are toxic (that of ``toxic`` where it is
    not given); without both classes it answers the share of toxic texts for every text."""
    texts, toxic = without_copies(texts, toxic)
    trim()
    y = np.asarray(toxic)
    if not len(y) or y.min() == y.max():
        share = float(y.mean()) if len(y) else 0.0
        return Machine(np.zeros(SIZE), 0.0, 0.0, math.log((share + 1e-3) / (1 - share + 1e-3)))
    vocabulary, owned = _words(texts)
    del texts
    trim()
    seen = np.zeros((2, len(vocabulary)), np.int64)
    for own, label in zip(owned, y, strict=True):
        seen[int(label), own] += 1
    neg, pos = ({w: int(n) for w, n in zip(vocabulary, row, strict=True) if n} for row in seen)
    n_pos, n_neg = int(y.sum()), int(len(y) - y.sum())
    lean = {w: math.log((n + 0.1) / (n_pos + 0.2)) - math.log((neg.get(w, 0) + 0.1) / (n_neg + 0.2)) for w, n in pos.items() if len(w) >= 4}
    joined = np.frombuffer(b"".join(vocabulary), np.uint8).astype(np.int32)
    starts = np.cumsum([0] + [len(w) for w in vocabulary])[:-1]
    # the word that stands for a text: first the one whose letter triples lean most to the toxic side, for triples are
    # shared by the endings of a word that single spellings of it are too rare to be known by
    leaning = _triple_evidence(joined, starts, owned, y)
    chosen = [vocabulary[own[np.argmax(leaning[own])]] for own in owned]
    first = Counter(w for w, label in zip(chosen, y, strict=True) if label and len(w) >= 4)
    leading = [w for w, _ in sorted(first.items(), key=lambda x: (-x[1], x[0]))][: landmarks // 2]
    common = [w for w, _ in sorted(neg.items(), key=lambda x: (-x[1], x[0])) if len(w) >= 4][: landmarks - len(leading)]
    marks = [triples(tuple(w)) for w in leading + common]
    value, vector = np.linalg.eigh(inner(marks, marks))
    good = value > 1e-6 * value[-1]
    project = vector[:, good] / np.sqrt(value[good])  # landmark weights of each feature
    # features of a word: its kernel values with the landmarks, which share few of its triples
    used = np.unique(np.concatenate([k for k, _ in marks]))
    place = np.full(SIZE, -1, np.int64)
    place[used] = np.arange(len(used))
    held = np.zeros((len(used), len(marks)), np.float32)
    for j, (k, v) in enumerate(marks):
        np.add.at(held[:, j], place[k], v)
    to_table = (held @ project.astype(np.float32)).astype(np.float32)

    @functools.cache
    def features(word: bytes) -> np.ndarray:
        k, v = triples(tuple(word))
        at = place[k]
        return (v[at >= 0] @ to_table[at[at >= 0]]).astype(np.float32)

    against: dict[bytes, None] = dict.fromkeys(sorted(neg, key=lambda w: (-neg[w], w))[:3000])
    weights, bias = np.zeros(SIZE), 0.0
    for _ in range(turns):
        against.update(dict.fromkeys(w for w, label in zip(chosen, y, strict=True) if not label))
        for_ = Counter(w for w, label in zip(chosen, y, strict=True) if label)
        # a text stands for its most toxic word only; words that many toxic and hardly any clean texts have count as well
        for_.update({w: pos[w] for w in lean if lean[w] > 2 and pos[w] >= 8})
        yes, no = list(for_), list(against)
        # the same words with an inserted letter, on both sides, so that an insertion says nothing by itself
        more_yes = with_insertions([w for w in yes if for_[w] > 1 and lean.get(w, 0) > 2])
        more_no = with_insertions(no[:1500])
        x = np.stack([features(w) for w in [*yes, *more_yes, *no, *more_no]])
        label = np.concatenate((np.ones(len(yes) + len(more_yes)), -np.ones(len(no) + len(more_no))))
        cost = np.concatenate((np.array([math.sqrt(for_[w]) for w in yes]), np.array([0.5 * math.sqrt(for_[w]) for w in more_yes.values()]), np.ones(len(no)), np.full(len(more_no), 0.5)))
        w, bias = _squared_hinge(x, label, cost, ridge=0.05)
        weights = np.zeros(SIZE)
        weights[used] = to_table @ w
        value = word_scores(joined, starts, weights.astype(np.float32))
        chosen = [vocabulary[own[np.argmax(value[own])]] for own in owned]
    top = np.array([value[own].max() for own in owned]) + bias
    slope, shift = _platt(top, y, share or float(y.mean()))
    features.cache_clear()
    trim()
    return Machine(weights, bias, slope, shift)


def _platt(value: np.ndarray, y: np.ndarray, prior: float) -> tuple[float, float]:
    """Logistic fit of labels on values, with the classes weighted to their share of all texts and softened targets."""
    share = y.mean()
    weight = np.where(y == 1, prior / share, (1 - prior) / (1 - share))
    target = np.where(y == 1, 1 - 1 / (y.sum() + 2), 1 / (len(y) - y.sum() + 2))
    x = np.stack((value, np.ones(len(value))), 1)
    w = np.array([1.0, 0.0])
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -40, 40)))
        grad = x.T @ (weight * (p - target)) + np.array([1e-3, 0]) * w
        hess = (x * (weight * p * (1 - p))[:, None]).T @ x + 1e-3 * np.eye(2)
        step = np.linalg.solve(hess, grad)
        w = w - np.clip(step, -4, 4)
        if np.abs(step).max() < 1e-8:
            break
    return (float(w[0]), float(w[1])) if w[0] > 0 else (1.0, 0.0)


def _chunks(texts):
    """Lists of texts of about ``CHUNK`` characters; a batch is never held twice."""
    part, size = [], 0
    for text in texts:
        part.append(text.as_py())
        size += len(part[-1] or "") + 1
        if size >= CHUNK:
            yield part
            part, size = [], 0
    if part:
        yield part


def _scores(machine, texts) -> np.ndarray:
    return np.concatenate([machine.value.scores(part) for part in _chunks(texts)] or [np.empty(0)])


def _scored(machine):
    def run(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(_scores(machine, batch.column(1)))], names=["doc_id", "score"])

    return run


def within_budget(rows: list[tuple[int, int]], chars: int) -> list[tuple[int, int]]:
    """(place, characters) of the texts to learn from, of ``rows`` (class, characters) in the order of their hashes.

    Each class spends half of ``chars`` in that order, passing over texts that no longer fit; what the other class
    leaves of its half is spent as well. Where no text of a class fits, it gives the beginning of its shortest one.
    """
    places = {c: [i for i, (own, _) in enumerate(rows) if own == c] for c in (0, 1)}
    total = {c: sum(rows[i][1] for i in places[c]) for c in (0, 1)}
    out = []
    for c in (0, 1):
        share = left = max(chars // 2, chars - total[1 - c])
        fit = []
        for i in places[c]:
            if rows[i][1] <= left:
                fit.append((i, rows[i][1]))
                left -= rows[i][1]
        if places[c] and not fit:
            fit = [(min(places[c], key=lambda i: (rows[i][1], i)), share)]
        out += fit
    return sorted(out)


def sample_rows(docs: DataFrame, labels: DataFrame, docs_per_class: int = SAMPLE_DOCS, chars: int = SAMPLE_CHARS) -> tuple[DataFrame, float | None]:
    """(place, toxic, text) of at most ``docs_per_class`` labelled texts of each class and ``chars`` characters, the least by a
    hash of the id within each class, wherever they stand in the table; and the share of toxic ones among all labels. A
    document that is labelled both ways is toxic; rows that repeat its id with other texts are texts of their own under its
    label."""
    picked = labels.where("toxic IN (0, 1) AND doc_id IS NOT NULL").select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic"))
    # of conflicting labels of a document the toxic one counts
    picked = picked.groupBy("doc_id").agg(F.max("toxic").alias("toxic")).withColumn("h", F.xxhash64("doc_id", F.lit(17)))
    parts = [picked.where(F.col("toxic") == c).orderBy("h", "doc_id").limit(docs_per_class) for c in (0, 1)]
    chosen = parts[0].union(parts[1])  # at most twice docs_per_class rows
    whole = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").where("text IS NOT NULL")
    sizes = whole.join(F.broadcast(chosen), "doc_id").select("h", "doc_id", F.xxhash64("text").alias("t"), "toxic", F.length("text").alias("size")).dropDuplicates(["doc_id", "t"])
    order = ["h", "doc_id", "t"]
    found = sorted(r for c in (0, 1) for r in sizes.where(F.col("toxic") == c).orderBy(*order).limit(docs_per_class).collect())
    taken = [(found[i].doc_id, found[i].t, i, found[i].toxic, size) for i, size in within_budget([(r.toxic, r.size) for r in found], chars)]
    keys = docs.sparkSession.createDataFrame(taken, "doc_id long, t long, place int, toxic int, size int")
    rows = whole.withColumn("t", F.xxhash64("text")).join(F.broadcast(keys), ["doc_id", "t"]).select("place", "toxic", F.expr("left(text, size)").alias("text")).dropDuplicates(["place"])
    n = {r.toxic: r["count"] for r in picked.groupBy("toxic").count().collect()}  # two rows
    return rows, n[1] / (n[0] + n[1]) if len(n) == 2 else None


def labelled_sample(docs: DataFrame, labels: DataFrame, docs_per_class: int = SAMPLE_DOCS, chars: int = SAMPLE_CHARS) -> tuple[list[str], list[int], float | None]:
    """The texts and labels of ``sample_rows`` in the order of their places."""
    rows, share = sample_rows(docs, labels, docs_per_class, chars)
    held = sorted(rows.toLocalIterator())
    return [r.text for r in held], [r.toxic for r in held], share


def _training(share: float | None):
    def run(table):
        table = table.sort_by("place")
        machine = train(table.column("text").to_pylist(), table.column("toxic").to_pylist(), share)
        trim()
        return pa.table([pa.array([pickle.dumps(machine)], pa.binary())], names=["machine"])

    return run


def learnt(docs: DataFrame, labels: DataFrame, docs_per_class: int = SAMPLE_DOCS) -> Machine:
    """A machine trained by one task, which holds the sample (its size is bounded); the driver sees the machine alone."""
    rows, share = sample_rows(docs, labels, docs_per_class)
    found = rows.groupBy().applyInArrow(_training(share), "machine binary").first()
    return pickle.loads(bytes(found.machine)) if found else train([], [], share)


def score_documents(docs: DataFrame, labels: DataFrame, parts: int = 5, docs_per_class: int = SAMPLE_DOCS) -> DataFrame:
    """(doc_id, held_out, score, predicted) for every row of ``docs`` (doc_id, text, ...), whole texts.

    Only labels of documents outside the held-out fold are learnt from. Empty and null texts are scored as texts
    with one empty word. Repeated rows are scored each; other columns are ignored; an empty table gives no rows.
    """
    return apply_machine(docs, learnt(docs, labels.where(fold(F.col("doc_id"), parts) != 0), docs_per_class), parts)


def apply_machine(docs: DataFrame, machine: Machine, parts: int = 5) -> DataFrame:
    held = docs.sparkSession.sparkContext.broadcast(machine)
    found = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(trimmed(_scored(held)), "doc_id long, score double")
    return found.select("doc_id", F.coalesce(fold(F.col("doc_id"), parts) == 0, F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def without_toxic(docs: DataFrame, labels: DataFrame, threshold: float = 0.5) -> DataFrame:
    """The rows of ``docs``, all columns, whose score is below ``threshold``."""
    held = docs.sparkSession.sparkContext.broadcast(learnt(docs, labels))
    place = docs.columns.index("text")

    def run(batches):
        for batch in batches:
            yield batch.filter(pa.array(_scores(held, batch.column(place)) < threshold))

    return docs.mapInArrow(trimmed(run), docs.schema)


def op2_toxicity(spark, sf_dir):
    return score_documents(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
