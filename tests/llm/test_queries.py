"""The registered queries on a written table: every column that they promise, against brute force, row by row."""

import hashlib
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F
from test_operators import INSULTS, JSON, Brute, brute_components, lower, made, spans_of

from trajcrowd.llm.queries import queries

WORDS = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
SECRETS = [
    ("assign", r"""(?a:(?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", lambda m: len(m[1]) >= 8),
    ("access", r"AKIA[A-Z0-9]+", lambda m: len(m[0]) >= 16), ("hex", r"[0-9a-f]+", lambda m: len(m[0]) >= 32),
]


def luhn(s):
    d = [int(c) for c in re.sub("[^0-9]", "", s)]
    return 16 <= len(d) <= 19 and sum((2 * x - 9 * (x > 4)) if k % 2 else x for k, x in enumerate(reversed(d))) % 10 == 0


PERSONAL = [
    ("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", lambda m: True),
    ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", lambda m: all(int(x) <= 255 for x in m[0].split("."))),
    ("card", r"[0-9]([\x20-]?[0-9])+", lambda m: luhn(m[0])),
    ("phone", r"\+[0-9][\x20().0-9-]+[0-9]", lambda m: 8 <= len(re.sub("[^0-9]", "", m[0])) <= 15),
]


@pytest.fixture(scope="module")
def rows():
    plain, _ = made()
    # one id on two texts, a row that stands twice, a row without an id
    own = [(r[0], r[1]) for r in plain]
    # every insult in texts to learn from: among those of the other tests only one is, the others are held out
    own += [(160 + k, f"{r[1]} {INSULTS[k % 3]} you") for k, r in enumerate(made(40, seed=5)[0][10:40])]
    return own + [(20, "token: zyxwvut98 stands here, at 10.0.0.1"), own[21], (None, own[22][1])]


@pytest.fixture(scope="module")
def vectors():
    rng = np.random.default_rng(11)
    base = rng.normal(size=(90, 32)).astype(np.float32)
    near = [(200 + i, base[i] + 0.02 * rng.normal(size=32).astype(np.float32)) for i in range(40)]
    return [*((i, v) for i, v in enumerate(base)), *near, (300, base[0]), (301, base[0])]


@pytest.fixture(scope="module")
def items():
    w = made()[1].split()
    return [(1, " ".join(w)), (2, re.sub("[a-z]+", lambda m: m[0].upper(), " ".join(w[5:30]))), (3, None), (4, ""), (10, " ".join(w[:9])), (7, "nowhere to be found")]


@pytest.fixture(scope="module")
def answers(spark, rows, vectors, items, tmp_path_factory):
    """name -> rows of the query as dictionaries."""
    sf = str(tmp_path_factory.mktemp("sf"))
    docs = spark.createDataFrame([(i, t, "en", f"src{k % 3}", len(t or "")) for k, (i, t) in enumerate(rows)], "doc_id long, text string, lang string, source string, n_chars long")
    docs.withColumns({"row": F.lit("x"), "n": F.lit(1.5), "size": F.lit(3)}).write.parquet(f"{sf}/documents.parquet")
    toxic = docs.where("doc_id < 150 OR doc_id >= 160").select("doc_id", F.lit(1).alias("quality"), F.col("text").rlike("|".join(INSULTS)).cast("int").alias("toxic"), "lang")
    toxic.write.parquet(f"{sf}/labels.parquet")
    spark.createDataFrame(items, "item_id long, text string").write.parquet(f"{sf}/benchmark.parquet")
    spark.createDataFrame([(i, v.tolist(), 1) for i, v in vectors] + [(400, None, 1), (401, [0.0] * 32, 1)], "vec_id long, embedding array<float>, label int").write.parquet(f"{sf}/embeddings.parquet")
    made_by, held = queries(), {}

    def ask(n):
        if n not in held:
            (name,) = [x for x in made_by if x.startswith(f"op{n}_")]
            held[n] = [r.asDict() for r in made_by[name](spark, sf).collect()]
        return held[n]

    return ask


def same(got, want, columns):
    tuples = lambda part: sorted((tuple(r[c] for c in columns) for r in part), key=str)
    assert tuples(got) == tuples(want)


def remainder(doc_id, n):
    return None if doc_id is None else zlib.crc32(str(doc_id).encode()) % n


def test_op1(answers, rows, items):
    windows = defaultdict(set)
    for i, t in items:
        own = WORDS.findall(lower(t or ""))
        for k in range(max(1, len(own) - 9) if own else 0):
            windows[tuple(own[k : k + 10])].add(str(i))
    want = []
    for i, t in rows:
        own, hit, found = WORDS.findall(lower(t or "")), set(), set()
        for n in {len(x) for x in windows}:
            for k in range(len(own) - n + 1):
                if (x := tuple(own[k : k + n])) in windows:
                    hit.update(range(k, k + n))
                    found |= windows[x]
        digest = hashlib.sha256(",".join(sorted(found)).encode()).hexdigest()
        want.append({"doc_id": i, "n_words": len(own), "n_hit": len(hit), "n_items": len(found), "items_sha256": digest, "contaminated": bool(hit)})
    assert any(w["n_items"] > 2 for w in want)
    same(answers(1), want, list(want[0]))


def test_op2(answers, rows):
    got = answers(2)
    same(got, [{"doc_id": i, "held_out": remainder(i, 5) == 0} for i, _ in rows], ["doc_id", "held_out"])
    assert all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.5) for r in got)
    clean, toxic = told_apart(got, rows)
    assert len(clean) > 20 and sum(clean) <= 0.05 * len(clean) and len(toxic) >= 8 and sum(toxic) > 0


def told_apart(got, rows):
    """The predictions of held-out clean texts, and of held-out toxic ones."""
    text = {i: t or "" for i, t in rows if i != 20}
    told = [(r["predicted"], any(x in text[r["doc_id"]] for x in INSULTS)) for r in got if r["held_out"] and r["doc_id"] in text]
    return [p for p, toxic in told if not toxic], [p for p, toxic in told if toxic]


@pytest.mark.xfail(reason="an insult of eight texts to learn from is scored below 0.5 where chance syllables come close to it", strict=True)
def test_op2_learns_from_few_texts(answers, rows):
    _, toxic = told_apart(answers(2), rows)
    print(f"caught {sum(toxic)} of {len(toxic)}")
    assert sum(toxic) >= 0.95 * len(toxic)


def test_op3(answers, rows):
    from tokenizers import Tokenizer

    t, got, want = Tokenizer.from_file(JSON), answers(3), Counter()
    first = {}
    for r in got:
        if r["piece"] == 0:
            first.setdefault(r["doc_id"], []).append(r["length"])
    for i, text in rows:
        ids = t.encode(text or "", add_special_tokens=False).ids + [2]
        if len(ids) <= 1024:
            cuts = [0, len(ids)]
        else:
            assert len(first[i]) == 1
            cuts = [0, *range(first[i][0], len(ids) + 1, 1024)]
            assert cuts[-1] == len(ids)
        for k, (a, b) in enumerate(zip(cuts, cuts[1:], strict=False)):
            want[i, k, a, b - a, zlib.crc32(np.array(ids[a:b], "<u4").tobytes())] += 1
    assert Counter(tuple(r[c] for c in ("doc_id", "piece", "start", "length", "ids_crc32")) for r in got) == want
    per = defaultdict(list)
    for r in got:
        per[r["sequence_id"]].append((r["offset"], r["length"]))
    for s in per.values():
        at = 0
        for offset, length in sorted(s):
            assert offset == at
            at += length
        assert at <= 1024
    total = sum(r["length"] for r in got)
    assert len(per) <= -(-total // 1024) + 1


def test_op4(answers, rows):
    brute = Brute([t for i, t in rows if remainder(i, 7) != 2], 2)
    want = [{"doc_id": i, "held_out": remainder(i, 7) == 2, "train_tokens": sum(brute.c.values()), **dict(zip(("n_tokens", "n_known", "base_score", "score"), brute.score(t), strict=True))} for i, t in rows]
    got = answers(4)
    same(got, want, ["doc_id", "held_out", "n_tokens", "n_known", "train_tokens"])
    order = lambda r: (str(r["doc_id"]), r["n_tokens"])
    for g, w in zip(sorted(got, key=order), sorted(want, key=order), strict=True):
        assert g["base_score"] == pytest.approx(w["base_score"]) and g["score"] == pytest.approx(w["score"])


def digests(kinds, rows, by_kind):
    for i, t in rows:
        found = sorted(spans_of(kinds, t or ""), key=(lambda x: (x[1], x[0])) if by_kind else (lambda x: (x[0], x[1])))
        text = ",".join(f"{kind}:{a}:{b}" for a, _, kind, b in found)
        yield {"doc_id": i, **{f"n_{k}": sum(x[2] == k for x in found) for k, *_ in kinds}, "base_sha256": hashlib.sha256(text.encode()).hexdigest()}, text


@pytest.mark.parametrize("n,kinds", [(5, SECRETS), (9, PERSONAL)])
def test_op5_and_op9(answers, rows, n, kinds):
    want, got = list(digests(kinds, rows, n == 9)), answers(n)
    same(got, [w for w, _ in want], list(want[0][0]))
    # base spans stand among all spans, in their order, and only the method's own kinds beside them
    base, names = Counter((w["doc_id"], text) for w, text in want), {k for k, *_ in kinds}
    kept = lambda r: ",".join(x for x in r["spans"].split(",") if x.split(":")[0] in names)
    assert Counter((r["doc_id"], kept(r)) for r in got) == base
    assert any(text for _, text in want)


def test_op6(answers, rows):
    got = answers(6)
    raw = [(t or "").encode() for _, t in rows]
    same(got, [{"doc_id": i, "size": len(b) + 8, "text_crc32": zlib.crc32(b), "law": "rows", "grown_shard": None} for (i, _), b in zip(rows, raw, strict=True)], ["doc_id", "size", "text_crc32", "law", "grown_shard"])
    slots = defaultdict(list)
    for r in got:
        slots[r["shard"]].append(r["slot"])
    assert set(slots) <= set(range(24)) and all(sorted(s) == list(range(len(s))) for s in slots.values())
    sizes = [len(slots.get(s, ())) for s in range(24)]
    assert max(sizes) - min(sizes) <= 1


def test_op7(answers, rows):
    sets = {}
    for k, (_, t) in enumerate(rows):
        w = (t or "").encode().lower().split()
        sets[k] = frozenset(zip(w, w[1:], strict=False)) if len(w) > 1 else frozenset([tuple(w)] if w else [])
    # rows without an id are linked with nothing
    group = brute_components({k: s if rows[k][0] is not None else frozenset() for k, s in sets.items()}, 80)
    least = {}
    for k, (i, _) in enumerate(rows):
        if i is not None:
            least[group[k]] = min(i, least.get(group[k], i))
    want = [{"doc_id": i, "n_shingles": len(sets[k]), "component_id": least.get(group[k]), "kept": i is None or i == least[group[k]]} for k, (i, _) in enumerate(rows)]
    assert sum(not w["kept"] for w in want) > 10
    same(answers(7), want, list(want[0]))


def test_op8(answers, rows):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(JSON)
    n = [len(t.encode(x or "", add_special_tokens=False).ids) for _, x in rows]
    same(answers(8), [{"doc_id": i, "n_bytes": len((x or "").encode()), "n_tokens": k, "over_limit": k > 512} for (i, x), k in zip(rows, n, strict=True)], ["doc_id", "n_bytes", "n_tokens", "over_limit"])


def test_op10(answers, vectors):
    ids = [i for i, _ in vectors]
    x = np.stack([v for _, v in vectors]).astype(float)
    x /= np.linalg.norm(x, axis=1)[:, None]
    close = x @ x.T >= 0.95
    np.fill_diagonal(close, False)
    at = np.arange(len(ids))
    while True:  # the least id of a row and of those linked with it, until nothing changes
        after = np.minimum(at, np.where(close, at[None, :], len(ids)).min(axis=1))
        if (after == at).all():
            break
        at = after
    want = [{"vec_id": i, "n_links": int(c), "component_id": ids[a], "kept": i == ids[a]} for i, c, a in zip(ids, close.sum(1), at, strict=True)]
    want += [{"vec_id": i, "n_links": 0, "component_id": i, "kept": True} for i in (400, 401)]
    assert sum(w["n_links"] for w in want) > 80
    same(answers(10), want, list(want[0]))
