import hashlib
import random
from collections import Counter

from pyspark.sql import functions as F

from chunkgraph.llm import fingerprints as f

from .helpers import AWKWARD, clashing, docs


def jaccard(a, b):
    def terms(t):
        w = t.split()
        return Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else Counter([tuple(w)] if w else [])

    x, y = terms(a), terms(b)
    return 1.0 if not x and not y else sum((x & y).values()) / sum((x | y).values())


def run(df):
    return f.fingerprints(df).withColumns({"near_edited": f.likeness(F.col("signature"), F.col("edited_signature")), "near_next": f.likeness(F.col("signature"), F.col("next_signature"))}).collect()


def test_next_document_and_edit(spark):
    ids = [(i * 7919) % 100_003 for i in range(2000)]
    texts = [f"doc {i} " + "ab cd ef é😀 " * (i % 7) for i in ids]
    got = {r.doc_id: r for r in f.fingerprints(docs(spark, texts, ids)).collect()}
    order = sorted(zip(ids, texts, strict=True))
    assert len(got) == len(ids)
    for k, (i, t) in enumerate(order):
        n, following = len(t) // 2, order[(k + 1) % len(order)][1]
        assert got[i].edited == t[: len(t) - n] + following[:n]


def test_awkward(spark):
    rows = run(clashing(docs(spark, AWKWARD)))
    assert len(rows) == len(AWKWARD)
    by = {r.doc_id: r for r in rows}
    assert by[4].signature == by[5].signature and by[0].signature == by[1].signature == by[2].signature == []
    assert by[4].near_next == 1.0
    assert run(docs(spark, [])) == []
    (one,) = run(docs(spark, ["a b c d e f g h"]))
    assert one.near_next == 1.0
    twice = run(docs(spark, ["x y", "x y", None], [None, None, 3]))
    assert len(twice) == 3


def test_collision_rate_is_generalised_jaccard(spark):
    rnd = random.Random(5)
    texts = []
    for _ in range(60):
        base = [f"w{rnd.randrange(10**6)}" for _ in range(400)]
        line = " ".join(base[:9]) + " "
        keep = rnd.randrange(400)
        texts += [line * rnd.randrange(1, 12) + " ".join(base), line * rnd.randrange(1, 12) + " ".join([*base[:keep], *(f"v{rnd.randrange(10**6)}" for _ in range(400 - keep))])]
    rows = {r.doc_id: r for r in run(docs(spark, texts))}
    errors = [rows[i].near_next - jaccard(texts[i], texts[i + 1]) for i in range(0, len(texts), 2)]
    assert abs(sum(errors) / len(errors)) < 0.02
    assert sum(e * e for e in errors) / len(errors) < 0.06**2
    assert hashlib.sha256(b"").hexdigest()


def test_uneven_weights(spark):
    rnd = random.Random(11)

    def words(n):
        return " ".join(f"w{rnd.randrange(10**9)}" for _ in range(n))

    # one shared shingle of great weight beside shingles of weight 1 that only one side has, and the reverse
    for heavy, lighter, others, shared in ((1000, 1000, 300, 0), (500, 500, 100, 0), (500, 100, 0, 0), (600, 20, 50, 300), (0, 0, 200, 200)):
        texts = []
        for _ in range(20):
            word, both = f"h{rnd.randrange(10**9)} ", words(shared)
            texts += [f"{word * (w + 4 if w else 0)}{both} {words(others)}" for w in (heavy, lighter)]
        rows = {r.doc_id: r for r in run(docs(spark, texts))}
        errors = [rows[i].near_next - jaccard(texts[i], texts[i + 1]) for i in range(0, len(texts), 2)]
        assert abs(sum(errors) / len(errors)) < 0.03
        assert sum(e * e for e in errors) / len(errors) < 0.07**2


def test_order_of_any_ids(spark, monkeypatch):
    """Ids far from all others, at the ends of 64 bits, and missing ones; no range holds most of the rows."""
    monkeypatch.setattr(f, "BUCKET_ROWS", 8)
    for extra in ([], [-(1 << 63)], [-(1 << 63), (1 << 63) - 1, (1 << 63) - 2], [None, None, 1 << 62]):
        ids = [*range(1000, 1600), *extra]
        texts = [f"text {k} of {i}" for k, i in enumerate(ids)]
        df = docs(spark, texts, ids)
        got = {r.text: r.edited for r in f.fingerprints(df.repartition(3)).collect()}
        tie = {r.text: r.h for r in df.select("text", F.xxhash64("text", f.signature(F.col("text"))).alias("h")).collect()}
        order = sorted(zip(ids, texts, strict=True), key=lambda x: (x[0] is not None, x[0] or 0, tie[x[1]]))
        for k, (_, t) in enumerate(order):
            half, following = len(t) // 2, order[(k + 1) % len(order)][1]
            assert got[t] == t[: len(t) - half] + following[:half]
        firsts, cuts = f.id_ranges(df, 8)
        assert firsts.count() > 600 / 8 / 4 and len(cuts) <= 3
