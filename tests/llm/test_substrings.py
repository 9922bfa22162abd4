import hashlib
import random

from chunkgraph.llm import substrings as s

from .helpers import AWKWARD, clashing, docs


def brute(texts, ids=None, w=13):
    ids = ids or list(range(len(texts)))
    words = [(t or "").encode().split() for t in texts]
    first = {}
    for i, x in sorted(zip(ids, words, strict=True)):
        for k in range(len(x) - w + 1):
            first.setdefault(tuple(x[k : k + w]), i)
    out = []
    for i, x in zip(ids, words, strict=True):
        gone = set()
        for k in range(len(x) - w + 1):
            if first[tuple(x[k : k + w])] < i:
                gone.update(range(k, k + w))
        kept = b" ".join(v for k, v in enumerate(x) if k not in gone)
        out.append((i, len(x), len(gone), hashlib.sha256(kept).hexdigest()))
    return sorted(out)


def got(df):
    return sorted((r.doc_id, r.n_words, r.n_removed, r.kept_sha256) for r in s.deduplicate(df).collect())


def test_passages_and_copies(spark):
    rnd = random.Random(4)
    passages = [" ".join(f"p{k}_{i}" for i in range(rnd.choice([12, 13, 14, 40]))) for k in range(6)]
    texts = [t for t in AWKWARD if t is None or len(t) < 9000]
    for _ in range(300):
        parts = [" ".join(f"w{rnd.randrange(40)}" for _ in range(rnd.randrange(60)))]
        parts += rnd.choices(passages, k=rnd.randrange(3))
        rnd.shuffle(parts)
        texts.append(" ".join(parts))
    texts += [texts[-1]] * 3 + ["same " * 40, "same " * 50]
    rnd.shuffle(texts)
    assert got(clashing(docs(spark, texts))) == brute(texts)


def test_hot_passage_takes_the_long_prefix(spark):
    texts = [f"a{i} b{i} " + " ".join(f"p{k}" for k in range(30)) + f" c{i}" for i in range(150)]
    found = s.deduplicate(docs(spark, texts), group=64).collect()
    assert sorted((r.doc_id, r.n_words, r.n_removed, r.kept_sha256) for r in found) == brute(texts)


def test_given_table(spark, small):
    df = spark.read.parquet(f"{small}/documents.parquet")
    rows = df.collect()
    assert got(df) == brute([r.text for r in rows], [r.doc_id for r in rows])


def test_edge_tables(spark):
    assert got(docs(spark, [])) == []
    text = " ".join(f"w{i}" for i in range(20))
    rows = {(r.doc_id, r.n_removed) for r in s.deduplicate(docs(spark, [text, text, text, text + " more"], [None, 4, 4, 4])).collect()}
    assert rows == {(None, 0), (4, 20)}


def test_suffix_array_is_the_order_of_words():
    import numpy as np

    rng = np.random.default_rng(4)
    words = rng.integers(0, 3, 400).astype(np.uint64)
    prefix = np.repeat([0, 1], [180, 200])
    order, common = s.suffix_array(prefix, words, np.arange(380), 13)
    every = [(int(p), tuple(words[k : k + 13].tolist())) for k, p in enumerate(prefix)]
    # all that are not alone, by prefix and words, each with the words that it shares with the one before
    assert {int(k) for k in order} >= {k for k, x in enumerate(every) if every.count(x) > 1}
    assert [every[k] for k in order] == sorted(every[k] for k in order)
    for a, b, n in zip(order, order[1:], common[1:], strict=False):
        shared = next((i for i, (x, y) in enumerate(zip(every[a][1], every[b][1], strict=True)) if x != y), 13) if every[a][0] == every[b][0] else 0
        assert n == shared


def test_groups_over_many_batches(spark):
    """Whatever number of suffixes is sorted at once and however the rows are batched, the result is the same."""
    rnd = random.Random(6)
    passages = [" ".join(f"p{k}_{i}" for i in range(25)) for k in range(8)]
    texts = [" ".join([f"w{rnd.randrange(9)}" for _ in range(rnd.randrange(30))] + rnd.choices(passages, k=2)) for _ in range(80)]
    want = brute(texts)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 7)
    try:
        for group in (20, 90, 100_000):
            found = s.deduplicate(docs(spark, texts), group=group).collect()
            assert sorted((r.doc_id, r.n_words, r.n_removed, r.kept_sha256) for r in found) == want
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


def test_the_least_number_is_an_id(spark):
    text, least = " ".join(f"w{i}" for i in range(20)), -(1 << 63)
    rows = {(r.doc_id, r.n_removed) for r in s.deduplicate(docs(spark, [text, text + " a", text + " b"], [least, 3, 4])).collect()}
    assert rows == {(least, 0), (3, 20), (4, 20)}
