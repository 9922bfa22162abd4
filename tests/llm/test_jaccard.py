import random

import numpy as np

from chunkgraph.llm import jaccard as j
from chunkgraph.operators.components import UnionFind

from .helpers import AWKWARD, clashing, docs


def sets_of(texts):
    out = []
    for t in texts:
        w = (t or "").encode().lower().split()
        out.append({tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set())
    return out


def brute(texts, ids=None):
    ids = ids or list(range(len(texts)))
    sets, held = sets_of(texts), UnionFind()
    for i in ids:
        held.find(i)
    for x in range(len(texts)):
        for y in range(x):
            if sets[x] and sets[y] and 5 * min(len(sets[x]), len(sets[y])) >= 4 * max(len(sets[x]), len(sets[y])):
                o = len(sets[x] & sets[y])
                if 100 * o >= 80 * (len(sets[x]) + len(sets[y]) - o):
                    held.union(ids[x], ids[y])
    return sorted((i, len(s), held.find(i)) for i, s in zip(ids, sets, strict=True))


def got(df):
    return sorted((r.doc_id, r.n_shingles, r.component_id) for r in j.jaccard_components(df).collect())


def noisy(rnd, words, rate):
    return " ".join(f"n{rnd.randrange(10**6)}" if rnd.random() < rate else w for w in words)


def test_random_copies(spark):
    rnd = random.Random(1)
    texts = list(AWKWARD)
    passage = " ".join(f"p{i}" for i in range(60))
    for g in range(25):
        base = [f"w{g}_{i}" for i in range(rnd.randrange(5, 300))]
        for _ in range(rnd.randrange(1, 9)):
            texts.append(noisy(rnd, base, rnd.choice([0, 0, 0.005, 0.01, 0.03, 0.06])) + (" " + passage if rnd.random() < 0.5 else ""))
    rnd.shuffle(texts)
    assert got(clashing(docs(spark, texts))) == brute(texts)


def test_chain_and_hot_group(spark):
    rnd = random.Random(2)
    base = [f"w{i}" for i in range(120)]
    chain = []
    for k in range(30):  # each like the one before, ends unlike
        base = base[3:] + [f"x{k}_{i}" for i in range(3)]
        chain.append(" ".join(base))
    hot = [noisy(rnd, [f"h{i}" for i in range(80)], 0.008) for _ in range(700)]
    texts = chain + hot
    rnd.shuffle(texts)
    assert got(docs(spark, texts)) == brute(texts)


def test_edge_tables(spark):
    assert got(docs(spark, [])) == []
    assert got(docs(spark, ["A b", "a B", None, ""])) == [(0, 1, 0), (1, 1, 0), (2, 0, 2), (3, 0, 3)]
    twice = j.jaccard_components(docs(spark, ["a b c d e f", "a b c d e f", "x y"], [4, 4, None])).collect()
    assert sorted((r.doc_id or -1, r.component_id or -1) for r in twice) == [(-1, -1), (4, 4), (4, 4)]


def test_given_table(spark, small):
    df = spark.read.parquet(f"{small}/documents.parquet")
    rows = df.orderBy("doc_id").collect()
    assert got(df) == brute([r.text for r in rows], [r.doc_id for r in rows])


def test_tree_finds_what_pairs_find():
    rng = np.random.default_rng(3)
    universe = np.sort(rng.integers(0, 1 << 63, 400).astype(np.uint64))
    sets = [np.sort(rng.choice(universe[: rng.integers(20, 400)], rng.integers(5, 20), replace=False)) for _ in range(60)]
    sets += [np.sort(np.concatenate([np.delete(s, 0), universe[-1:]])) for s in sets]
    for t in (50, 80, 100):
        for p in sets[::5]:
            want = {(k, len(np.intersect1d(p, s))) for k, s in enumerate(sets) if j.linked(len(np.intersect1d(p, s)), len(p), len(s), t)}
            assert set(j.PrefixTree(list(range(len(sets))), sets).search(p, t, block=3)) == want


def test_any_ids_and_rows_without_id(spark):
    """A row without id equals others but connects nothing; the least 64-bit number is an id as any other."""
    least, texts = -(1 << 63), [f"w{k} " * 3 + " ".join(f"v{k}{i}" for i in range(9)) for k in range(3)]
    rows = [(texts[0], 5), (texts[0], None), (texts[1], None), (texts[1], 6), (texts[2], least), (texts[2], 7), (None, None)]
    found = j.jaccard_components(docs(spark, [t for t, _ in rows], [i for _, i in rows])).collect()
    size = len(sets_of(texts)[0])
    assert sorted(((r.doc_id, r.n_shingles, r.component_id) for r in found), key=str) == sorted([(5, size, 5), (None, size, None), (None, size, None), (6, size, 6), (least, size, least), (7, size, least), (None, 0, None)], key=str)
