import random

import numpy as np

from chunkgraph.llm import decontaminate as d

from .helpers import AWKWARD, clashing, docs


def table(spark, texts, ids=None):
    return clashing(spark.createDataFrame([(i, t) for i, t in zip(ids or range(len(texts)), texts, strict=True)], "item_id long, text string"))


def distance(a, b):
    """Least edits that turn ``a`` into a part of ``b``."""
    row = np.zeros(len(b) + 1, int)
    for i, c in enumerate(a):
        new = [i + 1]
        for j, e in enumerate(b):
            new.append(min(row[j] + (c != e), row[j + 1] + 1, new[j] + 1))
        row = np.array(new)
    return int(row.min())


def test_finds_what_full_alignment_finds(spark):
    rnd = random.Random(6)
    letters = "abcde é\n"
    word = lambda n: "".join(rnd.choice(letters) for _ in range(n))
    items = [word(rnd.randrange(30, 120)) for _ in range(12)] + ["short", "", None, "tiny é"]
    texts = list(AWKWARD[:7])
    for _ in range(60):
        item = list(rnd.choice(items[:12]))
        for _ in range(rnd.randrange(0, 8)):
            k = rnd.randrange(len(item))
            item[k : k + rnd.randrange(2)] = rnd.choice(["", "z", "zz"])
        texts.append(word(rnd.randrange(60)) + "".join(item) + word(rnd.randrange(60)))
    texts += ["has short inside", "SHORT", "a tiny É"]
    got = {(r.doc_id, r.item_id): r for r in d.find_leaks(clashing(docs(spark, texts)), table(spark, items), block_chars=200).collect()}
    want = {}
    for i, t in enumerate(texts):
        for j, p in enumerate(items):
            if p and t:
                k = distance(d.normal(p), d.normal(t))
                if k <= d.allowed_edits(len(p)):
                    want[i, j] = k
    assert {key: r.edits for key, r in got.items()} == want
    for (i, j), r in got.items():
        part = d.normal(texts[i])[r.start : r.end]
        assert distance(d.normal(items[j]), part) == r.edits


def test_given_tables(spark, small):
    documents, benchmark = spark.read.parquet(f"{small}/documents.parquet"), spark.read.parquet(f"{small}/benchmark.parquet")
    got = {(r.doc_id, r.item_id) for r in d.find_leaks(documents, benchmark).where("edits = 0").collect()}
    items = [(b.item_id, d.normal(b.text)) for b in benchmark.collect()]
    assert got == {(r.doc_id, i) for r in documents.collect() for i, t in items if t in d.normal(r.text)}
    clean = d.remove_leaking(documents, benchmark)
    assert clean.columns == documents.columns and clean.count() == documents.count() - len({i for i, _ in got})


def test_edge_tables(spark):
    one = docs(spark, ["abc def ghi jkl mno", None])
    assert d.find_leaks(one, table(spark, [])).count() == 0
    assert d.find_leaks(docs(spark, []), table(spark, ["abc def ghi jkl"])).count() == 0
    assert d.remove_leaking(docs(spark, ["abc def ghi jkl mno", "clean"], [None, 1]), table(spark, ["def ghi jkl"])).count() == 1


def test_equals_full_alignment_where_grams_repeat():
    """Ruled lines, periods and stock phrases, with every q-gram counted as too frequent, or some, or none."""
    rnd = random.Random(8)
    unit = lambda: rnd.choice(["-", "ab", "- ", "xyz", "=", "the cat sat on "]) * rnd.randrange(2, 40)
    items = [(i, "".join(unit() for _ in range(rnd.randrange(1, 4)))[: rnd.randrange(12, 160)]) for i in range(30)]
    texts = []
    for _ in range(20):
        base = list(rnd.choice(items)[1])
        for _ in range(rnd.randrange(0, 9)):
            k = rnd.randrange(len(base) + 1)
            base[k : k + rnd.randrange(2)] = rnd.choice(["", "q", "-"])
        texts.append(unit() + "".join(base) + unit())
    want = {(t, i): distance(p, x) for t, x in enumerate(texts) for i, p in items if distance(p, x) <= d.allowed_edits(len(p))}
    for often in (0, 3, 1000):
        index = d.PassageIndex(items, often=often)
        found = {(t, i): (e, x, y) for t, i, x, y, e, _ in index.search(texts)}
        assert {key: v[0] for key, v in found.items()} == want
        assert all(distance(dict(items)[i], texts[t][x:y]) == e for (t, i), (e, x, y) in found.items())
    assert want


def test_hits_in_slices_and_texts_in_parts(monkeypatch):
    rnd = random.Random(9)
    word = lambda n: "".join(rnd.choice("abcd ") for _ in range(n))
    items = [(i, word(rnd.randrange(30, 90))) for i in range(20)]
    texts = [word(400) + items[k][1] + word(700) + items[k + 1][1][:-2] + word(5) for k in range(0, 18, 2)]
    index = d.PassageIndex(items)
    want = [(t, i, e) for t, i, _, _, e, _ in index.search(texts)]
    assert len(want) >= 18
    for name, value in (("HITS", 7), ("PART_CHARS", 300), ("WIDE", 4)):
        monkeypatch.setattr(d, name, value)
        assert [(t, i, e) for t, i, _, _, e, _ in index.search(texts)] == want


def test_alignment_stays_in_its_band():
    pattern, text = d.points("abcdefghij" * 3), d.points("zzzz" + "abcdefghij" * 3 + "abcdefghij" * 3)
    assert d.best_alignment(pattern, text, 2, 4, 4) == (0, 4, 34)
    assert d.best_alignment(pattern, text, 2, 13, 15) == (0, 14, 44)
    assert d.best_alignment(pattern, text, 2, 6, 11) is None


def test_ruled_lines_stay_cheap():
    """100,000 dashes against 200 passages that each hold a ruled line, and 200 of dashes alone."""
    import resource
    import time

    rnd = random.Random(10)
    word = lambda n: "".join(rnd.choice("abcdefgh ") for _ in range(n))
    items = [(i, word(60) + "-" * 40 + word(60)) for i in range(200)] + [(200 + i, "-" * (40 + i)) for i in range(200)]
    index = d.PassageIndex(items)
    before, began = resource.getrusage(resource.RUSAGE_SELF).ru_maxrss, time.process_time()
    found = {i for _, i, _, _, e, _ in index.search(["-" * 100_000]) if e == 0}
    assert found == set(range(200, 400))
    assert time.process_time() - began < 30 and resource.getrusage(resource.RUSAGE_SELF).ru_maxrss - before < 300 << 10


def test_kept_columns_may_have_any_name(spark):
    df = docs(spark, ["abc def ghi jkl mno", "clean"]).selectExpr("*", "1 as _leak", "2 as leak", "3 as LEAK_", "4 as item_id")
    assert [r.doc_id for r in d.remove_leaking(df, table(spark, ["def ghi jkl"])).collect()] == [1]
