import re

from pyspark.sql import functions as F

from chunkgraph.llm import pii

from .helpers import AWKWARD, clashing, docs

PLAIN = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def brute(text):
    found = []
    for rank, (kind, pattern) in enumerate(PLAIN.items()):
        for m in re.finditer(pattern, text or ""):
            v, d = m.group(), [int(c) for c in m.group() if c in "0123456789"]
            luhn = sum(x if i % 2 == 0 else x * 2 - 9 * (x > 4) for i, x in enumerate(d[::-1])) % 10 == 0
            if kind == "ip" and any(int(p) > 255 for p in v.split(".")) or kind == "card" and not (12 <= len(d) <= 19 and luhn) or kind == "phone" and not 9 <= len(d) <= 15:
                continue
            found.append((m.start(), rank, f"{kind}:{m.start()}:{m.end()}"))
    return ",".join(x[2] for x in sorted(found))


CASES = [
    *AWKWARD[:7],
    "é😀 a@b.c_d@e.f mail: x.y+z@host-1.co.uk, bad@host and @a.b",
    "1.2.3.4 1.2.3.4.5.6.7.8 300.1.1.1 001.02.003.255 1.2.3",
    "4111 1111 1111 1111, 4111-1111-1111-1112 4111 1111 1111 1111 4111 5500005555555559x378282246310005",
    "+1 (017) 555-7713. +49 30 123 +1-2 ++1 222 333 4444 (x) +9 " + "1" * 20,
    "1" * 30_000 + " a" * 10,
    "a" * 30_000 + "@x.yy" + ".z" * 20_000,
    "1 " * 20_000,
    "tel +1 200 300 4000 ip 10.0.0.1 mail q@w.ee " * 30,
]


def test_base_spans_equal_plain_regular_expressions(spark):
    got = {r.doc_id: r for r in pii.find_spans(clashing(docs(spark, CASES))).withColumns({"b": pii.spans_string(F.col("base")), "s": pii.spans_string(F.col("spans"))}).collect()}
    assert {i: r.b for i, r in got.items()} == {i: brute(t) for i, t in enumerate(CASES)}
    assert all(set(filter(None, r.b.split(","))) <= set(r.s.split(",")) for r in got.values())


def test_disclosive_terms(spark):
    filler = [f"plain text number{i} with common words only" for i in range(60)]
    # Zorbax stands near one address in four different texts and nowhere else; "with" is everywhere
    holding = [f"note {c} Zorbax writes with boss@corp.example today about {c}{c}" for c in "abcd"]
    texts = [*filler, *holding, holding[0], "they met Zorbax with others"]
    got = {r.doc_id: r.s for r in pii.find_spans(docs(spark, texts)).withColumn("s", pii.spans_string(F.col("spans"))).collect()}
    assert "name:7:13" in got[60] and "name:7:13" in got[64]
    assert got[65] == "name:9:15"
    assert all(got[i] == "" for i in range(60))
    clean = {r.doc_id: r.text for r in pii.sanitise(docs(spark, texts)).collect()}
    assert clean[65] == "they met [NAME] with others" and clean[3] == texts[3]
    assert "boss@corp.example" not in clean[61] and "[EMAIL]" in clean[61]


def test_sanitise_keeps_rows_and_columns(spark):
    df = clashing(docs(spark, [*CASES, CASES[-1]], [*range(len(CASES)), 3]))
    out = pii.sanitise(df)
    assert out.columns == df.columns and out.count() == df.count()
    assert out.where("doc_id = 0 and text is null").count() == 1
    assert pii.sanitise(docs(spark, [])).count() == 0


def test_terms_far_from_the_entity_are_disclosive(spark):
    filler = [f"plain text number{i} with common words only" for i in range(60)]
    # the name heads the text and the address ends it; the words between are everywhere
    between = " ".join(["plain text with common words only"] * 5)
    holding = [f"Zorbax {between} {c} mail boss@corp.example" for c in "abcd"]
    texts = [*filler, *holding, "they met Zorbax with others", "boss corp"]
    got = {r.doc_id: r.s for r in pii.find_spans(docs(spark, texts)).withColumn("s", pii.spans_string(F.col("spans"))).collect()}
    assert all("name:0:6" in got[i] for i in range(60, 64))
    assert got[64] == "name:9:15"
    # parts of the address are no terms beside it
    assert got[65] == "" and all(got[i] == "" for i in range(60))


def test_disclosure_equals_brute_force(spark):
    """Pairs of term and entity by counting over the distinct texts, and their spans."""
    import math
    import random

    rnd = random.Random(4)
    mails = [f"user{i}@site{i % 3}.org" for i in range(6)]
    texts = []
    for i in range(120):
        of = rnd.sample(range(6), rnd.choice([0, 0, 1, 1, 2]))
        part = [mails[k].upper() if rnd.random() < 0.2 else mails[k] for k in of] + [f"Secret{k}" for k in of if rnd.random() < 0.9] + [f"w{rnd.randrange(12)}" for _ in range(5)]
        rnd.shuffle(part)
        texts.append(" ".join(part))
    texts += texts[:9]
    distinct = sorted(set(texts))
    word = re.compile(r"[^\W_]+")
    entities = {t: {m.group().lower() for m in re.finditer(PLAIN["email"], t)} for t in distinct}
    outside = {t: set(word.findall(re.sub(PLAIN["email"], " ", t).lower())) for t in distinct}
    held = {t: set(word.findall(t.lower())) for t in distinct}
    n, want = len(distinct), set()
    for e in {e for t in distinct for e in entities[t]}:
        of, parts = [t for t in distinct if e in entities[t]], set(word.findall(e))
        for term in {w for t in of for w in held[t]}:
            n_et = sum(term in (held[t] if term not in parts else outside[t]) for t in of)
            n_t = sum(term in held[t] for t in distinct)
            if len(of) >= 3 and n_et >= 3 and math.log(n * n_et / (len(of) * n_t)) >= 0.9 * math.log(n / len(of)):
                want.add(term)
    got = pii.find_spans(docs(spark, texts)).collect()
    found = {s.value.lower() for r in got for s in r.spans if s.rank == 4}
    assert found == want and any(w.startswith("secret") for w in want)
    for r in got:
        spans = [(m.start(), m.end()) for m in re.finditer(PLAIN["email"], texts[r.doc_id])]
        extra = [(m.start(), m.end()) for m in word.finditer(texts[r.doc_id]) if m.group().lower() in want and all(m.end() <= a or m.start() >= b for a, b in spans)]
        assert [(s.start, s.end) for s in r.spans] == sorted(spans + extra)


def test_texts_rich_in_data_take_time_in_proportion(spark):
    """A megabyte of addresses, and a text of many disclosive words."""
    import time

    rich = "\n".join(f"person{i:05d}.name@department{i % 7}.example.com wrote" for i in range(20_000))
    words = [f"Rare{i:05d}" for i in range(15_000)]
    long = [" ".join([*words, "boss@corp.example", str(k)]) for k in range(3)]
    filler = [f"plain text number{i}" for i in range(40)]
    began = time.perf_counter()
    out = {r.doc_id: r.text for r in pii.sanitise(docs(spark, [rich, *long, *filler])).collect()}
    assert time.perf_counter() - began < 60
    assert out[0] == "\n".join(["[EMAIL] wrote"] * 20_000)
    assert out[1] == " ".join([*["[NAME]"] * 15_000, "[EMAIL]", "0"])


def test_pieces_at_block_borders(spark):
    text = "é😀" * 5000
    spans = [(0, 1), (4095, 4097), (4096, 4096), (8192, 8193), (9999, 10000)]
    df = spark.createDataFrame([(text, [(a, 0, "email", b, text[a:b]) for a, b in spans])], f"text string, spans {pii.SPANS}")
    got = df.select(F.array_join(pii.pieces_between(F.col("text"), F.col("spans")), "|").alias("x")).first().x
    assert got == "|".join(["", text[1:4095], "", text[4097:8192], text[8193:9999], ""])


def test_columns_may_have_any_name(spark):
    df = docs(spark, ["mail boss@corp.example", "none"])
    for name in ("_id", "_key", "_found_spans", "_digest", "of_id", "OF_KEY", "key", "found", "text_key", "base", "extra", "id"):
        df = df.withColumn(name, F.lit(f"own {name}"))
    out = pii.sanitise(df).orderBy("doc_id").collect()
    assert [r.text for r in out] == ["mail [EMAIL]", "none"] and out[0]["_digest"] == "own _digest" and out[1]["found"] == "own found"
    assert pii.sanitise(df).columns == df.columns
