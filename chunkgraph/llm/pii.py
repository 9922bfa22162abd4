"""Personal data: patterns, and information-theoretic sanitisation of what reveals them, in DataFrame functions only.

Patterns find e-mail addresses, IP addresses, payment cards and telephone numbers; these values are the protected
entities. A term anywhere in a text that holds an entity may reveal it. Over the distinct texts of the corpus, with n
texts, n_e of them holding entity e, n_t holding term t and n_et holding t and e (t not only as a part of e), the information that t gives
about e is PMI = ln(n n_et / (n_e n_t)) and all there is to know is IC = ln(n / n_e). A term whose PMI reaches
``THRESHOLD`` of IC for some entity is disclosive: wherever it occurs it is generalised (numbers, names) or removed.
Estimates need ``SUPPORT`` distinct texts with the pair; equal texts count once.

All counts cover all documents. Null text is the empty text; repeated rows are judged each; extra columns, whatever
their names, are kept by ``sanitise`` and ignored by ``find_spans``; an empty table gives no rows. Work on a text grows
with its length (times the logarithm of the number of its words): places are running sums, taken in blocks; pieces are
cut from blocks of the text; spans, words and terms are matched by merging sorted lists. A very long text is one row in
memory.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chunkgraph.llm._common import bounded, fresh_name, unaligned
from chunkgraph.storage import stored

KINDS = ("email", "ip", "card", "phone")
#: Possessive repeats do not backtrack and need no stack; \G lets a match start where the last one ended.
PATTERNS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[ -]?[0-9])++",
    "phone": r"\+[0-9][ ().0-9-]+[0-9]",
}
#: What a text must hold for a pattern to be tried.
HINTS = {"email": "@", "ip": ".", "card": None, "phone": "+"}
IP_PART = r"^0*(?:[0-9]{1,2}|1[0-9]{2}|2[0-4][0-9]|25[0-5])$"
WORD = r"[\p{L}\p{N}]+"
NOT_WORD = r"[^\p{L}\p{N}]+"

SUPPORT = 3
THRESHOLD = 0.9

SPAN = "struct<start:int,rank:int,kind:string,end:int,value:string>"
SPANS = f"array<{SPAN}>"
NO_SPANS = f"cast(array() as {SPANS})"
MINIMUM = -(1 << 31) + 1
#: Elements of a block of a running sum, and code points of a block that pieces are cut from.
RUN, BLOCK = 128, 4096


def luhn(digits: Column) -> Column:
    """Whether a string of digits passes the Luhn check."""
    values = F.reverse(F.filter(F.split(digits, ""), lambda d: d != ""))
    doubled = F.transform(values, lambda d, i: F.when(i % 2 == 0, d.cast("int")).otherwise(d.cast("int") * 2 - F.when(d.cast("int") > 4, 9).otherwise(0)))
    return F.aggregate(doubled, F.lit(0), lambda a, d: a + d) % 10 == 0


def digits_of(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def valid(kind: str, value: Column) -> Column:
    if kind == "ip":
        return F.forall(F.split(value, r"\."), lambda p: p.rlike(IP_PART))
    if kind == "card":
        return F.length(digits_of(value)).between(12, 19) & luhn(digits_of(value))
    if kind == "phone":
        return F.length(digits_of(value)).between(9, 15)
    return F.lit(True)


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of a value that is computed once."""
    return F.transform(F.array(value), body)[0]


def running(values: Column, merge: Callable[[Column, Column], Column], zero: int = 0) -> Column:
    """For each of a list of ints ``merge`` of it and all before it. An aggregate copies its state at each step, so states are short: blocks, then totals of blocks."""
    first = F.lit(zero).cast("int")

    def states(items: Column, start: Column) -> Column:
        return F.aggregate(items, F.array(start), lambda acc, x: F.concat(acc, F.array(merge(F.element_at(acc, -1), x))))

    def of(values: Column) -> Column:
        blocks = F.transform(F.sequence(F.lit(0), F.floor((F.size(values) - 1) / RUN).cast("int")), lambda c: F.slice(values, c * RUN + 1, F.lit(RUN)))
        return let(blocks, lambda bs: let(states(F.transform(bs, lambda b: F.aggregate(b, first, merge)), first), lambda starts: F.flatten(F.transform(bs, lambda b, c: F.slice(states(b, F.get(starts, c)), 2, RUN)))))

    return let(values, lambda v: F.when(F.size(v) > 0, of(v)).otherwise(F.expr("cast(array() as array<int>)")))


def total(values: Column) -> Column:
    return running(values, lambda a, b: a + b)


def greatest(values: Column) -> Column:
    return running(values, lambda a, b: F.greatest(a, b), -1)


def located(text: Column, pattern: str, keep, rank: int, kind: str) -> Column:
    """Spans of the matches that ``keep`` accepts, in code points; the lengths of matches and of the pieces between them give places."""

    def of(found: Column) -> Column:
        matches, gaps = found["matches"], found["gaps"]
        ends = total(F.transform(gaps, lambda g, i: g + F.coalesce(F.length(F.get(matches, i)), F.lit(0))))
        spans = let(ends, lambda ends: F.transform(matches, lambda v, i: F.struct((F.get(ends, i) - F.length(v)).alias("start"), F.lit(rank).alias("rank"), F.lit(kind).alias("kind"), F.get(ends, i).alias("end"), v.alias("value"))))
        return F.filter(spans, lambda s: keep(s["value"])).cast(SPANS)

    return let(F.struct(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)).alias("matches"), F.transform(F.split(text, pattern, -1), lambda g: F.length(g)).alias("gaps")), of)


def cut_blocks(text: Column) -> Column:
    """The text in blocks of ``BLOCK`` code points."""
    return F.regexp_extract_all(text, F.lit(f"(?s).{{1,{BLOCK}}}"), F.lit(0))


def piece(blocks: Column, start: Column, end: Column) -> Column:
    """Code points from ``start`` to ``end`` of a text cut into blocks; none where ``end`` is not beyond ``start``."""
    first, last = F.floor(start / BLOCK).cast("int"), F.floor((end - 1) / BLOCK).cast("int")
    from_, to = start - first * BLOCK, end - last * BLOCK
    within = F.substring(F.get(blocks, first), from_ + 1, end - start)
    between = F.array_join(F.slice(blocks, first + 2, F.greatest(F.lit(0), last - first - 1)), "")
    across = F.concat(F.substring(F.get(blocks, first), from_ + 1, F.lit(BLOCK)), between, F.substring(F.get(blocks, last), F.lit(1), to))
    return F.when(end <= start, "").when(first == last, within).otherwise(across)


def apart(found: Column, base: Column) -> Column:
    """The spans of ``found`` that overlap none of ``base``: in order of start, none before reaches into it and the next starts beyond it."""
    extra = lambda x: x["rank"] >= len(KINDS)

    def of(every: Column) -> Column:
        n = F.size(every)
        before = greatest(F.transform(every, lambda x: F.when(extra(x), F.lit(-1)).otherwise(x["end"])))
        # starts of what follows, from the end: the nearest is the least, so the greatest of the negative ones
        after = running(F.transform(F.reverse(every), lambda x: F.when(extra(x), F.lit(MINIMUM)).otherwise(-x["start"])), lambda a, b: F.greatest(a, b), MINIMUM)
        return let(F.struct(before.alias("before"), after.alias("after")), lambda m: F.filter(every, lambda x, i: extra(x) & (F.get(m["before"], i) <= x["start"]) & (-F.get(m["after"], n - 1 - i) >= x["end"])))

    return let(F.sort_array(F.concat(base, found)), of)


def base_spans(text: Column) -> Column:
    """All pattern spans, by start and kind."""
    found = []
    for rank, kind in enumerate(KINDS):
        # a quick test first: most texts have no match
        likely = text.rlike(PATTERNS[kind]) if HINTS[kind] is None else F.contains(text, F.lit(HINTS[kind])) & text.rlike(PATTERNS[kind])
        found.append(F.when(likely, located(text, PATTERNS[kind], lambda v, k=kind: valid(k, v), rank, kind)).otherwise(F.expr(NO_SPANS)))
    return F.sort_array(F.concat(*found))


def spans_string(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def words(part: Column) -> Column:
    """The distinct words of a string in lower case."""
    return F.array_distinct(F.filter(F.split(F.lower(part), NOT_WORD), lambda w: w != ""))


def pieces_between(text: Column, spans: Column, mark=None) -> Column:
    """The pieces of a text outside spans (in order of their start), each followed by ``mark`` (of a span, whether a span before reaches into it)."""

    def of(held: Column) -> Column:
        blocks, at = held["blocks"], lambda i: F.coalesce(F.get(held["ends"], i - 1), F.lit(0))
        between = lambda s, i: piece(blocks, at(i), s["start"])
        pieces = F.transform(spans, between if mark is None else lambda s, i: F.concat(between(s, i), mark(s, s["start"] < at(i))))
        return F.concat(pieces, F.array(piece(blocks, at(F.size(spans)), F.length(text))))

    return let(F.struct(cut_blocks(text).alias("blocks"), greatest(F.transform(spans, lambda s: s["end"])).alias("ends")), of)


def near_terms(text: Column, spans: Column) -> Column:
    """struct<entities, outside, inside>: distinct entities, words outside all spans and words in spans only; null without spans."""
    outside = words(F.array_join(pieces_between(text, spans), " "))
    inside = words(F.array_join(F.transform(spans, lambda s: s["value"]), " "))
    entities = F.array_distinct(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], F.lower(s["value"]))))
    return F.when(F.size(spans) > 0, F.struct(entities.alias("entities"), outside.alias("outside"), F.array_except(inside, outside).alias("inside")))


def disclosive_terms(texts: DataFrame, base: DataFrame, support: int = SUPPORT, threshold: float = THRESHOLD) -> tuple[DataFrame, DataFrame]:
    """(term, entity, disclosure) of disclosive pairs, and (text_key, term) of the texts that hold candidate terms.

    ``texts``: text_key, text of all documents; ``base``: text_key and near of all documents.
    """
    each = base.where("near is not null").select("text_key", "near.*").dropDuplicates(["text_key"])
    marked = lambda c, out: F.transform(c, lambda w: F.struct(w.alias("term"), F.lit(out).alias("outside")))
    terms = stored(each.select("text_key", F.explode(F.concat(marked("outside", True), marked("inside", False))).alias("x")).select("text_key", "x.*"), "pii-pairs")
    entities = stored(each.select("text_key", F.explode("entities").alias("entity")), "pii-entities")
    total = float(base.select("text_key").distinct().count())
    ic = F.ln(F.lit(total) / F.col("n_e"))
    pmi = lambda n_t: F.ln(F.col("n_et") * total / (F.col("n_e") * F.col(n_t)))
    supported = stored(entities.groupBy("entity").agg(F.count("*").alias("n_e")).where((F.col("n_e") >= support) & (ic > 0)), "pii-supported")
    # a pair is in no more texts than its term or its entity is, and a term in at least as many as it shares with any
    # entity: a term in more of these than this reaches the threshold with no entity of n_e texts
    most = lambda n_e: F.pow(n_e, F.lit(threshold)) * total ** (1 - threshold) * (1 + 1e-9)
    greatest = float(supported.agg(F.max("n_e")).first()[0] or 0)
    rare = terms.groupBy("term").agg(F.count("*").alias("n_near")).where((F.col("n_near") >= support) & (F.col("n_near") <= most(F.lit(greatest))))
    rare = stored(rare.select(unaligned("term").alias("term"), "n_near"), "pii-rare")
    pairs = entities.join(bounded(supported), "entity").join(terms.join(bounded(rare), "term"), "text_key")
    own = F.array_contains(F.split(F.regexp_replace("entity", "^[a-z]+:", ""), NOT_WORD), F.col("term"))
    pairs = pairs.where((F.col("n_near") <= most(F.col("n_e"))) & (F.col("outside") | ~own))
    joint = pairs.groupBy("entity", "term", "n_e", "n_near").agg(F.count("*").alias("n_et")).where(F.col("n_et") >= support)
    joint = stored(joint.where(pmi("n_near") >= threshold * ic).select("entity", "term", "n_et", "n_e"), "pii-joint")
    candidates = joint.select("term").distinct()
    held = texts.select("text_key", F.explode(F.array_distinct(F.split(F.lower("text"), NOT_WORD))).alias("term"))
    held = stored(held.join(bounded(candidates), "term", "left_semi").distinct(), "pii-held")
    frequency = held.groupBy("term").agg(F.count("*").alias("n_t"))
    scored = joint.join(frequency, "term").withColumn("disclosure", pmi("n_t") / ic)
    return scored.where((ic > 0) & (F.col("disclosure") >= threshold)).select("term", "entity", "disclosure"), held


def generalised(value: Column) -> Column:
    """Kind of a term span: numbers and names are generalised, other terms removed."""
    return F.when(value.rlike(r"^\p{N}+$"), "number").when(value.rlike(r"^\p{Lu}"), "name").otherwise("term")


def find_spans(docs: DataFrame, support: int = SUPPORT, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, text_key, base (pattern spans) and spans (those and the disclosive terms that do not overlap them)."""
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_key().alias("text_key"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    spanned = texts.withColumn("base", base_spans(F.col("text")))
    base = stored(spanned.select("doc_id", "text_key", "base", near_terms(F.col("text"), F.col("base")).alias("near")), "pii-base")
    pairs, held = disclosive_terms(texts, base, support, threshold)
    terms = held.join(pairs.select("term").distinct(), "term", "left_semi").groupBy("text_key").agg(F.collect_set("term").alias("terms"))
    terms = stored(terms.select(unaligned("text_key").alias("text_key"), "terms"), "pii-terms")
    found = texts.join(bounded(terms), "text_key").select(F.col("doc_id").alias("id"), F.col("text_key").alias("key"), occurrences(F.col("text"), F.col("terms")).alias("extra")).dropDuplicates(["id", "key"])
    joined = base.join(found, F.col("doc_id").eqNullSafe(F.col("id")) & (F.col("text_key") == F.col("key")), "left")
    spans = F.when(F.col("extra").isNull(), F.col("base")).when(F.size("base") == 0, F.col("extra")).otherwise(F.sort_array(F.concat("base", apart(F.col("extra"), F.col("base")))))
    return joined.select("doc_id", "text_key", "base", spans.alias("spans"))


def occurrences(text: Column, terms: Column) -> Column:
    """Spans of the words of a text that are among ``terms``: both lists are sorted by word, a term before the words that equal it."""
    kind = f"array<struct<word:string,of:int,span:{SPAN}>>"
    wanted = F.transform(terms, lambda t: F.struct(t.alias("word"), F.lit(0).alias("of"), F.lit(None).cast(SPAN).alias("span"))).cast(kind)
    have = F.transform(located(text, WORD, lambda v: F.lit(True), len(KINDS), "term"), lambda x: F.struct(F.lower(x["value"]).alias("word"), F.lit(1).alias("of"), x.alias("span"))).cast(kind)

    def of(merged: Column) -> Column:
        last = greatest(F.transform(merged, lambda x, i: F.when(x["of"] == 0, i).otherwise(F.lit(-1))))
        same = let(last, lambda last: F.filter(merged, lambda x, i: (x["of"] == 1) & F.coalesce(F.get(merged, F.get(last, i))["word"] == x["word"], F.lit(False))))
        return F.transform(same, lambda x: F.struct(x["span"]["start"].alias("start"), x["span"]["rank"].alias("rank"), generalised(x["span"]["value"]).alias("kind"), x["span"]["end"].alias("end"), x["span"]["value"].alias("value")))

    return F.sort_array(let(F.sort_array(F.concat(wanted, have)), of).cast(SPANS))


def text_key(text: str = "text") -> Column:
    """Digest of a text; repeated rows have the same one and the same spans."""
    return F.md5(F.coalesce(F.col(text).cast("string"), F.lit("")))


def redacted(text: Column, spans: Column) -> Column:
    """Each span (or run of overlapping ones) replaced by its kind in brackets, removed terms by nothing."""
    mark = lambda s, inside: F.when(inside | (s["kind"] == "term"), "").otherwise(F.concat(F.lit("["), F.upper(s["kind"]), F.lit("]")))
    return F.array_join(pieces_between(text, spans, mark), "")


def sanitise(docs: DataFrame, support: int = SUPPORT, threshold: float = THRESHOLD) -> DataFrame:
    """``docs`` with redacted text and, where they have it, its length in ``n_chars``; a null text stays null."""
    names = {n: fresh_name(docs, n) for n in ("of_id", "of_key", "key", "found")}
    found = find_spans(docs, support, threshold).where(F.size("spans") > 0).dropDuplicates(["doc_id", "text_key"])
    spans = stored(found.select(F.col("doc_id").alias(names["of_id"]), F.col("text_key").alias(names["of_key"]), F.col("spans").alias(names["found"])), "pii-spans")
    rows = docs.withColumn(names["key"], text_key())
    same = F.col("doc_id").cast("long").eqNullSafe(F.col(names["of_id"])) & (F.col(names["key"]) == F.col(names["of_key"]))
    out = rows.join(bounded(spans, 50_000), same, "left")
    text = F.when(F.col(names["found"]).isNull(), F.col("text")).otherwise(redacted(F.col("text").cast("string"), F.col(names["found"])))
    new = {"text": text} | ({"n_chars": F.length(F.coalesce(text, F.lit(""))).cast(docs.schema["n_chars"].dataType)} if "n_chars" in docs.columns else {})
    return out.withColumns(new).select(*(F.col(f"`{c}`") for c in docs.columns))
