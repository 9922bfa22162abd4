"""Document fingerprints by consistent sampling of weighted terms, in DataFrame functions only.

Terms are the 5-word shingles of a text (words are runs of characters other than ASCII white space; a shorter text is
one term), weighted by how often they occur. Weights are whole numbers, so a term of weight w stands for the w units
(term, 1) to (term, w): two texts share the lesser weight of units and have the greater one together, and the Jaccard
similarity of their units is the generalised one of their terms. Every unit is hashed; the hash deals it into one of
``BINS`` bins and orders it in its bin, and a bin keeps its least unit. The units of a heavy term fall into many bins,
so it takes part in each by its weight. A bin that either of two texts fills has its least unit equally likely among all
units of both, so both keep the same one with a chance equal to the generalised Jaccard similarity, whatever the
weights. A fingerprint lists its non-empty bins, each with 16 bits of what it keeps; the likeness of two is the share of
equal ones among the bins that either fills, 1 for two empty ones.

Null text is the empty text, with the empty fingerprint. Repeated rows are treated each, ties of ``doc_id`` in the
order of their texts' hashes, null ids first; ids may be any 64-bit numbers; extra columns are ignored; an empty table
gives no rows; the only document is its own next one. A very long text is one row in memory, and work on it grows with
its length.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from chunkgraph.storage import stored

BINS = 128
SHINGLE = 5
#: Documents that a range of the ordering holds on average, and the most ranges of equal width that ids are first dealt into.
BUCKET_ROWS = 256
BUCKETS = 1 << 16
#: Ranges of many times the average are cut again, at most this often.
CUTS = 8


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of a value that is computed once."""
    return F.transform(F.array(value), body)[0]


def shingle_hashes(text: Column, width: int = SHINGLE) -> Column:
    """Sorted hashes of all shingles, repeated ones included."""

    def of(hashes: Column) -> Column:
        n = F.size(hashes)
        windows = F.transform(F.sequence(F.lit(0), n - width), lambda i: F.xxhash64(*(F.get(hashes, i + k) for k in range(width))))
        return F.when(n >= width, windows).when(n > 0, F.array(F.xxhash64(F.array_join(F.transform(hashes, lambda h: h.cast("string")), " ")))).otherwise(F.array().cast("array<bigint>"))

    words = F.filter(F.split(text, "[ \t-\r]+"), lambda w: w != "")
    return F.sort_array(let(F.transform(words, lambda w: F.xxhash64(w)), of))


def weighted(sorted_hashes: Column) -> Column:
    """(hash, number of times) of each distinct value of a sorted array."""

    def of(s: Column) -> Column:
        n = F.size(s)
        starts = F.filter(F.sequence(F.lit(0), n - 1), lambda i: (i == 0) | (F.get(s, i) != F.get(s, i - 1)))
        return let(starts, lambda at: F.transform(at, lambda p, k: F.struct(F.get(s, p).alias("h"), (F.coalesce(F.get(at, k + 1), n) - p).alias("w"))))

    return let(sorted_hashes, lambda s: F.when(F.size(s) > 0, of(s)).otherwise(F.array().cast("array<struct<h:bigint,w:int>>")))


def units(term: Column, weight: Column) -> Column:
    """For each unit of a weighted term its bin (7 bits), then 56 bits that order it in the bin and name it."""
    return F.transform(F.sequence(F.lit(1), weight), lambda i: F.shiftrightunsigned(F.xxhash64(term, i), 1))


def signature(text: Column) -> Column:
    """array<int>: bin * 65536 + 16 bits of what the bin keeps, for each non-empty bin."""
    drawn = F.sort_array(F.flatten(F.transform(weighted(shingle_hashes(text)), lambda x: units(x["h"], x["w"]))))
    first = let(drawn, lambda d: F.filter(d, lambda x, i: (i == 0) | (F.shiftright(x, 56) != F.shiftright(F.get(d, i - 1), 56))))
    return F.transform(first, lambda x: (F.shiftright(x, 56) * 65536 + x.bitwiseAND(F.lit(0xFFFF))).cast("int"))


def signature_hex(signature: Column) -> Column:
    return F.array_join(F.transform(signature, lambda x: F.lower(F.lpad(F.hex(x.cast("bigint")), 6, "0"))), "")


def likeness(a: Column, b: Column) -> Column:
    """Estimated generalised Jaccard similarity of two signatures."""
    bins = F.size(F.array_union(F.transform(a, lambda x: F.shiftright(x, 16)), F.transform(b, lambda x: F.shiftright(x, 16))))
    return F.when(bins == 0, F.lit(1.0)).otherwise(F.size(F.array_intersect(a, b)) / bins)


def _cell(key: Column, least: Column, width: Column) -> Column:
    """Number of the range of ``width`` ids that a key is in, counted from ``least``; decimals hold any distance of two ids."""
    wide = "decimal(20,0)"
    return F.floor((key.cast(wide) - least.cast(wide)) / width).cast("long")


def id_ranges(docs: DataFrame, rows: int | None = None, most: int = BUCKETS) -> tuple[DataFrame, list[DataFrame]]:
    """(_from, _before: first id of each range but the first, and the least id of the range before; tables that cut ranges).

    Ids are cut into ranges of equal width. Ranges that hold many times what they should (ids far from all others make
    the width too great) are cut the same way within their own bounds, until none does. What is kept of a range is a
    few numbers, and there are at most ``most`` of them, so the tables of cuts and of first ids are bounded.
    """
    key = F.col("doc_id").cast("long")
    held = stored(docs.where(key.isNotNull()).select(key.alias("_key"), F.lit("").alias("_at")), "order-ids")
    n = held.count()
    aim = max(rows or BUCKET_ROWS, -(-n // most))
    cuts: list[DataFrame] = []
    for _ in range(CUTS):
        found = held.groupBy("_at").agg(F.min("_key").alias("_least"), F.max("_key").alias("_last"), F.count("*").alias("_rows")).where((F.col("_rows") > (4 if cuts else 0) * aim) & (F.col("_least") < F.col("_last")))
        parts = F.ceil(F.col("_rows") / aim)
        width = F.ceil((F.col("_last").cast("decimal(20,0)") - F.col("_least").cast("decimal(20,0)") + 1) / parts).cast("decimal(20,0)")
        cut = stored(found.select(F.col("_at").alias("_of"), "_least", width.alias("_width")), "order-cuts")
        if not cut.limit(1).count():
            break
        cuts.append(cut)
        held = placed(held, cut)
    firsts = held.groupBy("_at").agg(F.min("_key").alias("_first"))
    # at most a few times ``most`` rows, so one task may order them
    order = Window.orderBy("_first")
    return stored(firsts.select(F.col("_first").alias("_from"), F.lag("_at").over(order).alias("_before"), F.max_by("_at", "_first").over(order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("_last")), "order-firsts"), cuts


def placed(df: DataFrame, cut: DataFrame) -> DataFrame:
    """``df`` (with _key and _at) with _at refined by a table of cuts; ``cut`` is bounded by its construction."""
    joined = df.join(F.broadcast(cut), F.col("_at") == F.col("_of"), "left")
    cell = F.when(F.col("_of").isNotNull() & F.col("_key").isNotNull(), F.concat(F.col("_at"), F.lit("/"), _cell(F.col("_key"), F.col("_least"), F.col("_width")).cast("string"))).otherwise(F.col("_at"))
    return joined.withColumn("_at", cell).drop("_of", "_least", "_width")


def with_next(docs: DataFrame, *columns: str) -> DataFrame:
    """``docs`` (doc_id and ``columns``) with next_<column> of the next document in id order, the first after the last.

    Ids are dealt into ranges; the first document of each range is copied to the end of the range before, so one
    exchange suffices and no window spans more than a range. Rows without id come before the first range and in it.
    """
    firsts, cuts = id_ranges(docs)
    keyed = docs.select("doc_id", *columns).withColumns({"_key": F.col("doc_id").cast("long"), "_at": F.lit(""), "_tie": F.xxhash64(*columns)})
    for cut in cuts:
        keyed = placed(keyed, cut)
    nameless = docs.where(F.col("doc_id").isNull()).limit(1).count() > 0
    if nameless:  # in the first range, or the only one
        start = firsts.orderBy("_from").limit(1).select("_from").first()
        home = placed_of(docs.sparkSession, start["_from"], cuts) if start else ""
        keyed = keyed.withColumn("_at", F.when(F.col("_key").isNull(), F.lit(home)).otherwise(F.col("_at")))
    marked = keyed.join(F.broadcast(firsts), F.col("_key") == F.col("_from"), "left")
    if nameless:
        # the first of all rows is one without id: all of them go to the end of the last range too, and only the least counts there
        last = firsts.orderBy(F.desc("_from")).limit(1).select("_last").first()
        ends = F.when(F.col("_key").isNull(), F.lit(last["_last"] if last else "")).when(F.col("_before").isNotNull(), F.col("_before"))
    else:
        ends = F.when(F.col("_from").isNotNull(), F.coalesce("_before", "_last"))
    own, copy = F.struct(F.col("_at").alias("b"), F.lit(0).alias("g")), F.struct(ends.alias("b"), F.lit(1).alias("g"))
    dealt = marked.withColumn("_place", F.explode(F.when(ends.isNull(), F.array(own)).otherwise(F.array(own, copy)))).withColumns({"_b": F.col("_place.b"), "_g": F.col("_place.g")})
    within = Window.partitionBy("_b").orderBy("_g", F.asc_nulls_first("_key"), "_tie")
    led = dealt.withColumns({f"next_{c}": F.lead(c).over(within) for c in columns})
    return led.where("_g = 0").select("doc_id", *columns, *(f"next_{c}" for c in columns))


def placed_of(spark, key: int, cuts: list[DataFrame]) -> str:
    """The range that one id is in."""
    row = spark.createDataFrame([(key, "")], "_key long, _at string")
    for cut in cuts:
        row = placed(row, cut)
    return row.first()["_at"]


def edited_text(text: Column, following: Column) -> Column:
    """The last half of the code points (rounded down) replaced by the first as many of ``following``, or all."""
    half = F.floor(F.length(text) / 2).cast("int")
    return F.concat(F.substring(text, F.lit(1), F.length(text) - half), F.substring(following, F.lit(1), half))


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, text, signature and the same of the edited text and the next document."""
    signed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).withColumn("signature", signature(F.col("text")))
    return (
        with_next(signed, "text", "signature")
        .select("doc_id", "text", "signature", "next_signature", edited_text(F.col("text"), F.col("next_text")).alias("edited"))
        .withColumn("edited_signature", signature(F.col("edited")))
    )
