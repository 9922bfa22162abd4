"""Similar pairs: files and the chunk bytes that they have in common."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from chunkgraph.config import MatchSpec
from chunkgraph.storage import stored

#: Files of one list block; longer posting lists are paired block by block.
POSTING_BLOCK = 256
#: Sizes of files that are broadcast, so that pairs are not shuffled for them.
MOST_SIZES = 1_000_000


def shared_chunks(edges: DataFrame, spec: MatchSpec | None = None, collapse: bool = False) -> DataFrame:
    """a, b, shared_bytes, shared_chunks for every pair a < b that shares a chunk.

    ``collapse``: edges are written, and pairs are counted between classes of files, which pays where edges are made from
    content and many files hold little but the same chunks.
    """
    spec = spec or MatchSpec()
    if collapse:
        return shared_by_class(edges, spec)
    least = F.least("mult", "mult_b") if spec.multiplicity == "bag" else F.lit(1)
    if spec.strategy == "postings":
        pairs = posting_pairs(edges)
    else:
        hint = {"merge": "merge", "hash": "shuffle_hash", "prefix": "merge"}[spec.strategy]
        other = edges.select("digest", F.col("file_id").alias("b"), F.col("mult").alias("mult_b"))
        pairs = edges.select("digest", F.col("file_id").alias("a"), "len", "mult").join(other.hint(hint), "digest").where("a < b")
    times = least.cast("long")
    return pairs.groupBy("a", "b").agg(F.sum(F.col("len") * times).cast("long").alias("shared_bytes"), F.sum(times).cast("long").alias("shared_chunks"))


def shared_by_class(edges: DataFrame, spec: MatchSpec) -> DataFrame:
    """The same pairs, all of them, counted between classes of files that hold the same chunks of those that two files or more have.

    Members of two classes meet as lists of about ``POSTING_BLOCK`` files at most, after the last shuffle, which deals the
    lists of a large class to many tasks.
    """
    edges = stored(edges.where("file_id is not null"), "edges")
    often = edges.groupBy("digest").agg(F.count("*").alias("d")).where("d > 1").select(F.col("digest").alias("of"))
    each = edges.join(often, F.col("digest") == F.col("of")).groupBy("file_id").agg(F.sort_array(F.collect_list(F.struct("digest", "len", "mult"))).alias("held"))
    of_all = F.array_join(F.transform("held", lambda x: F.concat_ws(":", F.hex(x["digest"]), x["len"].cast("string"), x["mult"].cast("string"))), ",")
    by_file = stored(each.withColumn("same", F.sha2(of_all, 256)), "shared-chunks")
    found = by_file.groupBy("same").agg(F.min("file_id").alias("rep"), F.count("*").alias("n"))
    members = stored(by_file.select("same", "file_id").join(found, "same").select("rep", "file_id", "n"), "classes")
    reps = members.where("file_id = rep").select("rep", "n")
    rows = stored(by_file.select("file_id", "held").join(reps, F.col("file_id") == F.col("rep")).select("rep", "n", F.explode("held").alias("x")).select("rep", "n", "x.*"), "class-chunks")
    bag = spec.multiplicity == "bag"
    one, two = (rows.select("digest", F.col("rep").alias(x), F.col("len").alias(f"len_{x}"), F.col("mult").alias(f"mult_{x}"), F.col("n").alias(f"n_{x}")) for x in "sl")
    times = (F.least("mult_s", "mult_l") if bag else F.lit(1)).cast("long")
    total = lambda size: F.sum(size).cast("long")
    across = one.join(two.hint("merge"), "digest").where("s < l").groupBy("s", "l").agg(*(total(F.col(f"len_{x}") * times).alias(f"bytes_{x}") for x in "sl"), total(times).alias("times"), F.max("n_s").alias("n_s"), F.max("n_l").alias("n_l"))
    own = F.col("mult") if bag else F.lit(1)
    within = rows.where("n > 1").groupBy("rep").agg(total(F.col("len") * own).alias("bytes"), total(own).alias("times"), F.max("n").alias("n")).select("rep", "rep", "bytes", "bytes", "times", "n", "n")
    blocks = lambda n: F.ceil(F.col(n) / POSTING_BLOCK)
    lists = stored(members.groupBy("rep", F.pmod(F.xxhash64("file_id"), blocks("n")).alias("k")).agg(F.collect_list("file_id").alias("files")), "class-files")
    side = lambda x: lists.select(F.col("rep").alias(x), F.col("k").alias(f"k_{x}"), F.col("files").alias(f"files_{x}"))
    dealt = lambda pairs, x: pairs.withColumn(f"k_{x}", F.explode(F.sequence(F.lit(0).cast("long"), blocks(f"n_{x}") - 1))).join(side(x), [x, f"k_{x}"])
    met = dealt(dealt(across.union(within), "s"), "l")
    made = met.withColumn("x", F.explode("files_s")).drop("files_s").withColumn("y", F.explode("files_l")).where("x < y or s <> l")
    return made.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"), F.when(F.col("x") < F.col("y"), F.col("bytes_s")).otherwise(F.col("bytes_l")).alias("shared_bytes"), F.col("times").alias("shared_chunks"))


def posting_pairs(edges: DataFrame, block: int = POSTING_BLOCK) -> DataFrame:
    """The same pairs from posting lists instead of a self-join.

    A list is dealt by hash of the file into blocks of about ``block`` files (its length is an aggregate that is joined
    back, so no task ranks a whole list); every two blocks of a chunk are one row, so no row holds more than two blocks
    and a hot chunk's pairs are dealt over many tasks.
    """
    sizes = edges.groupBy("digest").agg(F.count("*").alias("d")).where("d > 1").select(F.col("digest").alias("of"), F.ceil(F.col("d") / block).cast("int").alias("blocks"))
    dealt = edges.join(sizes, F.col("digest") == F.col("of")).withColumn("_k", F.pmod(F.xxhash64("file_id"), F.col("blocks")).cast("int"))
    lists = dealt.groupBy("digest", "_k").agg(F.max("len").alias("len"), F.collect_list(F.struct("file_id", "mult")).alias("files"))
    other = lists.select("digest", F.col("_k").alias("_m"), F.col("files").alias("others"))
    blocks = lists.join(other, "digest").where("_k <= _m")
    flat = blocks.select("digest", "len", "_k", "_m", F.explode("files").alias("x"), "others").select("digest", "len", "_k", "_m", "x", F.explode("others").alias("y"))
    # within a block each pair turns up twice, between two blocks once
    once = flat.where("_k < _m or x.file_id < y.file_id").withColumn("first", F.col("x.file_id") < F.col("y.file_id"))
    side = lambda a, b, c: F.when(F.col("first"), F.col(f"{a}.{c}")).otherwise(F.col(f"{b}.{c}"))
    return once.select("digest", "len", side("x", "y", "file_id").alias("a"), side("x", "y", "mult").alias("mult"), side("y", "x", "file_id").alias("b"), side("y", "x", "mult").alias("mult_b"))


def beyond_any(spec: MatchSpec, shared: Column, n: Column) -> Column:
    """Whether ``shared`` bytes may be beyond the thresholds in a pair whose shorter file has ``n`` bytes (no basis is shorter)."""
    beyond = (lambda x, t: x >= t) if spec.inclusive else (lambda x, t: x > t)
    tests = [] if spec.min_shared_bytes is None else [beyond(shared, F.lit(spec.min_shared_bytes))]
    if spec.min_pct is not None:
        tests.append(beyond(shared * 1_000_000, F.lit(round(spec.min_pct * 10_000)) * n))
    keep = tests[0]
    for t in tests[1:]:
        keep = keep & t if spec.combine == "all" else keep | t
    return keep


def classes(edges: DataFrame, files: DataFrame, spec: MatchSpec, degrees: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """Files that hold the same chunks of those that two files or more have, as one class: what they share with any file is the same.

    members: file_id, lengths, and of its class rep (the least file), least (the fewest bytes of a member) and n (its
    members). rows: digest, len, mult of each rep, with rep, least, n and tail: the bytes of the chunk and of all that follow it, those of few files first.
    """
    if degrees is None:
        edges = stored(edges, "edges")
        degrees = stored(edges.groupBy("digest").agg(F.count("*").alias("d"), F.max("len").alias("most")).where("d > 1"), "degrees")
    held = edges.where("file_id is not null").join(degrees.where("d > 1").select(F.col("digest").alias("of"), "d", "most"), F.col("digest") == F.col("of"))
    each = held.groupBy("file_id").agg(F.sort_array(F.collect_list(F.struct("d", "digest", "len", "mult", "most"))).alias("held"))
    of_all = F.array_join(F.transform("held", lambda x: F.concat_ws(":", F.hex(x["digest"]), x["len"].cast("string"), x["mult"].cast("string"))), ",")
    # an id may have several lengths
    lengths = files.groupBy(F.col("file_id").alias("f")).agg(F.collect_list("n_bytes").alias("lengths"))
    by_file = stored(each.withColumn("same", F.sha2(of_all, 256)).join(lengths, F.col("file_id") == F.col("f")).drop("f"), "shared-chunks")
    found = by_file.groupBy("same").agg(F.min("file_id").alias("rep"), F.min(F.array_min("lengths")).alias("least"), F.sum(F.size("lengths")).alias("n"))
    members = stored(by_file.select("same", "file_id", "lengths").join(found, "same").drop("same"), "classes")
    reps = members.where("file_id = rep").select("rep", "least", "n")
    chunks = by_file.select(F.col("file_id").alias("f"), "held").join(reps, F.col("f") == F.col("rep")).select("rep", "least", "n", F.explode("held").alias("x")).select("rep", "least", "n", "x.*")
    weight = F.col("most") * (F.col("mult") if spec.multiplicity == "bag" else F.lit(1))
    tail = F.sum(weight).over(Window.partitionBy("rep").orderBy(F.desc("d"), F.desc("digest")))
    return members, stored(chunks.withColumn("tail", tail).select("digest", "rep", "len", "mult", "least", "n", "tail"), "tails")


def class_pairs(rows: DataFrame, spec: MatchSpec) -> DataFrame:
    """s, l, bytes_s, bytes_l, times, members_s, members_l of every two classes with members that may be beyond the thresholds.

    A chunk's tail bounds the bytes that two files share if that is the first chunk they share. So a pair is found from the
    chunks of its shorter file whose tail is beyond the thresholds, and a chunk of very many files makes pairs only of those
    that hold little else. The pairs found are then counted in full: by the lengths of either, as digests that are cut
    short may have several.
    """
    short = rows.where(beyond_any(spec, F.col("tail"), F.col("least"))).select("digest", F.col("rep").alias("s"), F.col("least").alias("n_s"))
    long = rows.select("digest", F.col("rep").alias("l"), F.col("least").alias("n_l"), "tail")
    after = (F.col("n_s") < F.col("n_l")) | (F.col("n_s") == F.col("n_l")) & (F.col("s") < F.col("l"))
    found = short.join(long, "digest").where(after & beyond_any(spec, F.col("tail"), F.col("n_s"))).select("s", "l").distinct()
    one = found.join(rows.select(F.col("rep").alias("s"), "digest", F.col("len").alias("len_s"), F.col("mult").alias("mult_s"), F.col("least").alias("n_s"), F.col("n").alias("members_s")), "s")
    two = one.join(rows.select(F.col("rep").alias("l"), "digest", F.col("len").alias("len_l"), F.col("mult").alias("mult_l"), F.col("n").alias("members_l")), ["l", "digest"])
    both = (F.least("mult_s", "mult_l") if spec.multiplicity == "bag" else F.lit(1)).cast("long")
    counts = two.groupBy("s", "l").agg(*(F.sum(F.col(f"len_{x}") * both).cast("long").alias(f"bytes_{x}") for x in "sl"), F.sum(both).alias("times"), F.max("n_s").alias("n_s"), *(F.max(f"members_{x}").alias(f"members_{x}") for x in "sl"))
    return counts.where(beyond_any(spec, F.greatest("bytes_s", "bytes_l"), F.col("n_s"))).drop("n_s")


def prefix_pairs(edges: DataFrame, files: DataFrame, spec: MatchSpec, degrees: DataFrame | None = None) -> DataFrame:
    """a, b, shared_bytes, shared_chunks, n_a, n_b of every pair that may be beyond the thresholds, exactly, without a self-join.

    Pairs are found and counted between classes of files; only then are they made of the members of both, block by block,
    so that no task makes all pairs of a large class. ``degrees``: digest, d (files) and most (the greatest length, as
    digests that are cut short may have several), of the edges.
    """
    members, rows = classes(edges, files, spec, degrees)
    times = F.sum(F.col("mult") if spec.multiplicity == "bag" else F.lit(1)).cast("long")
    size = F.sum(F.col("len") * (F.col("mult") if spec.multiplicity == "bag" else F.lit(1))).cast("long")
    own = rows.where("n > 1").groupBy("rep").agg(size.alias("bytes"), times.alias("times"), F.max("n").alias("n"))
    pairs = class_pairs(rows, spec).select("s", "l", "bytes_s", "bytes_l", "times", "members_s", "members_l").union(own.select("rep", "rep", "bytes", "bytes", "times", "n", "n"))
    blocks = lambda n: F.ceil(F.col(n) / POSTING_BLOCK)
    side = lambda x: members.select(F.col("rep").alias(x), F.pmod(F.xxhash64("file_id"), blocks("n")).alias(f"k_{x}"), F.col("file_id").alias(f"f_{x}"), F.explode("lengths").alias(f"n_{x}"))
    dealt = lambda rows, x: rows.withColumn(f"k_{x}", F.explode(F.sequence(F.lit(0).cast("long"), blocks(f"members_{x}") - 1))).join(side(x), [x, f"k_{x}"])
    made = dealt(dealt(pairs, "s"), "l").where("f_s < f_l or s <> l and f_s <> f_l")
    first = F.col("f_s") < F.col("f_l")
    ends = [F.when(first, F.col(f"{c}_{x}")).otherwise(F.col(f"{c}_{y}")).alias(to) for x, y, c, to in (("s", "l", "f", "a"), ("l", "s", "f", "b"), ("s", "l", "bytes", "shared_bytes"), ("s", "l", "n", "n_a"), ("l", "s", "n", "n_b"))]
    return made.select(*ends[:3], F.col("times").alias("shared_chunks"), *ends[3:]).where(beyond_any(spec, F.col("shared_bytes"), F.least("n_a", "n_b")))


def base_of(n_a: Column, n_b: Column, basis: str) -> Column:
    """The length that a share is taken of; ``both`` gives the smaller of the two shares."""
    return {"smaller": F.least(n_a, n_b), "larger": F.greatest(n_a, n_b), "both": F.greatest(n_a, n_b), "first": n_a, "mean": F.floor((n_a + n_b) / 2)}[basis]


def percent(shared: Column, n_a: Column, n_b: Column, basis: str) -> Column:
    """Basis points of the chosen length, rounded down."""
    base = base_of(n_a, n_b, basis)
    return F.when(base > 0, F.floor(shared * 10000 / base)).otherwise(0).cast("long")


def few_sizes(files: DataFrame) -> bool:
    """Whether the sizes of ``files`` are few enough to be broadcast."""
    return files.select("file_id").limit(MOST_SIZES + 1).count() <= MOST_SIZES


def thresholds(shared: DataFrame, files: DataFrame, spec: MatchSpec) -> DataFrame:
    """a, b, shared_bytes, shared_chunks, pct_bp of the pairs beyond the thresholds, which are compared without rounding."""
    few = few_sizes(files)
    sized = lambda side: files.select(F.col("file_id").alias(side), F.col("n_bytes").alias(f"n_{side}"))
    size = lambda side: F.broadcast(sized(side)) if few else sized(side)
    return beyond_thresholds(shared.join(size("a"), "a").join(size("b"), "b"), spec)


def beyond_thresholds(scored: DataFrame, spec: MatchSpec) -> DataFrame:
    """The same of pairs with the lengths of their files (n_a, n_b)."""
    beyond = (lambda x, t: x >= t) if spec.inclusive else (lambda x, t: x > t)
    tests = []
    if spec.min_shared_bytes is not None:
        tests.append(beyond(F.col("shared_bytes"), spec.min_shared_bytes))
    if spec.min_pct is not None:
        base = base_of(F.col("n_a"), F.col("n_b"), spec.pct_basis)
        tests.append((base > 0) & beyond(F.col("shared_bytes") * 1_000_000, F.lit(round(spec.min_pct * 10_000)) * base))
    if tests:
        keep = tests[0]
        for t in tests[1:]:
            keep = keep & t if spec.combine == "all" else keep | t
        scored = scored.where(keep)
    return scored.select("a", "b", "shared_bytes", "shared_chunks", percent(F.col("shared_bytes"), F.col("n_a"), F.col("n_b"), spec.pct_basis).alias("pct_bp"))


def long_enough(edges: DataFrame, files: DataFrame, spec: MatchSpec) -> tuple[DataFrame, DataFrame]:
    """``edges`` and ``files`` without the files that are too short to ever reach the byte threshold."""
    if spec.min_shared_bytes is None or not (spec.combine == "all" or spec.min_pct is None):
        return edges, files
    files = files.where(F.col("n_bytes") >= spec.min_shared_bytes if spec.inclusive else F.col("n_bytes") > spec.min_shared_bytes)
    return edges.join(files.select("file_id"), "file_id", "left_semi"), files


def similar_pairs(edges: DataFrame, files: DataFrame, spec: MatchSpec | None = None, degrees: DataFrame | None = None) -> DataFrame:
    """a, b, shared_bytes, shared_chunks, pct_bp of the pairs beyond the thresholds. ``files``: file_id, n_bytes; ``degrees`` (digest, d) where they are known."""
    spec = spec or MatchSpec()
    edges, files = long_enough(edges, files, spec)
    if by_prefix(spec):
        return beyond_thresholds(prefix_pairs(edges, files, spec, degrees), spec)
    return thresholds(shared_chunks(edges, spec), files, spec)


def by_prefix(spec: MatchSpec) -> bool:
    return spec.strategy == "prefix" and (spec.min_pct is not None or spec.min_shared_bytes is not None)


def counted(edges: DataFrame, files: DataFrame, spec: MatchSpec, degrees: DataFrame | None = None) -> DataFrame:
    """a, b, shared_bytes, shared_chunks by the strategy of ``spec``: of the pairs that can be beyond the thresholds, or of all that share a chunk."""
    if by_prefix(spec):
        return prefix_pairs(edges, files, spec, degrees).select("a", "b", "shared_bytes", "shared_chunks")
    return shared_chunks(edges, spec)


def expand_links_to_copies(links: DataFrame, digests: DataFrame) -> DataFrame:
    """a, b: every link between all copies of its files, and all pairs within identical sets (what a run without identical handling reports)."""
    from chunkgraph.operators.graph import representatives

    reps = representatives(digests)
    copies = lambda side: reps.select(F.col("representative").alias(side), F.col("file_id").alias(f"{side}_copy"))
    across = links.select("a", "b").join(copies("a"), "a").join(copies("b"), "b").select(F.least("a_copy", "b_copy").alias("a"), F.greatest("a_copy", "b_copy").alias("b"))
    two = reps.select("representative", F.col("file_id").alias("other"))
    within = reps.join(two, "representative").where("file_id < other").select(F.col("file_id").alias("a"), F.col("other").alias("b"))
    return across.union(within)


def link_reduction(links: DataFrame, digests: DataFrame) -> DataFrame:
    """links with and without identical handling, by counts alone (no pair of copies is made)."""
    from chunkgraph.operators.graph import representatives

    sizes = representatives(digests).groupBy("representative").agg(F.count("*").alias("k"))
    of = lambda side: sizes.select(F.col("representative").alias(side), F.col("k").alias(f"k_{side}"))
    zero = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long")
    across = links.join(of("a"), "a").join(of("b"), "b").select(F.lit(1).alias("kept"), (F.col("k_a") * F.col("k_b")).alias("all"))
    within = sizes.select(F.lit(0).alias("kept"), F.floor(F.col("k") * (F.col("k") - 1) / 2).alias("all"))
    return across.union(within).agg(zero("kept").alias("with_handling"), zero("all").alias("without_handling"))
