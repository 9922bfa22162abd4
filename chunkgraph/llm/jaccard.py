"""Exact Jaccard join of 5-word shingle sets by a prefix-tree join, and its connected components.

Words are runs of characters other than ASCII white space, with A-Z folded. A document's set holds its distinct 5-word
shingles; a document of fewer words has its whole sequence as the only one; one without words has the empty set and is
linked with nothing. Two documents are linked when intersection * 100 >= THRESHOLD * union.

1. Documents with equal sets are one class from here on (its smallest id stands for it), so copies cost nothing.
2. All sets are put in one global order: shingles of low hash first and, among these, those in fewer classes first. If
   two sets of n and m shingles are linked they share one of the first n - ceil(0.8 n) + 1 of the one and the
   corresponding ones of the other. The shingles of low hash are dealt by hash and counted over all classes; those in
   a single class leave at once, and with them most of the corpus.
3. Of the classes that are left each one's elements in at least two of them are counted. Their number bounds the overlap
   with any other, which drops the classes that were edited too much to be linked with anything on their lists.
   Each class is probed against the centre of its lists (the class whose elements are in most others); the links give
   components. Then classes of different components are probed with each other if they share a list and have different
   centres; if they have one centre, only if what both share with it allows a link, or if they share elements outside
   it. So a group of n edited copies costs about n probes and not n * n.
4. A probe task holds one probing set and the sets it is compared with, which it stores in a prefix tree (sets in
   hash order; sets with a common beginning share its nodes). The tree is walked once: overlap counted at a node
   serves all sets below it, and a subtree is left when the remaining lengths can no longer reach the bound.

Shingles are compared by 64-bit hashes. Rows with the same id are one node; ids may be any 64-bit numbers. A row without
id is no node: its set is counted, it is linked with nothing and its component is null. Null text has the empty set; a
very long text is one row, its shingles 8 bytes each in memory. Extra columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from chunkgraph.llm import _words
from chunkgraph.llm._common import restrict, slices
from chunkgraph.operators.components import connected_components
from chunkgraph.storage import stored

SHINGLE = 5
THRESHOLD = 80
#: Share of hash values that count as low.
LOW = 0.27
#: Bits of a shingle's hash that choose its list.
LIST_BITS = 48
#: Sets in one prefix tree.
TREE_SETS = 256


def shingle_set(words, width: int = SHINGLE):
    """Sorted distinct hashes of the shingles of a sequence of word hashes."""
    import numpy as np

    if not len(words):
        return np.zeros(0, np.uint64)
    out = np.sort(_words.runs(words, min(width, len(words))))
    new = np.empty(len(out), bool)
    new[0] = True
    np.not_equal(out[1:], out[:-1], out=new[1:])
    return out[new]


def prefix_length(n: int, threshold: int = THRESHOLD) -> int:
    return n - -(-threshold * n // 100) + 1


def linked(overlap: int, n: int, m: int, threshold: int = THRESHOLD) -> bool:
    return 100 * overlap >= threshold * (n + m - overlap)


def needed(n: int, m: int, threshold: int = THRESHOLD) -> int:
    """Least overlap that links sets of n and m."""
    return -(-threshold * (n + m) // (100 + threshold))


class PrefixTree:
    """Ordered sets as paths; ``search`` yields those that are linked with a set.

    The tree is kept in the order of its leaves: sets sorted as sequences, and for each how many first elements it
    shares with the one before. The elements after these are the nodes that the set adds.
    """

    def __init__(self, keys: list[int], sets: list):
        import numpy as np

        # big-endian bytes compare like the sequences themselves
        order = sorted(range(len(sets)), key=lambda i: sets[i].astype(">u8").tobytes())
        self.keys, self.sets = [keys[i] for i in order], [sets[i] for i in order]
        self.common = [0]
        for a, b in zip(self.sets, self.sets[1:], strict=False):
            n = min(len(a), len(b))
            differ = np.flatnonzero(a[:n] != b[:n])
            self.common.append(int(differ[0]) if len(differ) else n)

    def search(self, probe, threshold: int = THRESHOLD, block: int = 64):
        import numpy as np

        n = len(probe)
        overlap = np.zeros(1, np.int64)  # overlap[d]: elements of the probe among the first d of the current path
        seen = 0  # how far the current path was walked before it was left
        for key, own, common in zip(self.keys, self.sets, self.common, strict=True):
            m = len(own)
            depth = min(common, seen)
            need = needed(n, m, threshold)
            counts = [overlap[: depth + 1]]
            at, have = depth, int(overlap[depth])
            fits = 100 * min(n, m) >= threshold * max(n, m)
            while fits and at < m:
                # what the rest can add is bounded by both remaining lengths
                before = int(np.searchsorted(probe, own[at]))
                if have + min(m - at, n - before) < need:
                    fits = False
                    break
                part = own[at : at + block]
                place = np.searchsorted(probe, part)
                hit = (place < n) & (probe[np.minimum(place, n - 1)] == part)
                run = have + np.cumsum(hit)
                counts.append(run)
                have, at = int(run[-1]), at + len(part)
            overlap, seen = np.concatenate(counts), at
            if fits and linked(have, n, m, threshold):
                yield key, have


def document_sets(docs: DataFrame, elements: str, threshold: int = THRESHOLD, low: float = LOW) -> DataFrame:
    """doc_id, set_key, n (size), m (how many elements may be in the prefix) and elements.

    ``elements``: "none", "whole" for the set, or "low" for those m, cut to the bits that choose a list.
    """
    bound = int(low * (1 << 64))

    def run(batches):
        import numpy as np
        import pyarrow as pa
        import xxhash

        shift = np.uint64(64 - LIST_BITS)
        for batch in slices(batches):
            keys, sizes, reach, lists, total = [], [], [], [], []
            for words in _words.texts(batch.column("text"), fold=True):
                own = shingle_set(words)
                m = max(prefix_length(len(own), threshold), int(np.searchsorted(own, np.uint64(bound)))) if len(own) else 0
                keys.append(xxhash.xxh3_128_digest(own.tobytes()) if elements == "none" else b"")
                sizes.append(len(own))
                reach.append(m)
                if elements != "none":
                    lists.append(own if elements == "whole" else own[:m] >> shift)
                    total.append(len(lists[-1]))
            offsets = np.concatenate([[0], np.cumsum(total, dtype=np.int64)]) if total else np.zeros(len(sizes) + 1)
            values = (np.concatenate(lists) if lists else np.zeros(0, np.uint64)).astype(np.int64)
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), pa.array(keys, pa.binary()), pa.array(sizes, pa.int32()), pa.array(reach, pa.int32()), pa.ListArray.from_arrays(pa.array(offsets.astype(np.int32)), pa.array(values))], ["doc_id", "set_key", "n", "m", "elements"]
            )

    return docs.mapInArrow(run, "doc_id long, set_key binary, n int, m int, elements array<long>")


def prefix_lists(features: DataFrame, sizes: DataFrame, threshold: int = THRESHOLD, low: float = LOW) -> DataFrame:
    """e, rep, n: the shared elements in each class's prefix. ``features``: rep, elements; ``sizes``: rep, n, m."""
    bound = int(low * (1 << LIST_BITS))
    pairs = features.select("rep", F.explode("elements").alias("e"))
    counts = pairs.groupBy("e").agg(F.count("*").alias("df")).where("df > 1").select((F.col("e") + 0 * F.col("df")).alias("of"), "df")
    shared = pairs.join(counts, F.col("e") == F.col("of")).select("rep", F.struct((F.col("e") >= bound).alias("high"), F.when(F.col("e") < bound, F.col("df")).alias("df"), F.col("e").alias("e")).alias("x"))
    ordered = shared.groupBy("rep").agg(F.sort_array(F.collect_list("x")).alias("xs")).select((F.col("rep") + 0 * F.size("xs")).alias("of"), "xs")
    prefix = F.col("n") - F.ceil(F.col("n") * threshold / 100).cast("int") + 1
    # elements in one class only come first in the order, so they fill the prefix first
    kept = (F.size("xs") - (F.col("m") - prefix)).cast("int")
    return sizes.join(ordered, F.col("rep") == F.col("of")).where(kept > 0).select("rep", "n", F.explode(F.slice("xs", F.lit(1), kept)).alias("x")).select(F.col("x.e").alias("e"), "rep", "n")


def similar_sizes(n, m, threshold: int = THRESHOLD):
    return F.least(n, m) * 100 >= F.greatest(n, m) * threshold


def dealt_sets(pairs: DataFrame, docs: DataFrame, threshold: int) -> DataFrame:
    """a, salt, role, b, elements in groups of a probing set (role 0) and at most about ``TREE_SETS`` others (role 1)."""
    ids = pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct()
    sets = document_sets(restrict(docs, ids, "doc_id"), "whole", threshold).groupBy("doc_id").agg(F.first("elements").alias("elements"))
    salts = pairs.groupBy("a").agg(F.ceil(F.count("*") / TREE_SETS).cast("int").alias("salts"))
    salts = salts.select((F.col("a") + 0 * F.col("salts")).alias("of"), "salts")
    dealt = pairs.join(salts, F.col("a") == F.col("of")).select("a", "b", F.pmod(F.xxhash64("b"), F.col("salts")).cast("int").alias("salt"))
    probes = dealt.select("a", "salt").distinct().select("a", "salt", F.col("a").alias("b"), F.lit(0).alias("role"))
    members = dealt.select("a", "salt", "b", F.lit(1).alias("role"))
    wanted = probes.union(members).join(sets.select(F.col("doc_id").alias("id"), "elements"), F.col("b") == F.col("id")).select("a", "salt", "role", "b", "elements")
    return wanted.repartition("a", "salt").sortWithinPartitions("a", "salt", "role", "b")


def groups(batches):
    """(a, probing set, ids, sets) of each group, at most ``TREE_SETS`` sets at a time."""
    import numpy as np

    probe, a, keys, sets = None, None, [], []
    for batch in batches:
        lists = batch.column("elements")
        values, bounds = lists.values.to_numpy().view(np.uint64), lists.offsets.to_numpy()
        for k, (of, role, b) in enumerate(zip(*(batch.column(c).to_pylist() for c in ("a", "role", "b")), strict=True)):
            own = values[bounds[k] : bounds[k + 1]].copy()
            if role == 0 or len(keys) >= TREE_SETS:
                if keys:
                    yield a, probe, keys, sets
                keys, sets = [], []
            if role == 0:
                probe, a = own, of
            else:
                keys.append(b)
                sets.append(own)
    if keys:
        yield a, probe, keys, sets


def probe_pairs(pairs: DataFrame, docs: DataFrame, threshold: int = THRESHOLD) -> DataFrame:
    """a, b, overlap of the linked ones among ``pairs`` (a, b), by prefix trees of the sets that a set is probed with."""

    def run(batches):
        import pyarrow as pa

        for a, probe, keys, sets in groups(batches):
            found = [(a, k, o) for k, o in PrefixTree(keys, sets).search(probe, threshold)]
            if found:
                yield pa.RecordBatch.from_arrays([pa.array(list(c), pa.int64()) for c in zip(*found, strict=True)], ["a", "b", "overlap"])

    return dealt_sets(pairs, docs, threshold).mapInArrow(run, "a long, b long, overlap long")


def probe_centres(pairs: DataFrame, docs: DataFrame, threshold: int = THRESHOLD) -> DataFrame:
    """a, b, linked, overlap, outside of all ``pairs``: the overlap with the centre a, and elements of b outside it.

    Of these only the first in hash order: whoever is linked with b shares 80 % of it, so at least that less the
    overlap outside the centre (and at least one, where the centre alone is not enough), hence one of the first ones.
    """

    def run(batches):
        import numpy as np
        import pyarrow as pa

        for a, probe, keys, sets in groups(batches):
            linked_ = {k for k, _ in PrefixTree(keys, sets).search(probe, threshold)}
            rows = [[], [], [], [], []]
            for b, own in zip(keys, sets, strict=True):
                place = np.minimum(np.searchsorted(probe, own), max(len(probe) - 1, 0))
                inside = probe[place] == own if len(probe) else np.zeros(len(own), bool)
                overlap, outside = int(inside.sum()), own[~inside]
                least = max(1, -(-threshold * len(own) // 100) - overlap)
                for column, v in zip(rows, (a, b, b in linked_, overlap, outside[: max(0, len(outside) - least + 1)].view(np.int64)), strict=True):
                    column.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(rows, (pa.int64(), pa.int64(), pa.bool_(), pa.int64(), pa.list_(pa.int64())), strict=True)], ["a", "b", "linked", "overlap", "outside"])

    return dealt_sets(pairs, docs, threshold).mapInArrow(run, "a long, b long, linked boolean, overlap long, outside array<long>")


def _texts(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))


def jaccard_links(docs: DataFrame, threshold: int = THRESHOLD) -> tuple[DataFrame, DataFrame]:
    """(doc_id, n, rep of every document; a, b, overlap: links that connect all classes that any links connect)."""
    texts = _texts(docs).where("doc_id is not null")
    narrow = stored(document_sets(texts, "none", threshold).select("doc_id", "set_key", "n", "m"), "jaccard-sets")
    classes = narrow.where("n > 0").groupBy("set_key").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies"))
    copied = classes.where("copies > 1").select(F.concat("set_key", F.lit(b"").cast("binary")).alias("of"), F.col("rep").alias("least"))
    members = narrow.join(copied, F.col("set_key") == F.col("of"), "left").select("doc_id", "n", "m", F.coalesce("least", "doc_id").alias("rep"))
    members = stored(members, "jaccard-members")
    others = members.groupBy("doc_id").agg(F.min(F.col("doc_id") != F.col("rep")).alias("other")).where("other").select("doc_id")
    distinct = restrict(texts, others, "doc_id", "left_anti")
    features = document_sets(distinct, "low", threshold).select(F.col("doc_id").alias("rep"), "elements")
    sizes = members.where("doc_id = rep and n > 0").groupBy("rep").agg(F.max_by("n", "m").alias("n"), F.max("m").alias("m"))
    lists = stored(prefix_lists(features, sizes, threshold), "jaccard-lists")

    # how many elements each class on a list of several shares with any other bounds all its overlaps
    several = F.count("*").over(Window.partitionBy("e"))
    lists = stored(lists.withColumn("df", several).where("df > 1").drop("df"), "jaccard-several")
    elements = document_sets(restrict(texts, lists.select(F.col("rep").alias("doc_id")).distinct(), "doc_id"), "whole", threshold).groupBy("doc_id").agg(F.first("elements").alias("x"))
    counted = elements.select("doc_id", F.explode("x").alias("x")).withColumn("df", F.count("*").over(Window.partitionBy("x")))
    common = counted.groupBy("doc_id").agg(F.sum((F.col("df") > 1).cast("int")).cast("int").alias("s"), F.floor(F.avg("df") * 1000).alias("fame"))
    bounded = lists.join(common.select((F.col("doc_id") + 0 * F.col("s")).alias("of"), "s", "fame"), F.col("rep") == F.col("of")).select("e", "rep", "n", "s", "fame")
    # a class stays on a list only if a size that stands there could link with it
    lengths = bounded.groupBy("e").agg(F.collect_set("n").alias("lengths")).select((F.col("e") + 0 * F.size("lengths")).alias("of"), "lengths")
    most = F.floor(F.col("s") * (100 + threshold) / threshold) - F.col("n")
    hope = F.exists("lengths", lambda m: (m * 100 >= F.col("n") * threshold) & (m <= most))
    lists = stored(bounded.join(lengths, F.col("e") == F.col("of")).where(hope).select("e", "rep", "n", "s", "fame"), "jaccard-hopeful")

    def can_link(s, n, s2, n2):
        return similar_sizes(n, n2, threshold) & (F.least(s, s2) * (100 + threshold) >= (n + n2) * threshold)

    # a list's centre is the class whose elements are in most classes (in a group of edited copies, their source);
    # each class is probed against the best centre of its lists
    centres = lists.groupBy("e").agg(F.max(F.struct("fame", F.bitwise_not("rep").alias("minus"))).alias("c")).select((F.col("e") + 0 * F.col("c.fame")).alias("of"), "c")
    best = lists.join(centres, F.col("e") == F.col("of")).groupBy("rep").agg(F.max("c").alias("c"))
    star = stored(best.select(F.bitwise_not("c.minus").alias("a"), F.col("rep").alias("b")), "jaccard-star")
    probed = stored(probe_centres(star, texts, threshold), "jaccard-probed")
    first = probed.where("linked").select("a", "b", "overlap")
    component = connected_components(first.where("a <> b").select("a", "b"))

    # what two classes share inside their centre is bounded by what each shares with it
    known = probed.join(component.select(F.col("node").alias("of"), "component"), F.col("b") == F.col("of"), "left")
    known = stored(known.select(F.col("b").alias("id"), F.col("a").alias("hub"), F.col("overlap").alias("o"), F.coalesce("component", "b").alias("component"), "outside"), "jaccard-known")
    placed = stored(lists.join(known.drop("outside"), F.col("rep") == F.col("id")).select("e", "rep", "n", "s", "hub", "o", "component"), "jaccard-placed")
    names = ("rep", "n", "s", "hub", "o", "component")

    def pairs(rows: DataFrame, keys: list[str], extra) -> DataFrame:
        """Pairs (a, b) of different components with equal ``keys``."""
        other = rows.select(*(F.col(c).alias(f"{c}_2") for c in (*keys, *(n for n in names if n not in keys))))
        same = F.lit(True)
        for k in keys:
            same = same & (F.col(k) == F.col(f"{k}_2"))
        apart = (F.col("rep") < F.col("rep_2")) & (F.col("component") != F.col("component_2")) & can_link(F.col("s"), F.col("n"), F.col("s_2"), F.col("n_2"))
        return rows.join(other, same & apart & extra).select(F.col("rep").alias("a"), F.col("rep_2").alias("b"))

    # lists of several centres: across centres
    many = placed.groupBy("e").agg(F.min("hub").alias("least"), F.max("hub").alias("most")).where("least < most").select((F.col("e") + 0 * F.col("least")).alias("of"))
    across = pairs(placed.join(many, F.col("e") == F.col("of"), "left_semi"), ["e"], F.col("hub") != F.col("hub_2"))
    # of one centre: what they share in it may be enough
    reach = F.floor(F.col("o") * (100 + threshold) / threshold) - F.col("n")
    close = F.exists("lengths", lambda m: (m * 100 >= F.col("n") * threshold) & (m <= reach))
    within = pairs(placed.join(lengths, F.col("e") == F.col("of")).where(close).drop("of", "lengths"), ["e", "hub"], F.least("o", "o_2") * (100 + threshold) >= (F.col("n") + F.col("n_2")) * threshold)
    # or else they share elements outside it, of which the first in hash order will do
    facts = placed.groupBy("rep").agg(*(F.first(c).alias(c) for c in names[1:]))
    outer = known.select("id", F.explode("outside").alias("x")).join(facts.select((F.col("rep") + 0 * F.col("n")).alias("of"), "*"), F.col("id") == F.col("of")).select("x", *names)
    beside = pairs(outer, ["hub", "x"], F.lit(True))
    rest = stored(across.union(within).union(beside).distinct(), "jaccard-rest")
    second = stored(probe_pairs(rest, texts, threshold), "jaccard-links")
    return members, first.where("a <> b").union(second)


def jaccard_components(docs: DataFrame, threshold: int = THRESHOLD) -> DataFrame:
    """doc_id, n_shingles, component_id (smallest id that links reach) of every row."""
    members, links = jaccard_links(docs, threshold)
    edges = links.select("a", "b").union(members.where("doc_id <> rep").select(F.col("rep").alias("a"), F.col("doc_id").alias("b")))
    roots = connected_components(edges).select(F.col("node").alias("of"), "component")
    out = members.join(roots, F.col("doc_id") == F.col("of"), "left")
    found = out.select("doc_id", F.col("n").cast("long").alias("n_shingles"), F.coalesce("component", "doc_id").alias("component_id"))
    nameless = document_sets(_texts(docs).where("doc_id is null"), "none", threshold)
    return found.union(nameless.select("doc_id", F.col("n").cast("long").alias("n_shingles"), F.col("doc_id").alias("component_id")))
