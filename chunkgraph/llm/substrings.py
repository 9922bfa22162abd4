"""Removal of passages that an earlier document has: repeats of at least ``WINDOW`` words.

A word is a run of characters other than ASCII white space. Every position where a window of 13 words fits starts a
suffix; repeats of 13 words or more are the internal nodes of the suffix tree at that depth. Three steps find them:

1. Equal texts are one leaf path: all but the first are removed whole, and only the first goes on.
2. Each suffix has a key within its first 13 words: the least hash among the 4-word runs there. Suffixes that agree in
   13 words have equal keys. Only suffixes whose key is in two documents can repeat; most of a corpus ends here.
3. Suffixes are dealt by that key, neighbours of one document with the same key as one row with their words. The sizes
   of the groups are summed beforehand. A group of at most ``GROUP`` suffixes fits in memory: a task takes whole
   groups, sorts their suffixes by words (a suffix array), takes the common prefix of each with the one before, and so
   has the subtree's nodes; below a node 13 words deep all leaves but those of the first document are marked. In a
   larger group the prefix is lengthened to all 13 words: there a node is one key, its first document is an aggregate,
   joined back by adaptive skew joins, so no task holds a hot node.

Words are compared by 64-bit hashes, in the lengthened groups by those of two runs of them. Null text has no words; a
very long text is one row, its words 8 bytes each in memory; rows that repeat an id never remove each other; null ids
come before all others (as the least number does); extra columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from functools import partial

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chunkgraph.llm import _words
from chunkgraph.llm._common import binaries, release, restrict, slices
from chunkgraph.storage import stored

WINDOW = 13
PREFIX = 4
#: Suffixes of a group that one task holds, and of the groups that it sorts at once.
GROUP = 100_000
#: Bits of a minimizer that are compared.
MINIMIZER_BITS = 48
NULL_ID = -(1 << 63)

RUN_SCHEMA = "prefix long, doc_id long, place long, words binary"
LEAF_SCHEMA = "prefix long, suffix long, doc_id long, place long"


def _minimizers(h, window: int):
    import numpy as np

    return _words.sliding_min(_words.runs(h, PREFIX), window - PREFIX + 1) >> np.uint64(64 - MINIMIZER_BITS)


def _tag(digest: bytes) -> int:
    """Tells rows of one id but different texts apart."""
    return int.from_bytes(digest[:2], "little") << 32


def _documents(docs: DataFrame) -> DataFrame:
    given = F.col("doc_id").cast("long")
    return docs.select(F.coalesce(given, F.lit(NULL_ID)).alias("doc_id"), F.col("text").cast("string").alias("text"), given.isNotNull().alias("named"))


def word_digests(docs: DataFrame) -> DataFrame:
    """doc_id, named, n_words, digest (SHA-256 of the words joined by one space)."""

    def run(batches):
        import pyarrow as pa

        for batch in slices(batches):
            sizes, digests = [], []
            for text in binaries(batch.column("text")):
                words = text.split()
                sizes.append(len(words))
                digests.append(hashlib.sha256(b" ".join(words)).digest())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("named"), pa.array(sizes, pa.int64()), pa.array(digests, pa.binary())], ["doc_id", "named", "n_words", "digest"])

    return docs.mapInArrow(run, "doc_id long, named boolean, n_words long, digest binary")


def document_keys(docs: DataFrame, window: int) -> DataFrame:
    """doc_id, keys, counts: the distinct keys of the suffixes of each document that has any, and how many have each."""

    def run(batches):
        import numpy as np
        import pyarrow as pa

        for batch in slices(batches):
            ids, keys, counts = [], [], []
            for doc_id, h in zip(batch.column("doc_id").to_pylist(), _words.texts(batch.column("text")), strict=True):
                if len(h) >= window:
                    own = np.sort(_minimizers(h, window))
                    at = np.flatnonzero(np.append(True, own[1:] != own[:-1]))
                    ids.append(doc_id)
                    keys.append(own[at].astype(np.int64))
                    counts.append(np.diff(np.append(at, len(own))).astype(np.int32))
            offsets = pa.array(np.concatenate([[0], np.cumsum([len(x) for x in keys], dtype=np.int64)]).astype(np.int32))
            lists = [pa.ListArray.from_arrays(offsets, pa.array(np.concatenate(x) if x else np.zeros(0, t))) for x, t in ((keys, np.int64), (counts, np.int32))]
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), *lists], ["doc_id", "keys", "counts"])

    return docs.mapInArrow(run, "doc_id long, keys array<long>, counts array<int>")


def _shared_places(batch, window: int, hot: bool):
    """(doc_id, word hashes, key of each suffix, whether it is shared and of the kind asked for, tag) of each document of a batch."""
    import numpy as np
    import pyarrow as pa

    shared = batch.column("shared")
    keys, heats = shared.flatten().field("m").to_numpy(), shared.flatten().field("hot").to_numpy(zero_copy_only=False)
    bounds = (shared.offsets.to_numpy() - shared.offsets[0].as_py()).tolist()
    raw = batch.column("text").cast(pa.binary())
    for k, (doc_id, h) in enumerate(zip(batch.column("doc_id").to_pylist(), _words.texts(raw), strict=True)):
        if len(h) < window:
            continue
        own = _minimizers(h, window).astype(np.int64)
        mine = keys[bounds[k] : bounds[k + 1]][heats[bounds[k] : bounds[k + 1]] == hot]
        held = np.isin(own, mine)
        if held.any():
            yield doc_id, h, own, held, _tag(hashlib.sha256(b" ".join(raw[k].as_py().split())).digest())


def suffix_runs(docs: DataFrame, window: int) -> DataFrame:
    """Neighbouring suffixes of a document with one key (shared, not hot) as a row with the words of all of them.

    ``docs``: doc_id, text, shared (array of key and whether it is hot).
    """

    def run(batches):
        import numpy as np
        import pyarrow as pa

        for batch in slices(batches):
            prefix, doc, place, sizes, words = [], [], [], [], []
            for doc_id, h, own, held, tag in _shared_places(batch, window, False):
                new = held.copy()
                new[1:] &= (own[1:] != own[:-1]) | ~held[:-1]
                last = held.copy()
                last[:-1] &= (own[1:] != own[:-1]) | ~held[1:]
                at = np.flatnonzero(new)
                n = np.flatnonzero(last) - at + window
                prefix.append(own[at])
                doc.append(np.full(len(at), doc_id, np.int64))
                place.append(at + tag)
                sizes.append(n)
                words.append(h[np.repeat(at - np.cumsum(n) + n, n) + np.arange(n.sum())])
            join = lambda x, t=np.int64: np.concatenate(x).astype(t) if x else np.zeros(0, t)
            ends = pa.array(np.concatenate([[0], np.cumsum(join(sizes)) * 8]).astype(np.int32))
            held_words = pa.Array.from_buffers(pa.binary(), len(ends) - 1, [None, ends.buffers()[1], pa.py_buffer(join(words, np.uint64))])
            yield pa.RecordBatch.from_arrays([*(pa.array(join(x)) for x in (prefix, doc, place)), held_words], ["prefix", "doc_id", "place", "words"])

    return docs.mapInArrow(run, RUN_SCHEMA)


def long_leaves(docs: DataFrame, window: int) -> DataFrame:
    """The suffixes with hot keys, each by the hashes of its first words and of all 13."""

    def run(batches):
        import numpy as np
        import pyarrow as pa

        for batch in slices(batches):
            out = [[], [], [], []]
            for doc_id, h, _, held, tag in _shared_places(batch, window, True):
                at = np.flatnonzero(held)
                for column, values in zip(out, (_words.runs(h, PREFIX)[at], _words.runs(h, window)[at], np.full(len(at), doc_id, np.int64), at + tag), strict=True):
                    column.append(values.astype(np.int64))
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x) if x else np.zeros(0, np.int64)) for x in out], ["prefix", "suffix", "doc_id", "place"])

    return docs.mapInArrow(run, LEAF_SCHEMA)


def suffix_array(prefix, words, starts, window: int, least: int = 2):
    """(order of suffixes by prefix and words, words that each shares with the one before), of those whose first ``window`` words stand ``least`` times."""
    import numpy as np

    # equal suffixes have equal sums; what is alone under its sum has no node at this depth
    sums = np.zeros(len(starts), np.uint64)
    for k in range(window):
        sums += _words.mix(words[starts + k]) * np.uint64(2 * k + 1)
    _, which, times = np.unique(sums, return_inverse=True, return_counts=True)
    some = np.flatnonzero(times[which] >= least)
    every = words[starts[some, None] + np.arange(window)]
    order = np.lexsort([*every.T[::-1], prefix[some]])
    every, prefix = every[order], prefix[some[order]]
    same = every[1:] == every[:-1]
    same &= (prefix[1:] == prefix[:-1])[:, None]
    common = np.append(0, np.logical_and.accumulate(same, 1).sum(1)) if len(order) else np.zeros(0, np.int64)
    return some[order], common


def walk(batches, window: int = WINDOW, block: int = GROUP):
    """Marks (doc_id, place) of the leaves under each deep node but its first document's; whole groups, as many as ``block`` suffixes, at a time."""
    import numpy as np
    import pyarrow as pa

    def marks(parts):
        prefix, doc, place, sizes = (np.concatenate(x) for x in zip(*(p[:4] for p in parts), strict=True))
        words = np.concatenate([p[4] for p in parts])
        n = sizes - window + 1
        row = np.repeat(np.arange(len(n)), n)
        within = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
        order, common = suffix_array(prefix[row], words, (np.cumsum(sizes) - sizes)[row] + within, window)
        if not len(order):
            return None
        node = np.cumsum(common < window) - 1
        of = doc[row][order]
        keep = of > np.minimum.reduceat(of, np.flatnonzero(common < window))[node]
        return pa.RecordBatch.from_arrays([pa.array(of[keep]), pa.array((place[row] + within)[order][keep])], ["doc_id", "place"])

    parts, held = [], 0
    for batch in batches:
        prefix, doc, place = (batch.column(c).to_numpy() for c in ("prefix", "doc_id", "place"))
        if not len(prefix):
            continue
        column = batch.column("words")
        ends = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64) // 8
        words = np.frombuffer(column.buffers()[2], np.uint64)
        sizes = np.diff(ends)
        cut = np.flatnonzero(prefix[1:] != prefix[:-1]) + 1
        if held >= block and (not parts or parts[-1][0][-1] != prefix[0]):
            cut = np.append(0, cut)
        # as much as fits ends with a group
        bounds, first = np.cumsum(sizes - window + 1), 0
        for c in cut.tolist():
            if held + int(bounds[c - 1] if c else 0) - int(bounds[first - 1] if first else 0) >= block:
                parts.append((prefix[first:c], doc[first:c], place[first:c], sizes[first:c], words[ends[first] : ends[c]]))
                found = marks([p for p in parts if len(p[0])])
                if found is not None:
                    yield found
                parts, held, first = [], 0, c
        parts.append(tuple(x.copy() for x in (prefix[first:], doc[first:], place[first:], sizes[first:], words[ends[first] : ends[-1]])))
        held += int(bounds[-1]) - int(bounds[first - 1] if first else 0)
    if parts and (found := marks(parts)) is not None:
        yield found
    release()


def repeated_places(docs: DataFrame, window: int = WINDOW, group: int = GROUP) -> DataFrame:
    """doc_id, place (low 32 bits: word number) of every window that an earlier document also has; ``docs``: distinct texts."""
    each = document_keys(docs, window)
    sizes = each.select(F.explode(F.arrays_zip("keys", "counts")).alias("x")).groupBy(F.col("x.keys").alias("m")).agg(F.count("*").alias("n"), F.sum("x.counts").alias("size"))
    counts = sizes.where("n > 1").select((F.col("m") + 0 * F.col("n")).alias("of"), (F.col("size") > group).alias("hot"))
    shared = each.select("doc_id", F.explode("keys").alias("m")).join(counts, F.col("m") == F.col("of")).groupBy("doc_id").agg(F.collect_list(F.struct("m", "hot")).alias("shared"))
    shared = stored(shared, "substring-shared")
    texts = restrict(docs, shared.select("doc_id"), "doc_id").join(shared, "doc_id")
    tree = suffix_runs(texts, window).repartition("prefix").sortWithinPartitions("prefix", "doc_id", "place")
    marks = tree.mapInArrow(partial(walk, window=window, block=min(group, GROUP)), "doc_id long, place long")
    # the long prefixes: one node each
    leaves = long_leaves(texts.where(F.exists("shared", lambda x: x["hot"])), window)
    nodes = leaves.groupBy("prefix", "suffix").agg(F.min("doc_id").alias("first"), F.max("doc_id").alias("last")).where("first < last")
    nodes = nodes.select((F.col("suffix") + 0 * F.col("first")).alias("node"), F.col("prefix").alias("begin"), "first")
    return marks.union(leaves.join(nodes, (F.col("suffix") == F.col("node")) & (F.col("prefix") == F.col("begin"))).where("doc_id > first").select("doc_id", "place"))


def repeated_spans(docs: DataFrame, window: int = WINDOW, group: int = GROUP) -> DataFrame:
    """doc_id, spans: maximal runs (start, end in words) of each distinct text that earlier documents have."""

    def run(batches):
        import numpy as np
        import pyarrow as pa

        for batch in batches:
            out = []
            for places in batch.column("places"):
                at = np.sort(np.array(places.as_py(), np.int64) & 0xFFFFFFFF)
                cut = np.flatnonzero(np.diff(at) > window) + 1
                out.append([{"start": int(x[0]), "end": int(x[-1]) + window} for x in np.split(at, cut)])
            kind = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("tag"), pa.array(out, kind)], ["doc_id", "tag", "spans"])

    marked = repeated_places(docs, window, group).groupBy("doc_id", F.shiftright("place", 32).alias("tag")).agg(F.collect_list("place").alias("places"))
    return marked.mapInArrow(run, "doc_id long, tag long, spans array<struct<start:long,end:long>>")


def remove_spans(docs: DataFrame) -> DataFrame:
    """doc_id, tag, n_words, n_removed, kept: what is left of the texts (``docs``: doc_id, text, all, tag, spans)."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            out = []
            for doc_id, tag, text, spans in zip(batch.column("doc_id").to_pylist(), batch.column("tag").to_pylist(), binaries(batch.column("text")), batch.column("spans").to_pylist(), strict=True):
                words = text.split()
                if _tag(hashlib.sha256(b" ".join(words)).digest()) >> 32 != tag:
                    continue
                kept, at = [], 0
                for s in spans:
                    kept += words[at : s["start"]]
                    at = s["end"]
                kept += words[at:]
                out.append((doc_id, hashlib.sha256(b" ".join(words)).digest(), len(words) - len(kept), b" ".join(kept)))
            columns = list(zip(*out, strict=True)) if out else [[], [], [], []]
            yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(columns, (pa.int64(), pa.binary(), pa.int64(), pa.binary()), strict=True)], ["doc_id", "digest", "n_removed", "kept"])

    return docs.mapInArrow(run, "doc_id long, digest binary, n_removed long, kept binary")


def deduplicate(docs: DataFrame, window: int = WINDOW, group: int = GROUP) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256, kept (UTF-8, null where nothing or everything is removed)."""
    texts = _documents(docs)
    digests = stored(word_digests(texts), "substring-digests")
    firsts = digests.groupBy("digest").agg(F.min("doc_id").alias("first"), F.count("*").alias("copies")).where("copies > 1").select(F.concat("digest", F.lit(b"").cast("binary")).alias("of"), "first")
    judged = digests.join(firsts, F.col("digest") == F.col("of"), "left").select("doc_id", "named", "n_words", "digest", F.coalesce(F.col("doc_id") > F.col("first"), F.lit(False)).alias("copy"))
    judged = stored(judged, "substring-judged")
    copies = judged.groupBy("doc_id").agg(F.min("copy").alias("copy")).where("copy").select("doc_id")
    distinct = restrict(texts, copies, "doc_id", "left_anti")
    spans = stored(repeated_spans(distinct, window, group), "substring-spans")
    marked = restrict(distinct, spans.select("doc_id").distinct(), "doc_id").join(spans, "doc_id")
    left = remove_spans(marked).dropDuplicates(["doc_id", "digest"]).select(F.col("doc_id").alias("id"), F.col("digest").alias("of"), "n_removed", "kept")
    whole = F.col("copy") & (F.col("n_words") >= window)
    out = judged.join(left, (F.col("doc_id") == F.col("id")) & (F.col("digest") == F.col("of")), "left")
    return out.select(
        F.when(F.col("named"), F.col("doc_id")).alias("doc_id"),
        "n_words",
        F.when(whole, F.col("n_words")).otherwise(F.coalesce("n_removed", F.lit(0))).cast("long").alias("n_removed"),
        F.when(whole, F.sha2(F.lit(""), 256)).when(F.col("kept").isNotNull(), F.sha2("kept", 256)).otherwise(F.lower(F.hex("digest"))).alias("kept_sha256"),
        "kept",
    )
