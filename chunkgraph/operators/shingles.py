"""Pairs of texts by the Jaccard similarity of their word shingles, exactly: the yardstick that links are held against.

A shingle is a 64-bit hash. Nothing but hashes of the first shingles of each set is shuffled: sets are ordered alike (often
seen shingles last, the others by hash), and two sets that are similar enough share one of their first. What often means is
counted task by task, so it only changes how many candidates there are, never which pairs are found.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chunkgraph.storage import stored

#: Shingles that a task counts at once, times that make one often seen, and how many of these are ordered last.
COUNTED, OFTEN, MOST_OFTEN = 1_000_000, 4, 100_000
#: Files on each side of what one task compares at once.
MEMBERS = 5_000
MOST_BROADCAST = 500_000


def sets_of(batch, width: int):
    """(file id, sorted distinct shingles) of each text that has some; words stand between spaces, tabs and newlines."""
    import numpy as np
    import pyarrow as pa

    from chunkgraph.llm import _words

    text = batch.column("text").cast(pa.binary())
    held = np.frombuffer(text.buffers()[2] or b"", np.uint8)
    # other white space is part of words: bytes that no UTF-8 text has stand for it
    table = np.arange(256, dtype=np.uint8)
    table[11:14] = (249, 250, 251)
    text = pa.Array.from_buffers(pa.binary(), len(text), [text.buffers()[0], text.buffers()[1], pa.py_buffer(table[held])], offset=text.offset)
    for file_id, words in zip(batch.column("file_id").to_pylist(), _words.texts(text), strict=True):
        g = np.unique(_words.runs(words, width))
        if len(g) and file_id is not None:
            yield file_id, g


def least_overlap(n, least_bp: int):
    """Shingles that a set of n shares at least with a set that is similar enough."""
    return -(-n * least_bp // 10_000)


def only(rows: DataFrame, ids: DataFrame, how: str) -> DataFrame:
    """Semi or anti join of ``rows`` on file_id; the ids are broadcast only if they are few, and then no text is shuffled."""
    return rows.join(F.broadcast(ids) if ids.limit(MOST_BROADCAST + 1).count() <= MOST_BROADCAST else ids, "file_id", how)


def bitmap_of(g) -> bytes:
    """Bits of the shingles modulo a power of two that is two to four times their number."""
    import numpy as np

    size = max(64, 1 << (2 * len(g) - 1).bit_length())
    bits = np.zeros(size, np.uint8)
    bits[g & np.uint64(size - 1)] = 1
    return np.packbits(bits, bitorder="little").tobytes()


def most_overlap(n, x, m, y) -> int:
    """What two sets of n and m shingles share at most: every bit of one that the other lacks is a shingle that it lacks."""
    import numpy as np

    while len(x) != len(y):  # the longer is folded
        if len(x) < len(y):
            y = y[: len(y) // 2] | y[len(y) // 2 :]
        else:
            x = x[: len(x) // 2] | x[len(x) // 2 :]
    return min(n - int(np.bitwise_count(x & ~y).sum()), m - int(np.bitwise_count(y & ~x).sum()))


def classes(docs: DataFrame, width: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(file_id, rep: least file with the same set; h, c: shingles that are often seen; file_id, sent: number and bitmap of each set)."""

    def run(batches):
        import hashlib

        import numpy as np
        import pyarrow as pa

        def batch_of(ids=(), keys=(), sent=(), h=(), c=()):
            empty = [None] * (len(h) or len(ids))
            return pa.RecordBatch.from_arrays([pa.array(ids or empty, pa.int64()), pa.array(keys or empty, pa.binary()), pa.array(sent or empty, pa.binary()), pa.array(h if len(h) else empty, pa.int64()), pa.array(c if len(h) else empty, pa.int64())], ["file_id", "key", "sent", "h", "c"])

        def often(held):
            h, c = np.unique(np.concatenate(held), return_counts=True)
            return batch_of(h=h[c >= OFTEN].view(np.int64), c=c[c >= OFTEN])

        held, n = [], 0
        for batch in batches:
            ids, keys, sent = [], [], []
            for file_id, g in sets_of(batch, width):
                ids.append(file_id)
                keys.append(hashlib.blake2b(g.tobytes(), digest_size=16).digest())
                sent.append(len(g).to_bytes(8, "little") + bitmap_of(g))
                held.append(g)
                n += len(g)
                if n > COUNTED:
                    yield often(held)
                    held, n = [], 0
            yield batch_of(ids, keys, sent)
        if held:
            yield often(held)

    rows = stored(docs.select("file_id", "text").mapInArrow(run, "file_id long, key binary, sent binary, h long, c long"), "truth-sets")
    sets = rows.where("file_id is not null")
    least = sets.groupBy("key").agg(F.min("file_id").alias("rep"))
    return stored(sets.join(least, "key").select("file_id", "rep"), "truth-classes"), rows.where("h is not null").groupBy("h").agg(F.sum("c").alias("c")), sets.select("file_id", "sent")


def candidates(docs: DataFrame, often: DataFrame, width: int, least_bp: int) -> DataFrame:
    """a, b of the sets (one a class) that share one of their first shingles and have enough left for the least overlap."""
    import numpy as np

    rows = often.orderBy(F.desc("c"), "h").limit(MOST_OFTEN).select("h", "c").collect()
    seen, times = (np.array([r[k] for r in rows], np.int64) for k in ("h", "c"))
    order = np.argsort(seen.view(np.uint64))
    seen, times = seen.view(np.uint64)[order], times[order]

    def heads(batches):
        import numpy as np
        import pyarrow as pa

        def flush(out):
            return pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*out, strict=True)], ["h", "rep", "at"])

        for batch in batches:
            out, held = [], 0
            for file_id, g in sets_of(batch, width):
                at = np.minimum(np.searchsorted(seen, g), max(0, len(seen) - 1))
                rank = np.where(seen[at] == g, times[at], 0) if len(seen) else np.zeros(len(g), np.int64)
                n = len(g)
                first = g[np.lexsort([g, rank])][: n - int(least_overlap(n, least_bp)) + 1]
                out.append((first.view(np.int64), np.full(len(first), file_id, np.int64), (n << 32) + np.arange(len(first))))
                held += len(first)
                if held > 200_000:
                    yield flush(out)
                    out, held = [], 0
            if out:
                yield flush(out)

    def pairs(batches):
        import numpy as np
        import pyarrow as pa

        def found(h, rep, at):
            """Pairs of equal hashes, in blocks."""
            n, place = at >> 32, at & 0xFFFFFFFF
            first = np.flatnonzero(np.append(True, h[1:] != h[:-1]))
            size = np.diff(np.append(first, len(h)))
            rest = np.repeat(first + size, size) - np.arange(len(h)) - 1
            step = np.searchsorted(np.cumsum(rest), np.arange(1 << 20, int(rest.sum()), 1 << 20), "right")
            for x, y in zip([0, *step.tolist()], [*step.tolist(), len(h)], strict=True):
                own = rest[x:y]
                i = np.repeat(np.arange(x, y), own)
                j = i + 1 + np.arange(len(i)) - np.repeat(np.cumsum(own) - own, own)
                # J >= p needs an overlap of p / (1 + p) of both sizes
                need = -(-(n[i] + n[j]) * least_bp // (10_000 + least_bp))
                keep = np.minimum(n[i] - place[i], n[j] - place[j]) >= need
                a, b = np.minimum(rep[i], rep[j])[keep], np.maximum(rep[i], rep[j])[keep]
                if len(a):
                    order = np.lexsort([b, a])
                    a, b = a[order], b[order]
                    new = np.append(True, (a[1:] != a[:-1]) | (b[1:] != b[:-1]))
                    yield pa.RecordBatch.from_arrays([pa.array(a[new]), pa.array(b[new])], ["a", "b"])

        kept = [np.zeros(0, np.int64)] * 3
        for batch in batches:
            kept = [np.concatenate([x, batch.column(c).to_numpy()]) for x, c in zip(kept, ("h", "rep", "at"), strict=True)]
            if len(kept[0]) and kept[0][0] != kept[0][-1]:
                # the last hash may go on in the next batch
                cut = int(np.flatnonzero(kept[0] != kept[0][-1])[-1]) + 1
                yield from found(*(x[:cut] for x in kept))
                kept = [x[cut:] for x in kept]
        if len(kept[0]):
            yield from found(*kept)

    # a pair turns up in each task that has some of its shingles: few tasks, as hashes are small
    tasks = max(1, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")) // 2)
    dealt = docs.select("file_id", "text").mapInArrow(heads, "h long, rep long, at long").repartition(tasks, "h").sortWithinPartitions("h")
    return dealt.mapInArrow(pairs, "a long, b long").distinct()


def possible(sent: DataFrame, pairs: DataFrame, least_bp: int) -> DataFrame:
    """a, b of the candidate pairs whose bitmaps leave room for the least overlap; most of the others end here, and no text is sent for them."""

    def read(batch):
        import numpy as np

        return ((int.from_bytes(x[:8], "little"), np.frombuffer(x, np.uint8, offset=8)) for x in batch.column("sent").to_pylist())

    def bound(x, y):
        need = -(-(x[0] + y[0]) * least_bp // (10_000 + least_bp))
        return least_bp if most_overlap(*x, *y) >= need else 0

    return together(sent, pairs, read, bound, least_bp).select("a", "b")


def compared(docs: DataFrame, pairs: DataFrame, width: int, least_bp: int) -> DataFrame:
    """a, b, jaccard_bp of the candidate pairs that are similar enough."""

    def read(batch):
        import pyarrow as pa

        return (g for _, g in sets_of(pa.RecordBatch.from_arrays([batch.column("a"), batch.column("sent")], ["file_id", "text"]), width))

    def share(x, y):
        import numpy as np

        if len(x) > len(y):
            x, y = y, x
        at = np.searchsorted(y, x)
        at[at == len(y)] = 0
        both = int((y[at] == x).sum())
        return both * 10_000 // (len(x) + len(y) - both)

    return together(docs.select("file_id", F.col("text").cast("binary").alias("sent")), pairs, read, share, least_bp)


def together(held: DataFrame, pairs: DataFrame, read, score, least_bp: int) -> DataFrame:
    """a, b, jaccard_bp of the pairs that ``score`` gives ``least_bp`` or more, from what ``read`` makes of a batch of ``sent`` (held: file_id, sent).

    A pair is dealt with all others whose later file has the same first neighbour, so near copies of each other are in one
    task and what is held of a file is sent there once, not once a pair. Groups of many files are cut in squares of ``MEMBERS`` by as many.
    """
    first = pairs.groupBy(F.col("b").alias("of")).agg(F.min("a").alias("key"))
    keyed = pairs.join(first, F.col("b") == F.col("of")).select("a", "b", "key")
    sizes = keyed.groupBy("key").agg(F.countDistinct("b").alias("m")).select(F.col("key").alias("of"), F.ceil(F.col("m") / MEMBERS).alias("k"))
    part = lambda c: F.pmod(F.xxhash64(c), F.col("k")).cast("long")
    placed = stored(keyed.join(sizes, F.col("key") == F.col("of")).select("key", part("a").alias("i"), part("b").alias("j"), "a", "b"), "truth-placed")
    place = F.struct("key", "i", "j").alias("place")
    needs = stored(placed.select(place, F.explode(F.array("a", "b")).alias("file_id")).distinct().groupBy("file_id").agg(F.collect_list("place").alias("places")), "truth-needs")
    row = needs.agg(F.count("*").alias("n"), F.sum(F.size("places")).alias("m")).first()
    wanted = F.broadcast(needs) if (row["m"] or 0) + row["n"] <= MOST_BROADCAST else needs
    sent = held.join(wanted, "file_id").select(F.explode("places").alias("p"), "file_id", "sent")

    def run(batches):
        import pyarrow as pa

        at, own = None, {}
        for batch in batches:
            rows = []
            found = read(batch.filter(batch.column("sent").is_valid()))
            for *place, a, b in zip(*(batch.column(c).to_pylist() for c in ("key", "i", "j", "a", "b")), strict=True):
                if place != at:
                    at, own = place, {}
                if b is None:
                    own[a] = next(found)
                elif (bp := score(own[a], own[b])) >= least_bp:
                    rows.append((a, b, bp))
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in (zip(*rows, strict=True) if rows else ((), (), ()))], ["a", "b", "jaccard_bp"])

    whole = sent.select("p.key", "p.i", "p.j", F.col("file_id").alias("a"), F.lit(None).cast("long").alias("b"), "sent")
    whole = whole.union(placed.select("key", "i", "j", "a", "b", F.lit(None).cast("binary").alias("sent")))
    return whole.repartition("key", "i", "j").sortWithinPartitions("key", "i", "j", F.col("b").asc_nulls_first()).mapInArrow(run, "a long, b long, jaccard_bp long")
