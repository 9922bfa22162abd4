"""Benchmark passages in documents, by q-gram filtering in diagonal bands and banded alignment.

A passage of m characters leaks into a document when some part of it is within k = floor(BUDGET * m) edits of the
passage. Letters compare without case and all white space as a space. By the q-gram lemma such a part shares at least
m - Q + 1 - k Q of the passage's q-grams, on diagonals (place in the text less place in the passage) within k of each
other. So shared q-grams are counted in bands of 2k + 1 diagonals, each overlapping the next by k; bands below the
bound are dropped, and what is left is verified by an edit-distance alignment that stays within the band (neighbouring
bands that pass are aligned as one wider band).

A q-gram that stands more than ``OFTEN`` times in the passages (a ruled line, a stock phrase) is left out of the count,
and the bound is lowered by the places that it has in the passage, so no leak is lost. Passages of which too little is
left for a bound are counted another way: for each of their places by running sums over the text's occurrences, so a
text of n characters costs n steps for each place and not n times as many hits. Hits are counted in slices and a band is
decided as soon as the text has passed it, so memory does not grow with what repeats.

The passages are the query set: they go to every task in blocks of at most ``BLOCK_CHARS`` characters, as many passes
over the documents as there are blocks; a worker builds a block's index once. Passages too short for the lemma at their
k get the largest k that it allows. Null and empty passages match nothing; null text is the empty text; a very long
text is searched in overlapping parts; repeated rows are judged each; extra columns are ignored by ``find_leaks`` and
kept, whatever their names, by ``remove_leaking``; an empty table on either side gives no rows.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chunkgraph.llm._common import CACHES, bounded, claim, fresh_name, slices, strings
from chunkgraph.storage import stored

Q = 10
BUDGET = 0.07
BLOCK_CHARS = 4 << 20
TABLE_BITS = 22
#: Times that a q-gram stands in a block's passages beyond which it is not counted.
OFTEN = 64
#: Hits that are counted at once, characters of a text that are searched at once, and diagonals that are aligned at once.
HITS, PART_CHARS, WIDE = 1 << 20, 1 << 20, 1 << 15
#: Stands between texts; no character.
GAP = 0x110000

MATCH_SCHEMA = "doc_id long, item_id long, start long, end long, edits long, item_chars long"


def normal(text: str) -> str:
    """Lower case and plain spaces, character for character."""
    low = text.lower()
    if len(low) != len(text):
        low = "".join(c.lower() if len(c.lower()) == 1 else c for c in text)
    return low.translate(_SPACES)


_SPACES = {c: " " for c in (*range(9, 14), 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000)}


def points(text: str):
    import numpy as np

    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)


def gram_hashes(codes, q: int = Q):
    """Hash of the q-gram at each position; built from halves, so a pass for each binary digit of q."""
    import numpy as np

    n = len(codes) - q + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    power, width, done, out = codes.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15), 1, 0, None
    while True:
        if q & width:
            part = power[done : done + n]
            out = part if out is None else out * np.uint64(0xD6E8FEB86659FD93) + part
            done += width
        if done == q:
            break
        power = (power[:-width] * np.uint64(0xC2B2AE3D27D4EB4F)) ^ power[width:]
        width *= 2
    out = out ^ (out >> np.uint64(29))
    return out * np.uint64(0xBF58476D1CE4E5B9)


def allowed_edits(m: int, q: int = Q, budget: float = BUDGET) -> int:
    return max(0, min(int(budget * m), (m - q) // q))


def best_alignment(pattern, text, k: int, low: int, high: int) -> tuple[int, int, int] | None:
    """(edits, start, end) of the part of ``text`` nearest to ``pattern``, if within ``k`` edits, on diagonals from ``low`` to ``high``.

    A cell is a number of characters of the pattern and a diagonal, so a row of the table is as wide as the band.
    """
    import numpy as np

    m, n = len(pattern), len(text)
    low, high = max(low, -k), min(high, n)
    width = high - low + 1
    if width <= 0:
        return None
    far = np.int32(m + n + 1)
    part = text[max(0, low) : high + m]
    part = np.concatenate([np.full(max(0, -low), GAP, np.uint32), part, np.full(max(0, width + m - max(0, -low) - len(part)), GAP, np.uint32)])
    column = np.arange(width, dtype=np.int32)
    start = column + np.int32(low)
    row = np.where(start < 0, far, np.int32(0))
    for i in range(m):
        new = np.empty_like(row)
        new[:-1], new[-1] = row[1:] + 1, far  # a character of the pattern is missing
        origin = np.empty_like(start)
        origin[:-1], origin[-1] = start[1:], start[-1]
        change = row + (part[i : i + width] != pattern[i])
        take = change <= new
        new, origin = np.where(take, change, new), np.where(take, start, origin)
        # runs of characters that the pattern lacks: the least of new[d] - d over all lower diagonals
        lead = np.minimum.accumulate(new - column)
        better = lead + column < new
        if better.any():
            source = np.maximum.accumulate(np.where(new - column == lead, column, 0))
            origin = np.where(better, origin[source], origin)
            new = np.where(better, lead + column, new)
        row, start = np.minimum(new, far), origin
        if row.min() > k:
            return None
    at = int(row.argmin())
    return int(row[at]), int(start[at]), min(n, m + low + at)


class PassageIndex:
    """The q-grams of a block of passages; passages that read the same are one pattern."""

    def __init__(self, items: list[tuple[int, str]], q: int = Q, budget: float = BUDGET, often: int = OFTEN):
        import numpy as np

        names: dict[str, dict[int, None]] = {}
        for i, text in items:
            if text:
                names.setdefault(normal(text), {})[i] = None
        self.q, self.names, self.patterns = q, list(names.values()), [points(t) for t in names]
        sizes = np.array([len(c) for c in self.patterns], np.int64)
        self.short = np.flatnonzero(sizes < q).tolist()
        self.edits = np.array([allowed_edits(n, q, budget) for n in sizes.tolist()], np.int64)
        self.longest, self.most = int(sizes.max(initial=0)), int(self.edits.max(initial=0))
        grams = [gram_hashes(c, q) for c in self.patterns]
        every = np.concatenate([*grams, np.zeros(0, np.uint64)])
        counts = [len(g) for g in grams]
        of = np.repeat(np.arange(len(grams), dtype=np.int32), counts)
        place = np.concatenate([*(np.arange(n, dtype=np.int32) for n in counts), np.zeros(0, np.int32)])
        order = np.argsort(every, kind="stable")
        keys, which, times = np.unique(every[order], return_inverse=True, return_counts=True)
        rare = times[which] <= often
        self.bound = np.bincount(of[order][rare], minlength=len(grams)) - self.edits * q
        self.dense = np.flatnonzero((self.bound < 1) & (sizes >= q)).tolist()
        use = rare & (self.bound[of[order]] >= 1)
        self.of, self.place = of[order][use], place[order][use]
        self.keys, self.first, self.count = np.unique(every[order][use], return_index=True, return_counts=True)
        self.table = np.zeros(1 << TABLE_BITS, bool)
        self.table[(self.keys >> np.uint64(64 - TABLE_BITS)).astype(np.int64)] = True
        self.dense_grams = {i: grams[i] for i in self.dense}

    def search(self, texts: list[str]):
        """(number of the text, item, start, end, edits, characters of the item) of the best leak of each item in each text."""
        import numpy as np

        parts, codes = [], [points(normal(t)) for t in texts]
        lap = self.longest + 2 * self.most + self.q
        for t, c in enumerate(codes):
            step = max(PART_CHARS, 2 * lap)
            parts += [(t, x, c[x : x + step + lap]) for x in range(0, max(1, len(c)), step)]
        best: dict[tuple[int, int], tuple[int, int, int]] = {}
        for k, i, found in self._banded(parts):
            (t, offset, text), edits = parts[k], int(self.edits[i])
            for low, high in found:
                if (t, i) in best and not best[t, i][0]:
                    break
                got = best_alignment(self.patterns[i], text, edits, low, high)
                if got and ((t, i) not in best or got[0] < best[t, i][0]):
                    best[t, i] = (got[0], offset + got[1], offset + got[2])
        for i in self.short:
            pattern = self.patterns[i].tobytes()
            for t, c in enumerate(codes):
                data, k = c.tobytes(), -1
                while (k := data.find(pattern, k + 1)) >= 0:
                    if k % 4 == 0:
                        best[t, i] = (0, k // 4, (k + len(pattern)) // 4)
                        break
        for (t, i), (edits, start, end) in sorted(best.items()):
            for name in self.names[i]:
                yield t, name, start, end, edits, len(self.patterns[i])

    def _banded(self, parts):
        """(part, pattern, ranges of diagonals) that pass the filter."""
        import numpy as np

        if not parts:
            return
        gap = np.array([GAP], np.uint32)
        h = gram_hashes(np.concatenate([x for _, _, c in parts for x in (c, gap)]), self.q)
        starts = np.concatenate([[0], np.cumsum([len(c) + 1 for _, _, c in parts])]).astype(np.int64)
        for k, i, bands in self._sparse(h, starts):
            yield k, i, self._ranges(bands, i)
        for i in self.dense:
            hit = np.isin(h, self.dense_grams[i])
            for k in np.unique(np.searchsorted(starts, np.flatnonzero(hit), "right") - 1).tolist():
                a, b = int(starts[k]), min(int(starts[k + 1]), len(h))
                bands = self._dense(i, h[a:b], hit[a:b])
                if len(bands):
                    yield k, i, self._ranges(bands, i)

    def _ranges(self, bands, i: int) -> list[tuple[int, int]]:
        """Neighbouring bands (in order) as one, cut where they get too wide; cuts overlap by a band."""
        import numpy as np

        k, out = int(self.edits[i]), []
        for run in np.split(bands, np.flatnonzero(np.diff(bands) > 1) + 1):
            low, high = int(run[0]) * (k + 1), int(run[-1]) * (k + 1) + 2 * k
            for x in range(low, max(low, high - 2 * k) + 1, WIDE):
                out.append((x, min(high, x + WIDE + 2 * k)))
        return out

    def _sparse(self, h, starts):
        """(part, pattern, bands) with enough of the grams that are counted one by one."""
        import numpy as np

        at = np.flatnonzero(self.table[h >> np.uint64(64 - TABLE_BITS)])
        if not len(at) or not len(self.keys):
            return
        key = np.minimum(np.searchsorted(self.keys, h[at]), len(self.keys) - 1)
        hit = self.keys[key] == h[at]
        at, key = at[hit], key[hit]
        if not len(at):
            return
        shift = self.longest + 2
        spread, n = len(h) + 2 * shift, np.cumsum(self.count[key])
        cuts = [0, *np.unique(np.searchsorted(n, np.arange(HITS, int(n[-1]), HITS), "right")).tolist(), len(at)]
        held, counts, passed = np.zeros(0, np.int64), np.zeros(0, np.int64), []
        sizes = np.array([len(p) for p in self.patterns], np.int64)
        for x, y in zip(cuts, cuts[1:], strict=False):
            if x == y:
                continue
            n = self.count[key[x:y]]
            which = np.repeat(self.first[key[x:y]] - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum())
            place, item = np.repeat(at[x:y], n), self.of[which].astype(np.int64)
            part = np.searchsorted(starts, place, "right") - 1
            diagonal = place - starts[part] - self.place[which]
            # bands are 2k + 1 diagonals wide and begin every k + 1, so any k + 1 neighbours lie within one
            k = self.edits[item]
            band = diagonal // (k + 1)
            code = (part * len(self.patterns) + item) * spread + band + shift
            both = diagonal - band * (k + 1) < k
            code, inverse = np.unique(np.concatenate([held, code, code[both] - 1]), return_inverse=True)
            weight = np.ones(len(inverse))
            weight[: len(held)] = counts
            counts = np.bincount(inverse, weight).astype(np.int64)
            # a band that the text has passed is decided
            rest, band = code // spread, code % spread - shift
            item = rest % len(self.patterns)
            ended = starts[rest // len(self.patterns)] + (band + 2) * (self.edits[item] + 1) + sizes[item] < at[y - 1] if y < len(at) else np.ones(len(code), bool)
            passed.append(code[ended & (counts >= self.bound[item])])
            held, counts = code[~ended], counts[~ended]
        passed = np.sort(np.concatenate(passed))
        rest = passed // spread
        for own in np.split(np.arange(len(passed)), np.flatnonzero(np.diff(rest)) + 1):
            if len(own):
                part, item = divmod(int(rest[own[0]]), len(self.patterns))
                yield part, item, passed[own] % spread - shift

    def _dense(self, i: int, h, hit):
        """Bands in which enough places of a pattern find their gram, by running sums of the text's occurrences."""
        import numpy as np

        grams, k, n = self.dense_grams[i], int(self.edits[i]), len(h)
        bound, m = len(grams) - k * self.q, len(grams)
        bands = np.arange(-(m // (k + 1)) - 2, n // (k + 1) + 1)
        # as many places of the text must hit at all
        sums = np.concatenate([[0], np.cumsum(hit)])
        clip = lambda x: np.clip(x, 0, n)
        low = bands * (k + 1)
        bands = bands[sums[clip(low + 2 * k + m)] - sums[clip(low)] >= bound]
        low, found = bands * (k + 1), np.zeros(len(bands), np.int64)
        for gram in np.unique(grams):
            sums = np.concatenate([[0], np.cumsum(h == gram)])
            for p in np.flatnonzero(grams == gram).tolist():
                found += sums[clip(low + p + 2 * k + 1)] > sums[clip(low + p)]
        return bands[found >= bound]


_HELD: dict[str, PassageIndex] = {}


def held_index(name: str, items: list[tuple[int, str]], q: int, budget: float) -> PassageIndex:
    """The index of a block, built once per worker; only the last one is kept."""
    if name not in _HELD:
        claim("passages")
        _HELD.clear()
        _HELD[name] = PassageIndex(items, q, budget)
    return _HELD[name]


CACHES["passages"] = _HELD.clear


def passage_blocks(passages: DataFrame, block_chars: int = BLOCK_CHARS):
    """The passages in blocks of bounded size, the distinct ones in order of id."""
    named = passages.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).where("text is not null and text <> ''").distinct()
    block, held = [], 0
    for row in named.orderBy("item_id", "text").toLocalIterator():
        block.append((row["item_id"], row["text"]))
        held += len(row["text"])
        if held >= block_chars:
            yield block
            block, held = [], 0
    if block:
        yield block


def find_leaks(docs: DataFrame, passages: DataFrame, q: int = Q, budget: float = BUDGET, block_chars: int = BLOCK_CHARS) -> DataFrame:
    """doc_id, item_id, start, end (code points), edits, item_chars: the best leak of each passage in each document."""
    named = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    out = docs.sparkSession.createDataFrame([], MATCH_SCHEMA)
    for block in passage_blocks(passages, block_chars):
        shared, name = docs.sparkSession.sparkContext.broadcast(block), uuid.uuid4().hex

        def run(batches, shared=shared, name=name):
            import pyarrow as pa

            index = held_index(name, shared.value, q, budget)
            for batch in slices(batches):
                ids, texts = batch.column("doc_id").to_pylist(), strings(batch.column("text"))
                part, held, first = [], 0, 0
                for k, text in enumerate(texts):  # a few texts at a time: the arrays take 50 times their size
                    part.append(text)
                    held += len(text)
                    if held > 1 << 19 or k + 1 == len(texts):
                        found = [(ids[first + t], *leak) for t, *leak in index.search(part)]
                        if found:
                            yield pa.RecordBatch.from_arrays([pa.array(list(c), pa.int64()) for c in zip(*found, strict=True)], ["doc_id", "item_id", "start", "end", "edits", "item_chars"])
                        part, held, first = [], 0, k + 1

        out = out.union(named.mapInArrow(run, MATCH_SCHEMA))
    return out


def remove_leaking(docs: DataFrame, passages: DataFrame, **options) -> DataFrame:
    """``docs`` without the documents that a passage leaks into; null ids are judged as one document."""
    key = fresh_name(docs, "leak")
    leaks = stored(find_leaks(docs, passages, **options).select(F.col("doc_id").alias(key)).distinct(), "leaks")
    return docs.join(bounded(leaks), docs["doc_id"].cast("long").eqNullSafe(F.col(key)), "left_anti")
