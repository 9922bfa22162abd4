"""Hashes of words and of runs of words, for whole Arrow batches at once.

A word is a run of bytes other than ASCII white space. Its hash is a polynomial in 64-bit values of its bytes, taken
from prefix sums over the buffer of a batch, so no word becomes an object.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

from chunkgraph.llm._common import CACHES, claim

#: Fixed odd multipliers: of bytes within a word, and of words within a run.
BYTE = 0xD1342543DE82EF95
JOIN = 0x9E3779B97F4A7C15
#: Bytes that are hashed at once.
SLICE = 1 << 19


@lru_cache(maxsize=1)
def _tables():
    """White space by byte, 64-bit values of bytes, and the same with A-Z folded."""
    import numpy as np

    space = np.zeros(256, bool)
    space[[32, *range(9, 14)]] = True
    value = mix((np.arange(256, dtype=np.uint64) + np.uint64(1)) * np.uint64(JOIN))
    folded = value.copy()
    folded[65:91] = value[97:123]
    return space, value, folded


@lru_cache(maxsize=2)
def _powers(n: int):
    """Powers of BYTE and of its inverse."""
    import numpy as np

    claim("words")
    out = []
    for base in (BYTE, pow(BYTE, -1, 1 << 64)):
        x = np.full(n, base, np.uint64)
        x[0] = 1
        out.append(np.multiply.accumulate(x))
    return out


CACHES["words"] = _powers.cache_clear


def mix(x):
    """A bijection that spreads bits (so that order is random)."""
    import numpy as np

    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xFF51AFD7ED558CCD)
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


def _hash(values, breaks, fold: bool):
    """Hashes of the words of a buffer and where they start; no word crosses one of the sorted ``breaks``."""
    import numpy as np

    n = len(values)
    space, plain, folded = _tables()
    blank = space[values]
    start = ~blank
    start[1:] &= blank[:-1]
    inner = breaks[(breaks > 0) & (breaks < n)]
    start[inner] = ~blank[inner]
    at = np.flatnonzero(start)
    stop = np.empty(n + 1, bool)
    stop[0] = False
    np.logical_not(blank, out=stop[1:])
    stop[1:n] &= blank[1:]
    stop[inner] = ~blank[inner - 1]
    end = np.flatnonzero(stop)
    power, inverse = _powers(1 << max(SLICE.bit_length(), n.bit_length()))
    sums = np.empty(n + 1, np.uint64)
    sums[0] = 0
    np.cumsum((folded if fold else plain)[values] * power[:n], out=sums[1:])
    return mix((sums[end] - sums[at]) * inverse[at] + (end - at).astype(np.uint64)), at


def hash_text(values, fold: bool = False):
    """Hashes of the words of one text (an array of bytes), a slice at a time."""
    import numpy as np

    out, at, none = [], 0, np.zeros(0, np.int64)
    space = _tables()[0]
    while at < len(values):
        end = min(at + SLICE, len(values))
        if end < len(values):
            blank = np.flatnonzero(space[values[at:end]])
            if len(blank):
                end = at + int(blank[-1]) + 1
            else:  # a very long word
                while end < len(values) and not space[values[end]]:
                    end += 1
        out.append(_hash(values[at:end], none, fold)[0])
        at = end
    return np.concatenate(out) if out else np.zeros(0, np.uint64)


def texts(column, fold: bool = False) -> Iterator:
    """Word hashes of each text of an Arrow string column; a null has no words."""
    import numpy as np
    import pyarrow as pa

    column = column.cast(pa.binary())
    if not len(column):
        return
    _, offsets, data = column.buffers()
    bounds = np.frombuffer(offsets, np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    values = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    valid = None if not column.null_count else column.is_valid().to_numpy(zero_copy_only=False)
    first = 0
    while first < len(column):
        last = max(first + 1, int(np.searchsorted(bounds, bounds[first] + SLICE, "right")) - 1)
        last = min(last, len(column))
        if last == first + 1:
            found, cut = hash_text(values[bounds[first] : bounds[last]], fold), None
        else:
            found, at = _hash(values[bounds[first] : bounds[last]], bounds[first:last] - bounds[first], fold)
            cut = np.searchsorted(at, bounds[first : last + 1] - bounds[first]).tolist()
        for k in range(first, last):
            own = found if cut is None else found[cut[k - first] : cut[k - first + 1]]
            yield own if valid is None or valid[k] else own[:0]
        first = last


def runs(h, width: int):
    """Hash of each run of ``width`` consecutive words."""
    import numpy as np

    n = len(h) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = h[:n].copy()
    for k in range(1, width):
        out *= np.uint64(JOIN)
        out += h[k : k + n]
    return mix(out)


def sliding_min(x, width: int):
    """Least value of each ``width`` consecutive ones."""
    import numpy as np

    n, done = len(x) - width + 1, 1
    if n <= 0:
        return x[:0]
    while done < width:
        step = min(done, width - done)
        x = np.minimum(x[: len(x) - step], x[step:])
        done += step
    return x[:n]
