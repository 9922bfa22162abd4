"""Boundary rules over bytes, vectorised; and the window fingerprints that they use."""

from __future__ import annotations

from functools import lru_cache

from chunkgraph.config import ChunkSpec

#: Fixed irreducible polynomial of degree 53 over GF(2) (x^53 + x^6 + x^2 + x + 1), for the Rabin fingerprint.
RABIN_POLYNOMIAL = (1 << 53) | 0b1000111
RABIN_DEGREE = 53
#: Bytes whose fingerprints are made at once, few enough for a core's cache.
SLICE = 1 << 15
MERSENNE = 2**31 - 1


def poly_fingerprints(values, window: int, base: int, modulus: int):
    """Fingerprint of bytes [e - window, e) for e = window .. n, as sum of (byte + 1) * base**distance modulo a prime."""
    import numpy as np

    n = len(values) - window + 1
    if n <= 0:
        return np.zeros(0, np.int64)
    if modulus == MERSENNE and not window & (window - 1):
        return _doubled_fingerprints(values, window, base)
    shifted, out, weight = values.astype(np.int64) + 1, np.zeros(n, np.int64), 1
    for j in range(window):
        out += shifted[window - 1 - j : window - 1 - j + n] * weight
        weight = weight * base % modulus
    return out % modulus


def _doubled_fingerprints(values, window: int, base: int):
    """The same for windows of a power of two: each from its two halves, modulo 2**31 - 1 by shifts."""
    import numpy as np

    def folded(x, most):
        """Congruent to ``x``, without its high bits; what is bounded by ``most`` before and after."""
        return (x & MERSENNE) + (x >> 31), MERSENNE + (most >> 31)

    out, most, width, weight = values.astype(np.int64) + 1, 256, 1, base % MERSENNE
    while width < window:
        while most * (weight + 1) >= 2**63:
            out, most = folded(out, most)
        out, most = out[:-width] * weight + out[width:], most * (weight + 1)
        width, weight = 2 * width, weight * weight % MERSENNE
    while most >= 2 * MERSENNE:
        out, most = folded(out, most)
    out[out >= MERSENNE] -= MERSENNE
    return out


@lru_cache(maxsize=8)
def _rabin_tables(window: int):
    """For each place in the window, what each byte value adds to the remainder."""
    import numpy as np

    def reduce(x: int) -> int:
        while x.bit_length() > RABIN_DEGREE:
            x ^= RABIN_POLYNOMIAL << (x.bit_length() - 1 - RABIN_DEGREE)
        return x

    tables, power = [], 1
    for _ in range(window):
        bits = []
        for b in range(8):
            bits.append(reduce(power << b))
        values = np.zeros(256, np.uint64)
        for b in range(8):
            values[(np.arange(256) >> b & 1).astype(bool)] ^= np.uint64(bits[b])
        tables.append(values)
        power = reduce(power << 8)
    return tables


def rabin_fingerprints(values, window: int):
    """Remainders of the windows, as polynomials over GF(2), modulo an irreducible one; linear, so a sum of tables."""
    import numpy as np

    n = len(values) - window + 1
    if n <= 0:
        return np.zeros(0, np.int64)
    out = np.zeros(n, np.uint64)
    for j, table in enumerate(_rabin_tables(window)):
        out ^= table[values[window - 1 - j : window - 1 - j + n]]
    return out.astype(np.int64)


def fingerprints(values, spec: ChunkSpec):
    if spec.fingerprint == "poly31":
        return poly_fingerprints(values, spec.window, spec.base, spec.modulus)
    if spec.fingerprint == "rabin64":
        return rabin_fingerprints(values, spec.window)
    raise ValueError(f"unknown fingerprint {spec.fingerprint}")


def candidates(values, spec: ChunkSpec):
    """(ends that match the main divisor, ends that match the backup divisor), found slice by slice."""
    import numpy as np

    main, backup = [], []
    for at in range(0, max(1, len(values)), SLICE):
        first = max(0, at - spec.window + 1)
        f = fingerprints(values[first : at + SLICE], spec)
        # division by one number is vectorised, its remainder is not; 32 bits take half the time
        short = f.astype(np.uint32) if spec.fingerprint == "poly31" and spec.modulus <= MERSENNE and spec.backup_divisor <= MERSENNE else f
        near = np.flatnonzero(short - short // spec.backup_divisor * spec.backup_divisor == spec.residue % spec.backup_divisor) if spec.method == "two_threshold" else np.arange(len(f))
        if spec.method == "two_threshold":
            backup.append(near + first + spec.window)
        main.append(near[f[near] % spec.divisor == spec.residue] + first + spec.window)
    join = lambda parts: np.concatenate(parts) if parts else np.zeros(0, np.int64)
    return join(main), join(backup)


def cuts(values, spec: ChunkSpec) -> list[int]:
    """Ends of the chunks; the last is the end of the content. Empty content has none."""
    import numpy as np

    n = len(values)
    if not n:
        return []
    if spec.method == "fixed":
        return [*range(spec.max_len, n, spec.max_len), n]
    if spec.method == "paragraph":
        mark = np.frombuffer(spec.delimiter.encode(), np.uint8)
        hit = np.ones(max(0, n - len(mark) + 1), bool)
        for k, b in enumerate(mark):
            hit &= values[k : k + len(hit)] == b
        ends = (np.flatnonzero(hit) + len(mark)).tolist()
        if len(mark) > 1:  # overlapping marks: the leftmost counts
            kept, last = [], 0
            for e in ends:
                if e - len(mark) >= last:
                    kept.append(e)
                    last = e
            ends = kept
        return ends if ends and ends[-1] == n else [*ends, n]
    main, backup = candidates(values, spec)
    if spec.method == "basic":
        ends = main.tolist()
        return ends if ends and ends[-1] == n else [*ends, n]
    return two_threshold_cuts(n, main.tolist(), backup.tolist(), spec.min_len, spec.max_len)


def cuts_of_all(values, bounds: list[tuple[int, int]], spec: ChunkSpec):
    """For each file, ``bounds`` of ``values`` in ascending order, the ends of its chunks as places in ``values``.

    Fingerprints are made of all files together, as many short files take more calls than bytes. No window that reaches
    over the start of a file counts: a chunk is no shorter than a window, or such ends are left out.
    """
    if spec.method not in ("two_threshold", "basic"):
        for x, y in bounds:
            yield [x + e for e in cuts(values[x:y], spec)]
        return
    from bisect import bisect_left, bisect_right

    main, backup = (found.tolist() for found in candidates(values, spec))
    for x, y in bounds:
        if spec.method == "two_threshold":
            yield two_threshold_cuts(y, main, backup, spec.min_len, spec.max_len, x)
        else:
            ends = main[bisect_left(main, x + spec.window) : bisect_right(main, y)]
            yield ends if x == y or ends and ends[-1] == y else [*ends, y]


def two_threshold_cuts(n: int, main: list[int], backup: list[int], least: int, most: int, s: int = 0) -> list[int]:
    """Each cut from the one before alone: the first main match in reach, the end if that is near, the last backup match, or
    the limit. From ``s`` to ``n``; matches beyond ``n`` are another file's."""
    from bisect import bisect_left, bisect_right

    out, k, j = [], 0, 0
    while s < n:
        k = bisect_left(main, s + least, k)
        if k < len(main) and main[k] <= s + most and main[k] <= n:
            e = main[k]
        elif n < s + most:
            e = n
        else:
            j = bisect_right(backup, s + most, j)
            e = backup[j - 1] if j and backup[j - 1] >= s + least else s + most
        out.append(e)
        s = e
    return out
