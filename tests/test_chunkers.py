import random

import numpy as np
import pytest

from chunkgraph.config import ChunkSpec, HashSpec
from chunkgraph.functions import chunkers as c
from chunkgraph.operators.chunk_table import digest_of

SPECS = [ChunkSpec(), ChunkSpec.for_average(1000), ChunkSpec.for_average(60, window=16), ChunkSpec.for_average(100, "basic"), ChunkSpec.for_average(100, "fixed"), ChunkSpec.for_average(100, "paragraph"), ChunkSpec(fingerprint="rabin64")]


def contents():
    rnd = random.Random(1)
    yield from (b"", b"a", b"short", b"x" * 46, b"x" * 280, b"x" * 1000, "😀é".encode() * 200, b"\n\n\n", b"line\nline\n")
    for n in (100, 279, 280, 281, 5000):
        yield bytes(rnd.randrange(256) for _ in range(n))
        yield " ".join(rnd.choice(["alpha", "beta", "gamma", "delta\n"]) for _ in range(n // 6)).encode()


def scan(data: bytes, spec: ChunkSpec) -> list[int]:
    """A byte at a time, keeping on after a backup cut."""
    out, start, backup = [], 0, 0
    for e in range(1, len(data) + 1):
        f = -1
        if e >= spec.window:
            weight, f = 1, 0
            for b in reversed(data[e - spec.window : e]):
                f += (b + 1) * weight
                weight = weight * spec.base % spec.modulus
            f %= spec.modulus
        length = e - start
        if length < spec.min_len:
            continue
        if f >= 0 and f % spec.divisor == spec.residue:
            out.append(e)
            start, backup = e, 0
            continue
        if f >= 0 and f % spec.backup_divisor == spec.residue % spec.backup_divisor:
            backup = e
        if length >= spec.max_len:
            cut = backup or e
            out.append(cut)
            start, backup = cut, 0
    if not data:
        return []
    return out if out and out[-1] == len(data) else [*out, len(data)]


def test_two_threshold_equals_a_scan():
    for spec in (ChunkSpec(), ChunkSpec.for_average(60, window=16)):
        for data in contents():
            assert c.cuts(np.frombuffer(data, np.uint8), spec) == scan(data, spec)


@pytest.mark.parametrize("spec", SPECS, ids=lambda s: f"{s.method}-{s.fingerprint}-{s.max_len}")
def test_chunks_cover_the_content(spec):
    for data in contents():
        ends = c.cuts(np.frombuffer(data, np.uint8), spec)
        assert ends == sorted(set(ends)) and (not data or ends[-1] == len(data)) and (data or not ends)
        if spec.method == "two_threshold":
            lengths = np.diff([0, *ends])
            assert (lengths <= spec.max_len).all() and (lengths[:-1] >= spec.min_len).all()


def test_slices_do_not_show(monkeypatch):
    data = np.frombuffer(random.Random(2).randbytes(5000), np.uint8)
    for spec in SPECS:
        whole = c.cuts(data, spec)
        monkeypatch.setattr(c, "SLICE", 333)
        assert c.cuts(data, spec) == whole
        monkeypatch.undo()


def test_rabin_is_a_remainder():
    data = random.Random(3).randbytes(40)
    got = c.rabin_fingerprints(np.frombuffer(data, np.uint8), 16).tolist()
    for k, f in enumerate(got):
        x = int.from_bytes(data[k : k + 16], "big")
        while x.bit_length() > c.RABIN_DEGREE:
            x ^= c.RABIN_POLYNOMIAL << (x.bit_length() - 1 - c.RABIN_DEGREE)
        assert x == f


def test_an_early_insertion_changes_few_chunks():
    data = " ".join(f"word{random.Random(4).randrange(10**6)}{k}" for k in range(3000)).encode()

    def parts(d, s):
        ends = c.cuts(np.frombuffer(d, np.uint8), s)
        return {d[a:b] for a, b in zip([0, *ends], ends, strict=False)}

    for method, least, most in (("two_threshold", 0.95, 1), ("basic", 0.95, 1), ("fixed", 0, 0.05)):
        spec = ChunkSpec.for_average(100, method)
        before, after = parts(data, spec), parts(b"#" + data, spec)
        assert least <= len(before & after) / len(before) <= most


def test_bad_parameters_are_refused():
    for bad in ({"window": 50}, {"residue": 54}, {"method": "other"}, {"backup_divisor": 20}):
        with pytest.raises(ValueError):
            ChunkSpec(**bad)
    with pytest.raises(ValueError):
        HashSpec("md5", 256)
    assert ChunkSpec().key() != ChunkSpec(window=15).key()
    assert len(digest_of(b"x", HashSpec(bits=64))) == 8
