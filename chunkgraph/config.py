"""Parameters of every stage, as frozen values that can be compared and hashed between sites."""

from __future__ import annotations

import hashlib
import json
from dataclasses import asdict, dataclass, replace

METHODS = ("two_threshold", "basic", "fixed", "paragraph")


@dataclass(frozen=True)
class ChunkSpec:
    """How content is cut.

    ``divisor`` and ``residue`` choose boundaries from the fingerprint of the last ``window`` bytes. The two-threshold
    method has least and greatest chunk lengths and a smaller ``backup_divisor`` for when no main boundary turns up.
    ``fixed`` cuts every ``max_len`` bytes; ``paragraph`` after each ``delimiter``.
    """

    method: str = "two_threshold"
    window: int = 16
    divisor: int = 54
    residue: int = 53
    backup_divisor: int = 27
    min_len: int = 46
    max_len: int = 280
    fingerprint: str = "poly31"
    base: int = 263
    modulus: int = 2**31 - 1
    delimiter: str = "\n"

    def __post_init__(self):
        if self.method not in METHODS:
            raise ValueError(f"unknown method {self.method}")
        if not 0 <= self.residue < self.divisor:
            raise ValueError("the residue must be below the divisor")
        if self.method == "two_threshold":
            if self.window > self.min_len:
                raise ValueError("a window longer than the least chunk would reach over the last cut")
            if self.divisor % self.backup_divisor or self.residue % self.backup_divisor != self.backup_divisor - 1:
                raise ValueError("main boundaries must be backup boundaries too")

    @classmethod
    def for_average(cls, average: int, method: str = "two_threshold", **other) -> ChunkSpec:
        """Chunks of about ``average`` bytes; lengths and divisors scale with it."""
        window = other.pop("window", 48 if average >= 1000 and method != "two_threshold" else 16)
        if method == "two_threshold":
            backup = max(1, round(average * 0.27))
            least = max(window, round(average * 0.46))
            return cls(method, window, 2 * backup, 2 * backup - 1, backup, least, round(average * 2.8), **other)
        return cls(method, window, average, average - 1, 1, 0, average, **other)

    def key(self) -> str:
        """Digest of all parameters: two sites may only share metadata if theirs are equal."""
        return hashlib.md5(json.dumps(asdict(self), sort_keys=True).encode()).hexdigest()


@dataclass(frozen=True)
class HashSpec:
    """Digest of a chunk: ``md5`` (128 bits), ``sha256`` or ``xxhash64``, cut to ``bits``."""

    algo: str = "md5"
    bits: int = 128

    def __post_init__(self):
        most = {"md5": 128, "sha256": 256, "xxhash64": 64}
        if self.algo not in most or not 8 <= self.bits <= most[self.algo] or self.bits % 8:
            raise ValueError("unknown algorithm or width")


@dataclass(frozen=True)
class MatchSpec:
    """Which pairs are similar; thresholds are exceeded, or reached where ``inclusive``.

    ``strategy``: how pairs are found: by self-join (``merge``, ``hash``), posting blocks, or by the rare chunks of each file
    (``prefix``), which needs a threshold; without one it is a self-join.
    """

    min_shared_bytes: int | None = None
    min_pct: float | None = 25.0
    pct_basis: str = "smaller"
    multiplicity: str = "bag"
    combine: str = "all"
    inclusive: bool = False
    strategy: str = "merge"

    def __post_init__(self):
        if self.pct_basis not in ("smaller", "larger", "first", "mean", "both"):
            raise ValueError("unknown percent basis")
        if self.multiplicity not in ("bag", "set") or self.combine not in ("any", "all") or self.strategy not in ("merge", "hash", "postings", "prefix"):
            raise ValueError("unknown multiplicity, combination or strategy")


@dataclass(frozen=True)
class PartitionSpec:
    """How the file-chunk graph is split."""

    degree_cap: int | None = None
    cap_fraction: float = 0.5
    drop_singletons: bool = True
    bin_capacity: int = 1_000_000
    packer: str | None = "first_fit"
    engine: str = "forest"
    stop_scope: str = "partition"

    def cap(self, n_files: int) -> int:
        """Greatest number of files that a chunk may be in."""
        by_share = max(1, int(self.cap_fraction * n_files))
        return by_share if self.degree_cap is None else min(by_share, self.degree_cap)


def with_changes(spec, **changes):
    return replace(spec, **changes)
