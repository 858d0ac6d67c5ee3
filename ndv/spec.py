"""What a sketch is: its precision, its hash, and which refinements it has."""

from __future__ import annotations

from dataclasses import dataclass, replace

#: Named methods as (hash_bits, small_range, large_range, sparse).
METHODS = {
    "ideal": (64, "ideal", False, "none"),
    "classic32": (32, "linear", True, "none"),
    "wide64": (64, "linear", False, "none"),
    "raw_only": (64, "raw", False, "none"),
    "linear_only": (64, "linear_only", False, "none"),
    "debiased_only": (64, "debiased_only", False, "none"),
    "debiased": (64, "threshold", False, "none"),
    "sparse_same_p": (64, "threshold", False, "same_p"),
    "sparse_fixed": (64, "threshold", False, "fixed"),
    "sparse_varint": (64, "threshold", False, "varint"),
    "sparse_delta": (64, "threshold", False, "delta"),
    "full": (64, "threshold", False, "code"),
}
HASHES = ("xxhash64", "murmur3", "md5", "sha1", "sha256")


@dataclass(frozen=True)
class SketchSpec:
    """``small_range``: ideal, raw, linear (below 5m/2), linear_only, debiased_only or threshold (calibrated switch).
    ``sparse``: none, same_p (pairs at p), fixed (32-bit pairs at p_sparse), varint, delta or code (flagged codes).
    ``large_range``: correction for a nearly exhausted hash. The refinements are independent of each other.
    """

    p: int = 14
    p_sparse: int = 25
    hash: str = "xxhash64"
    hash_bits: int = 64
    small_range: str = "threshold"
    large_range: bool = False
    sparse: str = "code"
    sparse_budget_bits: int | None = None
    neighbours: int = 6
    weights: str = "distance"

    def __post_init__(self) -> None:
        if self.hash not in HASHES:
            raise ValueError(f"hash must be one of {HASHES}")
        if not 4 <= self.p <= 24:
            raise ValueError("p must be in 4..24")
        if self.hash_bits not in (16, 32, 64) or self.hash_bits <= self.p:
            raise ValueError("hash_bits must be 16, 32 or 64, and above p")
        if self.sparse != "none" and not self.p <= self.p_sparse <= 56:
            raise ValueError("p_sparse must be in p..56: codes have p_sparse + 7 bits")
        if self.sparse != "none" and self.hash_bits != 64:
            raise ValueError("sparse lists need a 64-bit hash")
        if self.sparse == "fixed" and self.p_sparse > 25:
            raise ValueError("32-bit pairs hold p_sparse up to 25")

    @property
    def m(self) -> int:
        return 1 << self.p

    @property
    def budget_bits(self) -> int:
        """Size from which a sparse list becomes registers."""
        return 6 * self.m if self.sparse_budget_bits is None else self.sparse_budget_bits

    @property
    def list_p(self) -> int:
        """Precision of the sparse list."""
        return self.p if self.sparse == "same_p" else self.p_sparse

    @classmethod
    def of(cls, method: str, **changes) -> SketchSpec:
        if method not in METHODS:
            raise ValueError(f"method must be one of {sorted(METHODS)}")
        bits, small, large, sparse = METHODS[method]
        base = cls(hash_bits=bits, small_range=small, large_range=large, sparse="none", p=4)
        if method == "classic32" and changes.get("p", 14) > 16:
            raise ValueError("classic32 takes p in 4..16")
        return replace(base, **{"p": 14, "sparse": sparse} | changes)


def engine_for(groups: int, rows: int, m: int) -> str:
    """``sql`` ships at most min(n, m) rows a group and task; ``arrow`` ships one packed sketch a group and task.

    Few groups with many rows each take packed sketches; many groups with few rows stay in expressions.
    """
    return "arrow" if groups and rows / groups > 4 * m else "sql"
