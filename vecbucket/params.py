"""Parameters of a bucket-hashing scheme; everything random is derived from them, so drivers and executors agree without data."""

from __future__ import annotations

from dataclasses import dataclass, replace

EUCLIDEAN = ("dense_gaussian", "sparse_hadamard", "double_hadamard", "cauchy")
SIGNS = ("sign_dense", "sign_sparse_hadamard", "sign_double_hadamard")
FAMILIES = EUCLIDEAN + SIGNS


@dataclass(frozen=True)
class LshParams:
    """k codes make a bucket key. scheme `independent` has `tables` keys of k codes each; `pairing` has m half-keys of k/2 codes,
    and every two of them make a key. Vectors are divided by `radius` before hashing, so that w is in units of the search radius."""

    family: str = "double_hadamard"
    dim: int = 64
    k: int = 8
    tables: int = 13
    m: int = 8
    scheme: str = "independent"
    w: float = 4.0
    radius: float = 1.0
    seed: int = 7
    density: float = 0.5
    rotations: int = 0
    permute: bool = True
    reuse: str = "independent"
    perturb: float = 0.0

    def __post_init__(self) -> None:
        if self.family not in FAMILIES:
            raise ValueError(f"unknown family {self.family!r}; one of {FAMILIES}")
        if self.scheme not in ("independent", "pairing"):
            raise ValueError("scheme is independent or pairing")
        if self.scheme == "pairing" and (self.k % 2 or self.m < 2):
            raise ValueError("pairing needs an even k and at least two half-keys")
        if self.k < 1 or self.tables < 1 or self.dim < 1:
            raise ValueError("k, tables and dim must be positive")
        if not (self.w > 0 and self.radius > 0 and 0 < self.density <= 1):
            raise ValueError("w and radius must be positive, density in (0, 1]")
        if self.reuse not in ("independent", "disjoint"):
            raise ValueError("reuse is independent or disjoint")
        if self.reuse == "disjoint" and self.groups * self.width > self.padded * self.turns:
            raise ValueError("disjoint groups need at least as many coordinates as codes")
        if self.family.endswith("double_hadamard") and self.width > self.padded:
            raise ValueError("a group of codes cannot be wider than the padded vector")

    @property
    def padded(self) -> int:
        """The least power of two that holds the vector."""
        return 1 << max(0, (self.dim - 1).bit_length())

    @property
    def groups(self) -> int:
        """Groups of codes that are drawn together: tables, or half-keys."""
        return self.tables if self.scheme == "independent" else self.m

    @property
    def width(self) -> int:
        """Codes of one group."""
        return self.k if self.scheme == "independent" else self.k // 2

    @property
    def n_codes(self) -> int:
        return self.groups * self.width

    @property
    def turns(self) -> int:
        """Rotations of the double transform: as given, or as many as give each code its own coordinate."""
        return self.rotations or max(1, -(-self.n_codes // self.padded))

    @property
    def n_tables(self) -> int:
        """Distinct tables; pairing counts each unordered pair once."""
        return self.tables if self.scheme == "independent" else self.m * (self.m - 1) // 2

    @property
    def n_tables_ordered(self) -> int:
        """Tables as counted with ordered pairs."""
        return self.tables if self.scheme == "independent" else self.m * (self.m - 1)

    @property
    def is_sign(self) -> bool:
        return self.family in SIGNS

    def with_(self, **changes) -> LshParams:
        return replace(self, **changes)
