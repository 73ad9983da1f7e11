"""Parameters of the two hashing schemes."""

from __future__ import annotations

from dataclasses import dataclass, replace

PRIME = 2**31 - 1


@dataclass(frozen=True)
class MinwiseParams:
    """Keyword-hash min-wise index: groups tables, width minima folded into a slot. slots=None keeps the fold whole.

    10,007 slots fit about 10,000 records; sized(n) gives the parameters for n records, so that slots don't fill up.
    """

    groups: int = 20
    width: int = 4
    slots: int | None = 10_007
    prime: int = PRIME
    element: str = "value"
    fold: str = "xor"
    seed: int = 1

    def __post_init__(self):
        if self.groups < 1 or self.width < 1 or self.element not in ("value", "keyword") or self.fold not in ("xor", "exact"):
            raise ValueError(self)

    def sized(self, n: int) -> MinwiseParams:
        return replace(self, slots=next_prime(n))


@dataclass(frozen=True)
class StableParams:
    """p-stable hashing: groups tables of width projections in cells of length w; radius of the final check."""

    groups: int = 50
    width: int = 8
    w: float = 4.0
    radius: float = 3.0
    combine: str = "independent"
    coords: str = "vocabulary"
    scale_by_radius: bool = False
    slots: int = 10_007
    seed: int = 1

    def __post_init__(self):
        if self.combine not in ("independent", "pairs") or self.coords not in ("vocabulary", "hashed") or self.w <= 0:
            raise ValueError(self)


def next_prime(n: int) -> int:
    """Smallest prime of at least n: the default number of slots for n records."""
    n = max(n, 2)
    while any(n % d == 0 for d in range(2, int(n**0.5) + 1)):
        n += 1
    return n
