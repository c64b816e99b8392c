"""Parameters of mining and of top-k queries."""

from __future__ import annotations

from dataclasses import dataclass

#: Lengths are stored as six bits.
LONGEST = 6


@dataclass(frozen=True)
class MineParams:
    """ties: "total" gives the unique answer by (confidence desc, local support desc, phrase); "any" may stop at ties with the k-th."""

    k: int = 10
    min_len: int = 1
    max_len: int = LONGEST
    min_sup_global: int = 5
    min_sup_local: int = 5
    ties: str = "total"
    early_stop: bool = True
    prune: bool = True

    def __post_init__(self) -> None:
        if not 1 <= self.min_len <= self.max_len <= LONGEST:
            raise ValueError(f"lengths must satisfy 1 <= min_len <= max_len <= {LONGEST}")
        if self.ties not in ("total", "any"):
            raise ValueError("ties must be total or any")
        if self.k < 1 or self.min_sup_global < 1 or self.min_sup_local < 1:
            raise ValueError("k and supports must be positive")
