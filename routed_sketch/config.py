"""Parameters of a sketch, checked once."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

from .functions.hashing import HashFamily


@dataclass(frozen=True)
class SketchConfig:
    """T owners (and sub-streams), rows x buckets counters each, capacity f of buffers and filters."""

    T: int = 4
    rows: int = 4
    buckets: int = 256
    f: int = 16
    hash_kind: str = "pairwise31"
    owner_kind: str = "mod"
    seed: int = 42

    def __post_init__(self):
        self.validate()

    def validate(self) -> None:
        for name in ("T", "rows", "buckets", "f"):
            if getattr(self, name) < 1:
                raise ValueError(f"{name} must be at least 1, is {getattr(self, name)}")
        if self.owner_kind not in ("mod", "mixed"):
            raise ValueError(f"unknown owner_kind {self.owner_kind}")

    @property
    def family(self) -> HashFamily:
        return HashFamily(self.hash_kind, self.rows, self.seed)

    @property
    def cells(self) -> int:
        return self.rows * self.buckets

    def charged(self, mode: str = "formula") -> SketchConfig:
        """The same memory with buffers and filters paid for by fewer buckets."""
        cost = charge(self, mode)
        if self.buckets <= cost:
            raise ValueError(f"{self.buckets} buckets don't pay for {cost}")
        return replace(self, buckets=self.buckets - cost)


def charge(cfg: SketchConfig, mode: str) -> int:
    """Buckets a row that buffers and filters cost: one cell an entry (formula), keys and counts of the buffers and
    of the owner's filter (strict), and the mailbox slots too (full)."""
    cells = {"none": 0, "formula": cfg.T * cfg.f, "strict": 2 * cfg.f * (cfg.T + 1), "full": 2 * cfg.f * (cfg.T + 1) + 3 * cfg.T, "filter": 2 * cfg.f}[mode]
    return -(-cells // cfg.rows)


def size_for(eps: float, delta: float) -> tuple[int, int]:
    """(rows, buckets) for an additive error of eps * N with probability 1 - delta."""
    if not (0 < eps < 1 and 0 < delta < 1):
        raise ValueError("eps and delta must lie between 0 and 1")
    return math.ceil(math.log(1 / delta)), math.ceil(math.e / eps)


def guarantee(cfg: SketchConfig) -> tuple[float, float]:
    """(eps, delta) that the configuration gives."""
    return math.e / cfg.buckets, math.exp(-cfg.rows)
