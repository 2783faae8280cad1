"""Physical choices that Catalyst can't make, with a name for each decision."""

from __future__ import annotations

from dataclasses import dataclass

from ..config import SketchConfig
from ..operators.countmin import DENSE_BYTES

ROW_BYTES = 24


@dataclass(frozen=True)
class Stats:
    """Map tasks, and distinct keys a task is expected to see."""

    tasks: int
    keys_a_task: int


def choose_build(stats: Stats, cfg: SketchConfig) -> str:
    """relational: ship combined keys; dense: ship one array a task. The one with fewer bytes."""
    relational = stats.tasks * stats.keys_a_task * ROW_BYTES
    dense = stats.tasks * cfg.T * cfg.cells * 8
    return "relational" if relational < dense else "dense"


def choose_query(cfg: SketchConfig, width: int = 1) -> str:
    """broadcast dense arrays while they are small, else join cells."""
    return "broadcast" if cfg.T * cfg.cells * width * 8 <= DENSE_BYTES else "join"


def explain(stats: Stats, cfg: SketchConfig) -> str:
    return f"build: {choose_build(stats, cfg)}; query: {choose_query(cfg)}"
