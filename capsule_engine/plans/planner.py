"""Choosing how a build is carried out, before any DataFrame is made."""

from __future__ import annotations

from dataclasses import dataclass

from ..functions.distances import Space
from ..operators.dense import MOST_BYTES, packed_bytes


@dataclass(frozen=True)
class PlanChoice:
    """path: 'columns' (built-in expressions, no Python), 'fused' (one Arrow pass with dense statistics), 'attach' (labels only)
    or 'neighbours' (too many anchors for dense statistics: directions to the nearest `neighbours` only)."""

    path: str
    neighbours: int | None
    task_bytes: int
    why: str


def choose(n_est: int, s: int, space: Space, need_pairs: bool = True, memory: int = MOST_BYTES, k: int = 5) -> PlanChoice:
    """n_est objects, s anchors; memory: what a task's statistics may take. build_capsules(path='auto') goes by it."""
    if not need_pairs:
        if space.column is not None and s <= 30 and space.cost <= 20:
            return PlanChoice("columns", None, 0, "few anchors and a built-in distance: no Python at all")
        return PlanChoice("attach", None, 0, "labels need the nearest anchor only")
    if (size := packed_bytes(s, s, k)) <= memory:
        return PlanChoice("fused", None, size, "one pass, statistics of s*s pairs in each task")
    m = max(1, min(s - 1, memory // packed_bytes(s, 1, k)))
    return PlanChoice("neighbours", m, packed_bytes(s, m, k), f"statistics of s*s pairs don't fit a task: neighbours={m}")


def cost_of(n: int, s: int, space: Space, per_second: float = 1e8, cores: int = 1) -> float:
    """Seconds that the distances of a build take, at so many word-wise distances a second and core."""
    return (n * s + s * (s - 1) / 2) * space.cost / per_second / cores
