"""How far to fuse: three modes by the backlog of the second phase, and the costs they weigh."""

from __future__ import annotations

from dataclasses import dataclass

from .split import FusedStar, fuse, fuse_all, saving


@dataclass(frozen=True)
class Marks:
    """Backlogs, in candidate rows, up to which fusing is greedy and beyond which it stops."""

    low: float
    high: float

    def __post_init__(self) -> None:
        if self.low > self.high:
            raise ValueError("the low mark exceeds the high one")


def pick_mode(backlog: float, marks: Marks) -> str:
    return "greedy" if backlog <= marks.low else "balanced" if backlog <= marks.high else "off"


def retrieval_cost(a: FusedStar, b: FusedStar, rows_of, scan_factor: float = 1.0) -> float:
    """Rows of the fused table that every member's retrieval scans, times a factor."""
    return scan_factor * rows_of(fuse(a, b)) * (len(a.members) + len(b.members))


def plan(stars: list[FusedStar], mode: str, graph_size: int, rows_of, scan_factor: float = 1.0) -> list[FusedStar]:
    """Fused stars under a mode: off, greedy (most saved work) or balanced (saved work per retrieval cost, above 1)."""
    if mode == "off":
        return list(stars)
    if mode == "greedy":
        return fuse_all(stars, lambda a, b: saving(a, b, graph_size))
    if mode == "balanced":
        ratio = lambda a, b: saving(a, b, graph_size) / max(1.0, retrieval_cost(a, b, rows_of, scan_factor))
        return fuse_all(stars, ratio, lambda score: score <= 1.0)
    raise ValueError(f"unknown mode {mode}")


def profile_marks(runs: list[tuple[float, float, float]]) -> Marks:
    """The marks of the fastest of the profiled runs (low, high, seconds); ties take the lower marks."""
    seconds, low, high = min((s, lo, hi) for lo, hi, s in runs)
    return Marks(low, high)
