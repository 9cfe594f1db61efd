"""Run settings: thresholds, ranks, class weights and policies of one comparison."""

from __future__ import annotations

from dataclasses import dataclass

CHANGES = ("remain", "update", "add", "delete")


@dataclass(frozen=True)
class RunSpec:
    """Knobs of a version comparison.

    ``threshold_ppm`` is the similarity threshold in millionths, so that ranking is exact;
    ``k`` the partners kept per old entity; ``how`` the one-to-one resolution (``mutual_best``,
    ``greedy`` or ``many``); ``weights`` the basis points of remain, update, add and delete;
    ``convention_ppm`` the score pinned to systematic renames; ``collision`` what happens to an
    update onto a taken name (``redraw`` or ``allow``).
    """

    threshold_ppm: int = 900_000
    k: int = 3
    how: str = "mutual_best"
    seed: int = 42
    weights: tuple[int, int, int, int] = (7000, 1000, 1000, 1000)
    convention_ppm: int = 999_000
    collision: str = "redraw"
    coverage: int = 10_000

    def __post_init__(self) -> None:
        if not 0 <= self.threshold_ppm <= 1_000_000:
            raise ValueError("threshold must lie in [0, 1000000] ppm")
        if self.k < 1:
            raise ValueError("k must be 1 or more")
        if self.how not in ("mutual_best", "greedy", "many"):
            raise ValueError(f"no such resolution: {self.how}")
        if self.collision not in ("redraw", "allow"):
            raise ValueError(f"no such collision policy: {self.collision}")
        if len(self.weights) != 4 or sum(self.weights) != 10_000:
            raise ValueError("weights are four numbers of basis points that add up to 10000")
        if not 0 <= self.coverage <= 10_000:
            raise ValueError("coverage must lie in [0, 10000] basis points")


UNIFORM = (2500, 2500, 2500, 2500)
REALISTIC = (7000, 1000, 1000, 1000)
