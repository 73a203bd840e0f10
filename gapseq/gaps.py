"""Gap windows: how many positions may be skipped between neighbouring elements of a pattern."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class GapWindow:
    """At least min and at most max skipped positions; max None means no limit. (0, None) is no constraint, (0, 0) contiguous."""

    min: int = 0
    max: int | None = None

    def __post_init__(self) -> None:
        if self.min < 0 or (self.max is not None and self.max < self.min):
            raise ValueError(f"no gap is between {self.min} and {self.max}")

    @property
    def free(self) -> bool:
        return self.min == 0 and self.max is None


@dataclass(frozen=True)
class GapPlan:
    """A window for each place of a pattern: the first between elements one and two; the last holds for all later places."""

    windows: tuple[GapWindow, ...]

    def at(self, depth: int) -> GapWindow:
        return self.windows[min(depth, len(self.windows)) - 1]

    @property
    def free(self) -> bool:
        return all(w.free for w in self.windows)


def plan_of(gaps: GapWindow | GapPlan | tuple | None) -> GapPlan:
    if gaps is None:
        return GapPlan((GapWindow(),))
    if isinstance(gaps, GapPlan):
        return gaps
    if isinstance(gaps, GapWindow):
        return GapPlan((gaps,))
    return GapPlan((GapWindow(*gaps),))
