"""Policies: ordered ladders of degradation levels, and the rule that picks a rung from a capacity ratio."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from edgecube.operators.degrade import Levels


@dataclass(frozen=True)
class Rung:
    """Time step in ticks, kept share num/den, and how cells are dropped: by sample of keys or by local value."""

    step: int = 1
    num: int = 1
    den: int = 1
    by: str = "none"


@dataclass(frozen=True)
class Ladder:
    name: str
    rungs: tuple
    rel: tuple[float, ...] | None = None

    def check(self, smallest_cap: float, full: float) -> bool:
        """Whether the last rung fits under the smallest capacity, with room to drain."""
        return self.rel is not None and self.rel[-1] * full < smallest_cap


def priority(*ops: Levels) -> Ladder:
    """The first operator degrades to its limit, then the next; recovery walks back."""
    at = [0] * len(ops)
    walk = [tuple(at)]
    for i, op in enumerate(ops):
        for level in range(1, op.allowed()):
            at[i] = level
            walk.append(tuple(at))
    rel = []
    for w in walk:
        r = 1.0
        for op, level in zip(ops, w, strict=True):
            r *= op.rel[level]
        rel.append(r)
    settings = tuple(tuple(op.settings[v] for op, v in zip(ops, w, strict=True)) for w in walk)
    return Ladder("priority", settings, tuple(rel))


def single(op: Levels) -> Ladder:
    return priority(op)


def null() -> Ladder:
    return Ladder("null", (Rung(),), (1.0,))


def interleaved(a: Levels, b: Levels) -> Ladder:
    """Two operators advance in turn."""
    walk, i, j = [(0, 0)], 0, 0
    while i + 1 < a.allowed() or j + 1 < b.allowed():
        if i <= j and i + 1 < a.allowed() or j + 1 >= b.allowed():
            i += 1
        else:
            j += 1
        walk.append((i, j))
    return Ladder("interleaved", tuple((a.settings[i], b.settings[j]) for i, j in walk), tuple(a.rel[i] * b.rel[j] for i, j in walk))


def step_rule(rel: Sequence[float], now: int, ratio: float, margin: float = 0.0) -> int:
    """The first rung whose relative bandwidth fits under rel[now] * ratio * (1 - margin), else the last."""
    target = rel[now] * ratio * (1.0 - margin)
    for r, x in enumerate(rel):
        if x <= target:
            return r
    return len(rel) - 1


#: Fixed ladders of the bandwidth-cap experiment; rel is measured on the data.
CAP_POLICIES = {
    "null": Ladder("null", (Rung(1),)),
    "max5": Ladder("max5", (Rung(1), Rung(5))),
    "max10": Ladder("max10", (Rung(1), Rung(5), Rung(10))),
    "sample": Ladder("sample", (Rung(1), Rung(5), Rung(5, 1, 2, "sample"), Rung(5, 1, 4, "sample"))),
    "threshold": Ladder("threshold", (Rung(1), Rung(5), Rung(5, 1, 2, "value"), Rung(5, 1, 4, "value"))),
}
