"""Hierarchies along which dimensions coarsen; each level is a function of the one below."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from math import lcm

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Fixed default time steps, in seconds.
DEFAULT_STEPS = (1, 5, 10, 30, 60)


def bucket(us: Column | str, step_us: int) -> Column:
    """Start of the step that holds the time."""
    c = F.col(us) if isinstance(us, str) else us
    return (F.floor(c / step_us) * step_us).cast("bigint") if step_us != 1 else c


@dataclass(frozen=True)
class TimeHierarchy:
    """Steps of which each divides the next."""

    steps: tuple[int, ...] = DEFAULT_STEPS
    unit_us: int = 1_000_000

    def __post_init__(self):
        for a, b in zip(self.steps, self.steps[1:], strict=False):
            if b % a or b <= a:
                raise ValueError(f"step {b} is not a multiple of {a}")

    def at(self, us: str, level: int) -> Column:
        return bucket(us, self.steps[level] * self.unit_us)

    def aligned(self, start_us: int, level: int) -> None:
        if start_us % (self.steps[level] * self.unit_us):
            raise ValueError("a slice starts on a multiple of its step")


@dataclass(frozen=True)
class ValueHierarchy:
    """Expressions from fine to coarse, as SQL or column functions of the dimension."""

    levels: tuple[Callable[[Column], Column], ...]

    def at(self, col: str, level: int) -> Column:
        c = F.col(col)
        for f in self.levels[:level]:
            c = f(c)
        return c

    def strict(self, df: DataFrame, names: list[str]) -> bool:
        """Whether each value of a finer column has one value of the coarser one."""
        for fine, coarse in zip(names, names[1:], strict=False):
            if df.groupBy(fine).agg(F.min(coarse).alias("a"), F.max(coarse).alias("b")).where("not (a <=> b)").limit(1).count():
                return False
        return True


def merge_overhead(a: int, b: int) -> float:
    """Records sent for steps a and b until both meet, over the records needed at the common step."""
    meet = lcm(a, b)
    return (meet / a + meet / b) / 2
