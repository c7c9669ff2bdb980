"""Degradations: each trades accuracy for bytes, at declared or measured levels."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


@dataclass(frozen=True)
class Levels:
    """An operator's levels, from full fidelity down, with relative bandwidth; ``last`` bounds how far it may go."""

    name: str
    settings: tuple
    rel: tuple[float, ...]
    last: int | None = None

    def __post_init__(self):
        if len(self.settings) != len(self.rel) or not self.settings:
            raise ValueError("one relative bandwidth for each setting")

    def allowed(self) -> int:
        return len(self.settings) if self.last is None else self.last + 1


def md5_bucket(col: str | Column, den: int) -> Column:
    """A hash bucket that every engine computes alike: the first 32 bits of MD5 modulo ``den``."""
    c = F.col(col) if isinstance(col, str) else col
    return F.conv(F.substring(F.md5(c.cast("string")), 1, 8), 16, 10).cast("bigint") % den


def consistent_sample(df: DataFrame, dim: str, num: int, den: int) -> DataFrame:
    """Rows whose key falls in the fraction: the same keys at every node, and nested for smaller fractions of one ``den``."""
    return df.where(md5_bucket(dim, den) < num)


def random_sample(df: DataFrame, p: float, row_id: str, seed: int = 0) -> DataFrame:
    """Rows by chance, repeatable: by a hash of the row's id."""
    return df.where(F.pmod(F.xxhash64(F.lit(seed), row_id), F.lit(1 << 20)) < int(p * (1 << 20)))


def above(df: DataFrame, col: str, x) -> DataFrame:
    return df.where(F.col(col) > F.lit(x))


def local_threshold(cells: DataFrame, value: str, tau: int) -> DataFrame:
    return cells.where(F.col(value) > F.lit(tau))


def local_keep(cells: DataFrame, groups: Sequence[str], value: str, order: Sequence[str], num: int, den: int) -> DataFrame:
    """In each group (node, tick) the largest num/den of the cells, rounded up; ties by ``order``."""
    by = Window.partitionBy(*groups)
    rank = F.row_number().over(by.orderBy(F.desc(value), *order))
    size = F.count(F.lit(1)).over(by)
    return cells.withColumn("__r", rank).withColumn("__n", size).where(F.col("__r") * den < F.col("__n") * num + den).drop("__r", "__n")


def lower_rate(df: DataFrame, seq: str, every: int) -> DataFrame:
    """Every m-th frame of each node."""
    return df.where(F.col(seq) % every == 0)


def downsample(df: DataFrame, payload: str, percent: int, least: int = 50) -> DataFrame:
    """Payload vectors shortened to ``percent``, not under ``least``."""
    if percent < least:
        raise ValueError(f"not under {least} percent")
    return df.withColumn(payload, F.slice(payload, 1, F.greatest(F.lit(1), (F.size(payload) * percent / 100).cast("int"))))


def certificate(kept: DataFrame, nodes: int, item: str, value: str, tau: int) -> DataFrame:
    """(item, lo, hi): bounds of the true total after a local threshold: each silent node holds at most tau."""
    seen = kept.groupBy(item).agg(F.sum(value).alias("lo"), F.count(F.lit(1)).alias("__n"))
    return seen.select(item, "lo", (F.col("lo") + (F.lit(nodes) - F.col("__n")) * tau).alias("hi"))


def advise(cells: int, coarse_cells: int, has_synopsis: bool, head_only: bool, relates: bool, strict: bool) -> list[str]:
    """Which degradation suits: rules in order of preference."""
    out = []
    if has_synopsis:
        out.append("shrink the synopsis: bytes and error are known before")
    if strict and coarse_cells * 2 <= cells:
        out.append("coarsen along the hierarchy: the tail is short")
    if head_only:
        out.append("threshold: only the large items are asked for")
    if relates:
        out.append("consistent sample: aggregates of the kept keys stay exact and comparable")
    return out or ["none"]
