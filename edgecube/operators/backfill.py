"""Late updates of emitted results: deltas with old and new value, through filters, maps and aggregates."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from edgecube.functions.states import Agg


def delta(old: DataFrame, new: DataFrame, keys: list[str], value: str) -> DataFrame:
    """(keys, kind, old, new) of the cells that changed: one outer join of the touched cells, null-safe."""
    a = old.select(*[F.col(k).alias(f"__{k}") for k in keys], F.col(value).alias("old"), F.lit(True).alias("__a"))
    b = new.select(*keys, F.col(value).alias("new"), F.lit(True).alias("__b"))
    on = [F.col(f"__{k}").eqNullSafe(F.col(k)) for k in keys]
    j = a.join(b, on, "full_outer")
    kind = F.when(F.col("__a").isNull(), "insert").when(F.col("__b").isNull(), "revoke").otherwise("update")
    return j.where(~F.col("old").eqNullSafe(F.col("new")) | F.col("__a").isNull() | F.col("__b").isNull()).select(*[F.coalesce(k, F.col(f"__{k}")).alias(k) for k in keys], kind.alias("kind"), "old", "new")


def apply_filter(deltas: DataFrame, keep: Callable[[Column], Column]) -> DataFrame:
    """Both sides pass: update; only the old: revoke; only the new: insert; neither: nothing."""
    was = F.when(F.col("kind") == "insert", F.lit(False)).otherwise(F.coalesce(keep(F.col("old")), F.lit(False)))
    now = F.when(F.col("kind") == "revoke", F.lit(False)).otherwise(F.coalesce(keep(F.col("new")), F.lit(False)))
    kind = F.when(was & now, "update").when(was, "revoke").when(now, "insert")
    out = deltas.withColumn("kind", kind).where("kind is not null")
    return out.withColumn("old", F.when(F.col("kind") != "insert", F.col("old"))).withColumn("new", F.when(F.col("kind") != "revoke", F.col("new")))


def apply_map(deltas: DataFrame, fn: Callable[[Column], Column]) -> DataFrame:
    return deltas.withColumns({"old": fn(F.col("old")), "new": fn(F.col("new"))})


def apply_sum(cells: DataFrame, deltas: DataFrame, keys: list[str], value: str) -> DataFrame:
    """Fold new minus old into a coarser sum."""
    moved = deltas.groupBy(*keys).agg(F.sum(F.coalesce("new", F.lit(0)) - F.coalesce("old", F.lit(0))).alias(value))
    return cells.select(*keys, value).unionByName(moved).groupBy(*keys).agg(F.sum(value).alias(value))


def guard(aggs: list[Agg], late: bool) -> None:
    """Minimum, maximum and sketches cannot take values back: refuse them under late updates."""
    if late and (bad := [a.name for a in aggs if not a.retractable]):
        raise ValueError(f"cannot take back values from {bad}; recompute the touched cells from local rows")


def recompute(rows: DataFrame, touched: DataFrame, keys: list[str], aggs: list[Agg]) -> DataFrame:
    """The touched cells again from the rows at hand."""
    return rows.join(touched.select(*keys).distinct(), keys, "left_semi").groupBy(*keys).agg(*[c for a in aggs for c in a.partial()])


def replay(emitted: DataFrame, deltas: DataFrame, keys: list[str], value: str) -> DataFrame:
    """What a reader holds after the deltas: the last value of each key that is not revoked."""
    first = emitted.select(*keys, F.col(value).alias("new"), F.lit("insert").alias("kind"), F.lit(0).alias("seq"))
    rest = deltas.select(*keys, "new", "kind", F.lit(1).alias("seq"))
    last = first.unionByName(rest).groupBy(*keys).agg(F.max_by(F.struct("kind", "new"), "seq").alias("l"))
    return last.where("l.kind <> 'revoke'").select(*keys, F.col("l.new").alias(value))
