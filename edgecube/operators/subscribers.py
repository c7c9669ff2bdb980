"""When results are emitted: clock, frontier, default with timeout, one-shot, completeness."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from edgecube.functions.hierarchy import bucket
from edgecube.operators.cube import Cube


def arrivals(rows: DataFrame, window_us: int, node: str = "node", us: str = "us", arrival: str = "arrival") -> DataFrame:
    """(window, node, first arrival): when each source first contributed to each window."""
    return rows.groupBy(bucket(us, window_us).alias("window"), node).agg(F.min(arrival).alias("came"))


def frontier(rows: DataFrame, node: str = "node", us: str = "us") -> DataFrame:
    """The time up to which every source has reported: the smallest of the sources' largest times."""
    return rows.groupBy(node).agg(F.max(us).alias("top")).agg(F.min("top").alias("frontier"))


def clock(rows: DataFrame, every_us: int, window_us: int, aggs: list[Column], us: str = "us") -> DataFrame:
    """Every ``every_us``, the rows of the last ``window_us`` before the tick; ticks from the first to after the last row."""
    first = F.floor((F.col(us)) / every_us) * every_us + every_us
    n = -(-window_us // every_us)
    ticks = F.sequence(first, first + (n - 1) * every_us, F.lit(every_us).cast("bigint"))
    dealt = rows.withColumn("tick", F.explode(ticks)).where(F.col(us) >= F.col("tick") - window_us)
    return dealt.groupBy("tick").agg(*aggs)


def default_emits(rows: DataFrame, window_us: int, sources: int, timeout_us: int, node: str = "node", us: str = "us", arrival: str = "arrival") -> DataFrame:
    """(window, emit_time, n_sources, complete): at once when all sources contributed, else ``timeout_us`` after the window."""
    a = arrivals(rows, window_us, node, us, arrival)
    end = F.col("window") + window_us + timeout_us
    w = a.groupBy("window").agg(F.count(F.lit(1)).alias("ever"), F.max("came").alias("last"))
    limit = w.select("window", "ever", "last", end.alias("limit"))
    emit = F.when(F.col("ever") == sources, F.least("last", "limit")).otherwise(F.col("limit"))
    timed = limit.select("window", emit.alias("emit_time"))
    seen = a.join(timed, "window").where("came <= emit_time").groupBy("window").agg(F.count(F.lit(1)).alias("n_sources"))
    return timed.join(seen, "window", "left").select("window", "emit_time", F.coalesce("n_sources", F.lit(0)).alias("n_sources"), (F.coalesce("n_sources", F.lit(0)) == sources).alias("complete"))


def once(cube: Cube, keep: list[str] | None = None, **where) -> DataFrame:
    """One-shot: a slice or roll-up of the cube as it is now."""
    return (cube if keep is None else cube.rollup(keep)).slice(**where)


def variable(cube: Cube, steps_us: list[int], level: int) -> tuple[DataFrame, float]:
    """Roll-up at a tunable step: the cells at ``level``, and their declared relative bandwidth, step one over step."""
    return cube.tumble(steps_us[level]).cells, steps_us[0] / steps_us[level]


def completeness(emits: DataFrame, sources: int) -> DataFrame:
    """Share of the sources that are in each result."""
    return emits.select("window", "n_sources", F.lit(sources).alias("sources"), (F.col("n_sources") / F.lit(float(sources))).alias("share"))
