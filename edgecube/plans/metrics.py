"""Cost and accuracy measures."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def bandwidth_ratio(raw: DataFrame, raw_bytes: Column, sent: DataFrame, sent_bytes: Column) -> DataFrame:
    """(raw_bytes, sent_bytes, ratio): source bytes over bytes that cross the network."""
    a = raw.agg(F.sum(raw_bytes).alias("raw_bytes"))
    b = sent.agg(F.sum(sent_bytes).alias("sent_bytes"))
    return a.join(b).select("raw_bytes", "sent_bytes", (F.col("raw_bytes") / F.col("sent_bytes")).alias("ratio"))  # one row each


def aggregation_effect(df: DataFrame, tick: Column, dims: dict[str, list[str]], steps: dict[str, int], node: str = "node") -> DataFrame:
    """(dim, step, cells): distinct cells of each dimension at each time step."""
    out = None
    for s, size in steps.items():
        for d, cols in dims.items():
            keys = df.select(node, (F.floor(tick / size)).cast("bigint").alias("__b"), *cols).distinct()
            one = keys.agg(F.count(F.lit(1)).alias("cells")).select(F.lit(d).alias("dim"), F.lit(s).alias("step"), "cells")
            out = one if out is None else out.unionByName(one)
    return out


def rel_error(exact: DataFrame, degraded: DataFrame, period: str, key: str, value: str) -> DataFrame:
    """(period, max_error, total, rel_error): largest count error of a key over all requests of the period."""
    d = degraded.select(period, key, F.col(value).alias("__d"))
    j = exact.select(period, key, F.col(value).alias("__e")).join(d, [period, key], "full_outer")
    err = F.abs(F.coalesce("__e", F.lit(0)) - F.coalesce("__d", F.lit(0)))
    out = j.groupBy(period).agg(F.max(err).alias("max_error"), F.sum(F.coalesce("__e", F.lit(0))).alias("total"))
    return out.withColumn("rel_error", F.col("max_error") / F.col("total"))


def latency_percentiles(loop: DataFrame, window: int, *more: Column) -> DataFrame:
    """(window, median, p95, worst) of the latency, over windows of ticks, and what else is asked for."""
    w = (F.floor(F.col("tick") / window) * window).cast("bigint").alias("window")
    p = lambda q: F.expr(f"percentile_disc({q}) WITHIN GROUP (ORDER BY latency)")
    return loop.groupBy(w).agg(p(0.5).alias("median"), p(0.95).alias("p95"), F.max("latency").alias("worst"), *more)


def recovery_time(loop: DataFrame, end_tick: int, bound: float) -> DataFrame:
    """Ticks from the end of shaping until the 95th percentile of latency stays under the bound."""
    by = loop.where(F.col("tick") >= end_tick).groupBy("tick").agg(F.expr("percentile_disc(0.95) WITHIN GROUP (ORDER BY latency)").alias("p95"))
    last = by.agg(F.max(F.when(F.col("p95") > bound, F.col("tick"))).alias("last"))
    return last.select((F.coalesce(F.col("last") - end_tick + 1, F.lit(0))).cast("bigint").alias("ticks"))


def recovery_by_quantile(loop: DataFrame, end_tick: int, bound: float) -> DataFrame:
    """(median_ticks, p95_ticks, worst_ticks): ticks from the end of shaping until each of them stays under the bound."""
    q = lambda p: F.expr(f"percentile_disc({p}) WITHIN GROUP (ORDER BY latency)")
    by = loop.where(F.col("tick") >= end_tick).groupBy("tick").agg(q(0.5).alias("median"), q(0.95).alias("p95"), F.max("latency").alias("worst"))
    last = [F.coalesce(F.max(F.when(F.col(c) > bound, F.col("tick"))) - end_tick + 1, F.lit(0)).cast("bigint").alias(f"{c}_ticks") for c in ("median", "p95", "worst")]
    return by.agg(*last)


def rate_series(loop: DataFrame) -> DataFrame:
    """(tick, received): bytes that arrive, over time."""
    return loop.groupBy("tick").agg(F.sum("drained").alias("received"))


def utilisation(loop: DataFrame, links: DataFrame) -> DataFrame:
    """(node, used): bytes offered over capacity."""
    j = loop.join(links.select(F.col("node"), "tick", "cap_bytes"), ["node", "tick"])
    return j.groupBy("node").agg((F.sum("sent") / F.sum("cap_bytes")).alias("used"))


def skew(df: DataFrame, node: str, size: Column) -> DataFrame:
    by = df.groupBy(node).agg(F.sum(size).alias("b"))
    return by.agg(F.max("b").alias("most"), F.min("b").alias("least"), (F.max("b") / F.min("b")).alias("factor"))


def topk_quality(exact: DataFrame, approx: DataFrame, item: str) -> DataFrame:
    """(k, hits, recall, rank_error): items of the true list that were found, and the sum of their rank errors."""
    a = exact.select(item, F.col("rank").alias("__e"))
    b = approx.select(item, F.col("rank").alias("__a"))
    j = a.join(b, item, "left")
    return j.agg(F.count(F.lit(1)).alias("k"), F.count("__a").alias("hits"), (F.count("__a") / F.count(F.lit(1))).alias("recall"), F.coalesce(F.sum(F.abs(F.col("__e") - F.col("__a"))), F.lit(0)).cast("bigint").alias("rank_error"))
