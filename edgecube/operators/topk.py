"""Exact top-k and thresholds over sites in three rounds, by uniform thresholds.

Round 1: each node sends its k largest partial sums; the k-th largest known total is a lower bound. Round 2: each node sends
every item of at least bound / nodes; items whose upper bound misses the better bound go. Round 3 fetches the survivors.
All windows (``group``) run in the same jobs: bounds are rows, not driver numbers. Values are non-negative.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def _kth(totals: DataFrame, group: Sequence[str], item: str, value: str, k: int) -> DataFrame:
    """(group, tau): the k-th largest total, 0 where there are fewer."""
    w = Window.partitionBy(*group).orderBy(F.desc(value), item)
    top = totals.withColumn("__r", F.row_number().over(w)).where(F.col("__r") <= k)
    return top.groupBy(*group).agg(F.when(F.count(F.lit(1)) == k, F.min(value)).otherwise(F.lit(0)).alias("tau"))


def global_topk(cells: DataFrame, node: str, item: str, value: str, k: int, group: Sequence[str] = (), nodes: int | None = None, fallback: float | None = None) -> tuple[DataFrame, DataFrame]:
    """(result: group, item, total, rank; stats: round, rows_sent) from partial sums by (group, node, item).

    ``fallback``: where round two would send more than this share of all cells (even data), the cells are summed directly.
    """
    g = ["__g"]
    whole = F.struct(*group) if group else F.lit(0)
    c = cells.select(whole.alias("__g"), *group, F.col(node).alias("__node"), F.col(item).alias("__item"), F.col(value).alias("__v")).persist()
    n = nodes or c.select("__node").distinct().count()
    local = Window.partitionBy("__g", "__node").orderBy(F.desc("__v"), "__item")
    first = c.withColumn("__r", F.row_number().over(local)).where(F.col("__r") <= k).drop("__r")
    tau1 = _kth(first.groupBy("__g", "__item").agg(F.sum("__v").alias("t")), g, "__item", "t", k).withColumnRenamed("tau", "tau1")
    # bounds are one row for each window; a join with them is broadcast while there are few
    over = F.col("__v") * n >= F.col("tau1")
    second = c.join(tau1, "__g").where(over).unionByName(first.join(tau1, "__g").where(~over))  # round one's rows are known, not ranked again
    known = second.groupBy("__g", "tau1", "__item").agg(F.sum("__v").alias("t"), F.count(F.lit(1)).alias("m"))
    tau2 = _kth(known, g, "__item", "t", k).withColumnRenamed("tau", "tau2")
    alive = known.join(tau2, "__g").where(F.col("t") + (F.lit(n) - F.col("m")) * F.col("tau1") / n >= F.col("tau2")).select("__g", "__item")
    third = c.join(alive, ["__g", "__item"], "left_semi")
    if fallback is not None and second.count() > fallback * c.count():
        third = c
    total = third.groupBy("__g", *group, "__item").agg(F.sum("__v").alias("total"))
    rank = F.row_number().over(Window.partitionBy("__g").orderBy(F.desc("total"), "__item"))
    result = total.withColumn("rank", rank).where(F.col("rank") <= k).select(*group, F.col("__item").alias(item), "total", "rank")
    counts = [first.agg(F.count(F.lit(1)).alias("rows_sent")).select(F.lit(1).alias("round"), "rows_sent")]
    counts.append(second.where(over).agg(F.count(F.lit(1)).alias("rows_sent")).select(F.lit(2).alias("round"), "rows_sent"))
    counts.append(third.agg(F.count(F.lit(1)).alias("rows_sent")).select(F.lit(3).alias("round"), "rows_sent"))
    stats = counts[0].unionByName(counts[1]).unionByName(counts[2])
    return result, stats


def global_threshold(cells: DataFrame, node: str, item: str, value: str, tau: int, nodes: int) -> DataFrame:
    """(item, total) of all items with a total of at least tau: such an item has tau / nodes on one node at least."""
    maybe = cells.where(F.col(value) * nodes >= tau).select(item).distinct()
    total = cells.join(maybe, item, "left_semi").groupBy(item).agg(F.sum(value).alias("total"))
    return total.where(F.col("total") >= tau)


def merge_local_topk(cells: DataFrame, node: str, item: str, value: str, k: int) -> DataFrame:
    """The wrong way: add up the nodes' own top-k lists."""
    local = Window.partitionBy(node).orderBy(F.desc(value), item)
    some = cells.withColumn("__r", F.row_number().over(local)).where(F.col("__r") <= k)
    total = some.groupBy(item).agg(F.sum(value).alias("total"))
    return total.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("total"), item))).where(F.col("rank") <= k)
