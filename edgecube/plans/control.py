"""The adaptive loop: price every rung, fold the choices over ticks for each node, merge what arrives at mixed fidelity.

The choice at a tick needs the bytes of each rung and the queue, not the data: cells are read once to price the rungs, and the
sequential part runs over tiny rows, one fold for each node.
"""

from __future__ import annotations

from collections import deque
from collections.abc import Sequence
from math import lcm

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from edgecube.operators.degrade import local_keep, md5_bucket
from edgecube.plans.policy import Ladder, step_rule


def degrade_cells(cells: DataFrame, rung, node: str, tick: str, keys: list[str], value: str, sample_on: str) -> DataFrame:
    """Cells (node, tick, keys, value) at a rung: coarser ticks, then a sample of keys or the largest of each block."""
    block = (F.floor(F.col(tick) / rung.step) * rung.step).cast("bigint")
    out = cells
    if rung.by == "sample":
        out = out.where(md5_bucket(sample_on, rung.den) < rung.num)
    if rung.step > 1:
        out = out.withColumn(tick, block).groupBy(node, tick, *keys).agg(F.sum(value).alias(value))
    if rung.by == "value":
        out = local_keep(out, [node, tick], value, keys, rung.num, rung.den)
    return out


def rung_bytes(cells: DataFrame, ladder: Ladder, node: str, tick: str, keys: list[str], value: str, bytes_of: Column, sample_on: str) -> DataFrame:
    """(node, tick, rung, rows, bytes): a block's bytes are sent at its last tick."""
    out = None
    for r, rung in enumerate(ladder.rungs):
        c = degrade_cells(cells, rung, node, tick, keys, value, sample_on)
        one = c.groupBy(node, (F.col(tick) + (rung.step - 1)).alias("tick")).agg(F.count(F.lit(1)).alias("rows"), F.sum(bytes_of).alias("bytes"))
        one = one.select(node, "tick", F.lit(r).alias("rung"), "rows", "bytes")
        out = one if out is None else out.unionByName(one)
    return out


def price_once(rows: DataFrame, rungs: Sequence, node: str, tick: str, keys: list[str], bytes_of: Column, sample_on: str) -> DataFrame:
    """What ``rung_bytes`` gives for the counts of ``rows``, for all rungs in one pass.

    A cell row holds its counts at all ticks of a span in which every step ends. Rows that come dealt by (node, span), as from
    ``dealt_by_span``, are not shuffled again. Rows without a tick belong to no cell.
    """
    span = lcm(*[r.step for r in rungs])
    rows = rows if "__span" in rows.columns else rows.withColumn("__span", span_of(tick, span))
    cells = rows.groupBy(node, "__span", *keys)
    wide = cells.agg(*[F.count_if(F.col(tick) - F.col("__span") == i).alias(f"__{i}") for i in range(span)])
    blocks = dict.fromkeys((r.step, a) for r in rungs for a in range(0, span, r.step))
    ranked = {(r.step, a) for r in rungs if r.by == "value" for a in range(0, span, r.step)}
    dens = {r.den for r in rungs if r.by == "sample"}
    within = Window.partitionBy(node, "__span")
    total = {(s, a): sum((F.col(f"__{i}") for i in range(a + 1, a + s)), F.col(f"__{a}")) for s, a in blocks}
    held = F.array(*[total[b] > 0 for b in blocks]).alias("__held")  # of most blocks only this is asked, and an array holds it in a few bytes
    wide = wide.select(node, "__span", *keys, bytes_of.alias("__bytes"), held, *[md5_bucket(sample_on, n).alias(f"__m{n}") for n in dens], *[total[s, a].alias(f"__s{s}_{a}") for s, a in ranked])
    for s, a in ranked:
        value = F.col(f"__s{s}_{a}")
        wide = wide.withColumn(f"__r{s}_{a}", F.row_number().over(within.orderBy(F.desc(value), *keys))).withColumn(f"__n{s}_{a}", F.count_if(value > 0).over(within))
    sums, out = [], []
    for k, r in enumerate(rungs):
        for a in range(0, span, r.step):
            kept = F.col("__held")[list(blocks).index((r.step, a))]
            if r.by == "sample":
                kept &= F.col(f"__m{r.den}") < r.num
            elif r.by == "value":
                kept &= F.col(f"__r{r.step}_{a}") * r.den < F.col(f"__n{r.step}_{a}") * r.num + r.den
            sums += [F.count_if(kept).alias(f"rows{k}_{a}"), F.sum(F.when(kept, F.col("__bytes"))).alias(f"bytes{k}_{a}")]
            out.append(F.struct((F.col("__span") + (a + r.step - 1)).alias("tick"), F.lit(k).alias("rung"), F.col(f"rows{k}_{a}").alias("rows"), F.col(f"bytes{k}_{a}").alias("bytes")))
    by_span = wide.groupBy(node, "__span").agg(*sums)
    return by_span.select(node, F.explode(F.array(*out)).alias("__x")).select(node, "__x.*").where("rows > 0")


def span_of(tick: str, span: int) -> Column:
    return (F.floor(F.col(tick) / span) * span).cast("bigint")


#: Input of a task that prices: its cells take many times as much, and should fit in memory.
SPAN_BYTES = 1 << 21


def dealt_by_span(rows: DataFrame, rungs: Sequence, node: str, tick: str) -> DataFrame:
    """Rows of one node and span in one task, for ``price_once``: cheap while they are few and wide, as whole documents are."""
    size = int(str(rows._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    known = size < 1 << 50  # not of rows that come from the driver
    tasks = max(rows.sparkSession.sparkContext.defaultParallelism, size // SPAN_BYTES if known else 0)
    return rows.withColumn("__span", span_of(tick, lcm(*[r.step for r in rungs]))).repartition(tasks, node, "__span")


def measured_rel(priced: DataFrame, rungs: int) -> list[float]:
    """Bytes of each rung over those of the first."""
    got = {r["rung"]: r["b"] for r in priced.groupBy("rung").agg(F.sum("bytes").alias("b")).collect()}
    full = got.get(0) or 1
    return [(got.get(r) or 0) / full for r in range(rungs)]


def fold_node(sizes: dict[tuple[int, int], int], caps: list[int], steps: list[int], rel: list[float], margin: float = 0.0, mode: str = "instant", downstream: list[float] | None = None, patience: int = 0, limit: int | None = None, fixed: int | None = None) -> list[tuple]:
    """One node's loop: (tick, rung, sent, drained, queue, latency, ratio) for each tick.

    ``mode``: 'instant' knows a tick's latency at once; 'acked' only what acknowledged markers and the age of the oldest open one
    tell; 'queue' uses the growth of the queue; 'backpressure' halves when the queue passes ``limit``. ``fixed`` holds one rung.
    """
    out, rung, queue, ratio, calm = [], 0, 0, 1.0, 0
    open_: deque[tuple[int, int]] = deque()  # markers: (tick, bytes offered up to it)
    offered = gone = 0
    acked_age = 0.0
    for t, cap in enumerate(caps):
        if fixed is not None:
            rung = fixed
        elif t:
            new = step_rule(rel, rung, ratio, margin)
            calm = calm + 1 if new < rung else 0
            if (new > rung or calm > patience) and t % max(steps[rung], steps[new]) == 0:
                rung = new
        sent = sizes.get((t, rung), 0)
        before = queue
        queue += sent
        latency = queue / cap if cap else (0.0 if not queue else None)
        offered += sent
        open_.append((t, offered))
        drained = min(queue, cap)
        queue -= drained
        gone += drained
        while open_ and open_[0][1] <= gone:
            acked_age = float(t + 1 - open_.popleft()[0])
        if mode == "instant":
            ratio = 0.0 if latency is None else (1e6 if latency == 0 else min(1e6, 1.0 / latency))
        elif mode == "acked":
            age = max(acked_age, float(t + 1 - open_[0][0]) if open_ else 0.0)
            ratio = min(1e6, 1.0 / age) if age > 1 else (min(1e6, 1.0 / latency) if latency else 1e6)
        elif mode == "queue":
            ratio = (sent - (queue - before)) / sent if sent else 1.0
        else:
            ratio = 0.5 if limit is not None and queue > limit else 1.0
        if downstream is not None:
            ratio = min(ratio, downstream[t])
        out.append((t, rung, sent, drained, queue, latency, ratio))
    return out


def run_loop(priced: DataFrame, links: DataFrame, ladder: Ladder, rel: list[float], node: str = "node", ticks: int | None = None, **options) -> DataFrame:
    """(node, tick, rung, sent, drained, queue, latency, ratio): a fold for each node over its priced rungs and link."""
    steps = [getattr(r, "step", 1) for r in ladder.rungs]
    node_type = priced.schema[node].dataType.simpleString()
    tagged = priced.select(F.col(node).alias("node"), "tick", "rung", "bytes", F.lit(None).cast("bigint").alias("cap"))
    caps = links.select(F.col(node).alias("node"), "tick", F.lit(-1).alias("rung"), F.lit(0).cast("bigint").alias("bytes"), F.col("cap_bytes").alias("cap"))

    def fold(t: pd.DataFrame) -> pd.DataFrame:
        cap = t[t["rung"] < 0].sort_values("tick")
        size = t[t["rung"] >= 0]
        sizes = {(int(a), int(b)): int(c) for a, b, c in zip(size["tick"], size["rung"], size["bytes"], strict=True)}
        rows = fold_node(sizes, [int(c) for c in cap["cap"]], steps, rel, **options)
        out = pd.DataFrame(rows, columns=["tick", "rung", "sent", "drained", "queue", "latency", "ratio"])
        out.insert(0, "node", t["node"].iloc[0])
        return out

    shape = f"node {node_type}, tick bigint, rung int, sent bigint, drained bigint, queue bigint, latency double, ratio double"
    return tagged.unionByName(caps).groupBy("node").applyInPandas(fold, shape)


def link_model(nodes: DataFrame, ticks: int, phases: list[tuple[int, int]], node: str = "node") -> DataFrame:
    """(node, tick, cap_bytes): capacity by phases (first tick, bytes)."""
    cap = F.lit(phases[0][1])
    for start, c in phases[1:]:
        cap = F.when(F.col("tick") >= start, F.lit(c)).otherwise(cap)
    return nodes.select(node, F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(ticks - 1).cast("bigint"))).alias("tick")).withColumn("cap_bytes", cap.cast("bigint"))


def emit(cells: DataFrame, decisions: DataFrame, ladder: Ladder, node: str, tick: str, keys: list[str], value: str, sample_on: str) -> DataFrame:
    """Cells as sent: for each rung the blocks whose sending tick chose it, tagged with step and sample."""
    out = None
    for r, rung in enumerate(ladder.rungs):
        c = degrade_cells(cells, rung, node, tick, keys, value, sample_on).withColumn("__sent", F.col(tick) + (rung.step - 1))
        chosen = decisions.where(F.col("rung") == r).select(F.col("node").alias("__node"), F.col("tick").alias("__tick"))
        one = c.join(chosen, (F.col(node) == F.col("__node")) & (F.col("__sent") == F.col("__tick")), "left_semi")
        one = one.select(node, tick, *keys, value, F.lit(rung.step).alias("step"), F.lit(rung.num).alias("num"), F.lit(rung.den).alias("den"))
        out = one if out is None else out.unionByName(one)
    return out


def merge_mixed(rows: DataFrame, tick: str, keys: list[str], value: str, span: int, sample_on: str) -> DataFrame:
    """Merge rows of mixed steps and samples: each span takes the coarsest step and the smallest sample among its rows.

    Steps nest and samples nest, so this equals degrading everything to the worst fidelity first.
    """
    block = (F.floor(F.col(tick) / span) * span).cast("bigint")
    w = Window.partitionBy("__span")
    tagged = rows.withColumn("__span", block).withColumn("__step", F.max("step").over(w)).withColumn("__rate", F.min(F.col("num") / F.col("den")).over(w)).withColumn("__den", F.max("den").over(w))
    kept = tagged.where(md5_bucket(sample_on, F.col("__den")) < F.col("__rate") * F.col("__den"))
    coarse = (F.floor(F.col(tick) / F.col("__step")) * F.col("__step")).cast("bigint")
    return kept.groupBy(coarse.alias(tick), *keys, F.col("__step").alias("step"), F.col("__rate").alias("rate")).agg(F.sum(value).alias(value))
