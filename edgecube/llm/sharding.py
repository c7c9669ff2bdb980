"""Sharding by Karmarkar-Karp differencing: tight byte balance for indivisible groups of documents.

A partial partition is a vector of k shard sums. Differencing repeatedly takes the two partial partitions with the largest
spread (largest minus smallest sum) and adds them in opposite order. Of many groups only the heavy ones are differenced one by
one, together with bundles of the light ones, which are never flat and so make up for the heavy ones; their number is bounded.

Defined edge cases: a null text weighs 16 bytes and has a null CRC; equal texts (nulls too) stay together, so a group larger
than a fair share makes its shard as large as the group; null ids and repeated rows keep a row each; an empty table gives an
empty result; with fewer groups than shards some shards stay empty.
"""

from __future__ import annotations

import heapq

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import cut, load, packed, text_key


def difference(sums: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """k-way differencing of partial partitions (rows of ``sums``): the final sums, and where each row's bins went.

    Returns ``(total, place)`` with ``place[i, j]`` the final bin of bin ``j`` of row ``i``.
    """
    n, k = sums.shape
    place = np.zeros((n, k), np.int64)
    if not n:
        return np.zeros(k, np.int64), place
    state = {i: np.sort(sums[i]) for i in range(n)}
    order0 = np.argsort(sums, axis=1, kind="stable")
    heap = [(-int(s[-1] - s[0]), i) for i, s in state.items()]
    heapq.heapify(heap)
    child: dict[int, tuple[int, int, np.ndarray]] = {}
    new = n
    while len(heap) > 1:
        _, a = heapq.heappop(heap)
        _, b = heapq.heappop(heap)
        both = state.pop(a) + state.pop(b)[::-1]
        order = np.argsort(both, kind="stable")
        state[new] = both[order]
        child[new] = (a, b, order)
        heapq.heappush(heap, (-int(state[new][-1] - state[new][0]), new))
        new += 1
    root = heap[0][1]
    total = state[root]
    todo = [(root, np.arange(k))]  # where[j]: the final bin of sorted bin j of this partial partition
    while todo:
        at, where = todo.pop()
        if at < n:
            place[at, order0[at]] = where
            continue
        a, b, order = child[at]
        back = np.empty(k, np.int64)
        back[order] = where
        todo.append((a, back))
        todo.append((b, back[::-1]))
    return total, place


def _place(units: DataFrame, shards: int) -> DataFrame:
    """Difference a bounded number of units: (unit, weight) -> (unit, shard)."""

    def run(t: pd.DataFrame) -> pd.DataFrame:
        t = t.sort_values(["weight", "unit"], ascending=[False, True], kind="stable")
        sums = np.zeros((len(t), shards), np.int64)
        sums[:, 0] = t["weight"].to_numpy(np.int64)
        _, place = difference(sums)
        return pd.DataFrame({"unit": t["unit"], "shard": place[:, 0].astype(np.int32)})

    return units.withColumn("cell", F.lit(0)).groupBy("cell").applyInPandas(run, "unit string, shard int")


def assign_groups(groups: DataFrame, shards: int, cell_rows: int = 4000) -> DataFrame:
    """(t1, t2, weight) of distinct groups -> (t1, t2, shard).

    Up to ``cell_rows`` groups are differenced as they are. Of more, each group over 1 / ``cell_rows`` of all bytes stays a unit by
    itself (there are fewer than ``cell_rows``), the others are dealt by hash into ``cell_rows`` bundles.
    """
    n, total = groups.agg(F.count(F.lit(1)), F.sum("weight")).first()
    alone = F.concat_ws(":", "__t1", "__t2")
    if n > cell_rows:
        bundle = F.pmod(F.xxhash64(F.lit(5), "__t1", "__t2"), F.lit(cell_rows)).cast("string")
        alone = F.when(F.col("weight") > F.lit(total // cell_rows), alone).otherwise(bundle)
    named = groups.select("__t1", "__t2", "weight", alone.alias("unit"))
    placed = cut(_place(named.groupBy("unit").agg(F.sum("weight").alias("weight")), shards), "units")
    return named.join(F.broadcast(placed), "unit").select("__t1", "__t2", "shard")  # at most 2 * cell_rows units


def with_slots(rows: DataFrame, shards: int, order: list[str], n: int, part_rows: int = 20_000) -> DataFrame:
    """Gapless slots from 0 in each shard: ranks inside bounded parts, plus the count of the parts before."""
    parts = max(1, -(-n // (shards * part_rows)))
    dealt = rows.withColumn("__part", F.pmod(F.xxhash64(F.lit(17), *order), F.lit(parts)).cast("int"))
    inside = Window.partitionBy("shard", "__part").orderBy(*order)
    ranked = dealt.withColumn("__rank", F.row_number().over(inside))
    count = dealt.groupBy("shard", "__part").agg(F.count(F.lit(1)).alias("__n"))
    before = count.withColumn("__before", F.coalesce(F.sum("__n").over(Window.partitionBy("shard").orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("__n")
    return ranked.join(before, ["shard", "__part"]).withColumn("slot", (F.col("__before") + F.col("__rank") - 1).cast("long")).drop("__part", "__rank", "__before")


def shard_documents(docs: DataFrame, shards: int = 40, id_col: str = "doc_id", text: str = "text", overhead: int = 16) -> DataFrame:
    """(id, size, text_crc32, shard, slot): equal texts together, shard bytes near equal."""
    t = F.col(text)
    rows = docs.select(
        F.col(id_col),
        (F.coalesce(F.octet_length(t), F.lit(0)) + overhead).cast("long").alias("size"),
        F.crc32(t).alias("text_crc32"),
        *text_key(t),
    )
    rows = cut(rows, "sizes")
    groups = rows.groupBy("__t1", "__t2").agg(F.sum("size").alias("weight"))
    shard = assign_groups(groups, shards)
    placed = cut(rows.join(shard, ["__t1", "__t2"]).select(id_col, "size", "text_crc32", "shard"), "placed")
    return with_slots(placed, shards, [id_col, "text_crc32", "size"], placed.count())


def shard_pipeline(docs: DataFrame, shards: int = 40) -> DataFrame:
    """The last stage of a pipeline: all columns of the documents, and size, shard and slot.

    A column of the documents that already has one of these names stays as ``<name>_before`` (repeated until that is free).
    """
    taken, names = {c.lower() for c in docs.columns}, []
    for c in docs.columns:
        own = c
        while own.lower() in ("size", "shard", "slot") or (own != c and own.lower() in taken):
            own += "_before"
        names.append(own)
    docs = docs.toDF(*names)
    keyed = packed(docs, F.col("doc_id").alias("__id"), *text_key(F.col("text")), (F.coalesce(F.octet_length("text"), F.lit(0)) + 16).cast("long").alias("size"))
    groups = cut(keyed.groupBy("__t1", "__t2").agg(F.sum("size").alias("weight")), "groups")
    placed = keyed.join(assign_groups(groups, shards), ["__t1", "__t2"]).drop("__t1", "__t2")  # texts are not written once more
    return with_slots(placed, shards, ["__id", "size"], docs.count()).select("__doc.*", "size", "shard", "slot")


def op5_sharding(spark: SparkSession, sf_dir: str, shards: int = 40) -> DataFrame:
    """Law ``bytes``: shard sizes near equal, groups of equal texts whole."""
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    out = shard_documents(docs, shards)
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


__all__ = ["difference", "assign_groups", "with_slots", "shard_documents", "shard_pipeline", "op5_sharding"]
