"""SimHash near-dedup: pigeonhole blocks find close fingerprints, Hamming distance verifies them, components group them.

The 64 bits are split into ``b`` blocks. Two fingerprints with at most ``k`` differing bits agree on at least ``b - k`` whole
blocks, so a join on every choice of ``b - k`` blocks meets each close pair. ``b`` is chosen from the number of distinct
fingerprints so that a key holds about one fingerprint by chance, whatever the size; every ``b`` is exact. Equal fingerprints
are one node, so groups of copies cost one row. Inside a key a spanning forest of the links is emitted instead of all pairs.

Defined edge cases: null, empty or blank text has no word and fingerprint zero, linked like any other; fewer words than a
shingle give the whole sequence; null ids keep a row, and count as larger than every id when the component is named (a
component of null ids only has a null name); repeated rows stay.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations, repeat

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from xxhash import xxh64_intdigest

from .common import cut, load
from .components import connected_components


def shingle_hashes(text: str | None, width: int) -> np.ndarray:
    """XXH64 (seed 42) of every shingle of ``width`` words, repeats included."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    if len(words) <= width:
        return np.array([xxh64_intdigest(b" ".join(words), 42)], np.uint64)
    flat = b" ".join(words)
    size = np.fromiter(map(len, words), np.int64, len(words))
    end = np.cumsum(size + 1) - 1
    start = end - size
    n = len(words) - width + 1
    cuts = map(slice, start[:n].tolist(), end[width - 1 :].tolist())
    return np.fromiter(map(xxh64_intdigest, map(flat.__getitem__, cuts), repeat(42)), np.uint64, n)


def fingerprint(hashes: np.ndarray) -> int:
    """Bit is 1 where more than half of the hashes have it."""
    n = len(hashes)
    if not n:
        return 0
    ones = np.zeros(64, np.int64)
    for i in range(0, n, 65536):
        part = np.ascontiguousarray(hashes[i : i + 65536]).astype("<u8").view(np.uint8).reshape(-1, 8)
        ones += np.unpackbits(part, axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > n, bitorder="little").view("<u8")[0])


def with_fingerprint(docs: DataFrame, width: int, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, fp): the fingerprint of each whole text as a signed 64-bit number."""
    id_type = docs.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            fp = np.fromiter((fingerprint(shingle_hashes(t, width)) for t in b["__text"]), np.uint64, len(b))
            yield pd.DataFrame({"__id": b["__id"], "fp": fp.view(np.int64)})

    return docs.select(F.col(id_col).alias("__id"), F.col(text).alias("__text")).mapInPandas(run, f"__id {id_type}, fp long").withColumnRenamed("__id", id_col)


def blocks_for(n: int, k: int) -> tuple[int, list[int]]:
    """Number of blocks, and for each choice of ``b - k`` of them the mask of their bits."""
    need = max(16, int(n).bit_length() + 4)
    for b in range(k + 1, 17):
        edge = [round(64 * i / b) for i in range(b + 1)]
        if 64 * (b - k) // b >= min(need, 40):
            break
    block = [((1 << edge[i + 1]) - 1) ^ ((1 << edge[i]) - 1) for i in range(b)]
    return b, [sum(block[i] for i in c) for c in combinations(range(b), b - k)]


def _forest(x: np.ndarray, k: int) -> list[tuple[int, int]]:
    """Links that connect the values within ``k`` bits of each other: at most len(x) - 1 of them."""
    left, out = np.ones(len(x), bool), []
    for seed in range(len(x)):
        if not left[seed]:
            continue
        left[seed] = False
        front = [seed]
        while front:
            i = front.pop()
            rest = np.nonzero(left)[0]
            near = rest[np.bitwise_count(x[rest] ^ x[i]) <= k]
            left[near] = False
            front.extend(near.tolist())
            out.extend((i, int(j)) for j in near)
    return out


def close_links(prints: DataFrame, k: int, n: int) -> DataFrame:
    """Distinct fingerprints ``fp`` -> links (a, b) that connect all pairs within ``k`` bits."""
    _, masks = blocks_for(n, k)
    signed = [m - (1 << 64) if m >= 1 << 63 else m for m in masks]
    keys = F.array(*[F.xxhash64(F.lit(i), F.col("fp").bitwiseAND(F.lit(m).cast("long"))) for i, m in enumerate(signed)])
    dealt = prints.select("fp", F.explode(keys).alias("key")).repartition("key").sortWithinPartitions("key", "fp")

    def pairs(key: np.ndarray, fp: np.ndarray) -> pd.DataFrame:
        start = np.nonzero(np.concatenate([[True], key[1:] != key[:-1]]))[0]
        size = np.diff(np.append(start, len(key)))
        x, a, b = fp.view(np.uint64), [], []
        small = np.zeros(len(key), bool)
        last = start + size
        small[:] = np.repeat(size <= 8, size)
        for d in range(1, 8):
            i = np.nonzero(small[:-d] & (key[d:] == key[:-d]))[0] if len(key) > d else np.zeros(0, int)
            i = i[np.bitwise_count(x[i] ^ x[i + d]) <= k]
            a.append(fp[i])
            b.append(fp[i + d])
        for s, e in zip(start[size > 8], last[size > 8], strict=True):
            got = np.array(_forest(x[s:e], k), np.int64).reshape(-1, 2)
            a.append(fp[s:e][got[:, 0]])
            b.append(fp[s:e][got[:, 1]])
        return pd.DataFrame({"a": np.concatenate(a), "b": np.concatenate(b)})

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held = None
        for t in batches:
            t = t if held is None else pd.concat([held, t], ignore_index=True)
            if not len(t):
                continue
            key = t["key"].to_numpy()
            whole = int(np.searchsorted(key, key[-1]))  # the last key may go on in the next batch
            held = t.iloc[whole:]
            if whole:
                yield pairs(key[:whole], t["fp"].to_numpy()[:whole])
        if held is not None and len(held):
            yield pairs(held["key"].to_numpy(), held["fp"].to_numpy())

    return dealt.mapInPandas(run, "a long, b long").distinct()


def group_close(marked: DataFrame, k: int, id_col: str = "doc_id") -> DataFrame:
    """(id, fp) -> (id, fp, component_id): the smallest id reachable over links of at most ``k`` differing bits."""
    one = cut(marked.groupBy("fp").agg(F.min(id_col).alias("low")), "prints")
    links = close_links(one.select("fp"), k, one.count())
    comp = connected_components(links).select(F.col("node").alias("fp"), "root")
    named = one.join(comp, "fp", "left").select("fp", "low", F.coalesce("root", "fp").alias("root"))
    name = named.groupBy("root").agg(F.min("low").alias("component_id"))
    label = named.select("fp", "root").join(name, "root").select("fp", "component_id")
    return marked.join(label, "fp").select(id_col, "fp", "component_id")


def near_groups(docs: DataFrame, width: int = 5, k: int = 3, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, fp, component_id) of every document."""
    return group_close(cut(with_fingerprint(docs, width, id_col, text), "fingerprints"), k, id_col)


def op8_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of documents whose three-word SimHash fingerprints differ in at most three bits."""
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    return near_groups(docs, 3, 3).select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
