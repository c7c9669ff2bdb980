"""Near-duplicate removal for pipelines: SimHash fingerprints, and MinHash bands for the near copies that those do not reach.

1. SimHash: 64-bit fingerprints of three-word shingles; those with three or fewer differing bits are linked, met by
   pigeonhole blocks and verified by their Hamming distance, as in ``simhash``.
2. MinHash: copies whose tail is cut or replaced differ in more bits. Bands of minima of five-word shingles find pairs at a
   Jaccard similarity of 0.8 with probability ``RECALL``, independent of the number of texts; every pair is compared by the
   exact similarity of its shingle sets (of 64-bit hashes), at any length.
3. Connected components over the links of both. Equal texts are one node; links inside a block are a spanning forest.

Measured recall and precision are in the README. Defined edge cases: null, empty and blank texts equal each other; of a group
the row with the smallest id stays (null ids last, then by hash of the text); of equal (id, text) rows one stays.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import simhash
from .bytescan import Scanner, blocks
from .common import broadcasts_end, cut, packed, row_key, send, text_key
from .components import connected_components

WIDTH, SIMILARITY = 5, 0.8
#: SimHash: words of a shingle, and differing bits of a link.
PRINT_WIDTH, BITS = 3, 3
#: A pair at the wanted similarity shares a band with this probability, whatever the number of texts.
ROWS, RECALL = 6, 0.999
#: Bits of the map that says which texts have a partner; a larger corpus lets more others through, and the join drops those.
FILTER_BITS = 1 << 26
_MIX = np.uint64(0xBF58476D1CE4E5B9)


def shingles(words: np.ndarray, width: int = WIDTH) -> np.ndarray:
    """Distinct hashes of runs of ``width`` words; fewer words: the whole sequence."""
    if not len(words):
        return words
    n = max(1, len(words) - width + 1)
    total = np.zeros(n, np.uint64)
    for i in range(min(width, len(words))):
        total = (total ^ words[i : i + n]) * np.uint64(0x9E3779B97F4A7C15)
        total ^= total >> np.uint64(29)
    return np.unique(total)


def bands_for(similarity: float, recall: float = RECALL, rows: int = ROWS) -> int:
    """Bands of ``rows`` minima so that a pair at this Jaccard similarity shares one with probability ``recall``."""
    return math.ceil(math.log(1 - recall) / math.log(1 - similarity**rows))


def band_keys(h: np.ndarray, bands: int, rows: int = ROWS) -> np.ndarray:
    """A key for each band: the hash of ``rows`` smallest shingles, each under its own order. Without shingles all keys are fixed."""
    turn = np.random.default_rng(11).integers(1, 1 << 63, bands * rows, dtype=np.uint64) | np.uint64(1)
    low = np.full(bands * rows, np.iinfo(np.uint64).max)
    for i in range(0, len(h), 512):
        np.minimum(low, (h[i : i + 512, None] * turn).min(axis=0), out=low)
    key = np.arange(1, bands + 1, dtype=np.uint64) * _MIX
    for row in low.reshape(bands, rows).T:
        key = (key ^ row) * np.uint64(0x9E3779B97F4A7C15)
        key ^= key >> np.uint64(29)
    return key


def _shingled(texts: list[str | None], scan: Scanner) -> list[np.ndarray]:
    """The distinct shingle hashes of each text."""
    parts: list[list[np.ndarray]] = [[] for _ in texts]
    for raw, first in blocks(texts):
        start, h = scan.words(raw)
        edge = np.searchsorted(start, np.append(first[:, 1], len(raw) + 1))
        for (i, _), a, z in zip(first.tolist(), edge[:-1].tolist(), edge[1:].tolist(), strict=True):
            parts[i].append(h[a:z])
    return [shingles(np.concatenate(p) if p else np.zeros(0, np.uint64)) for p in parts]


def with_keys(rows: DataFrame, bands: int) -> DataFrame:
    """(t1, text) -> (node, keys)."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        scan = Scanner()
        for b in batches:
            yield pd.DataFrame({"node": b["__t1"], "keys": [band_keys(g, bands).view(np.int64) for g in _shingled(list(b["__text"]), scan)]})

    return rows.mapInPandas(run, "node long, keys array<long>")


def with_shingles(rows: DataFrame, nodes: DataFrame) -> DataFrame:
    """(t1, text) -> (node, own): the shingles of the nodes asked for, and of few others; a bitmap keeps the rest out before the shuffle."""
    spot = nodes.select((F.pmod("node", F.lit(FILTER_BITS)) + 1).alias("v"))
    kept = spot.select(F.expr("bitmap_bucket_number(v)").alias("b"), F.expr("bitmap_bit_position(v)").alias("i")).groupBy("b").agg(F.expr("bitmap_construct_agg(i)").alias("bits"))
    held = np.zeros(FILTER_BITS // 8, np.uint8)
    for r in kept.toLocalIterator():  # FILTER_BITS bits at most, whatever the input
        at = (r["b"] - 1) * 4096
        held[at : at + 4096] = np.frombuffer(bytes(r["bits"]), np.uint8)
    shared = send(rows.sparkSession, held)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        bits, scan = shared.value, Scanner()
        for b in batches:
            at = b["__t1"].to_numpy() % FILTER_BITS
            b = b[(bits[at // 8] >> (at % 8).astype(np.uint8) & 1).astype(bool)]
            yield pd.DataFrame({"node": b["__t1"], "own": [g.tobytes() for g in _shingled(list(b["__text"]), scan)]})

    return rows.mapInPandas(run, "node long, own binary").groupBy("node").agg(F.first("own").alias("own"))


def _links(node: np.ndarray, own: list[np.ndarray], similarity: float) -> list[tuple[int, int]]:
    """Spanning forest of the pairs of one block whose shingle sets have this Jaccard similarity or more."""
    n = np.array([len(g) for g in own])
    left, out = np.ones(len(own), bool), []
    for seed in range(len(own)):
        if not left[seed]:
            continue
        left[seed] = False
        front = [seed]
        while front:
            i = front.pop()
            rest = np.flatnonzero(left)
            rest = rest[np.minimum(n[rest], n[i]) >= similarity * np.maximum(n[rest], n[i])]
            near = []
            for a in range(0, len(rest), 256):
                some = rest[a : a + 256]
                flat = np.concatenate([own[j] for j in some])
                if len(own[i]):
                    at = np.minimum(np.searchsorted(own[i], flat), len(own[i]) - 1)
                    upto = np.concatenate([[0], np.cumsum(own[i][at] == flat)])
                else:
                    upto = np.zeros(len(flat) + 1, np.int64)
                end = np.cumsum(n[some])
                same = upto[end] - upto[end - n[some]]
                near += some[same >= similarity * (n[some] + n[i] - same)].tolist()
            left[near] = False
            front.extend(near)
            out.extend((int(node[i]), int(node[j])) for j in near)
    return out


def print_links(rows: DataFrame, width: int = PRINT_WIDTH, bits: int = BITS) -> DataFrame:
    """(t1, text) -> (a, b): links of texts whose fingerprints are equal or differ in at most ``bits`` bits."""
    marked = cut(simhash.with_fingerprint(rows, width, "__t1", "__text"), "fingerprints")
    one = cut(marked.groupBy("fp").agg(F.min("__t1").alias("low")), "prints")
    same = marked.join(one, "fp").where("__t1 <> low").select(F.col("__t1").alias("a"), F.col("low").alias("b")).distinct()
    close = simhash.close_links(one.select("fp"), bits, one.count())
    ends = [one.select(F.col("fp").alias(c), F.col("low").alias(f"{c}_low")) for c in ("a", "b")]
    return same.unionByName(close.join(ends[0], "a").join(ends[1], "b").select(F.col("a_low").alias("a"), F.col("b_low").alias("b")))


def near_components(docs: DataFrame, similarity: float = SIMILARITY, text: str = "text") -> DataFrame:
    """(node, root): the group of every text that has a near copy, by fingerprint or by similarity."""
    rows = docs.select(text_key(F.col(text))[0], F.col(text).alias("__text"))
    return connected_components(print_links(rows).unionByName(similar_links(rows, similarity)))


def similar_links(rows: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """(t1, text) -> (a, b): links that connect the texts of this Jaccard similarity or more."""
    keys = with_keys(rows, bands_for(similarity)).groupBy("node").agg(F.first("keys").alias("keys")).select("node", F.explode("keys").alias("key"))
    of_key = Window.partitionBy("key")
    # blocks with the same texts are one: their number and two independent hashes name them
    named = [F.count(F.lit(1)).over(of_key).alias("m"), *[F.bit_xor(F.xxhash64(F.lit(k), "node")).over(of_key).alias(f"x{k}") for k in (1, 2)]]
    met = cut(keys.select("key", "node", *named).where("m > 1"), "met")
    one = met.groupBy("m", "x1", "x2").agg(F.min("key").alias("key")).select("key")
    met = met.select("key", "node").join(one, "key", "left_semi")
    own = with_shingles(rows, met.select("node"))
    dealt = met.join(own, "node").repartition("key").sortWithinPartitions("key", "node")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held = None
        for b in batches:
            t = b if held is None else pd.concat([held, b], ignore_index=True)
            if not len(t):
                continue
            key = t["key"].to_numpy()
            whole = int(np.searchsorted(key, key[-1]))
            yield forests(t.iloc[:whole], key[:whole])
            held = t.iloc[whole:]
        if held is not None:
            yield forests(held, held["key"].to_numpy())

    def forests(t: pd.DataFrame, key: np.ndarray) -> pd.DataFrame:
        out: list[tuple[int, int]] = []
        if len(key):
            node, own = t["node"].to_numpy(), [np.frombuffer(x, np.uint64) for x in t["own"]]
            edge = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1], [True]]))
            for a, z in zip(edge[:-1].tolist(), edge[1:].tolist(), strict=True):
                out += _links(node[a:z], own[a:z], similarity)
        return pd.DataFrame(out, columns=["a", "b"]).astype("int64").drop_duplicates()

    return dealt.select("key", "node", "own").mapInPandas(run, "a long, b long")


def drop_near(docs: DataFrame, similarity: float = SIMILARITY, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """One document of each group of near copies, and all others, with all their columns."""
    with broadcasts_end():
        root = near_components(docs, similarity, text).withColumnsRenamed({"node": "__t1", "root": "__root"})
    keyed = packed(docs, F.col(id_col).alias("__id"), *text_key(F.col(text)), *row_key(F.col(id_col), F.col(text)))
    light = keyed.select("__t1", "__k1", "__k2", F.struct(F.col("__id").isNull().alias("x"), F.col("__id").alias("i"), F.col("__k1").alias("a"), F.col("__k2").alias("b")).alias("__rank"))
    group = light.join(root, "__t1", "left").select(F.coalesce("__root", "__t1").alias("__root"), "__rank")
    stay = group.groupBy("__root").agg(F.min("__rank").alias("r")).select(F.col("r.a").alias("__k1"), F.col("r.b").alias("__k2"))
    kept = keyed.join(cut(stay, "stay"), ["__k1", "__k2"], "left_semi")
    # equal (id, text) rows: one stays; the others are rare, so only the keys met twice are ranked
    twice = light.groupBy("__k1", "__k2").agg(F.count(F.lit(1)).alias("c")).where("c > 1")
    if cut(twice, "twice").limit(1).count():
        kept = kept.dropDuplicates(["__k1", "__k2"])
    return kept.select("__doc.*")
