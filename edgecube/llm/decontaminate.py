"""Benchmark decontamination by latent semantic retrieval.

1. TF-IDF over hashed terms; document frequencies count all documents.
2. Randomised SVD of the passage-term matrix A of all documents: each partition adds up its part of A'(A W) for a random W,
   the driver factors that small matrix, which gives the leading right singular vectors and values (one power step).
3. Stretches of text with enough of an item's words, by an index of its rarer ones, are candidates, for items of any length.
4. A candidate is confirmed by the longest common subsequence of words in a stretch of one and a half item lengths, or by a
   shorter one together with the answer, the last words of the item, and by the cosine of its best passage of the item's length.

The benchmark is broadcast behind a size check: ``search`` works in blocks of ``block_items`` items, one pass for each.

Defined edge cases: null and empty texts and items match nothing; items of fewer than three words are compared by equality of
their words inside the text's words; repeated rows each give their rows; an empty table or benchmark gives an empty result; no
limit is set on candidates.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bytescan import Scanner, blocks, owners, words
from .common import broadcasts_end, cut, load, packed, row_key, send, share

TERMS, RANK, PASSAGE = 1 << 15, 96, 48
CHUNK = 2048
#: The cosine is only a loose filter: replaced words turn a passage away from its item without making it another text.
COSINE, LCS, LCS_WITH_ANSWER, ANSWER = 0.1, 0.6, 0.5, 5
#: Items of fewer words are compared by equality.
LEAST_WORDS = 3
#: Share of an item's length, in its commonest words, that is left out of the index; must be under the shares above.
FREE = 0.25
#: A task that adds up a matrix of fixed size takes this much input where there is enough of it; sums are merged this many at a time.
TASK_BYTES, MERGE = 1 << 30, 64
#: Rows of the latent space that are gathered at a time, and summed to one at a time where groups differ in size.
ROWS, RUN = 2048, 6
#: Hits of items in texts that are held at a time.
PAIRS = 2_000_000


def _ids(h: np.ndarray, terms: int) -> np.ndarray:
    return (h & np.uint64(terms - 1)).astype(np.int64)


def _order(x: np.ndarray, most: int) -> np.ndarray:
    """Stable order of numbers under ``most``; 16 bits are sorted by radix."""
    return np.argsort(x.astype(np.uint16) if most <= 1 << 16 else x, kind="stable")


def _row_sums(table: np.ndarray, ids: np.ndarray, start: np.ndarray, count: np.ndarray, most: int) -> np.ndarray:
    """Sums of the table's rows over runs of at most ``most`` ids, and a row of zeros after them.

    The table's last row is zero and pads short runs.
    """
    out = np.zeros((len(start) + 1, table.shape[1]), np.float32)
    ids = np.append(ids, len(table) - 1)
    j, step = np.arange(most)[:, None], max(1, ROWS // most)
    held = np.empty((most, step, table.shape[1]), np.float32)
    for i in range(0, len(start), step):
        s, n = start[i : i + step], count[i : i + step]
        at = ids[np.where(j < n, s + j, len(ids) - 1)]
        part = held if len(s) == step else np.empty((most, len(s), table.shape[1]), np.float32)
        np.take(table, at, axis=0, out=part, mode="clip")
        part.sum(0, out=out[i : i + len(s)])
    return out


def _add_groups(total: np.ndarray, table: np.ndarray, ids: np.ndarray, group: np.ndarray) -> None:
    """``total[g] +=`` the sum of the table's rows at the ids of group g; groups are sorted, the table's last row is zero.

    Runs of ``RUN`` rows at most are summed, then their sums, until each group has one.
    """
    while len(group):
        begin = np.flatnonzero(np.concatenate([[True], group[1:] != group[:-1]]))
        count = np.diff(np.append(begin, len(group)))
        one, many = begin[count == 1], count > 1
        for i in range(0, len(one), ROWS):
            part = one[i : i + ROWS]
            total[group[part]] += np.take(table, ids[part], axis=0)
        begin, count = begin[many], count[many]
        runs = -(-count // RUN)
        of = np.repeat(np.arange(len(begin)), runs)
        skip = RUN * (np.arange(len(of)) - np.repeat(np.cumsum(runs) - runs, runs))
        start = begin[of] + skip
        table = _row_sums(table, ids, start, np.minimum(count[of] - skip, RUN), RUN)
        ids, group = np.arange(len(start)), group[start]


def _sum_chunks(parts: DataFrame, width: int) -> np.ndarray:
    """Sum of equal-length arrays that came as rows (chunk, bytes of float32)."""

    def add(t: pd.DataFrame) -> pd.DataFrame:
        total = None
        for b in t["data"]:
            x = np.frombuffer(b, np.float32).astype(np.float64)
            total = x if total is None else total + x
        return pd.DataFrame({"chunk": t["chunk"].iloc[:1], "data": [total.astype(np.float32).tobytes()]})

    shape = "chunk int, data binary"
    salted = parts.withColumn("salt", F.floor(F.spark_partition_id() / MERGE))
    first = salted.groupBy("chunk", "salt").applyInPandas(lambda t: add(t[["chunk", "data"]]), shape)
    out = np.zeros(width, np.float32)
    for r in first.groupBy("chunk").applyInPandas(add, shape).collect():  # width numbers, whatever the input
        x = np.frombuffer(bytes(r["data"]), np.float32)
        out[r["chunk"] * CHUNK * 16 :][: len(x)] = x
    return out


def _texts(b: pa.RecordBatch) -> Iterator[str | None]:
    """The texts of a batch, made one at a time."""
    return (t.as_py() for t in b["__text"])


def _chunks(x: np.ndarray) -> pa.RecordBatch:
    x = np.ascontiguousarray(x, np.float32).ravel()
    step = CHUNK * 16
    at = range(0, len(x), step)
    return pa.RecordBatch.from_pydict({"chunk": np.arange(len(at), dtype=np.int32), "data": [x[i : i + step].tobytes() for i in at]})


def _few_tasks(docs: DataFrame, text: str) -> DataFrame:
    """The texts in as few tasks as keep all cores busy, without a shuffle: each task sends a matrix, however little it read."""
    size = int(str(docs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    tasks = max(2 * docs.sparkSession.sparkContext.defaultParallelism, min(size // TASK_BYTES, 1 << 20))
    return docs.select(F.col(text).alias("__text")).coalesce(tasks)


def term_weights(docs: DataFrame, text: str = "text", terms: int = TERMS) -> np.ndarray:
    """Inverse document frequency of each hashed term, over all documents."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        df, scan = np.zeros(terms + 1, np.float32), Scanner()
        for b in batches:
            for raw, first in blocks(_texts(b)):
                start, h = scan.words(raw)
                pair = owners(start, first) * terms + _ids(h, terms)
                pair = np.sort(pair.astype(np.uint32) if len(first) * terms < 1 << 32 else pair)
                pair = pair[np.concatenate([[True], pair[1:] != pair[:-1]])] if len(pair) else pair
                df[:terms] += np.bincount(pair % terms, minlength=terms)
                df[terms] += len(first)
        yield _chunks(df)

    df = _sum_chunks(_few_tasks(docs, text).mapInArrow(run, "chunk int, data binary"), terms + 1)
    return np.log((df[terms] + 1) / (df[:terms] + 1)).astype(np.float32)


def singular_vectors(docs: DataFrame, idf: np.ndarray, text: str = "text", rank: int = RANK, passage: int = PASSAGE, seed: int = 42) -> np.ndarray:
    """Terms -> latent space: right singular vectors of the TF-IDF passages of all documents, times idf, weighted by
    1 / value so that the few strongest directions (language, common words) do not hide the rest."""
    terms, over = len(idf), rank + 8
    spark = docs.sparkSession
    shared = send(spark, idf)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weight = shared.value
        probe = np.random.default_rng(seed).standard_normal((terms, over), np.float32) * weight[:, None]
        probe = np.concatenate([probe, np.zeros((1, over), np.float32)])
        total, scan = np.zeros((terms, over), np.float32), Scanner()
        for b in batches:
            for raw, first in blocks(_texts(b)):
                s, h = scan.words(raw)
                if not len(h):
                    continue
                owner = owners(s, first)
                begin = np.flatnonzero(np.concatenate([[True], owner[1:] != owner[:-1]]))
                rank_in = np.arange(len(h)) - np.repeat(begin, np.diff(np.append(begin, len(h))))
                t = _ids(h, terms)
                at = np.flatnonzero(rank_in % passage == 0)
                count = np.diff(np.append(at, len(h)))
                y = _row_sums(probe, t, at, count, passage)  # A W
                y[:-1] /= np.maximum(count, 8)[:, None]  # passages weigh alike, whatever their length
                row = np.repeat(np.arange(len(at)), count)
                order = _order(t, terms)
                _add_groups(total, y, row[order], t[order])  # A' (A W)
        yield _chunks(total * weight[:, None])

    moved = _sum_chunks(_few_tasks(docs, text).mapInArrow(run, "chunk int, data binary"), terms * over).reshape(terms, over)
    if not np.abs(moved).max() > 0:
        return np.zeros((terms, rank), np.float32)
    q, r = np.linalg.qr(moved)  # the large matrices stay float32, the driver holds few of them at a time
    del moved
    start = np.random.default_rng(seed).standard_normal((terms, over), np.float32)
    core = r.astype(np.float64) @ np.linalg.pinv((q.T @ start).astype(np.float64))
    del start
    value, vec = np.linalg.eigh((core + core.T) / 2)
    keep = np.argsort(-value)[:rank]
    value = np.maximum(value[keep], value[keep].max() * 1e-6)
    out = q @ (vec[:, keep] * value[None, :] ** -0.5).astype(np.float32)
    out *= idf[:, None]
    return out


def lcs(a: list[int], b: list[int]) -> int:
    """Longest common subsequence of words, bit-parallel."""
    at: dict[int, int] = {}
    for i, c in enumerate(a):
        at[c] = at.get(c, 0) | 1 << i
    full = (1 << len(a)) - 1
    v = full
    for c in b:
        u = v & at.get(c, 0)
        v = ((v + u) | (v - u)) & full
    return len(a) - v.bit_count()


class Item:
    """One benchmark item: its words as small numbers, and what a text must hold of them."""

    def __init__(self, name: int, h: np.ndarray, idf: np.ndarray, latent: np.ndarray, least: float):
        self.name, self.h, self.size = name, h, len(h)
        self.words, first = np.unique(h, return_inverse=True)
        self.times = np.bincount(first)
        self.own = first.tolist()
        self.at: dict[int, int] = {}
        for i, c in enumerate(self.own):
            self.at[c] = self.at.get(c, 0) | 1 << i
        short = self.size < LEAST_WORDS
        self.span = self.size if short else self.size + self.size // 2 + 2
        self.need = self.size if short else math.ceil(least * self.size - 1e-9)
        order = np.argsort(idf[_ids(self.words, len(idf))], kind="stable")
        gone = np.cumsum(self.times[order]) <= FREE * self.size
        self.rare, self.times_rare = self.words[order[~gone]], self.times[order[~gone]]
        self.least_rare = self.need - int(self.times[order[gone]].sum())
        v = latent[_ids(h, len(latent))].sum(0)
        self.vector = v / max(float(np.linalg.norm(v)), 1e-12)

    def common(self, near: list[int]) -> int:
        """Words of the longest common subsequence with a stretch of text."""
        full = (1 << self.size) - 1
        v = full
        for c in near:
            u = v & self.at[c]
            v = ((v + u) | (v - u)) & full
        return self.size - v.bit_count()


class Searcher:
    """The items of a benchmark block and how to find them in texts.

    A match has ``need`` words of its item in a stretch of ``span`` words. So many that the item's commonest words, ``FREE`` of its
    length, cannot make them up alone: the stretch holds ``least_rare`` of the others. An index of these other words gives every
    stretch that does, for items of any length, and nothing that the subsequence would confirm is passed over.
    """

    def __init__(self, items: list[tuple[int, str]], latent: np.ndarray, idf: np.ndarray, cosine: float, least: float, least_answer: float):
        self.latent, self.cosine, self.least, self.least_answer = latent, cosine, least, least_answer
        self.items: list[Item] = []
        for i, t in items:
            h, _ = words([t])
            if len(h):
                self.items.append(Item(i, h, idf, latent, min(least, least_answer)))
        word = np.concatenate([np.zeros(0, np.uint64), *[x.rare for x in self.items]])
        owner = np.repeat(np.arange(len(self.items)), [len(x.rare) for x in self.items])
        order = np.argsort(word, kind="stable")
        self.index, first = np.unique(word[order], return_index=True)
        self.edge, self.of = np.append(first, len(word)), owner[order].astype(np.int32)
        self.times = np.concatenate([np.zeros(0, np.int64), *[x.times_rare for x in self.items]])[order]
        self.span, self.least_rare = (np.array([getattr(x, k) for x in self.items], np.int64) for k in ("span", "least_rare"))
        self.known = np.zeros(1 << 22, bool)
        self.known[(word >> np.uint64(42)).astype(np.int64)] = True

    def confirm(self, h: np.ndarray, k: int) -> tuple[float, float, float] | None:
        """(cosine, share of the item's words in the longest common subsequence, share of the answer's) of the best stretch."""
        item = self.items[k]
        slot = np.minimum(np.searchsorted(item.words, h), len(item.words) - 1)
        slot[item.words[slot] != h] = -1
        full = lambda part: np.minimum(np.bincount(part[part >= 0], minlength=len(item.times)), item.times).sum()
        if full(slot) < item.need:
            return None
        best = None
        hop = max(1, item.size // 8)
        answer = item.own[-ANSWER:]
        for a in range(0, max(1, len(h) - item.span + 1), hop):
            wide = slot[a : a + item.span + hop - 1]
            if full(wide) < item.need or item.common(wide[wide >= 0].tolist()) < item.need:
                continue
            for b in range(a, min(a + hop, max(a + 1, len(h) - item.span + 1))):
                part = slot[b : b + item.span]
                near = part[part >= 0].tolist()
                n = item.common(near)
                if n < item.need or (best and n <= best[0]):
                    continue
                said = lcs(answer, near) / len(answer)
                if n >= self.least * item.size or (n >= self.least_answer * item.size and said >= 0.8):
                    best = (n, said, b)
        if best is None:
            return None
        if item.size < LEAST_WORDS or not item.vector.any():  # compared by words alone
            return 1.0, best[0] / item.size, best[1]
        part = h[best[2] : best[2] + item.span]
        run = np.zeros((len(part) + 1, self.latent.shape[1]))
        np.cumsum(self.latent[_ids(part, len(self.latent))], axis=0, dtype=np.float64, out=run[1:])
        lo = np.append(np.arange(0, max(1, len(part) - item.size), hop), max(0, len(part) - item.size))
        v = run[np.minimum(lo + item.size, len(part))] - run[lo]
        c = float(((v @ item.vector) / np.maximum(np.linalg.norm(v, axis=1), 1e-12)).max())
        return (c, best[0] / item.size, best[1]) if c >= self.cosine else None

    def search(self, texts: list[str | None]) -> list[tuple[int, int, float, float, float]]:
        """(text index, item id, cosine, lcs share, answer share) of confirmed matches, the best for each pair."""
        best: dict[tuple[int, int], tuple[float, float, float]] = {}
        scan = Scanner()
        for raw, first in blocks(texts):
            s, h = scan.words(raw)
            if not len(h) or not len(self.index):
                continue
            owner = owners(s, first)
            edge = np.searchsorted(owner, np.arange(len(first) + 1))
            pos = np.flatnonzero(self.known[(h >> np.uint64(42)).astype(np.int64)])
            at = np.minimum(np.searchsorted(self.index, h[pos]), len(self.index) - 1)
            hit = self.index[at] == h[pos]
            pos, at = pos[hit], at[hit]
            upto = np.concatenate([[0], np.cumsum(self.edge[at + 1] - self.edge[at])])
            # whole texts, so many at a time that their hits stay few
            ends = np.searchsorted(pos, edge)
            a = 0
            while a < len(first):
                z = max(a + 1, int(np.searchsorted(upto[ends], upto[ends[a]] + PAIRS, "right")) - 1)
                for k, d, lo, hi in self.stretches(pos[ends[a] : ends[z]], at[ends[a] : ends[z]], owner):
                    got = self.confirm(h[max(lo, edge[d]) : min(hi, edge[d + 1])], k)
                    key = (int(first[d, 0]), self.items[k].name)
                    if got and (key not in best or got[1] > best[key][1]):
                        best[key] = got
                a = z
        return [(*k, *v) for k, v in sorted(best.items())]

    def stretches(self, pos: np.ndarray, at: np.ndarray, owner: np.ndarray) -> list[tuple[int, int, int, int]]:
        """(item, text, from, to) around every stretch with enough of an item's rarer words; those that touch are one.

        A word counts no more often than the item has it: a repeated word alone makes no stretch.
        """
        n = self.edge[at + 1] - self.edge[at]
        entry = np.repeat(self.edge[at] - np.cumsum(n) + n, n) + np.arange(n.sum())
        order = _order(self.of[entry], len(self.items))
        entry, p = entry[order], np.repeat(pos, n)[order]
        item = self.of[entry]
        i = np.arange(len(p))
        j = i + self.least_rare[item] - 1
        i = np.flatnonzero(j < len(p))
        j = j[i]
        near = np.flatnonzero((item[i] == item[j]) & (p[j] - p[i] < self.span[item[i]]))
        i, j = i[near], j[near]
        same = np.flatnonzero(owner[p[i]] == owner[p[j]])
        i, j = i[same], j[same]
        if not len(i):
            return []
        k, d = item[i], owner[p[i]]
        lo, hi = p[j] - self.span[k] + 1, p[i] + self.span[k]
        new = np.concatenate([[True], (k[1:] != k[:-1]) | (d[1:] != d[:-1]) | (lo[1:] > hi[:-1])])
        start = np.flatnonzero(new)
        stop = np.append(start[1:], len(k)) - 1
        k, d, lo, hi = k[start], d[start], lo[start], hi[stop]
        # the item's hits inside each stretch: more than those it was found by, and of no other stretch
        key = item.astype(np.int64) * (len(owner) + 1) + p
        base = k.astype(np.int64) * (len(owner) + 1)
        a = np.searchsorted(key, base + np.maximum(lo, 0))
        count = np.searchsorted(key, base + np.minimum(hi, len(owner))) - a
        of = np.repeat(np.arange(len(k)), count)
        hit = np.repeat(a - np.cumsum(count) + count, count) + np.arange(count.sum())
        pair = np.sort(of * len(self.of) + entry[hit])
        first = np.flatnonzero(np.concatenate([[True], pair[1:] != pair[:-1]]))
        pair, times = pair[first], np.diff(np.append(first, len(pair)))
        of, entry = pair // len(self.of), pair % len(self.of)
        enough = np.bincount(of, np.minimum(times, self.times[entry]), len(k)) >= self.least_rare[k]
        return list(zip(*(x[enough].tolist() for x in (k, d, lo, hi)), strict=True))


def find_leaks(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text: str = "text", item_col: str = "item_id", item_text: str = "text", cosine: float = COSINE, least: float = LCS, least_answer: float = LCS_WITH_ANSWER, block_items: int = 20_000) -> DataFrame:
    """(id, item id, cosine, lcs, answer): every document that holds a benchmark item or a paraphrase of it."""
    spark = docs.sparkSession
    id_type, item_type = docs.schema[id_col].dataType.simpleString(), benchmark.schema[item_col].dataType.simpleString()
    shape = f"__id {id_type}, __item {item_type}, cosine double, lcs double, answer double"
    rows = docs.select(F.col(id_col).alias("__id"), F.col(text).alias("__text"))
    held = benchmark.where(F.col(item_text).isNotNull()).select(F.col(item_col).alias("i"), F.col(item_text).alias("t"))
    n = held.count()
    if not n:
        return spark.createDataFrame([], shape).withColumnsRenamed({"__id": id_col, "__item": item_col})
    idf = term_weights(docs, text)
    latent = singular_vectors(docs, idf, text)
    parts = max(1, -(-n // block_items))
    out = None
    for p in range(parts):
        items = sorted((r["i"], r["t"]) for r in held.where(F.pmod(F.xxhash64("i", "t"), F.lit(parts)) == p).collect())
        shared = share(spark, Searcher(items, latent, idf, cosine, least, least_answer))

        def run(batches: Iterator[pd.DataFrame], shared=shared) -> Iterator[pd.DataFrame]:
            s = shared()
            for b in batches:
                got = s.search(list(b["__text"]))
                at = [g[0] for g in got]
                yield pd.DataFrame({"__id": b["__id"].iloc[at].reset_index(drop=True), "__item": [g[1] for g in got], "cosine": [g[2] for g in got], "lcs": [g[3] for g in got], "answer": [g[4] for g in got]})

        part = rows.mapInPandas(run, shape)
        out = part if out is None else out.unionByName(part)
    return out.withColumnsRenamed({"__id": id_col, "__item": item_col})


def drop_leaks(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The documents in which no benchmark item was found, with all their columns."""
    row = F.concat_ws(":", *row_key(F.col("doc_id"), F.col("text"))).alias("__row")
    with broadcasts_end():
        found = cut(find_leaks(docs.select(row, "text"), benchmark, id_col="__row").select("__row").distinct(), "leaks")
    return packed(docs, row).join(found, "__row", "left_anti").select("__doc.*")


def op4_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents that hold benchmark items, with the evidence."""
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    return find_leaks(docs, load(spark, sf_dir, "benchmark").select("item_id", "text"))
