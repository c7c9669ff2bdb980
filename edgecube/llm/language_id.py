"""Language ID by prediction by partial matching over bytes.

For each language a context tree of orders 0 to ``order`` is counted on a bounded, documented sample of its training rows and
then frozen. Escape probabilities are those of method C: with n symbols seen in a context, d of them different, a seen symbol
s costs -log2(c(s) / (n + d)), an escape -log2(d / (n + d)), and an unseen context nothing; below order 0 all 256 bytes are
equally likely. A text's code length under a language is the exact sum over its bytes; the shortest code wins.

For speed one table for each order holds, for every (context, symbol) that any language has seen, the finished cost under all
languages at once, so that each byte needs one lookup at the highest order that any language knows.

Defined edge cases: a null text, or one with no letter, is ``und`` with score 0; training rows with null text or language are
not used; with nothing to train on every text is ``und``; ties go to the language first by name; very long texts are scored
whole, in blocks.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import load, share

ORDER = 4
#: Fixed bounds of the training sample, for each language: rows and bytes.
SAMPLE_ROWS, SAMPLE_BYTES = 400, 400_000
_MIX = np.uint64(0x9E3779B97F4A7C15)
_FREE = np.uint64(0xFFFFFFFFFFFFFFFF)


class Table:
    """Keys to rows of values: open addressing, looked up for whole arrays."""

    def __init__(self, keys: np.ndarray, values: np.ndarray):
        self.bits = max(4, int(2 * len(keys)).bit_length())
        size = 1 << self.bits
        self.keys = np.full(size, _FREE, np.uint64)
        self.row = np.zeros(size, np.int32)
        self.values = values
        left = np.arange(len(keys))
        at = self._slot(keys)
        while len(left):
            free = self.keys[at] == _FREE
            _, one = np.unique(np.where(free, at, -1 - np.arange(len(at))), return_index=True)
            one = one[free[one]]
            self.keys[at[one]] = keys[left[one]]
            self.row[at[one]] = left[one]
            rest = np.ones(len(left), bool)
            rest[one] = False
            left, at = left[rest], (at[rest] + 1) & (size - 1)

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys * _MIX) >> np.uint64(64 - self.bits)).astype(np.int64)

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Row of each key, -1 where it is unknown."""
        at = self._slot(keys)
        got = self.keys[at]
        out = np.where(got == keys, self.row[at], np.int32(-1))
        open_ = np.nonzero((got != keys) & (got != _FREE))[0]
        at = at[open_]
        while len(open_):
            at = (at + 1) & (len(self.keys) - 1)
            got = self.keys[at]
            hit = got == keys[open_]
            out[open_[hit]] = self.row[at[hit]]
            on = ~hit & (got != _FREE)
            open_, at = open_[on], at[on]
        return out


def grams(data: np.ndarray, width: int) -> np.ndarray:
    """At each byte the key of the last ``width`` bytes with it; bytes before the start count as newlines."""
    x = np.concatenate([np.full(width - 1, 10, np.uint8), data]).astype(np.uint64)
    key = np.zeros(len(data), np.uint64)
    for i in range(width):
        key = (key << np.uint64(8)) | x[i : i + len(data)]
    return key


class Model:
    """Frozen context trees of all languages, as cost tables by order."""

    def __init__(self, samples: dict[str, list[bytes]], order: int = ORDER):
        self.langs, self.order = sorted(samples), order
        self.floor = 8.0
        n = len(self.langs)
        if not n:
            return
        costs: list[tuple[np.ndarray, np.ndarray]] = []  # by order: keys of (context, symbol), cost under each language
        escapes: list[tuple[np.ndarray, np.ndarray]] = []  # by order: keys of contexts, cost of an escape (0: unseen)
        seen, ctx = [], []
        for width in range(1, order + 2):
            per = [np.unique(np.concatenate([grams(np.frombuffer(t, np.uint8), width) for t in samples[g] if t] or [np.zeros(0, np.uint64)]), return_counts=True) for g in self.langs]
            seen.append(per)
            ctx.append([])
            for keys, c in per:
                up, first = np.unique(keys >> np.uint64(8), return_index=True)
                total = np.add.reduceat(c, first) if len(first) else np.zeros(0, np.int64)
                kinds = np.diff(np.append(first, len(keys)))
                ctx[-1].append((up, total, kinds))
        for k in range(order + 1):
            at = np.unique(np.concatenate([x[0] for x in ctx[k]]))
            esc = np.zeros((len(at), n), np.float32)
            for j, (up, total, kinds) in enumerate(ctx[k]):
                esc[np.searchsorted(at, up), j] = -np.log2(kinds / (total + kinds))
            escapes.append((at, esc))
            keys = np.unique(np.concatenate([x[0] for x in seen[k]]))
            cost = np.empty((len(keys), n), np.float32)
            here = np.searchsorted(at, keys >> np.uint64(8))
            if k:
                low_keys, low = costs[-1]
                below = low[np.searchsorted(low_keys, keys & np.uint64((1 << (8 * k)) - 1))]
            else:
                below = np.full((len(keys), n), self.floor, np.float32)
            cost[:] = below + esc[here]
            for j, (own, c) in enumerate(seen[k]):
                up, total, kinds = ctx[k][j]
                i = np.searchsorted(up, own >> np.uint64(8))
                cost[np.searchsorted(keys, own), j] = -np.log2(c / (total[i] + kinds[i]))
            costs.append((keys, cost))
        self.costs = [Table(*x) for x in costs]
        self.escapes = [Table(*x) for x in escapes]

    def bits(self, texts: list[bytes], block: int = 1 << 17) -> np.ndarray:
        """Exact code length of each text under each language; texts share blocks, long ones are cut into several."""
        total = np.zeros((len(texts), len(self.langs)))
        held: list[tuple[int, bytes, bytes]] = []  # text, the bytes before the piece, the piece
        size = 0
        for i, raw in enumerate(texts):
            for at in range(0, len(raw), block):
                lead = raw[max(0, at - self.order) : at].rjust(self.order, b"\n")
                piece = raw[at : at + block]
                held.append((i, lead, piece))
                size += len(piece)
                if size >= block:
                    self._add(total, held)
                    held, size = [], 0
        self._add(total, held)
        return total

    def _add(self, total: np.ndarray, pieces: list[tuple[int, bytes, bytes]]) -> None:
        if not pieces:
            return
        w = self.order
        x = np.frombuffer(b"".join(y for p in pieces for y in p[1:]), np.uint8)
        size = np.array([len(p[2]) for p in pieces])
        start = np.cumsum(size) - size
        own = np.ones(len(x), bool)
        own[((start + w * np.arange(len(pieces)))[:, None] + np.arange(w)).ravel()] = False
        key = grams(x, w + 1)[own]
        cost = np.zeros((len(key), len(self.langs)), np.float32)
        at = None  # positions still open; None: all
        for k in range(w, -1, -1):
            mask = np.uint64((1 << (8 * (k + 1))) - 1)
            row = self.costs[k].find(key & mask)
            hit = np.nonzero(row >= 0)[0]
            if at is None:
                cost[hit] = self.costs[k].values[row[hit]]
            else:
                cost[at[hit]] += self.costs[k].values[row[hit]]
            miss = np.nonzero(row < 0)[0]
            at = miss if at is None else at[miss]
            if not len(at):
                break
            key = key[miss]
            up = self.escapes[k].find((key & mask) >> np.uint64(8))
            known = np.nonzero(up >= 0)[0]
            cost[at[known]] += self.escapes[k].values[up[known]]
        cost[at] += np.float32(self.floor) if len(at) else 0
        np.add.at(total, [p[0] for p in pieces], np.add.reduceat(cost, start, axis=0, dtype=np.float64))

    def predict(self, texts: list[str | None]) -> list[tuple[str, float, float]]:
        """(language or ``und``, score, bits a byte under it) of each text."""
        out = [("und", 0.0, 0.0)] * len(texts)
        at = [i for i, t in enumerate(texts) if self.langs and t is not None and any(map(str.isalpha, t))]
        raw = [texts[i].encode("utf-8", "surrogatepass") for i in at]
        for i, r, bits in zip(at, raw, self.bits(raw), strict=True):
            best = int(np.argmin(bits))
            # posterior under equal priors, tempered to the length of a sentence so that it stays informative
            odds = np.exp2(-(bits - bits[best]) / max(1.0, len(r) / 64))
            out[i] = (self.langs[best], float(1 / odds.sum()), float(bits[best] / len(r)))
        return out


def train(labelled: DataFrame, id_col: str = "doc_id", text: str = "text", lang: str = "lang", rows: int = SAMPLE_ROWS, most: int = SAMPLE_BYTES, order: int = ORDER) -> Model:
    """Fit on at most ``rows`` rows and ``most`` bytes of each language, rows chosen by hash of the id."""
    known = labelled.where(F.col(lang).isNotNull() & F.col(text).isNotNull())
    some = Window.partitionBy("g").orderBy("h", "i")
    picked = known.select(F.col(id_col).alias("i"), F.col(lang).alias("g"), F.xxhash64(F.lit(23), id_col).alias("h")).withColumn("r", F.row_number().over(some)).where(F.col("r") <= rows)
    picked = picked.select(F.col("i").alias("__i"), F.col("g").alias("__g"), "h", "r")
    texts = known.join(F.broadcast(picked), (known[id_col] == picked["__i"]) & (known[lang] == picked["__g"])).select("__g", "h", "r", F.substring(text, 1, most).alias("t"))
    samples: dict[str, list[bytes]] = {}
    size: dict[str, int] = {}
    for r in sorted(texts.toLocalIterator(), key=lambda r: (r["__g"], r["r"], r["t"])):
        g, t = r["__g"], r["t"].encode("utf-8", "surrogatepass")
        if size.get(g, 0) < most:
            t = t[: most - size.get(g, 0)]
            size[g] = size.get(g, 0) + len(t)
            samples.setdefault(g, []).append(t)
    return Model(samples, order)


def identify(docs: DataFrame, model: Model, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, lang_pred, score, bits_per_byte); only the text is looked at."""
    id_type = docs.schema[id_col].dataType.simpleString()
    shared = share(docs.sparkSession, model)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        m = shared()
        for b in batches:
            got = m.predict(list(b["__text"]))
            yield pd.DataFrame({"__id": b["__id"], "lang_pred": [g[0] for g in got], "score": [g[1] for g in got], "bits_per_byte": [g[2] for g in got]})

    rows = docs.select(F.col(id_col).alias("__id"), F.col(text).alias("__text"))
    return rows.mapInPandas(run, f"__id {id_type}, lang_pred string, score double, bits_per_byte double").withColumnRenamed("__id", id_col)


def keep_known(docs: DataFrame, model: Model, most_bits: float = 7.0, text: str = "text", lang: str = "lang") -> DataFrame:
    """Documents with a language: ``und`` goes, and so does text that no model codes below ``most_bits`` bits a byte.

    All columns stay; a null language is filled with the predicted one.
    """
    shared = share(docs.sparkSession, model)
    at = docs.columns.index(text)
    names = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared()
        for b in batches:
            got = m.predict(b.column(at).to_pylist())
            keep = pa.array([g[0] != "und" and g[2] <= most_bits for g in got])
            if lang in names:
                i = names.index(lang)
                filled = pc.coalesce(b.column(i), pa.array([g[0] for g in got], b.column(i).type))
                b = b.set_column(i, b.schema.field(i), filled)
            yield b.filter(keep)

    return docs.mapInArrow(run, docs.schema)


def held_out(id_col: str = "doc_id"):
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 4 == 2, F.lit(False))


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language of every whole text, learned from the rows that are not held out."""
    docs = load(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    model = train(docs.where(~held_out()))
    out = identify(docs, model)
    return out.select("doc_id", held_out().alias("held_out"), "lang_pred", "score", "bits_per_byte")
