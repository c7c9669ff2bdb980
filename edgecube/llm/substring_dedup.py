"""Exact substring dedup with suffix arrays built by a difference cover, distributed by content.

A string of ``length`` bytes that occurs twice is found by sorting suffixes and comparing neighbours. Sorting all suffixes of a
corpus at once would move every byte many times, so the work is dealt out first, without loss:

1. Anchors. The anchor of a window of ``length`` bytes is its gram of smallest hash (the leftmost of equals). It depends on
   the window alone, so equal windows have equal anchors, and windows with different anchor hashes never need comparing.
   Windows that follow one another with the same anchor form a slice (their bytes together). Equal slices in a row, as in
   text that goes round in a short phrase, are one record with their number.
2. Slices are grouped by anchor hash. A hash met once holds no repeat. Slices with equal bytes repeat as a whole; one stands
   for them all. Only groups with different slices go on.
3. The slices of many groups are laid end to end with distinct separators, and their suffixes sorted by the difference cover
   of three: sort the triples at positions 1 and 2 modulo 3, name them, recurse on the names until they differ, place the
   remaining suffixes by their first byte and the rank of the next, and merge. Neighbours in the order that agree in their
   first ``length`` bytes are repeats.
4. Covered bytes of each document are joined to maximal runs and removed.

A group with very many different slices is split, again without loss, before it is sorted: equal windows have their anchor at
the same offset, so each slice is cut into blocks of a few offsets, and blocks meet only if they agree in the bytes that all
windows of such a block share. Of equal blocks one is sorted.

Defined edge cases: null text is empty; texts shorter than ``length`` keep all bytes; strings never cross documents; repeated
rows repeat each other's strings; null ids keep a row; very long texts are worked off in pieces that overlap; an empty table
gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window
from xxhash import xxh3_64_intdigest, xxh3_128_digest

from .common import cut, load, row_key

LENGTH, GRAM, PIECE = 400, 160, 1 << 20
#: Groups with more different slices than this are split by offset; bytes sorted together.
MANY, BATCH = 2000, 1 << 18
_ODD = 0x9E3779B97F4A7C15


class Anchors:
    """Finds the slices of texts; its tables are made once for each task."""

    def __init__(self, length: int = LENGTH, gram: int = GRAM, seed: int = 1, piece: int = PIECE):
        self.length, self.gram = length, min(gram, max(1, length * 2 // 5))
        n = piece + length + 1
        self.bits = n.bit_length()  # the same for every input, or equal windows could differ in their anchors
        up, down = np.full(n, _ODD, np.uint64), np.full(n, pow(_ODD, -1, 1 << 64), np.uint64)
        up[0] = down[0] = 1
        self.up, self.down = np.cumprod(up, dtype=np.uint64), np.cumprod(down, dtype=np.uint64)
        self.number = np.random.default_rng(seed).integers(1, 1 << 63, 256, dtype=np.uint64)

    def grams(self, x: np.ndarray) -> np.ndarray:
        total = np.zeros(len(x) + 1, np.uint64)
        np.cumsum(self.number[x] * self.up[: len(x)], out=total[1:])
        g = (total[self.gram :] - total[: -self.gram]) * self.down[: len(x) - self.gram + 1]
        g ^= g >> np.uint64(31)
        g *= np.uint64(0xBF58476D1CE4E5B9)
        g ^= g >> np.uint64(29)
        return g

    def slices(self, x: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(first window, last window, anchor hash) of each slice; ``ends``: where each text of ``x`` ends."""
        n, w = len(x), self.length - self.gram + 1
        if n < self.length:
            return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.uint64)
        g = self.grams(x)
        bits = np.uint64(self.bits)
        key = ((g >> bits) << bits) | np.arange(len(g), dtype=np.uint64)
        full = -(-len(key) // w) * w
        grid = np.full(full, np.uint64(0xFFFFFFFFFFFFFFFF))
        grid[: len(key)] = key
        grid = grid.reshape(-1, w)
        fore = np.minimum.accumulate(grid, axis=1).ravel()
        back = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
        starts = n - self.length + 1
        low = np.minimum(back[:starts], fore[w - 1 : w - 1 + starts])
        at = (low & np.uint64((1 << self.bits) - 1)).astype(np.int64)
        text = np.searchsorted(ends, np.arange(starts), "right")
        fits = np.arange(starts) + self.length <= ends[text]
        change = np.ones(starts, bool)
        change[1:] = (at[1:] != at[:-1]) | (text[1:] != text[:-1])
        first = np.flatnonzero(change & fits)
        stop = np.flatnonzero(np.append(change[1:] | ~fits[1:], True) & fits)
        return first, stop, g[at[first]]


def _pieces(texts: list[bytes], length: int, piece: int = PIECE) -> Iterator[tuple[np.ndarray, list[tuple[int, int]], np.ndarray]]:
    """Texts laid end to end up to ``piece`` bytes: (bytes, (text, offset of its part) by part, ends). Long texts overlap."""
    held, where, size = [], [], 0
    for i, t in enumerate(texts):
        if len(t) < length:
            continue
        step = piece - length + 1
        for at in range(0, max(1, len(t) - length + 1), step):
            part = t[at : at + piece]
            if size + len(part) > piece and held:
                yield np.frombuffer(b"".join(held), np.uint8), where, np.cumsum([len(h) for h in held])
                held, where, size = [], [], 0
            held.append(part)
            where.append((i, at))
            size += len(part)
    if held:
        yield np.frombuffer(b"".join(held), np.uint8), where, np.cumsum([len(h) for h in held])


def suffix_order(s: np.ndarray) -> np.ndarray:
    """Suffix array of positive integers by the difference cover {1, 2} modulo 3."""
    n = len(s)
    if n < 4:
        return np.array(sorted(range(n), key=lambda i: s[i:].tolist()), np.int64)
    x = np.concatenate([s.astype(np.int64), [0, 0, 0]])
    n0, n1, n2 = (n + 2) // 3, (n + 1) // 3, n // 3
    one = np.arange(1, n + (n % 3 == 1), 3)  # a dummy position when n = 1 modulo 3 keeps the halves apart
    two = np.arange(2, n, 3)
    sample = np.concatenate([one, two])
    top = int(x.max()) + 1
    if top**3 < 1 << 62:
        key = (x[sample] * top + x[sample + 1]) * top + x[sample + 2]
        order = np.argsort(key)
        new = np.concatenate([[True], key[order][1:] != key[order][:-1]])
    else:
        order = np.lexsort((x[sample + 2], x[sample + 1], x[sample]))
        t = np.stack([x[sample], x[sample + 1], x[sample + 2]], 1)[order]
        new = np.concatenate([[True], (t[1:] != t[:-1]).any(1)])
    name = np.empty(len(sample), np.int64)
    name[order] = np.cumsum(new)
    if int(new.sum()) < len(sample):
        sub = suffix_order(name)
        rank_s = np.empty(len(sample), np.int64)
        rank_s[sub] = np.arange(1, len(sample) + 1)
    else:
        rank_s = name
    rank = np.zeros(n + 3, np.int64)
    rank[sample] = rank_s
    rank[n:] = 0
    by_rank = np.argsort(rank_s)
    sample_sorted = sample[by_rank]
    sample_sorted = sample_sorted[sample_sorted < n]
    zero = np.arange(0, n, 3)
    wide = len(sample) + 2
    zero_sorted = zero[np.argsort(x[zero] * wide + rank[zero + 1])]
    # merge: for each remaining suffix, the number of sample suffixes of either kind before it
    s1 = sample_sorted[sample_sorted % 3 == 1]
    s2 = sample_sorted[sample_sorted % 3 == 2]
    k1 = x[s1] * wide + rank[s1 + 1]
    before = np.searchsorted(k1, x[zero_sorted] * wide + rank[zero_sorted + 1])
    lead2 = x[s2] * top + x[s2 + 1]
    lead0 = x[zero_sorted] * top + x[zero_sorted + 1]
    if top * top < (1 << 62) // wide:
        before = before + np.searchsorted(lead2 * wide + rank[s2 + 2], lead0 * wide + rank[zero_sorted + 2])
    else:
        both = np.concatenate([lead2, lead0])
        _, dense = np.unique(both, return_inverse=True)
        before = before + np.searchsorted(dense[: len(s2)] * wide + rank[s2 + 2], dense[len(s2) :] * wide + rank[zero_sorted + 2])
    out = np.empty(n, np.int64)
    spot = np.arange(len(zero_sorted)) + before
    out[spot] = zero_sorted
    free = np.ones(n, bool)
    free[spot] = False
    out[free] = sample_sorted
    assert n0 + n1 + n2 == n
    return out


def repeated_windows(parts: list[bytes], length: int) -> list[np.ndarray]:
    """For each part, whether the window at each start occurs elsewhere among the parts (or in the same one)."""
    size = np.array([len(p) for p in parts])
    start = np.cumsum(size + 1) - size - 1
    s = np.zeros(int(size.sum()) + len(parts), np.int64)
    flat = np.frombuffer(b"".join(p + b"\0" for p in parts), np.uint8)
    s[:] = flat
    s += 1
    s[start + size] = 257 + np.arange(len(parts))  # each separator differs
    order = suffix_order(s)
    stop = np.repeat(start + size, size + 1)
    i, j = order[:-1], order[1:]
    ok = (i + length <= stop[i]) & (j + length <= stop[j])
    i, j = i[ok], j[ok]
    for at in (length - 1, length // 2, length // 4):
        same = flat[i + at] == flat[j + at]
        i, j = i[same], j[same]
    hit = np.zeros(len(s), bool)
    span = np.arange(length)
    for a in range(0, len(i), 4096):
        p, q = i[a : a + 4096], j[a : a + 4096]
        same = (flat[p[:, None] + span] == flat[q[:, None] + span]).all(1)
        hit[p[same]] = True
        hit[q[same]] = True
    return [hit[b : b + max(0, n - length + 1)] for b, n in zip(start, size, strict=True)]


def _long(h: np.ndarray) -> np.ndarray:
    return h.view(np.int64)


def find_slices(keyed: DataFrame, length: int) -> DataFrame:
    """(k1, k2, text) -> the slices of every text: (k1, k2, at, n, times, f, h1, h2); ``times`` equal ones in a row are one record."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        find = Anchors(length)
        for b in batches:
            k1, k2 = b["__k1"].to_numpy(), b["__k2"].to_numpy()
            texts = [("" if t is None else t).encode("utf-8", "surrogatepass") for t in b["__text"]]
            for x, where, ends in _pieces(texts, length):
                first, last, f = find.slices(x, ends)
                if not len(first):
                    continue
                part = np.searchsorted(ends, first, "right")
                begin = np.concatenate([[0], ends])[part]
                own = np.array([w[0] for w in where])[part]
                at = first - begin + np.array([w[1] for w in where])[part]
                raw = x.tobytes()
                h = np.frombuffer(b"".join(xxh3_128_digest(raw[a:z]) for a, z in zip(first.tolist(), (last + length).tolist(), strict=True)), np.int64).reshape(-1, 2)
                new = np.ones(len(first), bool)
                new[1:] = (part[1:] != part[:-1]) | (h[1:] != h[:-1]).any(1)
                i = np.flatnonzero(new)
                times = np.diff(np.append(i, len(first)))
                n = (last - first + 1)[i]
                yield pd.DataFrame({"k1": k1[own[i]], "k2": k2[own[i]], "at": at[i], "n": n.astype(np.int32), "times": times.astype(np.int32), "f": _long(f[i]), "h1": h[i, 0], "h2": h[i, 1]})

    return keyed.mapInPandas(run, "k1 long, k2 long, at long, n int, times int, f long, h1 long, h2 long")


def _blocks(piece: bytes, n: int, f: int, find: Anchors) -> Iterator[tuple[int, int, bytes]]:
    """(group, offset in the slice, bytes) of each block of windows of a slice; equal windows fall into the same group."""
    length, step = find.length, max(1, find.length // 12)
    anchor = int(np.argmin(find.grams(np.frombuffer(piece[:length], np.uint8)) >> np.uint64(find.bits)))
    for j in range((anchor - n + 1) // step, anchor // step + 1):
        last = anchor - j * step  # where the last window of a whole block starts
        lo, hi = max(0, last - step + 1), min(n - 1, last)
        group = xxh3_64_intdigest(piece[last : last - step + 1 + length], (f + j * _ODD) & 0xFFFFFFFFFFFFFFFF)
        yield group - (group >> 63 << 64), lo, piece[lo : hi + length]


def _cut_out(wanted: DataFrame, length: int) -> DataFrame:
    """Rows with a text and its wanted slices -> (f, k1, k2, at, slice), split further where a group has many slices."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        find = None
        for b in batches:
            out: dict[str, list] = {c: [] for c in ("f", "k1", "k2", "at", "slice")}
            for k1, k2, t, want in zip(b["__k1"], b["__k2"], b["__text"], b["want"], strict=True):
                raw = t.encode("utf-8", "surrogatepass")
                for w in want:
                    at, n, f = w["at"], w["n"], w["f"]
                    piece = raw[at : at + n + length - 1]
                    if w["m"] <= MANY:
                        rows = [(f, at, piece)]
                    else:
                        find = find or Anchors(length)
                        rows = [(group, at + lo, block) for group, lo, block in _blocks(piece, n, f, find)]
                    for f2, at2, cut_piece in rows:
                        out["f"].append(f2)
                        out["k1"].append(k1)
                        out["k2"].append(k2)
                        out["at"].append(at2)
                        out["slice"].append(cut_piece)
            yield pd.DataFrame(out)

    return wanted.mapInPandas(run, "f long, k1 long, k2 long, at long, slice binary")


def _sorted_spans(slices: DataFrame, length: int) -> DataFrame:
    """(f, k1, k2, at, slice) -> (k1, k2, lo, hi): bytes covered by windows that repeat within a group."""

    def solve(t: pd.DataFrame) -> pd.DataFrame:
        out = []
        hits = repeated_windows(list(t["slice"]), length)
        for k1, k2, at, hit in zip(t["k1"], t["k2"], t["at"], hits, strict=True):
            edge = np.flatnonzero(np.diff(np.concatenate([[False], hit, [False]]).astype(np.int8)))
            out += [(k1, k2, at + lo, at + hi - 1 + length) for lo, hi in zip(edge[::2], edge[1::2], strict=True)]
        return pd.DataFrame(out, columns=["k1", "k2", "lo", "hi"]).astype("int64")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[pd.DataFrame] = []
        size, before, first = 0, (None, None), None
        for b in batches:
            row = list(zip(b["f"].tolist(), b["slice"].tolist(), strict=True))
            again = np.array([x == y for x, y in zip(row, [before, *row], strict=False)], bool)
            if again.any():  # equal slices repeat as a whole; the first stands for them
                whole = again.copy()
                whole[:-1] |= again[1:]
                t = pd.concat([first, b[whole]]) if again[0] else b[whole]
                yield pd.DataFrame({"k1": t["k1"], "k2": t["k2"], "lo": t["at"], "hi": t["at"] + t["slice"].str.len()}).astype("int64")
            if len(b):
                before, first = row[-1], b.iloc[-1:]
            b = b[~again]
            held.append(b)
            size += int(b["slice"].str.len().sum())
            if size < BATCH:
                continue
            t = pd.concat(held, ignore_index=True)
            f = t["f"].to_numpy()
            weight = np.cumsum(t["slice"].str.len().to_numpy())
            at, whole = 0, int(np.searchsorted(f, f[-1]))  # the last group may go on
            while at < whole:
                to = int(np.searchsorted(weight, (weight[at - 1] if at else 0) + BATCH, "right"))
                to = min(whole, max(at + 1, to))
                to = int(np.searchsorted(f, f[to - 1], "right"))  # whole groups
                yield solve(t.iloc[at:to])
                at = to
            held = [t.iloc[at:]]
            size = int(held[0]["slice"].str.len().sum())
        if held and sum(map(len, held)):
            yield solve(pd.concat(held, ignore_index=True))

    return slices.repartition("f").sortWithinPartitions("f", "slice").mapInPandas(run, "k1 long, k2 long, lo long, hi long")


def covered_spans(keyed: DataFrame, length: int = LENGTH) -> DataFrame:
    """(k1, k2, text) -> (k1, k2, lo, hi): spans of bytes covered by strings of ``length`` bytes that start elsewhere too."""
    same = Window.partitionBy("f", "h1", "h2").orderBy("k1", "k2", "at")
    slices = find_slices(keyed, length).repartition("f")
    marked = slices.withColumn("r", F.row_number().over(same)).withColumn("c", F.sum("times").over(Window.partitionBy("f", "h1", "h2")))
    marked = marked.withColumn("m", F.sum((F.col("r") == 1).cast("long")).over(Window.partitionBy("f")))
    marked = cut(marked.where("c > 1 or m > 1"), "slices")
    whole = marked.where("c > 1").select("k1", "k2", F.col("at").alias("lo"), (F.col("at") + F.col("n") * F.col("times").cast("long") - 1 + length).alias("hi"))
    reps = marked.where("m > 1 and r = 1").groupBy(F.col("k1").alias("__k1"), F.col("k2").alias("__k2")).agg(F.collect_list(F.struct("at", "n", "f", "m")).alias("want"))
    one = keyed.join(reps, ["__k1", "__k2"])
    sorted_ = _sorted_spans(_cut_out(one.select("__k1", "__k2", "__text", "want"), length), length)
    return whole.unionByName(sorted_)


def drop_repeats(docs: DataFrame, length: int = LENGTH, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, n_bytes, n_removed, n_spans, kept): each text without the bytes of strings that start anywhere else too."""
    id_type = docs.schema[id_col].dataType.simpleString()
    # rows with equal id and text are told apart by their number among them
    keys = row_key(F.col(id_col), F.col(text))
    keyed = docs.select(*keys, F.col(id_col).alias("__id"), F.col(text).alias("__text"))
    spans = covered_spans(keyed.select("__k1", "__k2", "__text"), length)
    by_doc = spans.groupBy(F.col("k1").alias("__k1"), F.col("k2").alias("__k2")).agg(F.collect_set(F.struct("lo", "hi")).alias("spans"))
    both = keyed.join(by_doc, ["__k1", "__k2"], "left").select("__id", "__text", F.sort_array("spans").alias("spans"))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            n, gone, runs, kept = [], [], [], []
            for t, spans in zip(b["__text"], b["spans"], strict=True):
                raw = ("" if t is None else t).encode("utf-8", "surrogatepass")
                keep, at, removed, count, reach = [], 0, 0, 0, -1
                for s in spans if spans is not None else ():
                    lo, hi = s["lo"], s["hi"]
                    if lo > reach:
                        keep.append(raw[at:lo])
                        count += 1
                        removed += hi - lo
                        reach = at = hi
                    elif hi > reach:
                        removed += hi - reach
                        reach = at = hi
                keep.append(raw[at:])
                n.append(len(raw))
                gone.append(removed)
                runs.append(count)
                kept.append(b"".join(keep))
            yield pd.DataFrame({"__id": b["__id"], "n_bytes": n, "n_removed": gone, "n_spans": runs, "kept": kept})

    shape = f"__id {id_type}, n_bytes long, n_removed long, n_spans long, kept binary"
    return both.mapInPandas(run, shape).withColumnRenamed("__id", id_col)


def op3_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes covered by a 400-byte string that also starts elsewhere go from every whole text."""
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    return drop_repeats(docs).select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))

