"""Document fingerprints by context-triggered piecewise hashing.

A rolling hash of the last seven bytes cuts the text wherever its value is -1 modulo the block size; each piece gives one
signature character. The block size is a power of two times three, chosen from the length so that about 64 pieces come out,
and halved while too few do. A fingerprint is ``block:signature:signature at twice the block``; two are comparable at equal,
doubled or halved block sizes, by edit distance (insertions and deletions) of the signatures at the common block size.

Defined edge cases: null and empty texts have the fingerprint ``3::``, and count as alike; equal fingerprints have likeness 1;
incomparable block sizes 0; with repeated ids the order is by id, then text; a null id comes last; one row has itself as next.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.ml.feature import Bucketizer
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import load

#: Signature alphabet, smallest block, rolling window, wanted signature length.
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"
MIN_BLOCK, WINDOW, WANTED = 3, 7, 64
_STEP = np.uint32(0x9E3779B1)


def rolling(data: np.ndarray) -> np.ndarray:
    """At each byte a hash of it and the six before it, as 32 bits."""
    x = data.astype(np.uint32) + np.uint32(1)
    h = x.copy()
    power = _STEP
    for i in range(1, min(WINDOW, len(x))):
        h[i:] += x[:-i] * power
        power = np.uint32((int(power) * int(_STEP)) & 0xFFFFFFFF)
    h ^= h >> np.uint32(15)
    h *= np.uint32(0x85EBCA6B)
    h ^= h >> np.uint32(13)
    return h


def _signature(raw: bytes, ends: np.ndarray, most: int) -> str:
    out, at = [], 0
    for e in ends[: most - 1].tolist():
        out.append(ALPHABET[zlib.crc32(raw[at : e + 1]) & 63])
        at = e + 1
    if at < len(raw):
        out.append(ALPHABET[zlib.crc32(raw[at:]) & 63])
    return "".join(out)


def fingerprint(text: str | None) -> str:
    raw = (text or "").encode("utf-8", "surrogatepass")
    if not raw:
        return f"{MIN_BLOCK}::"
    h = rolling(np.frombuffer(raw, np.uint8))
    level = max(0, int(np.ceil(np.log2(max(1.0, len(raw) / (MIN_BLOCK * WANTED))))))
    triple = np.nonzero(h % np.uint32(MIN_BLOCK) == MIN_BLOCK - 1)[0]  # cuts of every block size are among these
    rest = h[triple] // np.uint32(MIN_BLOCK)
    while True:
        mask = np.uint32((1 << level) - 1)
        ends = triple[(rest & mask) == mask]
        if level == 0 or len(ends) >= WANTED // 2 - 1:
            break
        level -= 1
    twice = np.uint32((1 << (level + 1)) - 1)
    return f"{MIN_BLOCK << level}:{_signature(raw, ends, WANTED)}:{_signature(raw, triple[(rest & twice) == twice], WANTED // 2)}"


def common_length(a: str, b: str) -> int:
    """Length of the longest common subsequence, bit-parallel."""
    at: dict[str, int] = {}
    for i, c in enumerate(a):
        at[c] = at.get(c, 0) | 1 << i
    full = (1 << len(a)) - 1
    v = full
    for c in b:
        u = v & at.get(c, 0)
        v = ((v + u) | (v - u)) & full
    return len(a) - v.bit_count()


def _alike(a: str, b: str, gram: int = 4) -> float:
    """1 - edit distance / total length; long signatures without a common run count as unlike."""
    if not a or not b:
        return 0.0
    if len(a) >= 2 * gram and len(b) >= 2 * gram:
        runs = {a[i : i + gram] for i in range(len(a) - gram + 1)}
        if not any(b[i : i + gram] in runs for i in range(len(b) - gram + 1)):
            return 0.0
    return 2.0 * common_length(a, b) / (len(a) + len(b))


def likeness(x: str, y: str) -> float:
    if x == y:
        return 1.0
    bx, x1, x2 = x.split(":")
    by, y1, y2 = y.split(":")
    bx, by = int(bx), int(by)
    if bx == by:
        return max(_alike(x1, y1), _alike(x2, y2))
    if bx == 2 * by:
        return _alike(x1, y2)
    if by == 2 * bx:
        return _alike(x2, y1)
    return 0.0


def _in_order(docs: DataFrame, id_col: str, text: str, part_rows: int, most_parts: int = 20_000) -> DataFrame:
    """Rows by descending id in ranges of about ``part_rows``; each range ends with a guest, the first row of the next range.

    Ranges come from quantiles of the ids; the driver holds one id for each range, ``most_parts`` at most. Texts are shuffled
    once.
    """
    ids = docs.select(F.col(id_col).cast("double").alias("__id"))
    n = ids.count()
    parts = min(most_parts, max(1, -(-n // part_rows)))
    cuts = sorted(set(ids.approxQuantile("__id", [i / parts for i in range(1, parts)], 0.2 / parts))) if parts > 1 else []
    rows = docs.select(F.col(id_col).alias("__id"), F.col(text).alias("__text"), F.col(id_col).cast("double").alias("__x"))
    if cuts:
        # a binary search in the JVM
        rows = Bucketizer(splits=[-float("inf"), *cuts, float("inf")], inputCol="__x", outputCol="__b", handleInvalid="keep").transform(rows)
        rows = rows.withColumn("span", F.when(F.col("__x").isNull(), F.lit(-1)).otherwise(F.col("__b").cast("int")))
    else:
        rows = rows.withColumn("span", F.when(F.col("__x").isNull(), F.lit(-1)).otherwise(F.lit(0)))
    rows = rows.select("__id", "__text", "span")
    tops = {r["span"]: r["top"] for r in rows.groupBy("span").agg(F.max("__id").alias("top")).collect()}
    order = sorted(tops, reverse=True)
    closes = [(s, tops[s], order[i - 1]) for i, s in enumerate(order)]  # the range that each range's first row closes
    first = docs.sparkSession.createDataFrame(closes, f"span int, top {docs.schema[id_col].dataType.simpleString()}, closes int")
    match = (rows["span"] == first["span"]) & rows["__id"].eqNullSafe(first["top"])
    guests = rows.join(F.broadcast(first), match).select("__id", "__text", F.col("closes").alias("span"), F.lit(True).alias("guest"))
    every = rows.withColumn("guest", F.lit(False)).unionByName(guests)
    at = F.lit(order[0] if order else 0) - F.col("span")  # one range for each partition
    wide = (order[0] - order[-1] + 1) if order else 1
    return every.withColumn("__at", at.cast("int")).repartitionById(max(1, wide), "__at").drop("__at").sortWithinPartitions("span", "guest", F.desc_nulls_last("__id"), "__text")


def fingerprint_edits(docs: DataFrame, id_col: str = "doc_id", text: str = "text", part_rows: int = 4000) -> DataFrame:
    """Fingerprints of each text, of its edit (last third replaced by the next text's start), and their likeness."""
    id_type = docs.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held = None  # (id, text, fingerprint, span) that waits for its next text

        def close(row, nxt: str, print_next: str):
            i, t, fp, _ = row
            third = len(t) // 3
            edited = t[: len(t) - third] + nxt[:third]
            fe = fingerprint(edited)
            sha = hashlib.sha256(edited.encode("utf-8", "surrogatepass")).hexdigest()
            return (i, len(t), sha, fp, fe, likeness(fp, fe), likeness(fp, print_next))

        names = ["__id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
        for b in batches:
            out = []
            for i, t, s, guest in zip(b["__id"].array, b["__text"], b["span"], b["guest"], strict=True):
                t = "" if t is None else t
                if guest and (held is None or held[3] != s):
                    continue  # repeated ids: one guest closes the range
                fp = fingerprint(t)
                if held is not None:
                    assert held[3] == s, "a range has no guest"
                    out.append(close(held, t, fp))
                held = None if guest else (i, t, fp, s)
            if out:
                yield pd.DataFrame(out, columns=names).astype({"__id": b["__id"].dtype})
        assert held is None, "a range has no guest"

    shape = f"__id {id_type}, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
    return _in_order(docs, id_col, text, part_rows).mapInPandas(run, shape).withColumnRenamed("__id", id_col)


def op7_context_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprints of every whole text and of its edited text, and their likeness."""
    return fingerprint_edits(load(spark, sf_dir, "documents").select("doc_id", "text"))
