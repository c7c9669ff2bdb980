"""Mixing sources to target weights with soft membership.

A classifier fitted on the labelled table gives each document posteriors over domains. Document rates r >= 0 are fitted so
that the expected tokens of each domain, the sum of r * tokens * posterior, match targets: least squares by a projected gradient
scaled by the gram of the posteriors, starting from rate 1, until the targets are met. A rate depends on the posteriors only, so documents with equal (rounded) posteriors are summed first and the gradient runs over those sums, distributed.

Defined edge cases: null and empty texts have 0 tokens, the prior as posterior and a rate like others; documents without a
label are scored like the rest; labels that are null are not learned from; with no labels every document has one domain and
rate as the targets ask; null ids and repeated rows keep a row each; extra columns are ignored.
"""

from __future__ import annotations

import warnings
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .bytescan import Scanner, blocks
from .common import broadcasts_end, cut, load, packed, row_key, share
from .language_id import Table

#: Fixed bound of the labelled sample.
SAMPLE_ROWS = 8000
#: Words kept as features for each domain, and documents of the sample that must hold one.
FEATURES, LEAST_DOCS = 1500, 4


def _dense(raw: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Shares of upper case, digits, symbols and non-ASCII bytes, and log length, of each text in a block."""
    size = np.diff(np.append(starts, len(raw)))
    kind = [(raw >= 65) & (raw <= 90), (raw >= 48) & (raw <= 57), ((raw > 32) & (raw < 48)) | ((raw > 57) & (raw < 65)) | ((raw > 90) & (raw < 97)) | (raw > 122) & (raw < 128), raw >= 128]
    total = [np.add.reduceat(np.append(k, False).astype(np.int64), starts) * (size > 0) for k in kind]
    share = np.stack(total, 1) / np.maximum(size, 1)[:, None]
    return np.concatenate([share, np.log1p(size)[:, None] / 10, np.ones((len(size), 1))], 1)


class SoftClassifier:
    """Softmax regression on the presence counts of telling words and a few shares of characters."""

    def __init__(self, texts: list[str], labels: list[str], rounds: int = 300, rate: float = 0.5, ridge: float = 2e-5):
        self.domains = sorted(set(labels)) or ["all"]
        k = len(self.domains)
        y = np.array([self.domains.index(v) for v in labels], np.int64)
        self.words = np.zeros(0, np.uint64)
        self.bias_like = None
        if k == 1:
            self.weights = np.zeros((7, 1))
            self.table = Table(self.words, np.zeros((0, 1)))
            return
        owner, h = self._tokens(texts)
        pair = np.unique(np.stack([h, owner.astype(np.uint64)], 1), axis=0)
        word, at = np.unique(pair[:, 0], return_inverse=True)
        seen = np.zeros((len(word), k))
        np.add.at(seen, (at, y[pair[:, 1].astype(np.int64)]), 1)
        n = np.bincount(y, minlength=k)
        df = seen.sum(1)
        expect = df[:, None] * n[None, :] / n.sum()
        z = np.where(df[:, None] >= LEAST_DOCS, (seen - expect) / np.sqrt(expect + 0.5), 0)
        chosen = np.unique(np.concatenate([np.argsort(-z[:, j], kind="stable")[:FEATURES] for j in range(k)]))
        chosen = chosen[np.abs(z[chosen]).max(1) > 3.0]
        self.words = word[chosen]
        self.table = Table(self.words, np.zeros((0, 1)))
        rows, cols, vals = self._matrix(texts)
        m = len(self.words) + 7
        dense = self._all_dense(texts, owner, h)
        w = np.zeros((m, k))
        target = np.eye(k)[y]
        # Adam on the full sample: small and deterministic
        m1, m2 = np.zeros_like(w), np.zeros_like(w)
        for t in range(1, rounds + 1):
            s = dense @ w[-7:]
            for j in range(k):
                s[:, j] += np.bincount(rows, vals * w[cols, j], len(y))
            p = np.exp(s - s.max(1, keepdims=True))
            p /= p.sum(1, keepdims=True)
            g = (p - target) / len(y)
            grad = ridge * w
            for j in range(k):
                grad[:-7, j] += np.bincount(cols, vals * g[rows, j], m - 7)
            grad[-7:] += dense.T @ g
            m1 = 0.9 * m1 + 0.1 * grad
            m2 = 0.99 * m2 + 0.01 * grad**2
            w -= rate * 0.2 * (m1 / (1 - 0.9**t)) / (np.sqrt(m2 / (1 - 0.99**t)) + 1e-8)
        self.weights = w

    @staticmethod
    def _tokens(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        owner, hashes, scan = [np.zeros(0, np.int64)], [np.zeros(0, np.uint64)], Scanner()
        for raw, first in blocks(texts):
            start, h = scan.words(raw)
            owner.append(first[np.searchsorted(first[:, 1], start, "right") - 1, 0])
            hashes.append(h)
        return np.concatenate(owner), np.concatenate(hashes)

    def _count(self, owner: np.ndarray, h: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        col = self.table.find(h)
        owner, col = owner[col >= 0], col[col >= 0]
        key, n = np.unique(owner * (len(self.words) + 1) + col, return_counts=True)
        return key // (len(self.words) + 1), key % (len(self.words) + 1), np.log1p(n)

    def _matrix(self, texts: list[str]):
        return self._count(*self._tokens(texts))

    @staticmethod
    def _all_dense(texts: list[str | None], owner: np.ndarray, h: np.ndarray) -> np.ndarray:
        out, size = np.zeros((len(texts), 6)), np.zeros(len(texts))
        for raw, first in blocks(texts):
            part, n = _dense(raw, first[:, 1]), np.diff(np.append(first[:, 1], len(raw) + 1))
            np.add.at(out, first[:, 0], part * n[:, None])  # a text cut into blocks: the mean over its pieces
            np.add.at(size, first[:, 0], n)
        again = owner[1:][(h[1:] == h[:-1]) & (owner[1:] == owner[:-1])]  # words that repeat the one before
        words = np.maximum(np.bincount(owner, minlength=len(texts)), 1)
        return np.concatenate([out / np.maximum(size, 1)[:, None], (np.bincount(again, minlength=len(texts)) / words)[:, None]], 1)

    def posteriors(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """(words of each text, posteriors)."""
        owner, h = self._tokens(texts)
        n = np.bincount(owner, minlength=len(texts))
        s = self._all_dense(texts, owner, h) @ self.weights[-7:]
        if len(self.words):
            rows, cols, vals = self._count(owner, h)
            for j in range(len(self.domains)):
                s[:, j] += np.bincount(rows, vals * self.weights[cols, j], len(texts))
        p = np.exp(s - s.max(1, keepdims=True))
        return n, p / p.sum(1, keepdims=True)


def fit_classifier(docs: DataFrame, labels: DataFrame, domain: Column, rows: int = SAMPLE_ROWS, id_col: str = "doc_id", text: str = "text") -> SoftClassifier:
    """Fit on at most ``rows`` labelled documents, chosen by hash of the id. ``domain`` is over the labels' columns."""
    some = labels.select(F.col(id_col).alias("__i"), domain.alias("__d")).where("__d is not null and __i is not null")
    some = some.withColumn("__h", F.xxhash64(F.lit(37), "__i")).orderBy("__h", "__i", "__d").limit(rows)
    held = docs.where(F.col(text).isNotNull()).select(F.col(id_col).alias("__i"), F.col(text).alias("t"))
    got = held.join(F.broadcast(some), "__i").select("__h", "__d", "t")
    sample = sorted((r["__h"], r["__d"], r["t"]) for r in got.toLocalIterator())
    return SoftClassifier([s[2] for s in sample], [s[1] for s in sample])


def score(docs: DataFrame, model: SoftClassifier, id_col: str = "doc_id", text: str = "text", digits: int = 3) -> DataFrame:
    """(id, n_tokens, p_0.., ) posteriors rounded to ``digits``."""
    id_type = docs.schema[id_col].dataType.simpleString()
    shared = share(docs.sparkSession, model)
    k = len(model.domains)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        m = shared()
        for b in batches:
            n, p = m.posteriors(list(b["__text"]))
            yield pd.DataFrame({"__id": b["__id"], "n_tokens": n, **{f"p_{j}": np.round(p[:, j], digits) for j in range(k)}})

    shape = f"__id {id_type}, n_tokens long, " + ", ".join(f"p_{j} double" for j in range(k))
    rows = docs.select(F.col(id_col).alias("__id"), F.col(text).alias("__text"))
    return rows.mapInPandas(run, shape).withColumnRenamed("__id", id_col)


def fit_rates(scored: DataFrame, targets: list[float], rounds: int = 200, tolerance: float = 1e-3) -> tuple[DataFrame, list[float], list[float]]:
    """Rates by posteriors: (p_0.., rate), with the domain tokens reached and wanted.

    ``targets``: wanted tokens of each domain. The rates r >= 0 nearest to 1, in least squares by tokens, under which the domains
    meet their targets: r = max(0, 1 - sum of push_j p_j), by a projected gradient on the k pushes scaled by the gram of the groups
    whose rate is above zero (Newton's step, halved while it does not pay). Each round is one distributed sum of k * k + k + 1
    numbers. Ends when all domains are within ``tolerance`` of all wanted tokens, or when no step helps; then no rates reach the
    targets, the ones returned are the nearest, and a warning says what they reach.
    """
    k = len(targets)
    ps = [f"p_{j}" for j in range(k)]
    now = cut(scored.groupBy(*ps).agg(F.sum("n_tokens").cast("double").alias("n")), "posteriors")
    wanted = np.array(targets, float)

    def rate(push: np.ndarray) -> Column:
        return F.greatest(F.lit(0.0), F.lit(1.0) - sum((F.col(p) * F.lit(float(v)) for p, v in zip(ps, push, strict=True)), F.lit(0.0)))

    def sums(push: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
        r, live = rate(push), (rate(push) > 0).cast("double")
        grid = [F.sum(F.col("n") * live * F.col(ps[i]) * F.col(ps[j])) for i in range(k) for j in range(k)]
        got = [x or 0.0 for x in now.agg(*[F.sum(F.col("n") * r * F.col(p)) for p in ps], *grid, F.sum(F.col("n") * r * r / 2)).first()]
        return np.array(got[:k]), np.array(got[k:-1]).reshape(k, k), got[-1]

    push = np.zeros(k)
    reached, gram, half = sums(push)
    soft = np.diag(np.maximum(reached, 1.0)) * 1e-7  # keeps the pushes finite where targets cannot be reached
    goal = half
    close = lambda x: np.abs(x - wanted).max() <= tolerance * max(wanted.sum(), 1.0)
    done = 0
    while done < rounds and not close(reached):
        slope = wanted - reached + soft @ push
        step = -np.linalg.solve(gram + soft, slope)
        size = 1.0
        while done < rounds:
            done += 1
            there = push + size * step
            got = sums(there)
            value = got[2] + there @ wanted + there @ soft @ there / 2
            if value <= goal + 1e-4 * size * (slope @ step):
                break
            size /= 2
            if size < 1e-6:
                break
        if size < 1e-6 or not value < goal:
            break
        push, reached, gram, goal = there, got[0], got[1], value
    if not close(reached):
        warnings.warn(f"rates do not meet their targets: tokens reached {reached.tolist()}, wanted {wanted.tolist()}", stacklevel=2)
    return cut(now.select(*ps, rate(push).alias("rate")), "rates"), reached.tolist(), wanted.tolist()


def mix(
    docs: DataFrame, labels: DataFrame, domain: Column, weights: dict[str, float] | None, id_col: str = "doc_id", text: str = "text",
    share: float = 1.0, keep_others: bool = False, row_col: str | None = None,
) -> DataFrame:
    """(id, n_tokens, posteriors, rate, copies): documents at rates that bring domains to ``weights``.

    ``weights``: share of tokens for each domain, summing to 1 over those named; unnamed domains share what is left by size;
    None keeps the natural shares. ``share``: wanted tokens as a share of all. ``keep_others``: unnamed domains keep their natural
    tokens instead. A target is never below the domain's floor, the tokens that documents of other domains carry there by
    uncertainty: no rates could reach less without dropping those too. ``copies``: the rate rounded up or down by a hash of the
    id, with the rate as its expectation. ``row_col``: column that names a row, if not the id.
    """
    model = fit_classifier(docs, labels, domain, id_col=id_col, text=text)
    row_col = row_col or id_col
    scored = cut(score(docs, model, row_col, text), "scored")
    names = model.domains
    p = [F.col(f"p_{j}") for j in range(len(names))]
    most = F.greatest(*p) if len(p) > 1 else p[0]
    sums = scored.agg(*[F.sum(F.col("n_tokens") * x) for x in p], *[F.sum(F.when(x < most, F.col("n_tokens") * x).otherwise(0.0)) for x in p]).first()
    natural, floor = (np.array([x or 0.0 for x in part]) for part in (sums[: len(names)], sums[len(names) :]))
    given = weights or {}
    if keep_others:
        targets = np.array([given[d] * natural.sum() if d in given else n for d, n in zip(names, natural, strict=True)])
    else:
        rest = natural * [d not in given for d in names]
        left = max(0.0, 1 - sum(given.get(d, 0.0) for d in names))
        targets = natural.sum() * share * (np.array([given.get(d, 0.0) for d in names]) + rest / max(rest.sum(), 1e-12) * left)
    rates, _, _ = fit_rates(scored, np.maximum(targets, floor).tolist())
    ps = [f"p_{j}" for j in range(len(names))]
    out = scored.join(rates, ps)
    chance = F.pmod(F.xxhash64(F.lit(41), row_col), F.lit(1 << 30)) / F.lit(float(1 << 30))
    named = F.map_from_arrays(F.array(*map(F.lit, names)), F.array(*map(F.col, ps)))
    return out.select(row_col, "n_tokens", named.alias("posteriors"), "rate", F.floor(F.col("rate") + chance).cast("long").alias("copies"))


def drop_by_rate(docs: DataFrame, labels: DataFrame, domain: Column, unwanted: tuple[str, ...] = ("toxic",), least: float = 0.5) -> DataFrame:
    """Documents at rates that bring the unwanted domains to their floor; those whose rate falls under ``least`` go."""
    row = F.concat_ws(":", *row_key(F.col("doc_id"), F.col("text"))).alias("__row")
    with broadcasts_end():
        rates = mix(docs.select("doc_id", "text", row), labels, domain, dict.fromkeys(unwanted, 0.0), keep_others=True, row_col="__row")
        gone = cut(rates.where(F.col("rate") < least).select("__row").distinct(), "gone")
    return packed(docs, row).join(gone, "__row", "left_anti").select("__doc.*")


def label_domain() -> Column:
    """Domain of a labelled row: toxic, else noisy (quality 0) or plain."""
    return F.when(F.col("toxic") == 1, "toxic").when(F.col("quality") == 0, "noisy").when(F.col("quality") == 1, "plain")


def toxic_domain() -> Column:
    """Domain of a labelled row: toxic or fit."""
    return F.when(F.col("toxic") == 1, "toxic").when(F.col("toxic") == 0, "fit")


def op1_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rates that bring plain text to 85 % of the tokens, noisy to 15 % and toxic to none."""
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    labels = load(spark, sf_dir, "labels").select("doc_id", "quality", "toxic")
    out = mix(docs, labels, label_domain(), {"plain": 0.85, "noisy": 0.15, "toxic": 0.0}, share=0.9)
    p = F.col("posteriors")
    return out.select("doc_id", "n_tokens", p["plain"].alias("p_plain"), p["noisy"].alias("p_noisy"), p["toxic"].alias("p_toxic"), "rate", "copies")
