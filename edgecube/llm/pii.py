"""PII by candidate gradient boosting: base patterns stay, generators propose more, boosted trees and thresholds choose.

Base spans come from fixed patterns (email, ip, card, phone) and always stay. High-recall generators then propose overlapping
candidates that the base patterns miss: obfuscated addresses, local phone numbers, id numbers, bank accounts, address-like
IPv6, keys and tokens, spaced digit runs. Gradient-boosted trees score each candidate from its format and its context. They
are trained here on a bounded sample of texts: base spans of the sample, written in the generators' looser formats, are the
positives; candidates that the generators find in the same texts outside base spans, and corrupted formats, the negatives.
A threshold for each kind is calibrated on held-back examples to a wanted precision. Chosen candidates that do not overlap a
base span are added, best score first.

Defined edge cases: null and empty texts have no span; the same text always gives the same spans; repeated rows keep a row
each; texts of any length are read whole; with no training text no span is added.
"""

from __future__ import annotations

import hashlib
import ipaddress
import math
import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import load, share

BASE = ("email", "ip", "card", "phone")
MORE = ("bank", "id", "key", "name_at", "phone_local", "ipv6")
#: Fixed bound of the training sample.
SAMPLE_ROWS = 2000

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_MAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"[0-9]+(?:\.[0-9]+)(?:\.[0-9]+)(?:\.[0-9]+)")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")

#: Generators: kind, pattern, and a substring without which the pattern cannot match ("" for a digit).
GENERATORS = (
    ("name_at", re.compile(r"[A-Za-z0-9._%+-]{1,64}[ ]?(?:\(at\)|\[at\]|\{at\}|<at>| AT )[ ]?[A-Za-z0-9-]{1,63}(?:[ ]?(?:\.|\(dot\)|\[dot\]| DOT )[ ]?[A-Za-z0-9-]{2,63}){1,4}"), ("at)", "at]", "at}", "at>", " AT ")),
    ("phone_local", re.compile(r"(?<![\w+.-])(?:\([0-9]{2,5}\)[ -]?|0[0-9]{1,4}[ /-]|[0-9]{3}[ .-])[0-9]{3,4}[ .-]?[0-9]{3,4}(?![\w.-]?[0-9])"), ()),
    ("id", re.compile(r"(?<![\w-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![\w-])"), ("-",)),
    ("bank", re.compile(r"(?<!\w)[A-Z]{2}[0-9]{2}(?:[ ]?[A-Z0-9]{4}){2,7}(?:[ ]?[A-Z0-9]{1,4})?(?!\w)"), ()),
    ("ipv6", re.compile(r"(?<![\w:])(?:[0-9A-Fa-f]{0,4}:){2,7}[0-9A-Fa-f]{1,4}(?![\w:])"), (":",)),
    ("key", re.compile(r"(?<![\w+/-])[A-Za-z0-9_+/-]{20,128}={0,2}(?![\w+/-])"), ()),
)


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else d * 2 - 9 * (d > 4)
    return total % 10 == 0


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the fixed patterns: leftmost, non-overlapping per kind, failing matches dropped."""
    out, at, free = [], text.find("@"), 0
    while at >= 0:
        start = at
        while start > free and text[start - 1] in _LOCAL:
            start -= 1
        if start < at and (m := _MAIL.match(text, start)):
            out.append((start, m.end(), "email"))
            free = m.end()
        at = text.find("@", max(at + 1, free))
    for m in _IP.finditer(text):
        if all(len(p.lstrip("0")) <= 3 and int(p) <= 255 for p in m.group().split(".")):
            out.append((*m.span(), "ip"))
    for m in _CARD.finditer(text):
        if 12 <= m.end() - m.start() and 12 <= len(d := m.group().replace(" ", "").replace("-", "")) <= 19 and luhn(d):
            out.append((*m.span(), "card"))
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 9 <= sum(c.isdigit() for c in m.group()) <= 15:
                out.append((*m.span(), "phone"))
    return sorted(out, key=lambda x: (x[0], BASE.index(x[2])))


_DIGIT = re.compile("[0-9]")


def candidates(text: str) -> list[tuple[int, int, str]]:
    """Overlapping proposals of all generators."""
    out = []
    digit = _DIGIT.search(text) is not None
    for kind, pattern, needs in GENERATORS:
        if kind == "name_at" and not any(n in text for n in needs):
            continue
        if kind != "name_at" and (not digit or not (not needs or any(n in text for n in needs))):
            continue
        out += [(*m.span(), kind) for m in pattern.finditer(text)]
    return out


_CUES = (
    re.compile(r"e-?mail|contact|write|reach|mail|correo|courriel", re.I),
    re.compile(r"phone|tel|call|fax|mobile|handy|móvil|teléfono|téléphone", re.I),
    re.compile(r"iban|account|bank|konto|compte|cuenta", re.I),
    re.compile(r"ssn|social|passport|licen[cs]e no|id\b|nummer|número|numéro", re.I),
    re.compile(r"token|secret|key|password|passwd|bearer|credential|api", re.I),
    re.compile(r"server|host|address|ip\b|login|from", re.I),
)


def _entropy(s: str) -> float:
    _, c = np.unique(list(s), return_counts=True)
    p = c / c.sum()
    return float(-(p * np.log2(p)).sum())


def _mod97(s: str) -> bool:
    try:
        turned = s[4:] + s[:4]
        return int("".join(str(int(c, 36)) for c in turned)) % 97 == 1
    except ValueError:
        return False


def features(text: str, span: tuple[int, int, str]) -> list[float]:
    """Format and context of a candidate."""
    a, b, kind = span
    s = text[a:b]
    before = text[max(0, a - 40) : a]
    n = len(s)
    digits = sum(c.isdigit() for c in s)
    upper = sum(c.isupper() for c in s)
    letters = sum(c.isalpha() for c in s)
    compact = re.sub(r"[\s-]", "", s)
    v6 = 0.0
    if kind == "ipv6":
        try:
            ipaddress.ip_address(s)
            v6 = 1.0
        except ValueError:
            v6 = 0.0
    return [
        float(MORE.index(kind)),
        float(n),
        digits / n,
        upper / n,
        letters / n,
        _entropy(s),
        float(sum(not c.isalnum() for c in s)),
        float(_mod97(compact)) if kind == "bank" else 0.0,
        v6,
        float(luhn(re.sub(r"\D", "", s))) if digits > 9 else 0.0,
        *[float(c.search(before) is not None) for c in _CUES],
        float(before.rstrip()[-1:] in ("=", ":", '"', "'")),
        float(a == 0 or text[a - 1].isspace() or text[a - 1] in "\"'(<[="),
        float(sum(x.isdigit() != y.isdigit() for x, y in zip(s, s[1:], strict=False))),
    ]


class Boosted:
    """Gradient-boosted regression trees of depth two on the logistic loss, split on quantile edges."""

    def __init__(self, rounds: int = 40, rate: float = 0.2, edges: int = 16):
        self.rounds, self.rate, self.edges = rounds, rate, edges
        self.bias, self.trees = 0.0, []

    def _split(self, x: np.ndarray, g: np.ndarray, h: np.ndarray):
        best, base = (0.0, None), g.sum() ** 2 / (h.sum() + 1.0)
        for j in range(x.shape[1]):
            for e in np.unique(np.quantile(x[:, j], np.linspace(0, 1, self.edges + 1)[:-1])):
                low = x[:, j] <= e
                gl, hl = g[low].sum(), h[low].sum()
                gain = gl**2 / (hl + 1.0) + (g.sum() - gl) ** 2 / (h.sum() - hl + 1.0) - base
                if gain > best[0] + 1e-9:
                    best = (gain, (j, float(e)))
        return best[1]

    def _grow(self, x, g, h, depth):
        cut = self._split(x, g, h) if depth and len(g) > 8 else None
        if cut is None:
            return float(g.sum() / (h.sum() + 1.0)) * self.rate if len(g) else 0.0
        low = x[:, cut[0]] <= cut[1]
        return (*cut, self._grow(x[low], g[low], h[low], depth - 1), self._grow(x[~low], g[~low], h[~low], depth - 1))

    def fit(self, x: np.ndarray, y: np.ndarray) -> Boosted:
        p = min(max(y.mean(), 1e-3), 1 - 1e-3)
        self.bias = math.log(p / (1 - p))
        f = np.full(len(y), self.bias)
        for _ in range(self.rounds):
            q = 1 / (1 + np.exp(-f))
            tree = self._grow(x, y - q, q * (1 - q), 2)
            self.trees.append(tree)
            f += np.array([self._leaf(tree, r) for r in x])
        return self

    @staticmethod
    def _leaf(tree, row) -> float:
        while isinstance(tree, tuple):
            tree = tree[2] if row[tree[0]] <= tree[1] else tree[3]
        return tree

    def score(self, row: list[float]) -> float:
        return 1 / (1 + math.exp(-(self.bias + sum(self._leaf(t, row) for t in self.trees))))


def _looser(kind: str, s: str, rng: np.random.Generator) -> str:
    """A base span written in one of the generators' formats."""
    d = re.sub(r"\D", "", s)
    if kind == "email":
        return s.replace("@", [" (at) ", "(at)", " [at] ", "[at]"][rng.integers(4)]).replace(".", [".", "[dot]", "(dot)"][rng.integers(3)])
    if kind == "phone":
        d = d[-10:].rjust(10, "2")
        return [f"({d[:3]}) {d[3:6]}-{d[6:]}", f"{d[:3]}-{d[3:6]}-{d[6:]}", f"0{d[:3]} {d[3:6]}{d[6:]}"][rng.integers(3)]
    if kind == "card":
        body = "GB00" + d[:16].rjust(16, "0")
        check = 98 - int("".join(str(int(c, 36)) for c in body[4:] + body[:4])) % 97
        if rng.integers(2):
            return f"GB{check:02d}{body[4:]}"
        return f"{d[:3]}-{d[3:5]}-{d[5:9]}"
    return ":".join(f"{int(rng.integers(1, 65536)):x}" for _ in range(8))


def train(texts: list[str], seed: int = 42, precision: float = 0.98) -> tuple[Boosted, dict[str, float]] | None:
    """Boosted trees and a threshold for each kind, from a bounded sample of texts."""
    rng = np.random.default_rng(seed)
    x, y, kinds = [], [], []
    cues = {"email": ["email ", "contact: "], "phone": ["call ", "tel: "], "card": ["account ", "id "], "ip": ["host ", "address "]}
    for t in texts:
        base = base_spans(t)
        taken = [(a, b) for a, b, _ in base]
        for a, b, kind in base:
            loose = _looser(kind, t[a:b], rng)
            cue = cues[kind][rng.integers(2)] if rng.integers(2) else ""
            made = f"{t[max(0, a - 40) : a]} {cue}{loose} {t[b : b + 20]}"
            lo = made.index(loose)
            for c in candidates(made):
                hit = c[0] >= lo - 1 and c[1] <= lo + len(loose) + 1 and c[1] - c[0] >= 0.8 * len(loose)
                x.append(features(made, c))
                y.append(float(hit))
                kinds.append(c[2])
        for c in candidates(t):
            if any(c[0] < e and s < c[1] for s, e in taken):
                continue
            secret = c[2] == "key" and re.search(r"(?:token|secret|key|passw\w*|bearer)\W{0,4}$", t[max(0, c[0] - 14) : c[0]], re.I) is not None
            x.append(features(t, c))
            y.append(float(secret))
            kinds.append(c[2])
        # corrupted formats: plain long words and numbers in running text are not personal
        for w in re.findall(r"\w{20,}", t)[:3]:
            made = f"{w} {rng.integers(1000, 99999)}-{rng.integers(10, 99)}-{rng.integers(1000, 9999)} {w}"
            for c in candidates(made):
                x.append(features(made, c))
                y.append(0.0)
                kinds.append(c[2])
    if not x or min(y) == max(y):
        return None
    xs, ys, ks = np.array(x), np.array(y), np.array(kinds)
    if len(ys) > 8000:
        some = rng.permutation(len(ys))[:8000]
        xs, ys, ks = xs[some], ys[some], ks[some]
    back = rng.random(len(ys)) < 0.3
    model = Boosted().fit(xs[~back], ys[~back])
    limits = {}
    for kind in MORE:
        own = back & (ks == kind)
        pairs = sorted(((model.score(r), v) for r, v in zip(xs[own], ys[own], strict=True)), reverse=True)
        good, limit = 0.0, 1.1
        for i, (s, v) in enumerate(pairs, 1):
            good += v
            if good / i >= precision and (i == len(pairs) or pairs[i][0] < s):
                limit = s
        limits[kind] = limit
    return model, limits


def all_spans(text: str, fitted) -> tuple[list[tuple[int, int, str]], list[tuple[int, int, str]]]:
    """(base spans, base and added spans)."""
    base = base_spans(text)
    if fitted is None:
        return base, base
    model, limits = fitted
    scored = [(model.score(features(text, c)), c) for c in candidates(text) if not any(c[0] < e and s < c[1] for s, e, _ in base)]
    more: list[tuple[int, int, str]] = []
    for score, c in sorted(scored, key=lambda v: (-v[0], v[1])):
        if score >= limits[c[2]] and not any(c[0] < e and s < c[1] for s, e, _ in more):
            more.append(c)
    rank = {k: i for i, k in enumerate(BASE + MORE)}
    return base, sorted(base + more, key=lambda v: (v[0], rank[v[2]]))


def joined(spans: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in spans)


def redact(text: str | None, spans: list[tuple[int, int, str]]) -> str | None:
    """The text with each span replaced by its kind in angle brackets; overlapping spans go together."""
    if text is None:
        return None
    out, at = [], 0
    for a, b, k in spans:
        if a >= at:
            out.append(text[at:a] + f"<{k}>")
        at = max(at, b)
    return "".join(out) + text[at:]


def fit(docs: DataFrame, rows: int = SAMPLE_ROWS, id_col: str = "doc_id", text: str = "text"):
    """Train on at most ``rows`` texts that have an @ or a digit, chosen by hash of the id."""
    some = docs.where(F.col(text).rlike("[0-9]{3}|@")).select(id_col, F.xxhash64(F.lit(31), id_col).alias("h")).orderBy("h", id_col).limit(rows)
    picked = docs.join(F.broadcast(some.select(F.col(id_col).alias("__i"))), docs[id_col] == F.col("__i"), "left_semi")
    around = F.regexp_extract_all(F.col(text), F.lit("(?s)(.{0,60}(?:[0-9]{3}|@).{0,120})"), F.lit(1))
    windows = [w for r in picked.select(around.alias("w")).toLocalIterator() for w in r["w"][:20]]
    return train(sorted(windows)[: 10 * rows])


def find_pii(docs: DataFrame, fitted, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, counts of base spans, base_sha256, spans, redacted)."""
    id_type = docs.schema[id_col].dataType.simpleString()
    shared = share(docs.sparkSession, fitted)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        f = shared()
        for b in batches:
            cols: dict[str, list] = {f"n_{k}": [] for k in BASE} | {"base_sha256": [], "spans": [], "redacted": []}
            for t in b["__text"]:
                base, every = all_spans(t or "", f)
                for k in BASE:
                    cols[f"n_{k}"].append(sum(s[2] == k for s in base))
                cols["base_sha256"].append(hashlib.sha256(joined(base).encode()).hexdigest())
                cols["spans"].append(joined(every))
                cols["redacted"].append(redact(t, every))
            yield pd.DataFrame({"__id": b["__id"], **cols})

    shape = f"__id {id_type}, " + ", ".join(f"n_{k} long" for k in BASE) + ", base_sha256 string, spans string, redacted string"
    rows = docs.select(F.col(id_col).alias("__id"), F.col(text).alias("__text"))
    return rows.mapInPandas(run, shape).withColumnRenamed("__id", id_col)


def op9_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Personal data of every whole text."""
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    return find_pii(docs, fit(docs)).drop("redacted")
