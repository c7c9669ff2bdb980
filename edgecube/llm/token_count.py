"""Token counts by the whole-token shortcut.

The driver proves, with the tokenizer itself, which vocabulary strings encode alone as exactly one token. Executors split
texts into pre-tokens; a pre-token in the proven table counts one, directly; only the rest are merged, by the library.
A text that holds a special string, or a character whose class the local split does not know to agree with the library's, is
counted by the library as a whole.

Defined edge cases: null text counts as empty (0 tokens); null ids and repeated rows keep a row each; an empty table gives an
empty result; texts of any length are counted whole.
"""

from __future__ import annotations

import re
import unicodedata
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import load


def _ranges(test) -> str:
    out, start = [], None
    for cp in range(0x10000):
        hit = not 0xD800 <= cp <= 0xDFFF and test(chr(cp))
        if hit and start is None:
            start = cp
        elif not hit and start is not None:
            out.append((start, cp - 1))
            start = None
    if start is not None:
        out.append((start, 0xFFFF))
    return "".join(f"\\u{a:04x}-\\u{b:04x}" if a != b else f"\\u{a:04x}" for a, b in out)


#: Scripts and signs whose letter, number and space classes have long been stable; texts with others go to the library whole.
KNOWN = "\\x00-\\x1b\\x20-\\x7e\\xa0-\\u024f\\u0370-\\u0377\\u0384-\\u052f\\u2010-\\u2027\\u2030-\\u205e\\u20a0-\\u20bf\\u3041-\\u3096\\u30a1-\\u30fa\\u4e00-\\u9fa5\\uac00-\\ud7a3"
#: \s of the library's pattern, within KNOWN.
SPACE = " \\t\\n\\x0b\\x0c\\r\\xa0"


def splitter() -> re.Pattern:
    """The byte-level pre-token pattern with letter and number classes spelled out from Unicode's categories."""
    letter = _ranges(lambda c: unicodedata.category(c)[0] == "L")
    number = _ranges(lambda c: unicodedata.category(c)[0] == "N")
    return re.compile(f"'s|'t|'re|'ve|'m|'ll|'d| ?[{letter}]+| ?[{number}]+| ?[^{SPACE}{letter}{number}]+|[{SPACE}]+(?![^{SPACE}])|[{SPACE}]+")


def single_tokens(path: str) -> list[str]:
    """Vocabulary strings that the tokenizer encodes, alone, as one token: bounded by the vocabulary."""
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(path)
    texts = sorted({s for i in range(t.get_vocab_size()) if (s := t.decode([i], skip_special_tokens=False)) and "�" not in s})
    split = splitter()
    return [s for s, e in zip(texts, t.encode_batch(texts, add_special_tokens=False), strict=True) if len(e.ids) == 1 and split.findall(s) == [s]]


class _Merged(dict):
    """Tokens of a pre-token; those not proven are merged once and remembered, up to a bound."""

    def __init__(self, alone: list[str], count, bound: int = 200_000):
        super().__init__(dict.fromkeys(alone, 1))
        self.count, self.bound, self.alone = count, bound + len(alone), alone

    def __missing__(self, token: str) -> int:
        if len(self) >= self.bound:
            self.clear()
            self.update(dict.fromkeys(self.alone, 1))
        n = self.count(token)
        if len(token) < 256:
            self[token] = n
        return n


def count_tokens(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, n_bytes, n_tokens) of every whole text. ``tokenizer_path`` must be readable on every executor."""
    spark = docs.sparkSession
    alone = spark.sparkContext.broadcast(single_tokens(tokenizer_path))
    from tokenizers import Tokenizer

    special = sorted(x.content for x in Tokenizer.from_file(tokenizer_path).get_added_tokens_decoder().values())
    id_type = docs.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from tokenizers import Tokenizer

        whole = Tokenizer.from_file(tokenizer_path)
        split = splitter().findall
        strange = re.compile(f"[^{KNOWN}]|" + "|".join(map(re.escape, special))).search
        library = lambda t: len(whole.encode(t, add_special_tokens=False).ids)
        size = _Merged(alone.value, library).__getitem__
        for b in batches:
            texts = ["" if t is None else t for t in b["__text"]]
            n = [library(t) if strange(t) else sum(map(size, split(t))) for t in texts]
            yield pd.DataFrame({"__id": b["__id"], "n_bytes": [len(t.encode()) for t in texts], "n_tokens": n})

    rows = docs.select(F.col(id_col).alias("__id"), F.col(text).alias("__text"))
    return rows.mapInPandas(run, f"__id {id_type}, n_bytes long, n_tokens long").withColumnRenamed("__id", id_col)


def op2_token_counts(spark: SparkSession, sf_dir: str, tokenizer: str = "byte_bpe_50k.json", limit: int = 512) -> DataFrame:
    """Tokens of every whole text, and whether they pass ``limit``."""
    from edgecube import _tokenizer_assets

    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    return count_tokens(docs, _tokenizer_assets.path(tokenizer)).withColumn("over_limit", F.col("n_tokens") > limit)
