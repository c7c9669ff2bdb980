"""Line dedup: levelled sorted runs of line hashes, compacted periodically (native operators only).

A run is a table of (hash pair, number of documents with that line), sorted by hash and bucketed, so a merge join reads it
in order. A batch adds one run at level 0; when a level holds ``fanout`` runs they merge into one run of the next level, so a
hash is rewritten a logarithmic number of times. Two uses:

* ``drop_seen``: incremental dedup. Each batch merge-anti-joins the runs (lines seen in earlier batches go) and adds its own.
* ``drop_frequent``: lines whose document count over all batches reaches ``min_docs`` go from every document.

Defined edge cases: null or empty text is one empty line; keys shorter than ``min_chars`` code points never go; repeated rows
count as one document each; null ids are kept; extra columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import drop_path, load, row_key, scratch_path

_STRIP = " \t\n\x0b\x0c\r"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Characters outside this class may change under a full Unicode lower-casing; lines with one take the slower exact path.
_MAY_CHANGE = "[^\\x00-\\x7F\\u00A0-\\u00BF\\u00DF-\\u00FF\\u2000-\\u206F]"


def line_key(line: Column) -> Column:
    """The line without ``[\\x20\\x09-\\x0D]`` at both ends, A-Z lower-cased (other letters as they are)."""
    core = F.btrim(line, F.lit(_STRIP))
    return F.when(core.rlike(_MAY_CHANGE), F.translate(core, _UPPER, _LOWER)).otherwise(F.lower(core))


def _lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def _hashes(key: Column) -> list[Column]:
    return [F.xxhash64(key).alias("h1"), F.xxhash64(F.lit(104729), key).alias("h2")]


class LineRuns:
    """A levelled store of sorted runs of line hashes under one shared path."""

    def __init__(self, spark: SparkSession, path: str | None = None, fanout: int = 4, buckets: int | None = None, min_chars: int = 1):
        self.spark, self.fanout, self.min_chars = spark, fanout, min_chars
        self.path = path or scratch_path(spark, "runs")
        self.buckets = buckets or max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
        self.levels: dict[int, list[str]] = {}

    def _write(self, counted: DataFrame, level: int) -> None:
        name = f"edgecube_run_{uuid.uuid4().hex}"
        (
            counted.repartition(self.buckets, "h1", "h2")
            .write.bucketBy(self.buckets, "h1", "h2")
            .sortBy("h1", "h2")
            .option("path", f"{self.path}/{name}")
            .option("compression", "zstd")
            .saveAsTable(name)
        )
        self.levels.setdefault(level, []).append(name)

    def _merged(self, names: list[str]) -> DataFrame:
        merged = None
        for name in names:
            run = self.spark.table(name).select("h1", "h2", "n")
            if merged is None:
                merged = run
                continue
            # a merge join of bucketed runs; a union of bucketed scans would claim buckets that do not line up
            other = run.withColumnRenamed("n", "m").hint("merge")
            both = F.coalesce("n", F.lit(0)) + F.coalesce("m", F.lit(0))
            merged = merged.join(other, ["h1", "h2"], "full_outer").select("h1", "h2", both.alias("n"))
        return merged

    def hashes(self, docs: DataFrame, text: str = "text") -> DataFrame:
        """Line hashes of a batch with their document counts; a document counts a line once."""
        keys = F.array_distinct(F.transform(_lines(F.col(text)), line_key))
        one = docs.select(F.explode(keys).alias("__key")).where(F.length("__key") >= self.min_chars)
        return one.groupBy(*_hashes(F.col("__key"))).agg(F.count(F.lit(1)).alias("n"))

    def add(self, docs: DataFrame, text: str = "text") -> None:
        """Add a batch as a run of level 0 and compact the levels that are full."""
        self._write(self.hashes(docs, text), 0)
        level = 0
        while len(self.levels.get(level, [])) >= self.fanout:
            full = self.levels.pop(level)
            self._write(self._merged(full), level + 1)
            for name in full:
                self.spark.sql(f"DROP TABLE IF EXISTS {name}")
                drop_path(self.spark, f"{self.path}/{name}")
            level += 1

    def counts(self) -> DataFrame:
        """Document count of every line hash over all runs."""
        names = [n for level in sorted(self.levels) for n in self.levels[level]]
        if not names:
            return self.spark.createDataFrame([], "h1 long, h2 long, n long")
        return self._merged(names)

    def _drop(self, docs: DataFrame, hit: DataFrame, id_col: str, text: str) -> DataFrame:
        """Drop the lines whose hash pair is in ``hit``; adds n_lines, n_dropped and kept."""
        keyed = docs.select(*row_key(F.col(id_col), F.col(text)), F.col(id_col).alias("__id"), F.col(text).alias("__text"))
        lines = keyed.select("__k1", "__k2", F.posexplode(F.transform(_lines(F.col("__text")), line_key)).alias("__pos", "__key"))
        lines = lines.where(F.length("__key") >= self.min_chars).select("__k1", "__k2", "__pos", *_hashes(F.col("__key")))
        gone = lines.join(hit.select("h1", "h2").hint("merge"), ["h1", "h2"], "left_semi").groupBy("__k1", "__k2").agg(F.collect_set("__pos").alias("__gone"))
        both = keyed.join(gone, ["__k1", "__k2"], "left").withColumn("__lines", _lines(F.col("__text")))
        nothing = F.array().cast("array<int>")
        both = both.withColumn("__gone", F.coalesce("__gone", nothing))
        kept = F.array_except(F.sequence(F.lit(0), F.size("__lines") - 1), F.col("__gone"))
        return both.select(
            F.col("__id").alias(id_col),
            F.size("__lines").cast("long").alias("n_lines"),
            F.size("__gone").cast("long").alias("n_dropped"),
            F.array_join(F.transform(kept, lambda i: F.get(F.col("__lines"), i)), "\n").alias("kept"),
        )

    def drop_frequent(self, docs: DataFrame, min_docs: int = 10, id_col: str = "doc_id", text: str = "text") -> DataFrame:
        return self._drop(docs, self.counts().where(F.col("n") >= min_docs), id_col, text)

    def drop_seen(self, docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
        """Drop lines that an earlier batch held, then add this batch's own."""
        seen = self.counts()
        before = {k: list(v) for k, v in self.levels.items()}
        out = self._drop(docs, seen, id_col, text)
        path = scratch_path(self.spark, "lines")
        schema = out.schema
        out.write.parquet(path)  # before compaction removes the runs it reads
        assert before == self.levels
        self.add(docs, text)
        return self.spark.read.schema(schema).parquet(path)


def op6_line_dedup(spark: SparkSession, sf_dir: str, batches: int = 2, min_docs: int = 10) -> DataFrame:
    """Lines found in at least ``min_docs`` documents go; ``documents`` arrives as ``batches`` batches by hash of the id."""
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    runs = LineRuns(spark, fanout=2)
    part = F.pmod(F.xxhash64("doc_id"), F.lit(batches))
    for b in range(batches):
        runs.add(docs.where(part == b))
    kept = runs.drop_frequent(docs, min_docs)
    return kept.select("doc_id", "n_lines", "n_dropped", F.sha2("kept", 256).alias("kept_sha256"))


OP6_SQL = f"""
WITH lines AS (
  SELECT doc_id, pos, line, translate(trim(line, chr(32)||chr(9)||chr(10)||chr(11)||chr(12)||chr(13)), '{_UPPER}', '{_LOWER}') AS k
  FROM (SELECT doc_id, unnest(range(len(ls))) AS pos, unnest(ls) AS line
        FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents))
), hot AS (
  SELECT k FROM (SELECT DISTINCT doc_id, k FROM lines WHERE length(k) >= 1) GROUP BY k HAVING count(*) >= 10
), marked AS (
  SELECT l.doc_id, l.pos, l.line, h.k IS NOT NULL AS gone FROM lines l LEFT JOIN hot h ON l.k = h.k
)
SELECT doc_id, count(*) AS n_lines, CAST(count(*) FILTER (WHERE gone) AS BIGINT) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""
