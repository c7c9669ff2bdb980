"""Given tables and the views that carry the workloads.

Dimension tables that grow with the data (customer, pages, supplier) are joined without hints: Spark broadcasts them while they
are small and shuffles them beyond that. Nation and region have 25 and 5 rows at any scale and are broadcast.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

SECOND, MINUTE, HOUR, DAY = 1_000_000, 60_000_000, 3_600_000_000, 86_400_000_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def micros(ts: str) -> Column:
    """Microseconds since 1970 of a zone-less timestamp, whatever the session's zone."""
    return F.expr(f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ '1970-01-01 00:00:00', CAST({ts} AS TIMESTAMP_NTZ))")


def cents(x: str) -> Column:
    return F.round(F.col(x) * 100).cast("bigint")


def host(url: str) -> Column:
    return F.regexp_extract(url, "^https?://([^/]+)", 1)


def url_to_domain(url: str) -> Column:
    """Last three labels of the host."""
    return F.substring_index(host(url), ".", -3)


def requests(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Request log: one row for each event, with node, pop, url, domain, suffix, status, ok, size in cents."""
    e = table(spark, sf_dir, "events").withColumn("k", F.get_json_object("props", "$.k").cast("int"))
    c = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    n = F.broadcast(table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey"))
    p = table(spark, sf_dir, "pages").where("page_id < 50").select("page_id", "url")
    joined = e.join(c, e.user_id == c.c_custkey).join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(p, F.col("k") % 50 == F.col("page_id"))
    return joined.select(
        F.col("event_id").alias("req_id"),
        micros("ts").alias("us"),
        F.col("c_nationkey").alias("node"),
        F.col("n_regionkey").alias("pop"),
        "k",
        "url",
        url_to_domain("url").alias("domain"),
        F.substring_index(host("url"), ".", -2).alias("suffix"),
        F.col("event_type").alias("status"),
        (F.col("event_type") != "error").alias("ok"),
        cents("value").alias("size"),
        "user_id",
    )


def referrals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Requests with the domain of the same user's request before."""
    before = Window.partitionBy("user_id").orderBy("us", "req_id")
    return requests(spark, sf_dir).withColumn("referrer", F.lag("domain").over(before))


def transfers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Requests with a duration."""
    li = table(spark, sf_dir, "lineitem").select("l_suppkey", "l_shipdate", "l_quantity", "l_extendedprice", "l_returnflag")
    s = table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    n = F.broadcast(table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey"))
    joined = li.join(s, li.l_suppkey == s.s_suppkey).join(n, F.col("s_nationkey") == F.col("n_nationkey"))
    return joined.select(
        micros("l_shipdate").alias("us"),
        F.col("s_nationkey").alias("node"),
        F.col("n_regionkey").alias("pop"),
        F.col("l_returnflag").alias("code"),
        cents("l_extendedprice").alias("size"),
        F.col("l_quantity").alias("duration"),
    )


def terms(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Long-tailed log: words of the documents by source."""
    d = table(spark, sf_dir, "documents").select(F.col("source").alias("node"), "doc_id", "lang", "text")
    return words(d).select("*", F.substring("item", 1, 3).alias("prefix3"), F.substring("item", 1, 1).alias("prefix1"))


def words(docs: DataFrame) -> DataFrame:
    """One row for each word, ``item``, of the column ``text``, beside the other columns."""
    return docs.select(*[c for c in docs.columns if c != "text"], F.explode(F.split("text", " ")).alias("item")).where("item <> ''")


def frames(spark: SparkSession, sf_dir: str, rate: int = 1) -> DataFrame:
    """Camera frames: a fixed-size payload by node and sequence number, ``rate`` frames a second."""
    v = table(spark, sf_dir, "embeddings").select("vec_id", F.col("label").alias("node"), F.col("embedding").alias("payload"))
    seq = F.row_number().over(Window.partitionBy("node").orderBy("vec_id")) - 1
    return v.withColumn("seq", seq.cast("bigint")).withColumn("us", (F.col("seq") * SECOND / rate).cast("bigint"))


#: SQL of the same views, for the oracles.
SQL = {
    "requests": """requests AS (
  SELECT e.event_id AS req_id, epoch_us(e.ts) AS us, c.c_nationkey AS node, n.n_regionkey AS pop, e.k, p.url,
         array_to_string(string_split(regexp_extract(p.url, '^https?://([^/]+)', 1), '.')[-3:], '.') AS domain,
         array_to_string(string_split(regexp_extract(p.url, '^https?://([^/]+)', 1), '.')[-2:], '.') AS suffix,
         e.event_type AS status, e.event_type <> 'error' AS ok, CAST(round(e.value * 100) AS BIGINT) AS size, e.user_id
  FROM (SELECT *, CAST(json_extract_string(props, '$.k') AS INT) AS k FROM events) e
  JOIN customer c ON e.user_id = c.c_custkey JOIN nation n ON c.c_nationkey = n.n_nationkey JOIN pages p ON e.k % 50 = p.page_id)""",
    "transfers": """transfers AS (
  SELECT epoch_us(l_shipdate) AS us, s_nationkey AS node, n_regionkey AS pop, l_returnflag AS code,
         CAST(round(l_extendedprice * 100) AS BIGINT) AS size, l_quantity AS duration
  FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey)""",
    "terms": """terms AS (
  SELECT node, doc_id, lang, item, substring(item, 1, 3) AS prefix3, substring(item, 1, 1) AS prefix1 FROM
  (SELECT source AS node, doc_id, lang, unnest(string_split(text, ' ')) AS item FROM documents) WHERE item <> '')""",
    "frames": """frames AS (
  SELECT vec_id, label AS node, embedding AS payload, row_number() OVER (PARTITION BY label ORDER BY vec_id) - 1 AS seq,
         (row_number() OVER (PARTITION BY label ORDER BY vec_id) - 1) * 1000000 AS us FROM embeddings)""",
}
SQL["referrals"] = SQL["requests"] + """, referrals AS (
  SELECT *, lag(domain) OVER (PARTITION BY user_id ORDER BY us, req_id) AS referrer FROM requests)"""
