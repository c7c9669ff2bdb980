"""Standing queries: each runs over all that is there and equals its batch form."""

from __future__ import annotations

from pyspark.sql import functions as F

from edgecube.functions.states import Agg
from edgecube.operators.cube import CubeSpec, Dim
from edgecube.streaming import standing as st

from .book import query
from .q_cube import shared


def _events(spark, d):
    return st.event_stream(spark, d).withColumn("at", F.col("ts").cast("timestamp"))


@query("st_window", "SELECT strftime(ts, '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY ALL")
def st_window(spark, d):
    """Daily counts by event time; update mode, last value of each window, so the last window is not lost."""
    s = _events(spark, d).withColumn("at", F.to_timestamp(F.col("ts").cast("string")))
    got = st.run_once(st.windowed(s, "at", "1 day", "2 days", ["event_type"]), "complete")
    return got.select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "event_type", "n")


@query("st_cube", "SELECT event_type, strftime(ts, '%Y-%m-%d') AS day, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS size FROM events GROUP BY ALL")
def st_cube(spark, d):
    """A cube kept by foreachBatch; a batch that is run again changes nothing."""
    spec = CubeSpec("s", (Dim("event_type", "event_type"), Dim("day", "date_format(ts, 'yyyy-MM-dd')")), (Agg("count", "n"), Agg("sum", "size", "CAST(round(value * 100) AS BIGINT)")))
    path = shared(spark, "stream-cube")
    st.stream_cube(st.event_stream(spark, d), spec, path)
    return st.read_stream_cube(spark, spec, path).cells


@query("st_dedup", "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def st_dedup(spark, d):
    """Repeated deliveries are dropped within the watermark."""
    s = _events(spark, d)
    twice = s.unionByName(_events(spark, d)).withWatermark("at", "60 days").dropDuplicatesWithinWatermark(["event_id"])
    with st.state_on_disk(spark):
        once = st.run_once(twice.select("event_type"))
    return once.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


@query("st_default_subscriber", "SELECT (epoch_us(ts) // 86400000000) * 86400000 AS key, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS total FROM events GROUP BY 1")
def st_default_subscriber(spark, d):
    """Windows go out when all sources came, then as deltas: the last value of each is the batch sum."""
    s = _events(spark, d).withWatermark("at", "1 day")
    key = F.expr("CAST(floor(timestampdiff(MICROSECOND, TIMESTAMP_NTZ '1970-01-01 00:00:00', ts) / 86400000000) * 86400000 AS BIGINT)")
    rows = s.select("at", key.alias("key"), F.col("event_type").alias("node"), F.round(F.col("value") * 100).cast("bigint").alias("value"))
    got = st.run_once(st.default_subscriber(rows, "key", 5, 86_400_000 * 2), "update")
    return got.groupBy("key").agg(F.max("new").alias("total"))


@query("st_static_join", "SELECT c_mktsegment AS segment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1")
def st_static_join(spark, d):
    """A stream against a table."""
    c = spark.read.parquet(f"{d}/customer.parquet").select("c_custkey", F.col("c_mktsegment").alias("segment"))
    s = st.event_stream(spark, d).join(c, F.col("user_id") == F.col("c_custkey"))
    return st.run_once(s.groupBy("segment").agg(F.count(F.lit(1)).alias("n")), "complete")


@query("st_late", "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def st_late(spark, d):
    """Rows up to the watermark's delay late are counted."""
    s = _events(spark, d).withColumn("at", F.col("at") - F.expr("CASE WHEN event_id % 20 = 0 THEN INTERVAL 36 HOURS ELSE INTERVAL 0 HOURS END"))
    got = st.run_once(s.withWatermark("at", "40 days").groupBy(F.window("at", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n")), "complete")
    return got.groupBy("event_type").agg(F.sum("n").alias("n"))
