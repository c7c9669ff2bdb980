"""Queries on cubes, states, subscribers and backfill."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from edgecube.functions.hierarchy import bucket
from edgecube.functions.histogram import Scheme
from edgecube.functions.states import Agg, wire_bytes
from edgecube.operators import backfill as bf
from edgecube.operators import subscribers as sub
from edgecube.operators.cube import Cube, CubeSpec, Dim, tree_aggregate
from edgecube.operators.library import adhoc, adhoc_rescan, store_frames
from edgecube.sources.scratch import scratch_dir
from edgecube.sources.tables import DAY, HOUR, SQL, frames, requests

from .book import query

R = "WITH " + SQL["requests"]
HIST = Scheme(0, 65536)
REQ = CubeSpec(
    "requests",
    (Dim("node", "node", "int"), Dim("us", f"floor(us/{HOUR})*{HOUR}", "bigint"), Dim("url", "url"), Dim("status", "status")),
    (Agg("count", "n"), Agg("sum", "size", "size"), Agg("max", "top", "size")),
    "us",
)
CELL = {"node": "int", "us": "bigint", "url": "string", "status": "string", "n": "bigint", "size": "bigint"}
CELLS_SQL = "SELECT node, (us // 3600000000) * 3600000000 AS us, url, status, count(*) AS n, CAST(sum(size) AS BIGINT) AS size, max(size) AS top FROM requests GROUP BY ALL"


def cube(spark, d):
    return Cube.insert(REQ, requests(spark, d))


def shared(spark, tag):
    return f"{scratch_dir(spark)}/{tag}-{uuid.uuid4().hex}"


@query("c_insert", f"{R} {CELLS_SQL}")
def c_insert(spark, d):
    return cube(spark, d).cells


@query("c_insert_many", f"{R} {CELLS_SQL}")
def c_insert_many(spark, d):
    r = requests(spark, d)
    return Cube.insert_many(REQ, [r.where("req_id % 2 = 0"), r.where("req_id % 2 = 1")]).cells


@query("c_upsert", f"{R} {CELLS_SQL}")
def c_upsert(spark, d):
    """Half the rows are stored, the other half folded into the touched partitions."""
    r, path = requests(spark, d), shared(spark, "cube")
    Cube.insert(REQ, r.where("req_id % 2 = 0")).write(path)
    Cube.insert(REQ, r.where("req_id % 2 = 1")).upsert(spark, path)
    return spark.read.parquet(path).drop("part")


@query("c_slice", f"{R}, c AS ({CELLS_SQL}) SELECT * FROM c WHERE us >= 1704153600000000 AND us < 1704758400000000 AND url LIKE 'https://%' AND status = 'error'")
def c_slice(spark, d):
    return cube(spark, d).slice((F.col("status") == "error") & F.col("url").startswith("https://"), time=(1704153600000000, 1704758400000000))


@query("c_rollup", f"{R} SELECT url, status, count(*) AS n, CAST(sum(size) AS BIGINT) AS size, max(size) AS top FROM requests GROUP BY ALL")
def c_rollup(spark, d):
    return cube(spark, d).rollup(["url", "status"]).cells


@query("c_tumble", f"{R} SELECT status, (us // {DAY}) * {DAY} AS us, count(*) AS n, CAST(sum(size) AS BIGINT) AS size, max(size) AS top FROM requests GROUP BY ALL")
def c_tumble(spark, d):
    return cube(spark, d).tumble(DAY, ["us", "status"]).cells


@query("c_slide", f"{R} SELECT status, w AS us, count(*) AS n, CAST(sum(size) AS BIGINT) AS size, max(size) AS top FROM (SELECT *, unnest(range((us // {6 * HOUR}) * {6 * HOUR} - {18 * HOUR}, (us // {6 * HOUR}) * {6 * HOUR} + 1, {6 * HOUR})) AS w FROM requests) GROUP BY ALL")
def c_slide(spark, d):
    return cube(spark, d).slide(24 * HOUR, 6 * HOUR, ["us", "status"]).cells


@query("c_node_rollup", f"{R} SELECT node, (us // {DAY}) * {DAY} AS us, count(*) AS n, CAST(sum(size) AS BIGINT) AS size, max(size) AS top FROM requests GROUP BY ALL")
def c_node_rollup(spark, d):
    """Finer cells to coarser ones at the node."""
    return cube(spark, d).tumble(DAY, ["node", "us"]).cells


@query(
    "c_tree",
    f"""{R} SELECT 'node' AS tier, CAST(count(*) AS BIGINT) AS cells FROM (SELECT DISTINCT node, us // {HOUR}, url, status FROM requests)
    UNION ALL SELECT 'pop', count(*) FROM (SELECT DISTINCT pop, us // {HOUR}, url, status FROM requests)
    UNION ALL SELECT 'union', count(*) FROM (SELECT DISTINCT us // {HOUR}, url, status FROM requests)""",
)
def c_tree(spark, d):
    """Cells that leave each tier of edge, point of presence, union."""
    spec = CubeSpec("tree", (Dim("node", "node", "int"), Dim("pop", "pop", "int"), *REQ.dims[1:]), REQ.aggs, "us")
    tiers = tree_aggregate(Cube.insert(spec, requests(spark, d)), [["node", "pop", "us", "url", "status"], ["pop", "us", "url", "status"], ["us", "url", "status"]], wire_bytes({k: v for k, v in CELL.items() if k != "node"}))
    out = None
    for name, (_, _, sent) in zip(("node", "pop", "union"), tiers, strict=True):
        one = sent.select(F.lit(name).alias("tier"), F.col("rows_sent").alias("cells"))
        out = one if out is None else out.unionByName(one)
    return out


@query("c_join_streams", f"{R}, t AS (SELECT s_nationkey AS node, count(*) AS parts FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1), q AS (SELECT node, count(*) AS reqs, CAST(sum(size) AS BIGINT) AS bytes FROM requests GROUP BY 1), u AS (SELECT c_nationkey AS node, count(*) AS users FROM customer GROUP BY 1) SELECT node, reqs, bytes, parts, users FROM q FULL JOIN t USING (node) FULL JOIN u USING (node)")
def c_join_streams(spark, d):
    """Three streams fill different aggregates of one key, in one shuffle."""
    s = spark.read.parquet(f"{d}/supplier.parquet").select("s_suppkey", F.col("s_nationkey").alias("node"))
    li = spark.read.parquet(f"{d}/lineitem.parquet").select("l_suppkey").join(s, F.col("l_suppkey") == F.col("s_suppkey"))
    c = spark.read.parquet(f"{d}/customer.parquet").select(F.col("c_nationkey").alias("node"))
    return Cube.join_streams(["node"], {"r": (requests(spark, d), [Agg("count", "reqs"), Agg("sum", "bytes", "size")]), "t": (li, [Agg("count", "parts")]), "c": (c, [Agg("count", "users")])})


@query("c_join_streams_inner", f"{R}, t AS (SELECT s_nationkey AS node, count(*) AS parts FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1), q AS (SELECT node, count(*) AS reqs FROM requests GROUP BY 1) SELECT node, reqs, parts FROM q JOIN t USING (node)")
def c_join_streams_inner(spark, d):
    s = spark.read.parquet(f"{d}/supplier.parquet").select("s_suppkey", F.col("s_nationkey").alias("node"))
    li = spark.read.parquet(f"{d}/lineitem.parquet").select("l_suppkey").join(s, F.col("l_suppkey") == F.col("s_suppkey"))
    return Cube.join_streams(["node"], {"r": (requests(spark, d), [Agg("count", "reqs")]), "t": (li, [Agg("count", "parts")])}, how="inner")


@query("c_adhoc", "WITH " + SQL["frames"] + " SELECT node, seq, us FROM frames WHERE node = 3 AND us >= 10000000 AND us < 40000000")
def c_adhoc(spark, d):
    """A node's stored frames of a time span: other partitions are not read."""
    path = shared(spark, "frames")
    store_frames(frames(spark, d), path)
    return adhoc(spark, path, 3, 10_000_000, 40_000_000).select("node", "seq", "us")


@query("c_adhoc_rescan", "WITH " + SQL["frames"] + " SELECT node, seq, us FROM frames WHERE node = 3 AND us >= 10000000 AND us < 40000000")
def c_adhoc_rescan(spark, d):
    return adhoc_rescan(frames(spark, d), 3, 10_000_000, 40_000_000).select("node", "seq", "us")


@query("c_store", "WITH " + SQL["frames"] + " SELECT node, us, payload FROM frames")
def c_store(spark, d):
    """A cube as plain storage: one blob for each time and node."""
    spec = CubeSpec("frames", (Dim("node", "node", "int"), Dim("us", "us", "bigint")), (Agg("blob", "payload", "payload", {"order": "seq"}),), "us")
    return Cube.insert(spec, frames(spark, d)).finish()


@query("c_prefix_ordered", f"{R} SELECT url, count(*) AS n FROM requests WHERE url LIKE 'https://blog.%' GROUP BY url ORDER BY n DESC, url LIMIT 100")
def c_prefix_ordered(spark, d):
    by_url = cube(spark, d).rollup(["url"])
    return by_url.slice(F.col("url").startswith("https://blog."), order_by=[F.desc("n"), F.col("url")], limit=100).select("url", "n")


def _one(agg):
    return CubeSpec("s", (Dim("status", "status"),), (agg,))


@query("a_avg", f"{R} SELECT status, CAST(sum(size) AS DOUBLE) / CAST(count(*) AS DOUBLE) AS mean FROM requests GROUP BY 1")
def a_avg(spark, d):
    return Cube.insert(_one(Agg("avg", "mean", "size")), requests(spark, d)).finish()


@query("a_var", f"{R} SELECT status, (q - s * s / n) / n AS v FROM (SELECT status, CAST(count(*) AS DOUBLE) n, CAST(sum(size) AS DOUBLE) s, CAST(sum(size * size) AS DOUBLE) q FROM requests GROUP BY 1)")
def a_var(spark, d):
    return Cube.insert(_one(Agg("var", "v", "size")), requests(spark, d)).finish()


@query("a_minmax", f"{R} SELECT status, min(size) AS low, max(size) AS high FROM requests GROUP BY 1")
def a_minmax(spark, d):
    return Cube.insert(CubeSpec("s", (Dim("status", "status"),), (Agg("min", "low", "size"), Agg("max", "high", "size"))), requests(spark, d)).finish()


@query("a_ratio", f"{R} SELECT domain, CAST(sum(CASE WHEN ok THEN 1 ELSE 0 END) AS DOUBLE) / count(*) AS good FROM requests GROUP BY 1")
def a_ratio(spark, d):
    return Cube.insert(CubeSpec("s", (Dim("domain", "domain"),), (Agg("ratio", "good", "ok"),)), requests(spark, d)).finish()


@query("a_sources", f"{R} SELECT status, CAST(bit_or(1::BIGINT << node) AS BIGINT) AS nodes FROM requests GROUP BY 1")
def a_sources(spark, d):
    return Cube.insert(_one(Agg("sources", "nodes", "node")), requests(spark, d)).finish()


@query("a_exact_quantile", f"{R} SELECT status, quantile_disc(size, 0.95) AS p95 FROM requests GROUP BY 1")
def a_exact_quantile(spark, d):
    return requests(spark, d).groupBy("status").agg(F.expr("CAST(percentile_disc(0.95) WITHIN GROUP (ORDER BY size) AS BIGINT)").alias("p95"))


@query("a_hist", f"{R} SELECT node, {HIST.bucket_sql('size', 16)} AS bucket, count(*) AS n FROM requests GROUP BY ALL")
def a_hist(spark, d):
    return HIST.build(requests(spark, d), ["node"], "size", 16)


@query("a_hist_shrink", f"{R} SELECT node, {HIST.bucket_sql('size', 5)} AS bucket, CAST(count(*) AS BIGINT) AS n FROM requests GROUP BY ALL")
def a_hist_shrink(spark, d):
    """A histogram of 16 buckets made smaller equals one built with 5."""
    return HIST.shrink(HIST.build(requests(spark, d), ["node"], "size", 16), ["node"], 16, 5)


@query("a_hist_quantile", f"{R} SELECT status, true AS holds FROM requests GROUP BY 1")
def a_hist_quantile(spark, d):
    """The exact 95th percentile lies between the bounds of the histogram."""
    r = requests(spark, d)
    bound = HIST.quantile(HIST.build(r, ["status"], "size", 32), ["status"], 32, 0.95)
    exact = a_exact_quantile(spark, d)
    return bound.join(exact, "status").select("status", F.col("p95").between(F.col("lo"), F.col("hi")).alias("holds"))


@query("a_kll", f"{R} SELECT status, quantile_disc(size, 0.5) AS exact, true AS close FROM requests GROUP BY 1")
def a_kll(spark, d):
    """Median by sketch, merged over nodes; its rank is within 3 % of the half."""
    r = requests(spark, d)
    spec = CubeSpec("s", (Dim("node", "node", "int"), Dim("status", "status")), (Agg("kll", "q", "size", {"p": 0.5}),))
    est = Cube.insert(spec, r).rollup(["status"]).finish()
    rank = r.join(est, "status").groupBy("status", "q").agg(F.avg((F.col("size") <= F.col("q")).cast("double")).alias("rank"))
    exact = r.groupBy("status").agg(F.expr("CAST(percentile_disc(0.5) WITHIN GROUP (ORDER BY size) AS BIGINT)").alias("exact"))
    return rank.join(exact, "status").select("status", "exact", (F.abs(F.col("rank") - 0.5) < 0.03).alias("close"))


@query("a_hll", f"{R} SELECT status, count(DISTINCT user_id) AS exact, true AS close FROM requests GROUP BY 1")
def a_hll(spark, d):
    r = requests(spark, d)
    spec = CubeSpec("s", (Dim("node", "node", "int"), Dim("status", "status")), (Agg("hll", "u", "user_id"),))
    est = Cube.insert(spec, r).rollup(["status"]).finish()
    exact = r.groupBy("status").agg(F.count_distinct("user_id").alias("exact"))
    return est.join(exact, "status").select("status", "exact", (F.abs(F.col("u") / F.col("exact") - 1) < 0.1).alias("close"))


@query("a_topk_sketch", f"{R} SELECT domain, count(*) AS n FROM requests GROUP BY 1 ORDER BY n DESC, domain LIMIT 5")
def a_topk_sketch(spark, d):
    """Most frequent domains by a frequency sketch; with fewer domains than counters it is exact."""
    acc = requests(spark, d).groupBy("node").agg(F.expr("approx_top_k_accumulate(domain, 1000)").alias("acc"))
    est = acc.agg(F.expr("approx_top_k_estimate(approx_top_k_combine(acc, 1000), 200)").alias("t"))
    return est.select(F.explode("t").alias("x")).select(F.col("x.item").alias("domain"), F.col("x.count").alias("n")).orderBy(F.desc("n"), "domain").limit(5)


@query("a_theta", f"{R} SELECT status, count(DISTINCT k) AS exact, true AS close FROM requests GROUP BY 1")
def a_theta(spark, d):
    """Distinct keys by theta sketches merged over nodes."""
    r = requests(spark, d)
    est = r.groupBy("node", "status").agg(F.expr("theta_sketch_agg(k)").alias("s")).groupBy("status").agg(F.expr("theta_sketch_estimate(theta_union_agg(s))").alias("u"))
    exact = r.groupBy("status").agg(F.count_distinct("k").alias("exact"))
    return est.join(exact, "status").select("status", "exact", (F.abs(F.col("u") / F.col("exact") - 1) < 0.1).alias("close"))


LATE = ", late AS (SELECT *, us + CASE WHEN req_id % 20 = 0 THEN 129600000000 ELSE 0 END AS arrival FROM requests)"


def late(spark, d):
    return requests(spark, d).withColumn("arrival", F.col("us") + F.when(F.col("req_id") % 20 == 0, F.lit(36 * HOUR)).otherwise(0))


@query("s_clock", f"{R} SELECT tick, count(*) AS n FROM (SELECT us, unnest(range((us // {6 * HOUR}) * {6 * HOUR} + {6 * HOUR}, (us // {6 * HOUR}) * {6 * HOUR} + {30 * HOUR}, {6 * HOUR})) AS tick FROM requests) WHERE us >= tick - {24 * HOUR} GROUP BY 1")
def s_clock(spark, d):
    """Every six hours the requests of the last day."""
    return sub.clock(requests(spark, d), 6 * HOUR, 24 * HOUR, [F.count(F.lit(1)).alias("n")])


@query("s_variable", f"{R} SELECT step, cells, rel FROM (SELECT {HOUR}::BIGINT AS step, count(*) AS cells, 1.0::DOUBLE AS rel FROM (SELECT DISTINCT node, us // {HOUR}, url, status FROM requests) UNION ALL SELECT {5 * HOUR}, count(*), 0.2 FROM (SELECT DISTINCT node, us // {5 * HOUR}, url, status FROM requests) UNION ALL SELECT {10 * HOUR}, count(*), 0.1 FROM (SELECT DISTINCT node, us // {10 * HOUR}, url, status FROM requests))")
def s_variable(spark, d):
    """A roll-up with a tunable step: declared relative bandwidth, and the cells it really sends."""
    c, steps, out = cube(spark, d), [HOUR, 5 * HOUR, 10 * HOUR], None
    for level, step in enumerate(steps):
        cells, rel = sub.variable(c, steps, level)
        one = cells.agg(F.count(F.lit(1)).alias("cells")).select(F.lit(step).cast("bigint").alias("step"), "cells", F.lit(rel).alias("rel"))
        out = one if out is None else out.unionByName(one)
    return out


@query("s_once", f"{R} SELECT url, count(*) AS n FROM requests WHERE status = 'error' GROUP BY 1")
def s_once(spark, d):
    return sub.once(cube(spark, d).rollup(["url", "status"]), where=F.col("status") == "error").select("url", "n")


@query("s_frontier", f"{R} SELECT min(top) AS frontier FROM (SELECT node, max(us) AS top FROM requests GROUP BY 1)")
def s_frontier(spark, d):
    return sub.frontier(requests(spark, d))


EMIT = f"""{R}{LATE}, a AS (SELECT (us // {DAY}) * {DAY} AS w, node, min(arrival) AS came FROM late GROUP BY ALL),
 g AS (SELECT w, CASE WHEN count(*) = (SELECT count(DISTINCT node) FROM requests) THEN least(max(came), w + {DAY + 12 * HOUR}) ELSE w + {DAY + 12 * HOUR} END AS e FROM a GROUP BY w)"""


@query("s_default", f"{EMIT} SELECT g.w AS \"window\", e AS emit_time, count(*) FILTER (WHERE came <= e) AS n_sources, count(*) FILTER (WHERE came <= e) = (SELECT count(DISTINCT node) FROM requests) AS complete FROM g JOIN a ON a.w = g.w GROUP BY g.w, e")
def s_default(spark, d):
    r = late(spark, d)
    return sub.default_emits(r, DAY, r.select("node").distinct().count(), 12 * HOUR)


@query("s_timeout", f"{R}, a AS (SELECT (us // {DAY}) * {DAY} AS w, node, min(us) AS came FROM requests WHERE NOT (node = (SELECT min(node) FROM requests) AND us >= 1704844800000000) GROUP BY ALL), g AS (SELECT w, CASE WHEN count(*) = (SELECT count(DISTINCT node) FROM requests) THEN least(max(came), w + {DAY + 12 * HOUR}) ELSE w + {DAY + 12 * HOUR} END AS e FROM a GROUP BY w) SELECT g.w AS \"window\", count(*) FILTER (WHERE came <= e) AS n_sources, (SELECT count(DISTINCT node) FROM requests)::INT AS sources, count(*) FILTER (WHERE came <= e) / CAST((SELECT count(DISTINCT node) FROM requests) AS DOUBLE) AS share FROM g JOIN a ON a.w = g.w GROUP BY g.w")
def s_timeout(spark, d):
    """A node falls silent after day ten: windows go out at the timeout, with their completeness."""
    r = requests(spark, d).withColumn("arrival", F.col("us"))
    n = r.select("node").distinct().count()
    least = r.agg(F.min("node").alias("m")).first()["m"]
    heard = r.where(~((F.col("node") == least) & (F.col("us") >= 1704844800000000)))
    return sub.completeness(sub.default_emits(heard, DAY, n, 12 * HOUR), n)


SNAP = f"SELECT status, (us // {DAY}) * {DAY} AS \"window\", CAST(sum(size) AS BIGINT) AS v FROM late"
OLD = f"{R}{LATE}, old AS ({SNAP} WHERE arrival <= (us // {DAY}) * {DAY} + {DAY + 12 * HOUR} GROUP BY ALL), new AS ({SNAP} GROUP BY ALL)"


def snapshots(spark, d):
    r = late(spark, d).withColumn("window", bucket("us", DAY))
    early = r.where(F.col("arrival") <= F.col("window") + DAY + 12 * HOUR)
    return early.groupBy("status", "window").agg(F.sum("size").alias("v")), r.groupBy("status", "window").agg(F.sum("size").alias("v"))


DELTA = "SELECT coalesce(o.status, n.status) AS status, coalesce(o.\"window\", n.\"window\") AS \"window\", CASE WHEN o.v IS NULL THEN 'insert' WHEN n.v IS NULL THEN 'revoke' ELSE 'update' END AS kind, o.v AS old, n.v AS new FROM old o FULL JOIN new n ON o.status = n.status AND o.\"window\" = n.\"window\" WHERE o.v IS DISTINCT FROM n.v"


@query("b_delta", f"{OLD} {DELTA}")
def b_delta(spark, d):
    old, new = snapshots(spark, d)
    return bf.delta(old, new, ["status", "window"], "v")


@query("b_revoke", f"{OLD}, t AS ({DELTA}) SELECT status, \"window\", CASE WHEN coalesce(old < 1500000, false) AND new < 1500000 THEN 'update' WHEN coalesce(old < 1500000, false) THEN 'revoke' ELSE 'insert' END AS kind, CASE WHEN old < 1500000 THEN old END AS old, CASE WHEN new < 1500000 THEN new END AS new FROM t WHERE coalesce(old < 1500000, false) OR new < 1500000")
def b_revoke(spark, d):
    """Deltas through a filter: values that leave it are revoked."""
    old, new = snapshots(spark, d)
    return bf.apply_filter(bf.delta(old, new, ["status", "window"], "v"), lambda v: v < 1500000)


@query("b_map", f"{OLD}, t AS ({DELTA}) SELECT status, \"window\", kind, old / 100.0 AS old, new / 100.0 AS new FROM t")
def b_map(spark, d):
    old, new = snapshots(spark, d)
    return bf.apply_map(bf.delta(old, new, ["status", "window"], "v"), lambda v: v / F.lit(100.0))


@query("b_aggregate", f"{R} SELECT status, CAST(sum(size) AS BIGINT) AS v FROM requests GROUP BY 1")
def b_aggregate(spark, d):
    """Coarser sums after the deltas are the sums of all rows."""
    old, new = snapshots(spark, d)
    return bf.apply_sum(old.groupBy("status").agg(F.sum("v").alias("v")), bf.delta(old, new, ["status", "window"], "v"), ["status"], "v")


@query("b_recompute", f"{R}{LATE} SELECT status, (us // {DAY}) * {DAY} AS \"window\", max(size) AS top FROM late WHERE (status, us // {DAY}) IN (SELECT (status, us // {DAY}) FROM late WHERE arrival > (us // {DAY}) * {DAY} + {DAY + 12 * HOUR}) GROUP BY ALL")
def b_recompute(spark, d):
    """Maxima cannot take values back: the touched cells are made anew from local rows."""
    r = late(spark, d).withColumn("window", bucket("us", DAY))
    touched = r.where(F.col("arrival") > F.col("window") + DAY + 12 * HOUR)
    return bf.recompute(r, touched, ["status", "window"], [Agg("max", "top", "size")])


@query("b_replay", f"{R} SELECT status, (us // {DAY}) * {DAY} AS \"window\", CAST(sum(size) AS BIGINT) AS v FROM requests GROUP BY ALL")
def b_replay(spark, d):
    """What was emitted plus all deltas is the batch answer."""
    old, new = snapshots(spark, d)
    return bf.replay(old, bf.delta(old, new, ["status", "window"], "v"), ["status", "window"], "v")


@query("y_delta_stats", f"{OLD}, t AS ({DELTA}) SELECT \"window\", kind, count(*) AS n FROM t GROUP BY ALL")
def y_delta_stats(spark, d):
    """Volume of late updates by window."""
    return b_delta(spark, d).groupBy("window", "kind").agg(F.count(F.lit(1)).alias("n"))
