"""The experiment workloads on the given tables, with their bytes against shipping every row."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from edgecube.functions.hierarchy import bucket
from edgecube.functions.histogram import Scheme
from edgecube.functions.states import Agg, wire_bytes
from edgecube.operators import degrade as dg
from edgecube.operators import topk
from edgecube.operators.cube import Cube, CubeSpec, Dim
from edgecube.operators.library import extend, store_frames
from edgecube.sources.scratch import settle
from edgecube.sources.tables import DAY, HOUR, SQL, frames, referrals, requests, terms, transfers

from . import metrics
from .book import query
from .graph import Node, QueryGraph
from .q_cube import HIST, shared

R = "WITH " + SQL["requests"]
RF = "WITH " + SQL["referrals"]
X = "WITH " + SQL["transfers"]
T = "WITH " + SQL["terms"]
FR = "WITH " + SQL["frames"]
RAW = {"req_id": "bigint", "us": "bigint", "node": "int", "pop": "int", "k": "int", "url": "string", "domain": "string", "status": "string", "ok": "boolean", "size": "bigint", "user_id": "bigint"}
RAW_SQL = "8 + 8 + 4 + 4 + 4 + 1 + 8 + 8 + 12 + strlen(url) + strlen(domain) + strlen(status)"


def day(us="us"):
    return F.floor(F.col(us) / DAY).cast("bigint")


@query("w1_big_requests", f"{R}, p AS (SELECT us // {DAY} + 1 AS d, quantile_disc(size, 0.95) AS p95 FROM requests GROUP BY 1) SELECT req_id, us // {DAY} AS day, size, p95 FROM requests JOIN p ON us // {DAY} = d WHERE size > p95")
def w1_big_requests(spark, d):
    """Requests over the 95th percentile of the day before: thresholds go back to the edge, one row a day."""
    r = requests(spark, d).select("req_id", "size", day().alias("day"))
    p = r.groupBy("day").agg(F.expr("CAST(percentile_disc(0.95) WITHIN GROUP (ORDER BY size) AS BIGINT)").alias("p95")).withColumn("day", F.col("day") + 1)
    return r.join(p, "day").where("size > p95").select("req_id", "day", "size", "p95")


@query("w1_big_requests_hist", f"{R}, h AS (SELECT us // {DAY} + 1 AS d, {HIST.bucket_sql('size', 32)} AS b, count(*) AS n FROM requests GROUP BY ALL), c AS (SELECT *, sum(n) OVER (PARTITION BY d ORDER BY b) AS u, sum(n) OVER (PARTITION BY d) AS t FROM h), q AS (SELECT d, ([0, {', '.join(map(str, HIST.cuts(32)))}, 65536])[b + 2] AS hi FROM c WHERE u >= ceil(t * 0.95) AND u - n < ceil(t * 0.95)) SELECT us // {DAY} AS day, count(*) AS sure FROM requests JOIN q ON us // {DAY} = d WHERE size > hi GROUP BY 1")
def w1_big_requests_hist(spark, d):
    """The same by histograms: requests over the threshold's upper bound are surely big."""
    r = requests(spark, d).select("node", "size", day().alias("day"))
    h = HIST.build(r, ["node", "day"], "size", 32).groupBy("day", "bucket").agg(F.sum("n").alias("n"))
    q = HIST.quantile(h, ["day"], 32, 0.95).withColumn("day", F.col("day") + 1)
    return r.join(q, "day").where("size > hi").groupBy("day").agg(F.count(F.lit(1)).alias("sure"))


@query("w2_slow_requests", f"{X} SELECT node, us, size, duration FROM transfers WHERE size / duration < 10000")
def w2_slow_requests(spark, d):
    return transfers(spark, d).where(F.col("size") / F.col("duration") < 10000).select("node", "us", "size", "duration")


@query("w3_url_code", f"{R} SELECT (us // {DAY}) * {DAY} AS us, url, status, count(*) AS n FROM requests GROUP BY ALL")
def w3_url_code(spark, d):
    """Counts by url and code: cells at the edge, merged at the union."""
    spec = CubeSpec("w3", (Dim("node", "node", "int"), Dim("us", f"floor(us/{DAY})*{DAY}", "bigint"), Dim("url", "url"), Dim("status", "status")), (Agg("count", "n"),), "us")
    return Cube.insert(spec, requests(spark, d)).rollup(["us", "url", "status"]).cells


@query("w3_by_key", f"{R} SELECT k, status, count(*) AS n FROM requests GROUP BY ALL")
def w3_by_key(spark, d):
    return requests(spark, d).groupBy("k", "status").agg(F.count(F.lit(1)).alias("n"))


@query("w4_success", f"{R} SELECT domain, CAST(sum(ok::INT) AS BIGINT) AS good, count(*) AS total, CAST(sum(ok::INT) AS DOUBLE) / count(*) AS ratio FROM requests GROUP BY 1")
def w4_success(spark, d):
    spec = CubeSpec("w4", (Dim("node", "node", "int"), Dim("domain", "domain")), (Agg("ratio", "ratio", "ok"),))
    cells = Cube.insert(spec, requests(spark, d)).rollup(["domain"])
    return cells.cells.select("domain", F.col("ratio_ok").alias("good"), F.col("ratio_n").alias("total"), spec.aggs[0].finish())


@query("w5_p95", f"{X} SELECT code, quantile_disc(duration, 0.95) AS p95_time, quantile_disc(size, 0.95) AS p95_size FROM transfers GROUP BY 1")
def w5_p95(spark, d):
    p = lambda c: F.expr(f"percentile_disc(0.95) WITHIN GROUP (ORDER BY {c})")
    return transfers(spark, d).groupBy("code").agg(p("duration").alias("p95_time"), p("size").cast("bigint").alias("p95_size"))


#: Prices reach about 105,000.00; the histogram's domain is in cents.
PRICES = Scheme(0, 1 << 24)


@query("w5_p95_hist", f"{X} SELECT code, quantile_disc(size, 0.95) AS p95, true AS holds FROM transfers GROUP BY 1")
def w5_p95_hist(spark, d):
    """By mergeable histograms from each node: bounds that hold the true percentile."""
    x = transfers(spark, d)
    h = PRICES.build(x, ["node", "code"], "size", 63).groupBy("code", "bucket").agg(F.sum("n").alias("n"))
    exact = x.groupBy("code").agg(F.expr("CAST(percentile_disc(0.95) WITHIN GROUP (ORDER BY size) AS BIGINT)").alias("p95"))
    return PRICES.quantile(h, ["code"], 63, 0.95).join(exact, "code").select("code", "p95", F.col("p95").between(F.col("lo"), F.col("hi")).alias("holds"))


def _top(view, win, item, where="true"):
    return f"SELECT win, {item}, n, rank FROM (SELECT *, row_number() OVER (PARTITION BY win ORDER BY n DESC, {item}) AS rank FROM (SELECT {win} AS win, {item}, count(*) AS n FROM {view} WHERE {where} GROUP BY 1, 2)) WHERE rank <= 10"


def _top10(df, win, item):
    c = df.groupBy(win.alias("win"), item).agg(F.count(F.lit(1)).alias("n"))
    return c.withColumn("rank", F.row_number().over(Window.partitionBy("win").orderBy(F.desc("n"), item))).where("rank <= 10")


@query("w6_top_domains", f"{R} " + _top("requests", f"(us // {5 * DAY}) * {5 * DAY}", "domain"))
def w6_top_domains(spark, d):
    spec = CubeSpec("w6", (Dim("node", "node", "int"), Dim("win", f"floor(us/{5 * DAY})*{5 * DAY}", "bigint"), Dim("domain", "domain")), (Agg("count", "n"),), "win")
    c = Cube.insert(spec, requests(spark, d)).rollup(["win", "domain"]).cells
    return c.withColumn("rank", F.row_number().over(Window.partitionBy("win").orderBy(F.desc("n"), "domain"))).where("rank <= 10")


@query("w7_bad_referrers", f"{RF} " + _top("referrals", f"(us // {5 * DAY}) * {5 * DAY}", "referrer", "status = 'error' AND referrer IS NOT NULL"))
def w7_bad_referrers(spark, d):
    r = referrals(spark, d).where("status = 'error' and referrer is not null")
    return _top10(r, bucket("us", 5 * DAY), "referrer")


@query("w8_bandwidth", f"{R} SELECT node, (us // {DAY}) * {DAY} AS us, CAST(sum(size) AS BIGINT) AS bytes FROM requests GROUP BY ALL")
def w8_bandwidth(spark, d):
    return requests(spark, d).groupBy("node", bucket("us", DAY).alias("us")).agg(F.sum("size").alias("bytes"))


@query("w9_images", f"{FR} SELECT node, us // {HOUR} AS hour, count(*) AS frames, CAST(sum(4 * len(payload) + 4) AS BIGINT) AS bytes FROM frames GROUP BY ALL")
def w9_images(spark, d):
    """Frames are tagged, stored by node and hour, and counted from the store."""
    path = shared(spark, "images")
    store_frames(extend(frames(spark, d), origin="camera"), path)
    got = spark.read.parquet(path)
    return got.groupBy(F.col("node").cast("int").alias("node"), F.col("hour").cast("bigint").alias("hour")).agg(F.count(F.lit(1)).alias("frames"), F.sum(4 * F.size("payload") + 4).alias("bytes"))


@query("w10_image_cube", f"{FR} SELECT node, us, len(payload) AS width FROM frames")
def w10_image_cube(spark, d):
    """A cube of blobs keyed by time and node."""
    spec = CubeSpec("images", (Dim("node", "node", "int"), Dim("us", "us", "bigint")), (Agg("blob", "img", "payload", {"order": "seq"}),), "us")
    return Cube.insert(spec, frames(spark, d)).finish().select("node", "us", F.size("img").alias("width"))


@query("w15_adhoc_hour", f"{R} SELECT req_id, url FROM requests WHERE node = 3 AND us >= 1704153600000000 AND us < 1704326400000000")
def w15_adhoc_hour(spark, d):
    return requests(spark, d).where((F.col("node") == 3) & (F.col("us") >= 1704153600000000) & (F.col("us") < 1704326400000000)).select("req_id", "url")


@query("w16_sliding_top", f"{R} " + _top(f"(SELECT domain, unnest(range((us // {DAY}) * {DAY} - {9 * DAY}, (us // {DAY}) * {DAY} + 1, {DAY})) AS w FROM requests)", "w", "domain"))
def w16_sliding_top(spark, d):
    """Standing top ten over ten days, every day: cells are dealt to windows, not rows."""
    spec = CubeSpec("w16", (Dim("win", f"floor(us/{DAY})*{DAY}", "bigint"), Dim("domain", "domain")), (Agg("count", "n"),), "win")
    c = Cube.insert(spec, requests(spark, d)).slide(10 * DAY, DAY).cells
    return c.withColumn("rank", F.row_number().over(Window.partitionBy("win").orderBy(F.desc("n"), "domain"))).where("rank <= 10")


@query("w17_prefix", f"{R} SELECT url, count(*) AS n FROM requests WHERE url LIKE 'https://blog.%' GROUP BY 1")
def w17_prefix(spark, d):
    return requests(spark, d).where(F.col("url").startswith("https://blog.")).groupBy("url").agg(F.count(F.lit(1)).alias("n"))


@query("w18_correlate", f"{R}, s AS (SELECT url, count(*) AS n, max(size) AS top FROM requests WHERE CAST(concat('0x', substr(md5(url), 1, 8)) AS BIGINT) % 4 < 1 GROUP BY 1) SELECT count(*) AS urls, CAST(sum(n) AS BIGINT) AS rows, round(corr(n, top), 6) AS corr FROM s")
def w18_correlate(spark, d):
    """Hits against largest size, over a consistent sample of urls."""
    s = dg.consistent_sample(requests(spark, d), "url", 1, 4).groupBy("url").agg(F.count(F.lit(1)).alias("n"), F.max("size").alias("top"))
    return s.agg(F.count(F.lit(1)).alias("urls"), F.sum("n").alias("rows"), F.round(F.corr("n", "top"), 6).alias("corr"))


@query("w19_log_filter", f"{X} SELECT node, count(*) AS slow FROM transfers WHERE duration > 45 GROUP BY 1")
def w19_log_filter(spark, d):
    return dg.above(transfers(spark, d), "duration", 45.0).groupBy("node").agg(F.count(F.lit(1)).alias("slow"))


@query("w20_top_1000", f"{T} SELECT item, total, rank FROM (SELECT item, count(*) AS total, row_number() OVER (ORDER BY count(*) DESC, item) AS rank FROM terms GROUP BY 1) WHERE rank <= 1000")
def w20_top_1000(spark, d):
    """The thousand most frequent items over all sources, by the three-round protocol."""
    c = terms(spark, d).groupBy("node", "item").agg(F.count(F.lit(1)).alias("n"))
    return topk.global_topk(c, "node", "item", "n", 1000)[0]


@query("w21_backfill", f"{R} SELECT (us // {DAY}) * {DAY} AS \"window\", status, count(*) AS n FROM requests GROUP BY ALL")
def w21_backfill(spark, d):
    """Windows emitted after twelve hours, then deltas for what came late: together the batch answer."""
    from edgecube.operators import backfill as bf

    from .q_cube import late

    r = late(spark, d).withColumn("window", bucket("us", DAY))
    keys = ["window", "status"]
    first = r.where(F.col("arrival") <= F.col("window") + DAY + 12 * HOUR).groupBy(*keys).agg(F.count(F.lit(1)).alias("n"))
    whole = r.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"))
    return bf.replay(first, bf.delta(first, whole, keys, "n"), keys, "n")


@query("w22_missing_node", f"{R}, h AS (SELECT * FROM requests WHERE NOT (node = (SELECT min(node) FROM requests) AND us >= 1704844800000000)) SELECT (us // {DAY}) * {DAY} AS \"window\", count(*) AS rows, count(DISTINCT node) AS n_sources FROM h GROUP BY 1")
def w22_missing_node(spark, d):
    r = requests(spark, d)
    least = r.agg(F.min("node").alias("m")).first()["m"]
    h = r.where(~((F.col("node") == least) & (F.col("us") >= 1704844800000000)))
    by = h.groupBy(bucket("us", DAY).alias("window"), "node").agg(F.count(F.lit(1)).alias("n"))
    return by.groupBy("window").agg(F.sum("n").alias("rows"), F.count(F.lit(1)).alias("n_sources"))


@query("w23_moving_average", f"{R}, c AS (SELECT status, us // {DAY} AS day, sum(size) AS s, count(*) AS n FROM requests GROUP BY ALL) SELECT status, day, CAST(sum(s) OVER w AS DOUBLE) / CAST(sum(n) OVER w AS DOUBLE) AS mean FROM c WINDOW w AS (PARTITION BY status ORDER BY day RANGE BETWEEN 6 PRECEDING AND CURRENT ROW)")
def w23_moving_average(spark, d):
    """Mean of the last seven days, as a frame over daily cells."""
    c = requests(spark, d).groupBy("status", day().alias("day")).agg(F.sum("size").alias("s"), F.count(F.lit(1)).alias("n"))
    w = Window.partitionBy("status").orderBy("day").rangeBetween(-6, 0)
    return c.select("status", "day", (F.sum("s").over(w).cast("double") / F.sum("n").over(w).cast("double")).alias("mean"))


@query("w25_mixed_steps", f"{R}, a AS (SELECT CASE WHEN node % 2 = 0 THEN 5 ELSE 6 END AS step, us // {HOUR} AS h, node FROM requests), s AS (SELECT DISTINCT node, step, h // step AS b FROM a), m AS (SELECT DISTINCT node, h // 30 AS b FROM a) SELECT (SELECT count(*) FROM s) AS sent, (SELECT count(*) FROM m) AS needed")
def w25_mixed_steps(spark, d):
    """Sources at five and six hours meet at thirty: records sent, and records needed."""
    a = requests(spark, d).select("node", F.when(F.col("node") % 2 == 0, 5).otherwise(6).alias("step"), F.expr(f"CAST(floor(us/{HOUR}) AS BIGINT)").alias("h"))
    s = a.select("node", "step", F.floor(F.col("h") / F.col("step")).alias("b")).distinct().agg(F.count(F.lit(1)).alias("sent"))
    m = a.select("node", F.floor(F.col("h") / 30).alias("b")).distinct().agg(F.count(F.lit(1)).alias("needed"))
    return s.join(m)


@query("z_backhaul", f"{R} SELECT url, status, count(*) AS n FROM requests GROUP BY ALL")
def z_backhaul(spark, d):
    """Every row goes to the union, which aggregates: the answer is the same, the bytes are those of all rows."""
    shipped = requests(spark, d).repartition("pop")
    return shipped.groupBy("url", "status").agg(F.count(F.lit(1)).alias("n"))


@query("z_backhaul_bytes", f"{R} SELECT node, count(*) AS rows, CAST(sum({RAW_SQL}) AS BIGINT) AS bytes FROM requests GROUP BY 1")
def z_backhaul_bytes(spark, d):
    """What each node ships when every row goes to the union."""
    return requests(spark, d).groupBy("node").agg(F.count(F.lit(1)).alias("rows"), F.sum(wire_bytes(RAW)).alias("bytes"))


TRANSFER = {"us": "bigint", "node": "int", "pop": "int", "code": "string", "size": "bigint", "duration": "double"}
TRANSFER_SQL = "8 + 4 + 4 + 4 + 8 + 8 + strlen(code)"
#: What each workload sends over the wide area: its source, and parts of (rows, bytes of a row). The node is known by its link.
SENT_SQL = {
    "w1": ("r", [("SELECT DISTINCT node, d, " + HIST.bucket_sql("size", 32) + " FROM r", "20"), ("SELECT DISTINCT node, d FROM r", "16"), ("SELECT r.* FROM r JOIN p ON d = next WHERE size > p95", RAW_SQL)]),
    "w2": ("transfers", [("SELECT * FROM transfers WHERE size / duration < 10000", TRANSFER_SQL)]),
    "w3": ("r", [("SELECT DISTINCT node, d, url, status FROM r", "24 + strlen(url) + strlen(status)")]),
    "w4": ("r", [("SELECT DISTINCT node, domain FROM r", "20 + strlen(domain)")]),
    "w5": ("transfers", [("SELECT DISTINCT node, code, " + PRICES.bucket_sql("size", 63) + " FROM transfers", "16 + strlen(code)"), ("SELECT DISTINCT node, code, duration FROM transfers", "20 + strlen(code)")]),
    "w6": ("r", [("SELECT DISTINCT node, d5, domain FROM r", "20 + strlen(domain)")]),
    "w7": ("r", [("SELECT DISTINCT node, d5, referrer FROM r WHERE status = 'error' AND referrer IS NOT NULL", "20 + strlen(referrer)")]),
    "w8": ("r", [("SELECT DISTINCT node, d FROM r", "16")]),
}


def _ratio_sql():
    q = []
    for w, (source, parts) in SENT_SQL.items():
        sent = " UNION ALL ".join(f"SELECT {size} AS b FROM ({rows})" for rows, size in parts)
        q.append(f"SELECT '{w}' AS workload, (SELECT CAST(sum({RAW_SQL if source == 'r' else TRANSFER_SQL}) AS BIGINT) FROM {source}) AS raw_bytes, CAST(sum(b) AS BIGINT) AS sent_bytes FROM ({sent})")
    r = f"r AS (SELECT *, us // {DAY} AS d, us // {5 * DAY} AS d5 FROM referrals), p AS (SELECT d + 1 AS next, quantile_disc(size, 0.95) AS p95 FROM r GROUP BY 1)"
    return f"{RF}, {SQL['transfers']}, {r} SELECT *, raw_bytes / CAST(sent_bytes AS DOUBLE) AS ratio FROM (" + " UNION ALL ".join(q) + ")"


@query("y_bandwidth_ratio", _ratio_sql())
def y_bandwidth_ratio(spark, d):
    """Source bytes over bytes sent, for each of the eight workloads: cells, histograms or matching rows of each node."""
    r = settle(referrals(spark, d).withColumn("d", day()).withColumn("d5", F.expr(f"CAST(floor(us/{5 * DAY}) AS BIGINT)")), "referrals")
    x = settle(transfers(spark, d), "transfers")

    def cells(df, types, *keys):
        return df.select(*keys).distinct().select(wire_bytes(types).alias("b"))

    n = {"n": "bigint"}
    p = r.groupBy((F.col("d") + 1).alias("d")).agg(F.expr("percentile_disc(0.95) WITHIN GROUP (ORDER BY size)").alias("p95"))
    big = r.join(p, "d").where("size > p95").select(wire_bytes(RAW).alias("b"))
    hist = cells(r, {"d": "bigint", "bucket": "int"} | n, "node", "d", HIST.bucket("size", 32).alias("bucket"))
    sent = {
        "w1": (r, RAW, hist.unionByName(cells(r, {"d": "bigint"} | n, "node", "d")).unionByName(big)),
        "w2": (x, TRANSFER, x.where(F.col("size") / F.col("duration") < 10000).select(wire_bytes(TRANSFER).alias("b"))),
        "w3": (r, RAW, cells(r, {"d": "bigint", "url": "string", "status": "string"} | n, "node", "d", "url", "status")),
        "w4": (r, RAW, cells(r, {"domain": "string", "good": "bigint"} | n, "node", "domain")),
        "w5": (x, TRANSFER, cells(x, {"code": "string", "bucket": "int"} | n, "node", "code", PRICES.bucket("size", 63).alias("bucket")).unionByName(cells(x, {"code": "string", "duration": "double"} | n, "node", "code", "duration"))),
        "w6": (r, RAW, cells(r, {"d5": "bigint", "domain": "string"} | n, "node", "d5", "domain")),
        "w7": (r, RAW, cells(r.where("status = 'error' AND referrer IS NOT NULL"), {"d5": "bigint", "referrer": "string"} | n, "node", "d5", "referrer")),
        "w8": (r, RAW, cells(r, {"d": "bigint"} | n, "node", "d")),
    }
    out = None
    for w, (source, types, rows) in sent.items():
        one = metrics.bandwidth_ratio(source, wire_bytes(types), rows, F.col("b")).select(F.lit(w).alias("workload"), "*")
        out = one if out is None else out.unionByName(one)
    return out


@query("z_full_cube", f"{R} SELECT url, status, pop, grouping(url, status, pop) AS gid, count(*) AS n FROM requests GROUP BY CUBE (url, status, pop)")
def z_full_cube(spark, d):
    """All roll-ups built at ingest."""
    return requests(spark, d).cube("url", "status", "pop").agg(F.grouping_id().alias("gid"), F.count(F.lit(1)).alias("n"))


@query("z_last_write_wins", f"{R} SELECT count(*) AS keys, count(*) FILTER (WHERE last <> total) AS lost FROM (SELECT node, url, CAST(arg_max(size, us) AS BIGINT) AS last, CAST(sum(size) AS BIGINT) AS total FROM requests GROUP BY ALL)")
def z_last_write_wins(spark, d):
    """A store that overwrites instead of merging loses almost every sum."""
    c = requests(spark, d).groupBy("node", "url").agg(F.max_by("size", "us").alias("last"), F.sum("size").alias("total"))
    return c.agg(F.count(F.lit(1)).alias("keys"), F.count_if(F.col("last") != F.col("total")).alias("lost"))


@query("z_wait_all", f"{R}, a AS (SELECT us // {DAY} AS w, node, min(us) AS c FROM requests GROUP BY ALL) SELECT w AS \"window\", CASE WHEN count(*) = (SELECT count(DISTINCT node) FROM requests) THEN max(c) END AS emit_time FROM a GROUP BY 1")
def z_wait_all(spark, d):
    """Waiting for all sources: windows with a silent source are never emitted."""
    r = requests(spark, d)
    n = r.select("node").distinct().count()
    a = r.groupBy(day().alias("window"), "node").agg(F.min("us").alias("c"))
    return a.groupBy("window").agg(F.when(F.count(F.lit(1)) == n, F.max("c")).alias("emit_time"))


def request_graph(spark, d):
    """The url-and-code workload as a graph of a source, maps and two cubes."""
    cells = CubeSpec("local", (Dim("url", "url"), Dim("status", "status")), (Agg("count", "n"),))
    total = CubeSpec("total", (Dim("url", "url"), Dim("status", "status")), (Agg("sum", "total", "n"),))
    g = QueryGraph()
    g.chain([
        Node("read", "source", lambda: requests(spark, d)),
        Node("project", "map", lambda x: x.select("url", "status"), needs={"url": "string"}),
        Node("local", "cube", spec=cells).at("edge"),
        Node("subscribe", "subscriber").at("edge"),
        Node("total", "cube", spec=total).at("union"),
    ])
    return g


@query("g_graph", f"{R} SELECT url, status, CAST(count(*) AS BIGINT) AS total FROM requests GROUP BY ALL")
def g_graph(spark, d):
    """A validated, placed and compiled graph gives the batch answer."""
    return request_graph(spark, d).compile()["total"]


@query("g_complexity", f"{R}, s AS (SELECT pop, CAST(count(DISTINCT node) AS INT) AS n FROM requests GROUP BY 1) SELECT pop, n, 3 * n AS operators, n + 1 AS cubes FROM s")
def g_complexity(spark, d):
    """Operators and cubes of the graph over the source nodes of each point of presence; both grow by a fixed step with each node."""
    g = request_graph(spark, d)
    one, two = g.complexity(1), g.complexity(2)
    n = requests(spark, d).groupBy("pop").agg(F.count_distinct("node").cast("int").alias("n"))
    return n.select("pop", "n", *[(F.lit(a) + (F.col("n") - 1) * (b - a)).alias(c) for a, b, c in zip(one, two, ("operators", "cubes"), strict=True)])
