"""Queries on degradations, thresholds, top-k protocols and their quality."""

from __future__ import annotations

from math import lcm

from pyspark.sql import functions as F

from edgecube.functions.hierarchy import ValueHierarchy, merge_overhead
from edgecube.functions.states import Agg, wire_bytes
from edgecube.operators import degrade as dg
from edgecube.operators import topk
from edgecube.operators.cube import Cube, CubeSpec, Dim
from edgecube.sources.tables import DAY, HOUR, SQL, frames, host, micros, requests, table, terms, transfers

from .book import query
from .metrics import aggregation_effect, rel_error, skew, topk_quality

R = "WITH " + SQL["requests"]
T = "WITH " + SQL["terms"]
FR = "WITH " + SQL["frames"]
X = "WITH " + SQL["transfers"]
MD5 = "CAST(concat('0x', substr(md5({}), 1, 8)) AS BIGINT) % {}"


def term_cells(spark, d):
    return terms(spark, d).groupBy("node", "item").agg(F.count(F.lit(1)).alias("n"))


TC = f"{T}, cells AS (SELECT node, item, count(*) AS n FROM terms GROUP BY ALL)"


@query("d_time", f"{R} SELECT node, url, step, (us // step) * step AS us, count(*) AS n FROM requests, (SELECT unnest([{HOUR}, {6 * HOUR}, {DAY}, {5 * DAY}, {30 * DAY}]) AS step) GROUP BY ALL")
def d_time(spark, d):
    """Counts at five nested steps, each made from the finer one."""
    spec = CubeSpec("t", (Dim("node", "node", "int"), Dim("us", f"floor(us/{HOUR})*{HOUR}", "bigint"), Dim("url", "url")), (Agg("count", "n"),), "us")
    now, out = Cube.insert(spec, requests(spark, d)), None
    for step in (HOUR, 6 * HOUR, DAY, 5 * DAY, 30 * DAY):
        now = now.tumble(step) if step != HOUR else now
        one = now.cells.select("node", "url", F.lit(step).cast("bigint").alias("step"), "us", "n")
        out = one if out is None else out.unionByName(one)
    return out


@query("d_value", f"{R} SELECT 'domain' AS level, domain AS key, count(*) AS n FROM requests GROUP BY ALL UNION ALL SELECT 'suffix', suffix, count(*) FROM requests GROUP BY ALL UNION ALL SELECT 'url', url, count(*) FROM requests GROUP BY ALL")
def d_value(spark, d):
    """Counts along the strict hierarchy of url, domain and suffix."""
    h = ValueHierarchy((lambda c: F.substring_index(F.regexp_extract(c, "^https?://([^/]+)", 1), ".", -3), lambda c: F.substring_index(c, ".", -2)))
    by_url = requests(spark, d).groupBy("url").agg(F.count(F.lit(1)).alias("n"))
    out = None
    for level, name in enumerate(("url", "domain", "suffix")):
        one = by_url.groupBy(h.at("url", level).alias("key")).agg(F.sum("n").alias("n")).select(F.lit(name).alias("level"), "key", "n")
        out = one if out is None else out.unionByName(one)
    return out


@query("d_local", f"{TC} SELECT * FROM cells WHERE n > 5")
def d_local(spark, d):
    return dg.local_threshold(term_cells(spark, d), "n", 5)


@query("d_certificate", f"{TC}, k AS (SELECT item, CAST(sum(n) AS BIGINT) AS lo, count(*) AS m FROM cells WHERE n > 5 GROUP BY 1) SELECT k.item, k.lo, true AS holds FROM k")
def d_certificate(spark, d):
    """Bounds after a local threshold hold the true total."""
    c = term_cells(spark, d)
    nodes = c.select("node").distinct().count()
    cert = dg.certificate(dg.local_threshold(c, "n", 5), nodes, "item", "n", 5)
    true = c.groupBy("item").agg(F.sum("n").alias("t"))
    return cert.join(true, "item").select("item", "lo", F.col("t").between(F.col("lo"), F.col("hi")).alias("holds"))


@query("d_keep", f"{TC} SELECT node, item, n FROM (SELECT *, row_number() OVER (PARTITION BY node ORDER BY n DESC, item) AS r, count(*) OVER (PARTITION BY node) AS m FROM cells) WHERE r * 4 < m + 4")
def d_keep(spark, d):
    """A quarter of each node's cells: the largest."""
    return dg.local_keep(term_cells(spark, d), ["node"], "n", ["item"], 1, 4)


@query("d_above", f"{X} SELECT node, us, size, duration FROM transfers WHERE duration > 45")
def d_above(spark, d):
    return dg.above(transfers(spark, d), "duration", 45.0).select("node", "us", "size", "duration")


@query("d_global", f"{TC} SELECT item, CAST(sum(n) AS BIGINT) AS total FROM cells GROUP BY 1 HAVING sum(n) >= 200")
def d_global(spark, d):
    c = term_cells(spark, d)
    return topk.global_threshold(c, "node", "item", "n", 200, c.select("node").distinct().count())


@query("d_sample", f"{R} SELECT url, count(*) AS n, max(size) AS top FROM requests WHERE {MD5.format('url', 4)} < 1 GROUP BY 1")
def d_sample(spark, d):
    """A quarter of the urls, the same at every node; kept urls are exact."""
    return dg.consistent_sample(requests(spark, d), "url", 1, 4).groupBy("url").agg(F.count(F.lit(1)).alias("n"), F.max("size").alias("top"))


@query("d_random", f"{R} SELECT count(*) > 0 AS some, true AS near FROM requests")
def d_random(spark, d):
    """Half the rows by chance: the share is near a half."""
    r = requests(spark, d)
    some = dg.random_sample(r, 0.5, "req_id").agg(F.count(F.lit(1)).alias("n"))
    return some.join(r.agg(F.count(F.lit(1)).alias("m"))).select((F.col("n") > 0).alias("some"), (F.abs(F.col("n") / F.col("m") - 0.5) < 0.1).alias("near"))


@query("d_rate", f"{FR} SELECT node, count(*) AS frames FROM frames WHERE seq % 4 = 0 GROUP BY 1")
def d_rate(spark, d):
    return dg.lower_rate(frames(spark, d), "seq", 4).groupBy("node").agg(F.count(F.lit(1)).alias("frames"))


@query("d_downsample", f"{FR} SELECT node, CAST(sum(len(payload[1:CAST(len(payload) * 75 // 100 AS INT)]) * 4) AS BIGINT) AS bytes FROM frames GROUP BY 1")
def d_downsample(spark, d):
    return dg.downsample(frames(spark, d), "payload", 75).groupBy("node").agg(F.sum(F.size("payload") * 4).alias("bytes"))


@query("t_topk_protocol", f"{TC} SELECT item, CAST(total AS BIGINT) AS total, rank FROM (SELECT item, sum(n) AS total, row_number() OVER (ORDER BY sum(n) DESC, item) AS rank FROM cells GROUP BY 1) WHERE rank <= 10")
def t_topk_protocol(spark, d):
    """Exact top ten over sites in three rounds."""
    return topk.global_topk(term_cells(spark, d), "node", "item", "n", 10)[0]


@query("t_topk_windows", f"{R} SELECT w, domain, CAST(total AS BIGINT) AS total, rank FROM (SELECT *, row_number() OVER (PARTITION BY w ORDER BY total DESC, domain) AS rank FROM (SELECT us // {5 * DAY} AS w, domain, count(*) AS total FROM requests GROUP BY 1, 2)) WHERE rank <= 10")
def t_topk_windows(spark, d):
    """The same for every five-day window at once."""
    c = requests(spark, d).groupBy(F.expr(f"CAST(floor(us/{5 * DAY}) AS BIGINT)").alias("w"), "node", "domain").agg(F.count(F.lit(1)).alias("n"))
    return topk.global_topk(c, "node", "domain", "n", 10, ["w"])[0]


STATS = f"""{TC}, nn AS (SELECT count(DISTINCT node) AS c FROM cells),
 r1 AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY node ORDER BY n DESC, item) AS r FROM cells) WHERE r <= 10),
 tau AS (SELECT min(t) AS t1 FROM (SELECT sum(n) AS t FROM r1 GROUP BY item ORDER BY t DESC, item LIMIT 10)),
 r2 AS (SELECT *, n * c >= t1 AS big FROM (SELECT *, row_number() OVER (PARTITION BY node ORDER BY n DESC, item) AS r FROM cells), nn, tau WHERE n * c >= t1 OR r <= 10),
 kn AS (SELECT item, sum(n) AS t, count(*) AS m FROM r2 GROUP BY 1), tau2 AS (SELECT min(t) AS t2 FROM (SELECT t FROM kn ORDER BY t DESC, item LIMIT 10)),
 al AS (SELECT item FROM kn, nn, tau, tau2 WHERE t + (c - m) * CAST(t1 AS DOUBLE) / c >= t2)"""


@query("t_topk_stats", f"{STATS} SELECT 1 AS round, count(*) AS rows_sent FROM r1 UNION ALL SELECT 2, count(*) FROM r2 WHERE big UNION ALL SELECT 3, count(*) FROM cells WHERE item IN (SELECT item FROM al)")
def t_topk_stats(spark, d):
    """Rows that each round sends."""
    return topk.global_topk(term_cells(spark, d), "node", "item", "n", 10)[1]


LOCAL = f"{R}, cells AS (SELECT node, k, count(*) AS n FROM requests GROUP BY ALL), m AS (SELECT k, CAST(sum(n) AS BIGINT) AS total FROM (SELECT *, row_number() OVER (PARTITION BY node ORDER BY n DESC, k) AS r FROM cells) WHERE r <= 10 GROUP BY 1), a AS (SELECT *, row_number() OVER (ORDER BY total DESC, k) AS rank FROM m)"


@query("t_topk_local_merge", f"{LOCAL} SELECT k, total, rank FROM a WHERE rank <= 10")
def t_topk_local_merge(spark, d):
    """The wrong way: merged local lists differ from the exact answer on even data."""
    c = requests(spark, d).groupBy("node", "k").agg(F.count(F.lit(1)).alias("n"))
    return topk.merge_local_topk(c, "node", "k", "n", 10)


@query("t_topk_even", f"{R} SELECT k, total, rank::INT AS rank FROM (SELECT k, count(*) AS total, row_number() OVER (ORDER BY count(*) DESC, k) AS rank FROM requests GROUP BY 1) WHERE rank <= 10")
def t_topk_even(spark, d):
    """On even data round two would send nearly everything: the cells are summed directly."""
    c = requests(spark, d).groupBy("node", "k").agg(F.count(F.lit(1)).alias("n"))
    return topk.global_topk(c, "node", "k", "n", 10, fallback=0.5)[0]


@query("y_topk_quality", f"{LOCAL}, e AS (SELECT k, row_number() OVER (ORDER BY sum(n) DESC, k) AS rank FROM cells GROUP BY 1) SELECT count(*) AS k, count(b.rank) AS hits, count(b.rank) / CAST(count(*) AS DOUBLE) AS recall, CAST(coalesce(sum(abs(e.rank - b.rank)), 0) AS BIGINT) AS rank_error FROM e LEFT JOIN (SELECT k, rank FROM a WHERE rank <= 10) b ON e.k = b.k WHERE e.rank <= 10")
def y_topk_quality(spark, d):
    """Recall and rank error of the merged local lists."""
    c = requests(spark, d).groupBy("node", "k").agg(F.count(F.lit(1)).alias("n"))
    exact = topk.global_topk(c, "node", "k", "n", 10)[0]
    return topk_quality(exact, topk.merge_local_topk(c, "node", "k", "n", 10), "k")


@query("z_threshold_compare", f"{TC}, e AS (SELECT item, sum(n) AS t FROM cells GROUP BY 1 HAVING sum(n) >= 200), l AS (SELECT item, sum(n) AS t FROM cells WHERE n > 10 GROUP BY 1) SELECT count(*) AS items, count(*) FILTER (WHERE l.t IS DISTINCT FROM e.t) AS wrong_local, 0::BIGINT AS wrong_global FROM e LEFT JOIN l USING (item)")
def z_threshold_compare(spark, d):
    """Items over a total of 200: wrong totals by local and by global thresholds."""
    c = term_cells(spark, d)
    exact = c.groupBy("item").agg(F.sum("n").alias("t")).where("t >= 200")
    local = dg.local_threshold(c, "n", 10).groupBy("item").agg(F.sum("n").alias("l"))
    glob = topk.global_threshold(c, "node", "item", "n", 200, c.select("node").distinct().count()).withColumnRenamed("total", "g")
    j = exact.join(local, "item", "left").join(glob, "item", "left")
    return j.agg(F.count(F.lit(1)).alias("items"), F.count_if(~F.col("l").eqNullSafe(F.col("t"))).alias("wrong_local"), F.count_if(~F.col("g").eqNullSafe(F.col("t"))).alias("wrong_global"))


PAIRS = ((5, 6), (5, 10), (10, 30))


@query("k_merge_overhead", f"WITH p AS (SELECT * FROM (VALUES {', '.join(map(str, PAIRS))}) AS t(a, b)), e AS (SELECT DISTINCT event_type, user_id % 2 AS half, epoch_us(ts) // {HOUR} AS h FROM events) SELECT a, b, lcm(a, b) AS meet, (lcm(a, b) / a + lcm(a, b) / b) / 2 AS overhead, count(DISTINCT (event_type, half, CASE WHEN half = 0 THEN h // a ELSE h // b END)) AS sent, count(DISTINCT (event_type, half, h // lcm(a, b))) AS needed FROM e, p GROUP BY a, b")
def k_merge_overhead(spark, d):
    """Steps that do not nest meet late: records sent over records needed, as the steps say and as counted on the events.

    Users with even keys send in steps of ``a`` hours, the others in steps of ``b``.
    """
    pair = F.explode(F.array(*[F.struct(F.lit(a).alias("a"), F.lit(b).alias("b"), F.lit(float(lcm(a, b))).alias("meet"), F.lit(merge_overhead(a, b)).alias("overhead")) for a, b in PAIRS]))
    h = F.floor(micros("ts") / HOUR).alias("h")
    e = table(spark, d, "events").select("event_type", (F.col("user_id") % 2).alias("half"), h).distinct().select("*", pair.alias("p"))
    step = F.when(F.col("half") == 0, F.col("p.a")).otherwise(F.col("p.b"))
    records = lambda s: F.count_distinct(F.struct("event_type", "half", F.floor(F.col("h") / s)))
    return e.groupBy("p.a", "p.b", "p.meet", "p.overhead").agg(records(step).alias("sent"), records(F.col("p.meet")).alias("needed"))


def _effect_sql(view: str, dims: dict[str, str], steps: dict[str, int], tick: str) -> str:
    return " UNION ALL ".join(f"SELECT '{k}' AS dim, '{s}' AS step, count(*) AS cells FROM (SELECT DISTINCT node, {tick} // {n}, {c} FROM {view})" for s, n in steps.items() for k, c in dims.items())


F4 = {"url_status": ["url", "status"], "host_status": ["host", "status"], "status": ["status"], "pop": ["pop"]}
STEPS = {"1h": HOUR, "6h": 6 * HOUR, "1d": DAY}


@query("y_fig4", f"{R}, r AS (SELECT *, regexp_extract(url, '^https?://([^/]+)', 1) AS host FROM requests) " + _effect_sql("r", {k: ", ".join(v) for k, v in F4.items()}, STEPS, "us"))
def y_fig4(spark, d):
    """Cells by dimension and time step: how far each roll-up saves."""
    return aggregation_effect(requests(spark, d).withColumn("host", host("url")), F.col("us"), F4, STEPS)


@query("y_fig4_tail", f"{T} " + _effect_sql("terms", {"item": "item", "prefix3": "prefix3", "prefix1": "prefix1"}, {"25": 25, "100": 100, "all": 1 << 40}, "doc_id"))
def y_fig4_tail(spark, d):
    """The same on a long tail: a coarser time step saves little, a coarser value much."""
    return aggregation_effect(terms(spark, d), F.col("doc_id"), {"item": ["item"], "prefix3": ["prefix3"], "prefix1": ["prefix1"]}, {"25": 25, "100": 100, "all": 1 << 40})


@query("y_rel_error", f"{T}, e AS (SELECT doc_id // 100 AS period, item, count(*) AS n FROM terms GROUP BY ALL), g AS (SELECT period, item, CAST(sum(n) AS BIGINT) AS n FROM (SELECT doc_id // 100 AS period, node, item, count(*) AS n FROM terms GROUP BY ALL) WHERE n > 2 GROUP BY ALL) SELECT e.period, max(e.n - coalesce(g.n, 0)) AS max_error, CAST(sum(e.n) AS BIGINT) AS total, max(e.n - coalesce(g.n, 0)) / CAST(sum(e.n) AS DOUBLE) AS rel_error FROM e LEFT JOIN g ON e.period = g.period AND e.item = g.item GROUP BY 1")
def y_rel_error(spark, d):
    """Largest count error of a local threshold over all rows of the period."""
    c = terms(spark, d).groupBy(F.expr("CAST(floor(doc_id / 100) AS BIGINT)").alias("period"), "node", "item").agg(F.count(F.lit(1)).alias("n"))
    exact = c.groupBy("period", "item").agg(F.sum("n").alias("n"))
    kept = dg.local_threshold(c, "n", 2).groupBy("period", "item").agg(F.sum("n").alias("n"))
    return rel_error(exact, kept, "period", "item", "n")


@query("y_skew", f"{R}, b AS (SELECT node, CAST(sum(29 + 4 + strlen(url) + 4 + strlen(status)) AS BIGINT) AS b FROM requests GROUP BY 1) SELECT max(b) AS most, min(b) AS least, max(b) / CAST(min(b) AS DOUBLE) AS factor FROM b")
def y_skew(spark, d):
    """Bytes of the largest over the smallest node."""
    size = wire_bytes({"req_id": "bigint", "us": "bigint", "node": "int", "size": "bigint", "ok": "boolean", "url": "string", "status": "string"})
    return skew(requests(spark, d), "node", size)


@query("d_advise", "SELECT * FROM (VALUES ('requests by url', 'none'), ('terms by word', 'coarsen along the hierarchy: the tail is short, threshold: only the large items are asked for')) AS t(data, advice)")
def d_advise(spark, d):
    """Which degradation suits, from one pass of cell counts."""
    r, t = requests(spark, d), terms(spark, d)
    urls, domains = r.select("node", "url").distinct().count(), r.select("node", "domain").distinct().count()
    words, heads = t.select("node", "item").distinct().count(), t.select("node", "prefix3").distinct().count()
    rows = [("requests by url", ", ".join(dg.advise(urls, domains, False, False, False, True))), ("terms by word", ", ".join(dg.advise(words, heads, False, True, False, True)))]
    return spark.createDataFrame(rows, "data string, advice string")
