"""Queries on the operator library and the surface around it."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from edgecube.operators import library as lib
from edgecube.sources.tables import DAY, SQL, micros, requests, table, terms

from .book import query
from .q_cube import shared

R = "WITH " + SQL["requests"]
T = "WITH " + SQL["terms"]


@query("op_csv", "SELECT o_orderstatus AS status, count(*) AS n, CAST(sum(o_custkey) AS BIGINT) AS keys FROM orders GROUP BY 1")
def op_csv(spark, d):
    """Write as CSV, read with a schema."""
    path = shared(spark, "csv")
    lib.write_files(table(spark, d, "orders").select("o_custkey", "o_orderstatus"), path, "csv")
    back = lib.read_files(spark, path, "csv", "o_custkey bigint, status string")
    return back.groupBy("status").agg(F.count(F.lit(1)).alias("n"), F.sum("o_custkey").alias("keys"))


@query("op_json", "SELECT CAST(json_extract_string(props, '$.k') AS INT) AS k, count(*) AS n FROM events GROUP BY 1")
def op_json(spark, d):
    path = shared(spark, "json")
    lib.write_files(table(spark, d, "events").select("event_id", "props"), path, "json")
    back = lib.read_files(spark, path, "json", "event_id bigint, props string")
    return back.withColumn("k", F.from_json("props", "k int")["k"]).groupBy("k").agg(F.count(F.lit(1)).alias("n"))


@query("op_text", "SELECT r_name AS value FROM region")
def op_text(spark, d):
    path = shared(spark, "text")
    lib.write_files(table(spark, d, "region").select("r_name"), path, "text")
    return lib.read_files(spark, path, "text")


@query("op_parse_csv", "SELECT o_orderkey AS a, o_custkey AS b FROM orders")
def op_parse_csv(spark, d):
    lines = table(spark, d, "orders").select(F.concat_ws(",", "o_orderkey", "o_custkey").alias("line"))
    return lib.parse_csv(lines, "line", "a bigint, b bigint").select("a", "b")


@query("op_parse_regex", "SELECT page_id, regexp_extract(url, '^(https?)://([^/]+)', 1) AS scheme, regexp_extract(url, '^(https?)://([^/]+)', 2) AS host FROM pages")
def op_parse_regex(spark, d):
    return lib.parse_regex(table(spark, d, "pages").select("page_id", "url"), "url", "^(https?)://([^/]+)", ["scheme", "host"]).drop("url")


@query("op_grep", "SELECT page_id FROM pages WHERE regexp_matches(url, 'blog|news')")
def op_grep(spark, d):
    return lib.grep(table(spark, d, "pages"), "url", "blog|news").select("page_id")


@query("op_filters", "SELECT o_orderkey FROM orders WHERE o_totalprice < 200000 AND o_totalprice > 1000 AND o_orderstatus = 'O' AND o_custkey BETWEEN 10 AND 500")
def op_filters(spark, d):
    o = lib.equals(table(spark, d, "orders"), "o_orderstatus", "O")
    return lib.between(lib.greater_than(lib.less_than(o, "o_totalprice", 200000), "o_totalprice", 1000), "o_custkey", 10, 500).select("o_orderkey")


@query("op_extend", "SELECT r_regionkey, 'edge' AS origin, r_regionkey * 2 AS twice FROM region")
def op_extend(spark, d):
    return lib.project(lib.extend(table(spark, d, "region"), origin="edge", twice=F.col("r_regionkey") * 2), "r_regionkey", "origin", "twice")


@query("op_resample", f"{R}, c AS (SELECT status, us // {DAY} AS day, count(*) AS n FROM requests WHERE us // {DAY} % 3 <> 0 GROUP BY ALL), g AS (SELECT status, unnest(range(min(day), max(day) + 1)) AS day FROM c GROUP BY 1) SELECT status, day, coalesce(n, 0) AS n FROM g LEFT JOIN c USING (status, day)")
def op_resample(spark, d):
    c = requests(spark, d).withColumn("day", F.expr(f"CAST(floor(us/{DAY}) AS BIGINT)")).where("day % 3 <> 0").groupBy("status", "day").agg(F.count(F.lit(1)).alias("n"))
    return lib.fill_gaps(c, ["status"], "day", "n", 1)


@query("op_salted", f"{T} SELECT item, count(*) AS n FROM terms GROUP BY 1")
def op_salted(spark, d):
    """Counts of a hot key in two steps."""
    return lib.salted_count(terms(spark, d).select("node", "doc_id", "item"), "item")


@query("op_asof", "SELECT e.event_id, (SELECT max(o.event_id) FROM events o WHERE o.user_id = e.user_id AND o.event_type = 'click' AND o.ts <= e.ts) AS last_click FROM events e WHERE e.event_type = 'error'")
def op_asof(spark, d):
    """The user's latest click at or before each error."""
    e = table(spark, d, "events").select("event_id", "user_id", "event_type", micros("ts").alias("us"))
    click = e.where("event_type = 'click'").select("user_id", "us", F.col("event_id").alias("last_click"))
    return lib.as_of(e.where("event_type = 'error'").select("event_id", "user_id", "us"), click, "user_id", "us", "last_click").select("event_id", "last_click")


@query("op_range_join", f"{R}, p AS (SELECT * FROM (VALUES (0, 1704067200000000, 1704931200000000), (1, 1704931200000000, 1705795200000000), (2, 1705795200000000, 1707000000000000)) AS t(phase, a, b)) SELECT phase, count(*) AS n FROM requests JOIN p ON us >= a AND us < b GROUP BY 1")
def op_range_join(spark, d):
    """Rows in the phases of a link: a table of three rows."""
    p = spark.createDataFrame([(0, 1704067200000000, 1704931200000000), (1, 1704931200000000, 1705795200000000), (2, 1705795200000000, 1707000000000000)], "phase int, a bigint, b bigint")
    r = requests(spark, d)
    return r.join(F.broadcast(p), (r.us >= p.a) & (r.us < p.b)).groupBy("phase").agg(F.count(F.lit(1)).alias("n"))


@query("op_semi_anti", "SELECT c_custkey, c_custkey IN (SELECT user_id FROM events) AS seen FROM customer")
def op_semi_anti(spark, d):
    c, e = table(spark, d, "customer").select("c_custkey"), table(spark, d, "events")
    on = c.c_custkey == e.user_id
    return c.join(e, on, "left_semi").withColumn("seen", F.lit(True)).unionByName(c.join(e, on, "left_anti").withColumn("seen", F.lit(False)))


@query("op_rollup", f"{R} SELECT pop, node, count(*) AS n FROM requests GROUP BY ROLLUP (pop, node)")
def op_rollup(spark, d):
    return requests(spark, d).rollup("pop", "node").agg(F.count(F.lit(1)).alias("n"))


@query("op_grouping_sets", f"{R} SELECT pop, status, count(*) AS n FROM requests GROUP BY GROUPING SETS ((pop), (status))")
def op_grouping_sets(spark, d):
    return requests(spark, d).groupingSets([["pop"], ["status"]], "pop", "status").agg(F.count(F.lit(1)).alias("n"))


@query("op_pivot", f"{R} SELECT pop, count(*) FILTER (WHERE status = 'click') AS click, count(*) FILTER (WHERE status = 'error') AS error FROM requests GROUP BY 1")
def op_pivot(spark, d):
    return requests(spark, d).groupBy("pop").pivot("status", ["click", "error"]).agg(F.count(F.lit(1))).fillna(0)


@query("op_ranks", f"{R}, c AS (SELECT domain, count(*) AS n FROM requests GROUP BY 1) SELECT domain, rank() OVER (ORDER BY n DESC) AS r, dense_rank() OVER (ORDER BY n DESC) AS dr, ntile(4) OVER (ORDER BY n DESC, domain) AS q, percent_rank() OVER (ORDER BY n DESC) AS pr FROM c")
def op_ranks(spark, d):
    c = requests(spark, d).groupBy("domain").agg(F.count(F.lit(1)).alias("n"))
    w = Window.orderBy(F.desc("n"))  # one row for each domain
    return c.select("domain", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(Window.orderBy(F.desc("n"), "domain")).alias("q"), F.percent_rank().over(w).alias("pr"))


@query("op_sets", "SELECT c_nationkey AS node FROM customer INTERSECT SELECT s_nationkey FROM supplier")
def op_sets(spark, d):
    return table(spark, d, "customer").select(F.col("c_nationkey").alias("node")).intersect(table(spark, d, "supplier").select(F.col("s_nationkey").alias("node")))


@query("op_except", "SELECT c_custkey AS u FROM customer EXCEPT SELECT user_id FROM events")
def op_except(spark, d):
    return table(spark, d, "customer").select(F.col("c_custkey").alias("u")).subtract(table(spark, d, "events").select(F.col("user_id").alias("u")))


@query("op_topn", f"{R} SELECT req_id, size FROM requests ORDER BY size DESC, req_id LIMIT 25")
def op_topn(spark, d):
    return requests(spark, d).select("req_id", "size").orderBy(F.desc("size"), "req_id").limit(25)


@query("op_domain_udf", f"{R} SELECT url, domain FROM requests GROUP BY ALL")
def op_domain_udf(spark, d):
    """The url-to-domain function as a vectorised user function; the native form is used elsewhere."""

    @F.pandas_udf("string")
    def domain(u: pd.Series) -> pd.Series:
        return u.str.extract(r"^https?://([^/]+)")[0].str.split(".").str[-3:].str.join(".")

    return requests(spark, d).select("url").distinct().select("url", domain("url").alias("domain"))


@query("op_udtf", "SELECT n, rows, CAST(unnest([i * 64 // n for i in range(1, n)]) AS INT) AS cut FROM (SELECT CAST(l_quantity AS INT) AS n, count(*) AS rows FROM lineitem GROUP BY 1)")
def op_udtf(spark, d):
    """The cuts of a nested histogram as a table function, with as many buckets as each quantity in lineitem."""

    @F.udtf(returnType="cut: int")
    class Cuts:
        def eval(self, n: int):
            yield from ((i * 64 // n,) for i in range(1, n or 0))

    sizes = table(spark, d, "lineitem").groupBy(F.col("l_quantity").cast("int").alias("n")).agg(F.count(F.lit(1)).alias("rows"))
    return sizes.lateralJoin(Cuts(F.col("n").outer())).select("n", "rows", "cut")
