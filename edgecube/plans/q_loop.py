"""Queries on monitors, policies, the control loop and its measures."""

from __future__ import annotations

from pyspark.sql import functions as F

from edgecube.functions.states import wire_bytes
from edgecube.operators.degrade import Levels
from edgecube.sources.scratch import settle
from edgecube.sources.tables import HOUR, SQL, frames, requests, table, words

from . import control, metrics
from .book import query
from .policy import CAP_POLICIES, Ladder, Rung, interleaved, priority, single

R = "WITH RECURSIVE " + SQL["requests"]
TICK, TICKS = 6 * HOUR, 120
BASE_US = 1704067200000000  # 2024-01-01
ROW = {"node": "int", "tick": "bigint", "url": "string", "status": "string", "n": "bigint"}


def loop_cells(spark, d):
    """Request counts by node, tick of six hours, url and status; ticks count from the first day."""
    r = requests(spark, d)
    first = F.expr(f"CAST(floor((us - {BASE_US}) / {TICK}) AS BIGINT)")
    return r.groupBy("node", first.alias("tick"), "url", "status").agg(F.count(F.lit(1)).alias("n"))


def loop_links(cells, caps):
    return control.link_model(cells.select("node").distinct(), TICKS, caps)


#: Capacity by phase: bytes for each node and tick.
CAPS = [(0, 2000), (30, 250), (60, 120), (90, 2000)]
CELLS = f"cells AS (SELECT node, (us - {BASE_US}) // {TICK} AS tick, url, status, count(*) AS n FROM requests GROUP BY ALL)"
BYTES = "28 + strlen(url) + strlen(status)"


def _cells_at(r: Rung) -> str:
    block = f"(tick // {r.step}) * {r.step}"
    keep = f"WHERE CAST(concat('0x', substr(md5(url), 1, 8)) AS BIGINT) % {r.den} < {r.num}" if r.by == "sample" else ""
    grouped = f"SELECT node, {block} AS tick, url, status, CAST(sum(n) AS BIGINT) AS n FROM cells {keep} GROUP BY ALL"
    if r.by != "value":
        return grouped
    return f"SELECT node, tick, url, status, n FROM (SELECT *, row_number() OVER (PARTITION BY node, tick ORDER BY n DESC, url, status) AS rr, count(*) OVER (PARTITION BY node, tick) AS mm FROM ({grouped})) WHERE rr * {r.den} < mm * {r.num} + {r.den}"


def _priced(ladder: Ladder) -> str:
    parts = [f"SELECT node, tick + {r.step - 1} AS tick, {i} AS rung, count(*) AS rows, CAST(sum({BYTES}) AS BIGINT) AS bytes FROM ({_cells_at(r)}) GROUP BY ALL" for i, r in enumerate(ladder.rungs)]
    return "priced AS (" + " UNION ALL ".join(parts) + ")"


def _cap_sql(caps) -> str:
    out = str(caps[0][1])
    for start, c in caps[1:]:
        out = f"CASE WHEN t >= {start} THEN {c} ELSE {out} END"
    return out


def loop_sql(ladder: Ladder, caps, last: str) -> str:
    """The fold as a recursive query over ticks; instant knowledge of each tick's latency."""
    n = len(ladder.rungs)
    steps = ", ".join(str(r.step) for r in ladder.rungs)
    fit = " ".join(f"WHEN rels[{i + 1}] <= rels[rung + 1] * ratio * 1.0 THEN {i}" for i in range(n))
    return f"""{R}, {CELLS}, {_priced(ladder)},
 rel AS (SELECT list(b / CAST(f AS DOUBLE) ORDER BY rung) AS rels FROM (SELECT rung, sum(bytes) AS b, (SELECT sum(bytes) FROM priced WHERE rung = 0) AS f FROM priced GROUP BY rung)),
 grid AS (SELECT node, t, {_cap_sql(caps)} AS cap FROM (SELECT DISTINCT node FROM cells), (SELECT unnest(range({TICKS})) AS t)),
 fold(node, tick, rung, sent, drained, queue, latency, ratio) AS (
  SELECT g.node, 0::BIGINT, 0, coalesce(p.bytes, 0)::BIGINT, least(coalesce(p.bytes, 0), g.cap)::BIGINT, greatest(coalesce(p.bytes, 0) - g.cap, 0)::BIGINT, coalesce(p.bytes, 0) / CAST(g.cap AS DOUBLE),
         CASE WHEN coalesce(p.bytes, 0) = 0 THEN 1e6 ELSE least(1e6, 1.0::DOUBLE / (coalesce(p.bytes, 0) / CAST(g.cap AS DOUBLE))) END
  FROM grid g LEFT JOIN priced p ON p.node = g.node AND p.tick = 0 AND p.rung = 0 WHERE g.t = 0
  UNION ALL
  SELECT node, tick, rung, sent, least(q, cap), greatest(q - cap, 0), q / CAST(cap AS DOUBLE), CASE WHEN q = 0 THEN 1e6 ELSE least(1e6, 1.0::DOUBLE / (q / CAST(cap AS DOUBLE))) END FROM (
   SELECT c.node, c.tick, c.rung, coalesce(p.bytes, 0)::BIGINT AS sent, (c.queue + coalesce(p.bytes, 0))::BIGINT AS q, g.cap FROM (
    SELECT node, tick, queue, CASE WHEN tick % greatest(st[rung + 1], st[want + 1]) = 0 THEN want ELSE rung END AS rung FROM (
     SELECT f.node, f.tick + 1 AS tick, f.queue, f.rung, [{steps}] AS st, CASE {fit} ELSE {n - 1} END AS want FROM fold f, rel WHERE f.tick + 1 < {TICKS})) c
   JOIN grid g ON g.node = c.node AND g.t = c.tick LEFT JOIN priced p ON p.node = c.node AND p.tick = c.tick AND p.rung = c.rung))
 {last}"""


def run(spark, d, name, caps=CAPS, cells=None, **options):
    """(cells, ladder, loop): the cells are made once, and every rung, the links and what is sent read them."""
    cells = settle(loop_cells(spark, d), "cells") if cells is None else cells
    ladder = CAP_POLICIES[name]
    priced = settle(control.rung_bytes(cells, ladder, "node", "tick", ["url", "status"], "n", wire_bytes(ROW), "url"), "priced")
    rel = control.measured_rel(priced, len(ladder.rungs))
    return cells, ladder, control.run_loop(priced, loop_links(cells, caps), ladder, rel, **options)


@query("k_rung_bytes", f"{R}, {CELLS}, {_priced(CAP_POLICIES['threshold'])} SELECT * FROM priced")
def k_rung_bytes(spark, d):
    """Bytes of every rung by node and tick, in one pass over the cells for each grouping."""
    return control.rung_bytes(loop_cells(spark, d), CAP_POLICIES["threshold"], "node", "tick", ["url", "status"], "n", wire_bytes(ROW), "url")


def _loop(name):
    @query(f"k_loop_{name}", loop_sql(CAP_POLICIES[name], CAPS, "SELECT * FROM fold"))
    def loop(spark, d):
        return run(spark, d, name)[2]

    loop.__doc__ = f"The adaptive loop under policy {name}: rung, bytes, queue, latency and ratio by node and tick."
    return loop


for _name in CAP_POLICIES:
    _loop(_name)


@query("y_bandwidth_series", loop_sql(CAP_POLICIES["sample"], CAPS, "SELECT tick, CAST(sum(drained) AS BIGINT) AS received FROM fold GROUP BY 1"))
def y_bandwidth_series(spark, d):
    return metrics.rate_series(run(spark, d, "sample")[2])


@query("y_window_series", loop_sql(CAP_POLICIES["max10"], CAPS, "SELECT tick, CAST(sum([1, 5, 10][rung + 1]) AS BIGINT) AS steps, max([1, 5, 10][rung + 1]) AS longest FROM fold GROUP BY 1"))
def y_window_series(spark, d):
    """Time step in use, over time."""
    step = F.element_at(F.array(F.lit(1), F.lit(5), F.lit(10)), F.col("rung") + 1)
    return run(spark, d, "max10")[2].groupBy("tick").agg(F.sum(step).alias("steps"), F.max(step).alias("longest"))


@query("y_latency", loop_sql(CAP_POLICIES["threshold"], CAPS, "SELECT (tick // 8) * 8 AS \"window\", quantile_disc(latency, 0.5) AS median, quantile_disc(latency, 0.95) AS p95, max(latency) AS worst FROM fold GROUP BY 1"))
def y_latency(spark, d):
    """Median, 95th percentile and worst latency over windows of eight ticks."""
    return metrics.latency_percentiles(run(spark, d, "threshold")[2], 8)


@query("y_recovery", loop_sql(CAP_POLICIES["null"], CAPS, "SELECT coalesce(max(CASE WHEN p > 1.0 THEN tick END) - 90 + 1, 0)::BIGINT AS ticks FROM (SELECT tick, quantile_disc(latency, 0.95) AS p FROM fold WHERE tick >= 90 GROUP BY 1)"))
def y_recovery(spark, d):
    """Ticks until latency is normal again after shaping ends, without degradation."""
    return metrics.recovery_time(run(spark, d, "null")[2], 90, 1.0)


@query("y_utilisation", loop_sql(CAP_POLICIES["max5"], CAPS, "SELECT f.node, sum(f.sent) / CAST(sum(g.cap) AS DOUBLE) AS used FROM fold f JOIN grid g ON g.node = f.node AND g.t = f.tick GROUP BY 1"))
def y_utilisation(spark, d):
    cells, _, loop = run(spark, d, "max5")
    return metrics.utilisation(loop, loop_links(cells, CAPS))


@query("k_conservation", f"{R} SELECT DISTINCT node, true AS holds FROM requests")
def k_conservation(spark, d):
    """Bytes sent less bytes drained are what is left in the queue, at every node."""
    loop = run(spark, d, "sample")[2]
    total = loop.groupBy("node").agg((F.sum("sent") - F.sum("drained")).alias("left"), F.max_by("queue", "tick").alias("queue"))
    return total.select("node", (F.col("left") == F.col("queue")).alias("holds"))


@query("k_loop_acked")
def k_loop_acked(spark, d):
    """The loop that knows only acknowledged markers; checked against a brute-force queue in the tests."""
    return run(spark, d, "sample", mode="acked")[2]


@query("k_loop_queue")
def k_loop_queue(spark, d):
    """The loop driven by the growth of the queue."""
    return run(spark, d, "sample", mode="queue")[2]


@query("z_backpressure")
def z_backpressure(spark, d):
    """Reaction only when the queue is full."""
    return run(spark, d, "sample", mode="backpressure", limit=2000)[2]


@query("z_static_pessimistic", loop_sql(Ladder("p", (CAP_POLICIES["sample"].rungs[3],)), CAPS, "SELECT node, tick, sent, drained, queue FROM fold"))
def z_static_pessimistic(spark, d):
    """A level fixed in advance for the worst link."""
    return run(spark, d, "sample", fixed=3)[2].select("node", "tick", "sent", "drained", "queue")


@query("z_static_optimistic", loop_sql(CAP_POLICIES["null"], CAPS, "SELECT node, tick, sent, drained, queue FROM fold"))
def z_static_optimistic(spark, d):
    """Full fidelity fixed in advance."""
    return run(spark, d, "sample", fixed=0)[2].select("node", "tick", "sent", "drained", "queue")


@query("k_downstream")
def k_downstream(spark, d):
    """A node obeys the smaller of its own ratio and that of the link behind it."""
    return run(spark, d, "sample", downstream=[1.0] * 40 + [0.3] * 40 + [1.0] * 40)[2]




def _sent_cells(name: str) -> str:
    """SQL of the cells that a policy's loop sends, tagged with their fidelity."""
    return " UNION ALL ".join(f"SELECT c.node, c.tick, c.url, c.status, c.n, {r.step} AS step, {r.num} AS num, {r.den} AS den FROM ({_cells_at(r)}) c JOIN fold f ON f.node = c.node AND f.tick = c.tick + {r.step - 1} AND f.rung = {i}" for i, r in enumerate(CAP_POLICIES[name].rungs))


@query("k_emit", loop_sql(CAP_POLICIES["sample"], CAPS, f"SELECT * FROM ({_sent_cells('sample')})"))
def k_emit(spark, d):
    """Cells as sent, tagged with their fidelity."""
    cells, ladder, loop = run(spark, d, "sample")
    return control.emit(cells, loop, ladder, "node", "tick", ["url", "status"], "n", "url")


MERGED = f"""{R}, {CELLS}, tagged AS (
  SELECT tick, url, status, n, 1 AS step, 1 AS num, 1 AS den FROM cells WHERE node % 3 = 0 UNION ALL
  SELECT (tick // 5) * 5, url, status, CAST(sum(n) AS BIGINT), 5, 1, 2 FROM cells WHERE node % 3 = 1 AND CAST(concat('0x', substr(md5(url), 1, 8)) AS BIGINT) % 2 < 1 GROUP BY 1, 2, 3 UNION ALL
  SELECT (tick // 10) * 10, url, status, CAST(sum(n) AS BIGINT), 10, 1, 1 FROM cells WHERE node % 3 = 2 GROUP BY 1, 2, 3)
 SELECT (tick // s) * s AS tick, url, status, s AS step, rate, CAST(sum(n) AS BIGINT) AS n FROM (
  SELECT *, max(step) OVER (PARTITION BY tick // 30) AS s, min(num / CAST(den AS DOUBLE)) OVER (PARTITION BY tick // 30) AS rate, max(den) OVER (PARTITION BY tick // 30) AS dd FROM tagged)
 WHERE CAST(concat('0x', substr(md5(url), 1, 8)) AS BIGINT) % dd < rate * dd GROUP BY ALL"""


@query("k_merge_mixed", MERGED)
def k_merge_mixed(spark, d):
    """Three groups of nodes at different fidelity, merged at the worst of them."""
    cells, out = loop_cells(spark, d), None
    for i, r in enumerate((Rung(1), Rung(5, 1, 2, "sample"), Rung(10))):
        c = control.degrade_cells(cells.where(F.col("node") % 3 == i), r, "node", "tick", ["url", "status"], "n", "url")
        one = c.select("tick", "url", "status", "n", F.lit(r.step).alias("step"), F.lit(r.num).alias("num"), F.lit(r.den).alias("den"))
        out = one if out is None else out.unionByName(one)
    return control.merge_mixed(out, "tick", ["url", "status"], "n", 30, "url")


ACKED = f""", m AS (SELECT node, tick, sum(sent) OVER w AS offered, sum(drained) OVER w AS gone FROM fold WINDOW w AS (PARTITION BY node ORDER BY tick)),
 a AS (SELECT m.node, m.tick, {TICK // 1_000_000}.0::DOUBLE AS k, CAST((min(g.tick) + 1 - m.tick) * {TICK // 1_000_000} AS DOUBLE) AS t FROM m LEFT JOIN m g ON g.node = m.node AND g.tick >= m.tick AND g.gone >= m.offered GROUP BY m.node, m.tick)
 SELECT *, k / t AS ratio FROM a"""


@query("m_ack", loop_sql(CAP_POLICIES["null"], CAPS, ACKED))
def m_ack(spark, d):
    """Seconds of data between markers, one at each tick's end, over the time their acknowledgement took; null where none came."""
    from pyspark.sql.window import Window

    second, w = TICK // 1_000_000, Window.partitionBy("node").orderBy("tick")
    m = settle(run(spark, d, "null")[2].select("node", "tick", F.sum("sent").over(w).alias("offered"), F.sum("drained").over(w).alias("gone")), "markers")
    g = m.select(F.col("node").alias("n"), F.col("tick").alias("at"), F.col("gone").alias("by"))
    acked = m.join(g, (F.col("node") == F.col("n")) & (F.col("at") >= F.col("tick")) & (F.col("by") >= F.col("offered")), "left").groupBy("node", "tick").agg(F.min("at").alias("at"))
    took = acked.select("node", "tick", F.lit(float(second)).alias("k"), ((F.col("at") + 1 - F.col("tick")) * second).cast("double").alias("t"))
    return took.withColumn("ratio", F.col("k") / F.col("t"))


@query("m_queue", loop_sql(CAP_POLICIES["null"], CAPS, "SELECT node, tick, CASE WHEN sent = 0 THEN 1.0 ELSE (sent - (queue - lag(queue, 1, 0) OVER (PARTITION BY node ORDER BY tick))) / CAST(sent AS DOUBLE) END AS ratio FROM fold"))
def m_queue(spark, d):
    """Capacity ratio from the growth of the queue."""
    from pyspark.sql.window import Window

    grown = F.col("queue") - F.lag("queue", 1, 0).over(Window.partitionBy("node").orderBy("tick"))
    return run(spark, d, "null")[2].select("node", "tick", F.when(F.col("sent") == 0, F.lit(1.0)).otherwise((F.col("sent") - grown) / F.col("sent")).alias("ratio"))


@query("m_downstream", f"{R} SELECT node, least(own, down) AS ratio FROM (SELECT node, count(*) / 400.0::DOUBLE AS own, 1.25::DOUBLE AS down FROM requests GROUP BY 1)")
def m_downstream(spark, d):
    by = requests(spark, d).groupBy("node").agg((F.count(F.lit(1)) / F.lit(400.0)).alias("own"))
    return by.select("node", F.least("own", F.lit(1.25)).alias("ratio"))


IMAGE = Levels("image", (100, 75, 50), (1.0, 0.75, 0.5))
RATE = Levels("rate", (1, 2, 4, 8, 16, 32), (1.0, 0.5, 0.25, 0.125, 0.0625, 0.03125))


def walked(spark, d, ladder):
    """(rung, image, every, frames, bytes): what each rung of image size and frame rate leaves of the frames table."""
    rung = F.array(*[F.struct(F.lit(i).alias("rung"), F.lit(s[0]).alias("image"), F.lit(s[1]).alias("every")) for i, s in enumerate(ladder.rungs)])
    kept = frames(spark, d).select("seq", F.size("payload").alias("n"), F.explode(rung).alias("x")).select("seq", "n", "x.*").where("seq % every = 0")
    size = 4 * F.least("n", F.greatest(F.lit(1), (F.col("n") * F.col("image") / 100).cast("int")))
    return kept.groupBy("rung", "image", "every").agg(F.count(F.lit(1)).alias("frames"), F.sum(size).cast("bigint").alias("bytes"))


def walked_sql(rows: str, cols: str) -> str:
    return f"WITH {SQL['frames']}, l AS (SELECT * FROM (VALUES {rows}) AS t({cols})) SELECT l.*, count(*) AS frames, CAST(sum(4 * least(len(payload), greatest(1, len(payload) * image // 100))) AS BIGINT) AS bytes FROM frames JOIN l ON seq % every = 0 GROUP BY {cols}"


@query("p_priority", walked_sql("(0, 100, 1, 1.0::DOUBLE), (1, 75, 1, 0.75), (2, 50, 1, 0.5), (3, 50, 2, 0.25), (4, 50, 4, 0.125), (5, 50, 8, 0.0625), (6, 50, 16, 0.03125), (7, 50, 32, 0.015625)", "rung, image, every, rel"))
def p_priority(spark, d):
    """Image size first, down to half, then the frame rate, with the frames and bytes that each rung leaves."""
    ladder = priority(IMAGE, RATE)
    rel = F.element_at(F.array(*map(F.lit, ladder.rel)), F.col("rung") + 1)
    return walked(spark, d, ladder).select("rung", "image", "every", rel.alias("rel"), "frames", "bytes")


@query("p_interleaved", walked_sql("(0, 100, 1), (1, 75, 1), (2, 75, 2), (3, 50, 2), (4, 50, 4), (5, 50, 8), (6, 50, 16), (7, 50, 32)", "rung, image, every"))
def p_interleaved(spark, d):
    """Image size and frame rate in turn, with the frames and bytes that each rung leaves."""
    return walked(spark, d, interleaved(IMAGE, RATE))


#: The image experiment: frames of 26 kB at 25 a second; a tick is a second; caps in bytes a second (400 and 250 kbit/s).
#: The size of a frame is that of the frames table, and all capacities shrink with it.
FRAME, FPS, CAMERAS, IMAGE_TICKS, SHAPED, FREED = 26_000, 25, 80, 2400, 210, 360
#: Links are unequal: unshaped, a node has this much.
OWN_CAP = "700000 + 10000 * ((node * 37) % 80)"
OFF_CAPS = [(0, OWN_CAP), (SHAPED, "50000"), (FREED, OWN_CAP)]
ON_CAPS = [(0, OWN_CAP), (SHAPED, "50000"), (240, "31250"), (FREED, OWN_CAP)]
NULL = Ladder("null", (Rung(),), (1.0,))
FRAMES = SQL["frames"] + f", f AS (SELECT coalesce(max(4 * len(payload) + 4), {FRAME})::BIGINT AS size FROM frames)"


def _image_cap(caps) -> str:
    out = f"({caps[0][1]})"
    for start, c in caps[1:]:
        out = f"CASE WHEN tick >= {start} THEN ({c}) ELSE {out} END"
    return f"CAST({out} AS BIGINT)"


def images(spark, d, ladder, caps, nodes=CAMERAS, **options):
    """The camera loop: every node offers FPS frames a tick, and each rung sends its share of the bytes."""
    size = frames(spark, d).agg(F.max(4 * F.size("payload") + 4)).first()[0] or FRAME
    n = spark.range(nodes).select(F.col("id").cast("int").alias("node"))
    grid = n.select("node", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(IMAGE_TICKS - 1).cast("bigint"))).alias("tick"))
    rung = F.array(*[F.struct(F.lit(i).alias("rung"), F.lit(int(size * FPS * r)).cast("bigint").alias("bytes")) for i, r in enumerate(ladder.rel)])
    priced = grid.select("node", "tick", F.explode(rung).alias("x")).select("node", "tick", "x.rung", "x.bytes")
    links = grid.select("node", "tick", F.expr(f"{_image_cap(caps)} * {size} div {FRAME}").alias("cap_bytes"))
    return control.run_loop(priced, links, ladder, list(ladder.rel), **options)


def image_sql(rel: tuple, caps, last: str, nodes: int = CAMERAS) -> str:
    """The camera loop as a recursive query; the frame's size travels along with each node."""
    bytes_at = "[" + ", ".join(f"CAST(floor({FPS} * size * {r}::DOUBLE) AS BIGINT)" for r in rel) + "]"
    rels = ", ".join(f"{r}::DOUBLE" for r in rel)
    fit = " ".join(f"WHEN {r}::DOUBLE <= ([{rels}])[rung + 1] * ratio THEN {i}" for i, r in enumerate(rel))
    state = f"SELECT node, tick, rung, size, q, cap, greatest(q - cap, 0) AS queue, CASE WHEN q = 0 THEN 1e6::DOUBLE ELSE least(1e6::DOUBLE, 1.0::DOUBLE / (q / CAST(cap AS DOUBLE))) END AS ratio"
    offer = f"SELECT node, tick, rung, size, CAST(queue + {bytes_at}[rung + 1] AS BIGINT) AS q, CAST(({_image_cap(caps)} * size) // {FRAME} AS BIGINT) AS cap"
    return f"""WITH RECURSIVE {FRAMES}, fold(node, tick, rung, size, q, cap, queue, ratio) AS (
 {state} FROM ({offer} FROM (SELECT n.node::INT AS node, 0::BIGINT AS tick, 0 AS rung, size, 0::BIGINT AS queue FROM f, (SELECT unnest(range({nodes})) AS node) n))
 UNION ALL {state} FROM ({offer} FROM (SELECT node, tick + 1 AS tick, CASE {fit} ELSE {len(rel) - 1} END AS rung, size, queue FROM fold WHERE tick + 1 < {IMAGE_TICKS}))),
 loop AS (SELECT node, tick, rung, queue, q - queue AS drained, q / CAST(cap AS DOUBLE) AS latency FROM fold)
 {last}"""


SIZE_THEN_RATE, RATE_ONLY = priority(IMAGE, RATE), single(RATE)


@query("w12_images_off", image_sql(NULL.rel, OFF_CAPS, "SELECT node, tick, queue, latency FROM loop"))
def w12_images_off(spark, d):
    """Eighty cameras, no degradation: latency climbs while links are shaped, and falls long after."""
    return images(spark, d, NULL, OFF_CAPS).select("node", "tick", "queue", "latency")


@query("w12_images_on", image_sql(SIZE_THEN_RATE.rel, ON_CAPS, "SELECT node, tick, rung, queue, latency FROM loop"))
def w12_images_on(spark, d):
    """The same with image size, then frame rate: latency stays bounded."""
    return images(spark, d, SIZE_THEN_RATE, ON_CAPS).select("node", "tick", "rung", "queue", "latency")


WINDOWS = "SELECT (tick // 8) * 8 AS \"window\", quantile_disc(latency, 0.5) AS median, quantile_disc(latency, 0.95) AS p95, max(latency) AS worst, CAST(sum(drained) AS BIGINT) AS received FROM loop GROUP BY 1"


def _windows(name, ladder, caps, doc):
    @query(name, image_sql(ladder.rel, caps, WINDOWS))
    def windows(spark, d):
        return metrics.latency_percentiles(images(spark, d, ladder, caps), 8, F.sum("drained").alias("received"))

    windows.__doc__ = f"Latency over the nodes and bytes received, in windows of eight seconds: {doc}."
    return windows


_windows("w12_latency_off", NULL, OFF_CAPS, "no degradation")
_windows("w12_latency_rate", RATE_ONLY, ON_CAPS, "frame rate reduced")
_windows("w12_latency_on", SIZE_THEN_RATE, ON_CAPS, "image size, then frame rate")


@query("y_fidelity", image_sql(SIZE_THEN_RATE.rel, ON_CAPS, "SELECT tick, ([100, 75, 50, 50, 50, 50, 50, 50])[rung + 1] AS image, 25.0 / ([1, 1, 1, 2, 4, 8, 16, 32])[rung + 1] AS fps FROM loop", 1))
def y_fidelity(spark, d):
    """Image size and frame rate delivered by one node, over time."""
    loop = images(spark, d, SIZE_THEN_RATE, ON_CAPS, 1)
    at = lambda v: F.element_at(F.array(*map(F.lit, v)), F.col("rung") + 1)
    return loop.select("tick", at([100, 75, 50, 50, 50, 50, 50, 50]).alias("image"), (F.lit(25.0) / at([1, 1, 1, 2, 4, 8, 16, 32])).alias("fps"))


_LAST = ", ".join(f"coalesce(max(CASE WHEN {c} > 1.0 THEN tick END) - {FREED} + 1, 0)::BIGINT AS {c}_ticks" for c in ("median", "p95", "worst"))


@query("y_recovery_images", image_sql(NULL.rel, OFF_CAPS, f"SELECT {_LAST} FROM (SELECT tick, quantile_disc(latency, 0.5) AS median, quantile_disc(latency, 0.95) AS p95, max(latency) AS worst FROM loop WHERE tick >= {FREED} GROUP BY 1)"))
def y_recovery_images(spark, d):
    """Ticks to recover without degradation: the median first, the slowest links much later, all within the run."""
    return metrics.recovery_by_quantile(images(spark, d, NULL, OFF_CAPS), FREED, 1.0)


def _each_policy(last) -> str:
    return " UNION ALL ".join(f"SELECT '{p}' AS policy, * FROM ({loop_sql(ladder, CAPS, last(p, ladder))})" for p, ladder in CAP_POLICIES.items())


def _all_policies(spark, d, one):
    out, cells = None, settle(loop_cells(spark, d), "cells")
    for p in CAP_POLICIES:
        rows = one(*run(spark, d, p, cells=cells)).select(F.lit(p).alias("policy"), "*")
        out = rows if out is None else out.unionByName(rows)
    return out


def _series_sql(p, ladder):
    step = f"([{', '.join(str(r.step) for r in ladder.rungs)}])[rung + 1]"
    return f"SELECT tick, CAST(sum(sent) AS BIGINT) AS sent, CAST(sum(drained) AS BIGINT) AS received, CAST(sum({step}) AS BIGINT) AS steps, max({step}) AS longest, max(latency) AS worst FROM fold GROUP BY 1"


@query("w13_series", _each_policy(_series_sql))
def w13_series(spark, d):
    """Five policies side by side under the same links: bytes offered and received, and the time step in use, by tick."""

    def one(cells, ladder, loop):
        step = F.element_at(F.array(*[F.lit(r.step) for r in ladder.rungs]), F.col("rung") + 1)
        return loop.groupBy("tick").agg(F.sum("sent").alias("sent"), F.sum("drained").alias("received"), F.sum(step).alias("steps"), F.max(step).alias("longest"), F.max("latency").alias("worst"))

    return _all_policies(spark, d, one)


#: Errors are taken over spans in which all steps end.
SPAN = 10


def _error_sql(p, ladder):
    by = lambda rows, v: f"SELECT (tick // {SPAN}) * {SPAN} AS period, url, CAST(sum(n) AS BIGINT) AS {v} FROM {rows} WHERE tick BETWEEN 0 AND {TICKS - 1} GROUP BY ALL"
    return f"""SELECT period, max(err) AS max_error, CAST(sum(e) AS BIGINT) AS total, max(err) / CAST(sum(e) AS DOUBLE) AS rel_error FROM (
 SELECT period, coalesce(e, 0) AS e, abs(coalesce(e, 0) - coalesce(g, 0)) AS err FROM ({by('cells', 'e')}) FULL JOIN ({by(f'({_sent_cells(p)})', 'g')}) USING (period, url)) GROUP BY 1"""


@query("w13_error", _each_policy(_error_sql))
def w13_error(spark, d):
    """Largest error in the count of a url over all requests of the span, for each of the five policies, as received."""
    period = (F.floor(F.col("tick") / SPAN) * SPAN).cast("bigint").alias("period")

    def one(cells, ladder, loop):
        by = lambda c: c.where(F.col("tick").between(0, TICKS - 1)).groupBy(period, "url").agg(F.sum("n").alias("n"))
        return metrics.rel_error(by(cells), by(control.emit(cells, loop, ladder, "node", "tick", ["url", "status"], "n", "url")), "period", "url", "n")

    return _all_policies(spark, d, one)


@query("w13_tail_policies")
def w13_tail_policies(spark, d):
    """The bandwidth-cap experiment on long-tailed data: bytes offered and worst latency of each policy."""
    rungs = list(dict.fromkeys(r for ladder in CAP_POLICIES.values() for r in ladder.rungs))
    docs = table(spark, d, "documents").select(F.col("source").alias("node"), F.expr("CAST(floor(doc_id / 20) AS BIGINT)").alias("tick"), "text")
    rows = words(control.dealt_by_span(docs, rungs, "node", "tick")).withColumnRenamed("item", "url").withColumn("status", F.lit("w"))
    priced = settle(control.price_once(rows, rungs, "node", "tick", ["url", "status"], wire_bytes(ROW), "url"), "priced")
    last, full = priced.where("rung = 0").agg(F.max("tick"), F.avg("bytes")).first()
    ticks, rels = int(last) + 1, control.measured_rel(priced, len(rungs))
    links = control.link_model(priced.select("node").distinct(), ticks, [(0, int(full * 2)), (ticks // 4, int(full * 0.6)), (3 * ticks // 4, int(full * 2))])
    out = None
    for name, ladder in CAP_POLICIES.items():
        at = [rungs.index(r) for r in ladder.rungs]
        own = priced.where(F.col("rung").isin(at)).withColumn("rung", F.array_position(F.array(*map(F.lit, at)), F.col("rung")).cast("int") - 1)
        rel = [rels[k] / rels[at[0]] for k in at]
        one = control.run_loop(own, links, ladder, rel).agg(F.sum("sent").alias("bytes"), F.max("latency").alias("worst"))
        one = one.select(F.lit(name).alias("policy"), "bytes", "worst", F.lit(rel[-1]).alias("last_rel"))
        out = one if out is None else out.unionByName(one)
    return out


@query("w24_delay_then_drop", loop_sql(Ladder("w24", (Rung(10), Rung(30), Rung(30, 1, 4, "value"))), [(0, 300), (40, 60), (80, 300)], "SELECT node, tick, rung, sent, queue FROM fold"))
def w24_delay_then_drop(spark, d):
    """Delays of ten then thirty ticks first; then unpopular items go."""
    cells, ladder = loop_cells(spark, d), Ladder("w24", (Rung(10), Rung(30), Rung(30, 1, 4, "value")))
    priced = control.rung_bytes(cells, ladder, "node", "tick", ["url", "status"], "n", wire_bytes(ROW), "url")
    rel = control.measured_rel(priced, 3)
    return control.run_loop(priced, loop_links(cells, [(0, 300), (40, 60), (80, 300)]), ladder, rel).select("node", "tick", "rung", "sent", "queue")


