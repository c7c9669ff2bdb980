"""Laws and refusals."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from edgecube.functions.hierarchy import TimeHierarchy, merge_overhead
from edgecube.functions.histogram import Scheme
from edgecube.functions.states import Agg
from edgecube.operators import backfill as bf
from edgecube.operators.cube import Cube, CubeSpec, Dim
from edgecube.operators.degrade import Levels, advise, consistent_sample, downsample
from edgecube.operators.library import pipe_rows
from edgecube.plans.control import fold_node
from edgecube.plans.graph import GraphError, Node, QueryGraph
from edgecube.plans.policy import interleaved, priority, step_rule

ROWS = [(0, 1, "a", 5), (0, 2, "a", 7), (0, 7, "b", 1), (1, 1, "a", 2), (1, 8, "c", 9), (1, 9, None, 4)]
SPEC = CubeSpec("t", (Dim("node", "node", "int"), Dim("us", "us", "bigint"), Dim("key", "key")), (Agg("count", "n"), Agg("sum", "s", "v"), Agg("max", "m", "v"), Agg("avg", "a", "v")), "us")


@pytest.fixture
def rows(spark):
    return spark.createDataFrame(ROWS, "node int, us bigint, key string, v bigint")


def cells(df):
    return sorted(map(tuple, df.collect()), key=str)


def test_order_does_not_matter(spark, rows):
    shuffled = spark.createDataFrame(random.Random(3).sample(ROWS, len(ROWS)), rows.schema)
    assert cells(Cube.insert(SPEC, rows).cells) == cells(Cube.insert(SPEC, shuffled).cells)


def test_rollup_equals_coarse_insert(rows):
    coarse = CubeSpec("t", (Dim("key", "key"),), SPEC.aggs)
    assert cells(Cube.insert(SPEC, rows).rollup(["key"]).cells) == cells(Cube.insert(coarse, rows).cells)


def test_merge_is_insert_of_all(rows):
    a, b = Cube.insert(SPEC, rows.where("v > 4")), Cube.insert(SPEC, rows.where("v <= 4"))
    assert cells(a.merge(b).cells) == cells(Cube.insert(SPEC, rows).cells) == cells(b.merge(a).cells)


def test_empty_cube(rows):
    assert Cube.insert(SPEC, rows.limit(0)).rollup(["key"]).finish().count() == 0


def test_order_dependent_aggregate_is_refused():
    with pytest.raises(ValueError):
        Agg("last", "x", "v")


def test_time_steps_nest():
    TimeHierarchy((1, 5, 10, 30, 60))
    with pytest.raises(ValueError):
        TimeHierarchy((1, 5, 6))
    with pytest.raises(ValueError):
        TimeHierarchy().aligned(7_000_000, 1)
    assert merge_overhead(5, 6) == 5.5


def test_histogram_cuts_nest():
    s = Scheme(0, 1000)
    for n in range(1, 64):
        assert set(s.cuts(n)) <= set(s.cuts(n + 1))
    with pytest.raises(ValueError):
        s.shrink_map(4, 8)


def test_histogram_shrinks_and_bounds(spark):
    s, df = Scheme(0, 128), spark.range(1, 101).select(F.lit(1).alias("g"), F.col("id").alias("x"))
    for b, m in itertools.combinations((8, 4, 3, 2), 2):
        assert cells(s.shrink(s.build(df, ["g"], "x", b), ["g"], b, m)) == cells(s.build(df, ["g"], "x", m))
    lo, hi = s.quantile(s.build(df, ["g"], "x", 8), ["g"], 8, 0.95).select("lo", "hi").first()
    assert lo <= 95 <= hi


@pytest.mark.parametrize(("bound", "kind"), [(3, "update"), (6, "insert"), (9, None)])
def test_delta_through_filter(spark, bound, kind):
    d = spark.createDataFrame([("k", "update", 5, 8)], "key string, kind string, old bigint, new bigint")
    got = bf.apply_filter(d, lambda v: v > bound).collect()
    assert [r.kind for r in got] == ([kind] if kind else [])


def test_delta_revoke(spark):
    d = spark.createDataFrame([("k", "update", 8, 5)], "key string, kind string, old bigint, new bigint")
    assert bf.apply_filter(d, lambda v: v > 6).first().kind == "revoke"


def test_late_maximum_is_refused():
    with pytest.raises(ValueError):
        bf.guard([Agg("max", "m", "v")], late=True)
    bf.guard([Agg("avg", "m", "v")], late=True)


def test_samples_nest(spark):
    df = spark.range(2000).select(F.col("id").cast("string").alias("k"))
    small = {r.k for r in consistent_sample(df, "k", 1, 4).collect()}
    large = {r.k for r in consistent_sample(df, "k", 2, 4).collect()}
    assert small < large
    assert 350 < len(small) < 650


def test_downsample_floor(spark):
    with pytest.raises(ValueError):
        downsample(spark.range(1), "id", 40)


def test_priority_and_interleaving():
    a, b = Levels("a", (100, 75, 50), (1.0, 0.75, 0.5)), Levels("b", (1, 2), (1.0, 0.5))
    assert priority(a, b).rungs == ((100, 1), (75, 1), (50, 1), (50, 2))
    assert priority(Levels("a", (100, 75, 50), (1.0, 0.75, 0.5), last=1), b).rungs == ((100, 1), (75, 1), (75, 2))
    assert interleaved(a, b).rungs == ((100, 1), (75, 1), (75, 2), (50, 2))
    assert step_rule([1.0, 0.5, 0.25], 0, 0.6) == 1
    assert step_rule([1.0, 0.5, 0.25], 2, 4.0) == 0


def loop(rel, caps, **kw):
    sizes = {(t, r): int(100 * x) for t in range(len(caps)) for r, x in enumerate(rel)}
    return fold_node(sizes, caps, [1] * len(rel), list(rel), **kw)


CAPS = [110] * 10 + [20] * 30 + [110] * 40


def test_no_policy_grows_and_policy_is_bounded():
    off, on = loop([1.0], CAPS), loop([1.0, 0.5, 0.25, 0.125], CAPS)
    assert [x[4] for x in off[10:40]] == sorted(x[4] for x in off[10:40])
    assert off[39][5] > 50
    assert max(x[5] for x in on) < 10
    assert on[-1][1] == 0 and on[-1][4] == 0
    for rows in (off, on):
        assert sum(x[2] for x in rows) - sum(x[3] for x in rows) == rows[-1][4]


def test_shallow_ladder_diverges():
    assert loop([1.0, 0.5], CAPS)[39][5] > 20


@pytest.mark.parametrize("mode", ["acked", "queue"])
def test_other_monitors_settle(mode):
    rows = loop([1.0, 0.5, 0.25, 0.125], CAPS, mode=mode)
    assert rows[-1][4] == 0


def test_acked_markers_match_a_plain_queue():
    rows = loop([1.0], CAPS, mode="acked")
    queue, born = [], 0
    for t, cap in enumerate(CAPS):
        queue += [t] * 100
        born += 100
        del queue[: min(cap, len(queue))]
        oldest = t + 1 - queue[0] if queue else 0
        assert rows[t][4] == len(queue)
        if oldest > 1:
            assert rows[t][6] <= 1.0 / (oldest - 1) + 1e-9


def test_graph_refusals(spark, rows):
    src = lambda: Node("s", "source", lambda: rows)
    g = QueryGraph().chain([src(), Node("c", "cube", spec=CubeSpec("x", (Dim("key", "key"),), (Agg("sum", "t", "key"),)))])
    with pytest.raises(GraphError, match="not a number"):
        g.validate()
    g = QueryGraph()
    g.add(Node("f", "filter", lambda d: d))
    with pytest.raises(GraphError, match="no input"):
        g.validate()
    a, b = Node("a", "map"), Node("b", "map")
    g = QueryGraph().chain([a, b])
    g.edges.append(("b", "a"))
    with pytest.raises(GraphError, match="cycle"):
        g.validate()
    late = QueryGraph().chain([src(), Node("c", "cube", spec=CubeSpec("x", (Dim("key", "key"),), (Agg("max", "t", "v"),)))])
    with pytest.raises(GraphError, match="late"):
        late.validate(late=True)
    late.validate()


def test_commands_need_permission(spark):
    with pytest.raises(PermissionError):
        pipe_rows(spark.range(1), "cat")


def test_advice():
    assert advise(100, 90, False, False, False, True) == ["none"]
    assert advise(100, 10, True, False, False, True)[0].startswith("shrink")


def test_plan_has_no_cross_join_and_prunes(spark):
    from edgecube.plans.registry import queries

    plan = queries()["w3_url_code"](spark, "/root/testdata/sf0.001")._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
    assert "c_acctbal" not in plan and "html" not in plan


def test_unequal_links_recover_one_after_the_other(spark):
    from edgecube.plans import q_loop

    off = q_loop.y_recovery_images(spark, "/root/testdata/sf0.001").first()
    assert 0 < off["median_ticks"] < off["p95_ticks"] < off["worst_ticks"] < q_loop.IMAGE_TICKS - q_loop.FREED
    on = q_loop.images(spark, "/root/testdata/sf0.001", q_loop.SIZE_THEN_RATE, q_loop.ON_CAPS)
    assert on.where("tick > 300").agg({"latency": "max"}).first()[0] <= 1.0


def test_appended_stream_is_not_held_by_the_driver(spark):
    from edgecube.streaming import standing as st

    key = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key)
    got = st.run_once(st.event_stream(spark, "/root/testdata/sf0.001").select("event_id"))
    assert got.inputFiles()
    assert got.distinct().count() == got.count() == 1000
    with pytest.raises(KeyError), st.state_on_disk(spark):
        assert "RocksDB" in spark.conf.get(key)
        raise KeyError
    assert spark.conf.get(key) == before


def test_all_rungs_in_one_pass_cost_what_each_costs_alone(spark):
    from edgecube.plans import control
    from edgecube.plans.policy import CAP_POLICIES, Ladder, Rung

    rng = random.Random(5)
    rows = spark.createDataFrame([(rng.choice([0, 1, None]), rng.randint(-7, 40), f"k{min(rng.randint(0, 30), rng.randint(0, 30))}", "w") for _ in range(4000)], "node int, tick bigint, url string, status string")
    rungs = tuple(dict.fromkeys(r for p in CAP_POLICIES.values() for r in p.rungs)) + (Rung(2),)
    size = F.octet_length("url").cast("bigint")
    cells = rows.groupBy("node", "tick", "url", "status").agg(F.count(F.lit(1)).alias("n"))
    want = control.rung_bytes(cells, Ladder("all", rungs), "node", "tick", ["url", "status"], "n", size, "url")
    got = control.price_once(control.dealt_by_span(rows, rungs, "node", "tick"), rungs, "node", "tick", ["url", "status"], size, "url")
    assert got.columns == want.columns
    assert sorted(got.collect(), key=str) == sorted(want.collect(), key=str)
    plan = got._jdf.queryExecution().executedPlan().toString().split("Initial Plan")[-1]
    assert plan.count("Exchange hashpartitioning") == 1
