"""Queries against their SQL, at the smallest scale."""

import duckdb
import pandas as pd
import pytest

from edgecube.plans import registry

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
NAMES = [
    "c_insert", "c_upsert", "c_slide", "c_tree", "c_join_streams", "c_adhoc", "a_var", "a_sources", "a_hist_shrink", "a_hist_quantile", "a_kll",
    "s_default", "s_timeout", "b_delta", "b_revoke", "b_replay", "d_time", "d_value", "d_keep", "d_global", "d_certificate",
    "t_topk_protocol", "t_topk_stats", "k_rung_bytes", "k_loop_threshold", "k_loop_max5", "k_emit", "k_merge_mixed", "k_conservation",
    "w1_big_requests_hist", "w3_url_code", "w6_top_domains", "w7_bad_referrers", "w12_images_on", "w12_latency_off", "y_recovery_images", "w13_series", "w13_error", "w16_sliding_top", "w23_moving_average",
    "y_bandwidth_ratio", "y_rel_error", "g_graph", "op_asof", "op_resample", "st_cube", "st_default_subscriber",
]


@pytest.fixture(scope="module")
def db():
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return con


def plain(df: pd.DataFrame) -> list:
    def one(x):
        if x is None or x is pd.NaT or x is pd.NA or (isinstance(x, float) and x != x):
            return "null"
        return f"{x:.9g}" if isinstance(x, float) else str(x)

    return sorted(tuple(map(one, row)) for row in df[sorted(df.columns)].itertuples(index=False))


@pytest.mark.parametrize("name", NAMES)
def test_oracle(spark, db, name):
    got = registry.queries()[name](spark, SF).toPandas()
    want = db.sql(registry.oracle_sql()[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert plain(got) == plain(want)
