"""The book of queries: each with the SQL that checks it, where SQL can."""

from __future__ import annotations

from collections.abc import Callable

QUERIES: dict[str, Callable] = {}
ORACLES: dict[str, str] = {}
#: Columns whose type DuckDB would make wider than Spark does.
CASTS = {
    **dict.fromkeys(("t_topk_protocol", "t_topk_windows", "t_topk_local_merge", "w6_top_domains", "w7_bad_referrers", "w16_sliding_top", "w20_top_1000"), {"rank": "INT"}),
    "k_merge_overhead": {"meet": "DOUBLE", "overhead": "DOUBLE"},
    "op_ranks": {"r": "INT", "dr": "INT", "q": "INT"},
    "w10_image_cube": {"width": "INT"},
}


def query(name: str, sql: str | None = None):
    def enter(fn: Callable) -> Callable:
        if name in QUERIES:
            raise ValueError(f"two queries named {name}")
        QUERIES[name] = fn
        if sql:
            cast = ", ".join(f"CAST({c} AS {t}) AS {c}" for c, t in CASTS.get(name, {}).items())
            ORACLES[name] = f"SELECT * REPLACE ({cast}) FROM ({sql})" if cast else sql
        return fn

    return enter
