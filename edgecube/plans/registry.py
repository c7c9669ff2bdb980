"""All queries of the library and their oracle SQL."""

from __future__ import annotations

from . import book, q_cube, q_degrade, q_loop, q_ops, q_stream, workloads

_LOADED = (q_cube, q_degrade, q_loop, q_ops, q_stream, workloads)


def queries() -> dict:
    return dict(book.QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(book.ORACLES)
