"""All queries of the engine and their SQL, but for the corpus operators."""

from __future__ import annotations

import functools

from . import graph_queries, relational


@functools.cache
def _all() -> tuple[dict, dict]:
    q, s = {}, {}
    for module in (graph_queries, relational):
        more, texts = module.build()
        q |= more
        s |= texts
    return q, s


def queries() -> dict:
    return _all()[0]


def oracle_sql() -> dict[str, str]:
    return _all()[1]
