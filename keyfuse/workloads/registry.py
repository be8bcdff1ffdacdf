"""One decorator that registers a query and its SQL."""

from __future__ import annotations

from keyfuse.workloads.oracles import ORACLES
from keyfuse.workloads.queries_table import QUERIES


def query(sql: str | None = None, name: str | None = None):
    """Register the function as a query; without ``sql`` only its rows can be checked."""

    def put(fn):
        key = name or fn.__name__
        QUERIES[key] = fn
        if sql is not None:
            ORACLES[key] = sql
        return fn

    return put
