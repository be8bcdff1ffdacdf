"""All registered queries of the entity-resolution engine."""

from __future__ import annotations

from keyfuse.workloads import catalogue, learning, rules  # noqa: F401  they register what they define
from keyfuse.workloads.queries_table import QUERIES

__all__ = ["QUERIES"]
