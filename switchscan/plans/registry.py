"""All queries of the engine itself."""

from __future__ import annotations

from switchscan.plans import surroundings
from switchscan.plans.workloads import WORKLOADS


def _all() -> dict:
    return WORKLOADS | surroundings.QUERIES


def queries() -> dict:
    return {name: f for name, (f, _) in _all().items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in _all().items() if sql is not None}
