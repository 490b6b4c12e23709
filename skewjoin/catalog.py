"""All query modules of the join engine, imported once so that they register."""

from __future__ import annotations

from skewjoin import registry
from skewjoin.queries import experiments, generators, joinkinds, relational, sqlusers, streams  # noqa: F401


def queries() -> dict[str, registry.Query]:
    return registry.QUERIES


def oracle_sql() -> dict[str, str]:
    return registry.SQL
