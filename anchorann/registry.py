"""All queries of the library and their SQL twins."""

from __future__ import annotations

from .plans import core, relational
from .workloads import QUERIES as WORKLOADS
from .workloads import TWINS as WORKLOAD_TWINS


def queries() -> dict:
    return {**core.QUERIES, **relational.QUERIES, **WORKLOADS}


def oracle_sql() -> dict[str, str]:
    return {**core.TWINS, **relational.TWINS, **WORKLOAD_TWINS}
