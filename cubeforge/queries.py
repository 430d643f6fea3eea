"""All registered queries of the cube advisor and their SQL, gathered from the modules that define them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from cubeforge.functions import scalars, udfs
from cubeforge.operators import aggregates, rows, second_workloads, windows
from cubeforge.plans import method_queries
from cubeforge.plans.method_queries import merge_trace
from cubeforge.sources import formats
from cubeforge.streaming import events

MODULES = (formats, rows, aggregates, windows, scalars, udfs, second_workloads, events)
__all__ = ["merge_trace", "oracle_sql", "queries"]


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    out: dict = dict(method_queries.QUERIES_)
    for m in MODULES:
        out |= m.QUERIES
    return out


def oracle_sql() -> dict[str, str]:
    out = method_queries.oracle_sql()
    for m in MODULES:
        out |= m.SQL
    return out
