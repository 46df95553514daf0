"""All registered queries and their oracles."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .functions import relational
from .operators import queries as sorts
from .operators import whole
from .plans import workloads
from .streaming import streams


def _all() -> dict[str, tuple[Callable, str | None]]:
    return sorts.registered() | whole.registered() | workloads.models() | relational.registered() | streams.registered()


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {k: run for k, (run, _) in _all().items()}


def oracle_sql() -> dict[str, str]:
    return {k: sql for k, (_, sql) in _all().items() if sql}


flagship = sorts.flagship
