"""Queries by name and their DuckDB SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import runs, steps, workloads  # noqa: F401 (runs adds its queries to those of steps)

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = dict(steps.QUERIES) | {
    f.__name__: f
    for f in (
        workloads.sweep_dense_vector,
        workloads.sweep_dense_exact,
        workloads.sweep_sparse,
        workloads.sweep_contact,
        workloads.strategy_ablation,
        workloads.query_listing_dense_vector,
        workloads.query_listing_dense_exact,
        workloads.query_listing_sparse,
        workloads.ceiling_report,
        workloads.tune,
        workloads.hidden_database,
    )
}
ORACLES: dict[str, str] = dict(steps.ORACLES)
flagship = workloads.flagship
