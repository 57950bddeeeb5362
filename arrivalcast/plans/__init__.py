"""Queries: every method applied to the given tables, with DuckDB twins where SQL can say the same."""

from . import forecasts, preprocess, surrounding, variants, workloads
from .registry import QUERIES, SQL

flagship = QUERIES["cl_step1_assign"]
__all__ = ["QUERIES", "SQL", "flagship", "forecasts", "preprocess", "surrounding", "variants", "workloads"]
