"""Registered queries: a DataFrame form for each method, measure, workload and operator, and DuckDB SQL to hold it against."""

from __future__ import annotations

from . import ledgers, methods, streams, surface, udf_surface

_MODULES = (methods, ledgers, surface, udf_surface, streams)


def queries() -> dict:
    return {name: fn for m in _MODULES for name, (fn, _) in m.QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for m in _MODULES for name, (_, sql) in m.QUERIES.items() if sql}
