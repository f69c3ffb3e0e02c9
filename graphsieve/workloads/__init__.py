"""Registered queries over the given tables, and DuckDB SQL of those that SQL can express."""

from graphsieve.workloads import experiments, keeps, ranks, studies, tables

_PARTS = (keeps, ranks, experiments, studies, tables)
QUERIES: dict = {k: v for part in _PARTS for k, v in part.QUERIES.items()}
ORACLES: dict = {k: v for part in _PARTS for k, v in part.ORACLES.items()}
