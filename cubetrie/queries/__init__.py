"""Registered queries: each method, variant, baseline, measure and workload on
the given tables, with DuckDB SQL where SQL can state the result."""

from cubetrie.queries import core, experiments, ops, streams  # noqa: F401
from cubetrie.queries.registry import ORACLES, QUERIES  # noqa: F401
