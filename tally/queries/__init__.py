"""Registered queries and, under the same names, DuckDB SQL for their rows."""

from tally.queries.registry import ORACLES, QUERIES  # noqa: F401  isort: skip
from tally.queries import baselines, core, relational, surface, workloads  # noqa: F401
