"""Queries and DuckDB SQL of the workloads."""

from audience.workloads import activation, analysis, integration, operators, streams  # noqa: F401
from audience.workloads.register import ORACLES, QUERIES  # noqa: F401
