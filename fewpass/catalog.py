"""Every registered query of the sorting engine, with its DuckDB oracle."""

from __future__ import annotations

from fewpass.workloads import ORACLES, QUERIES, analysis, relational, sorts  # noqa: F401
