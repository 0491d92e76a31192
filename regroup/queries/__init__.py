"""Registered queries: name -> function(spark, sf_dir), and SQL for those that SQL can express."""

from __future__ import annotations

from regroup.queries.registry import ORACLE_SQL, QUERIES

from regroup.queries import archive, core, experiments, measures, relational, streams, surface  # noqa: E402, F401, I001  each registers its own

__all__ = ["ORACLE_SQL", "QUERIES"]
