"""Query key -> Spark query, and query key -> DuckDB oracle, over all query modules."""

from __future__ import annotations

from .metrics import by_change
from .queries import base, measure, methods, relational, scoring, streaming, workload  # noqa: F401  the modules register themselves


def flagship(spark, sf_dir):
    """Part names end to end: testbed, structural diff, sub-measures."""
    t = base.part_names(spark, sf_dir)
    return by_change(t.diff(), t.gold)


def queries():
    return dict(base.QUERIES)


def oracle_sql():
    return dict(base.ORACLES)
