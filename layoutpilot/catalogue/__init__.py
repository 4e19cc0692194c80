"""All queries of the reference's own operators, by name, with their SQL twins."""

from __future__ import annotations

from layoutpilot.catalogue import advisor, closed_loop, extensions, lifecycle, measures, physical, surrounding, telemetry, verification, workloads  # noqa: F401
from layoutpilot.registry import QUERIES, SQL


def queries():
    return QUERIES


def oracle_sql():
    return SQL
