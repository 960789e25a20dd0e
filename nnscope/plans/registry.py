"""Registered queries and their SQL twins."""

from __future__ import annotations

from nnscope.plans import base, core, relational, workloads  # noqa: F401  each registers its queries


def queries():
    return dict(base.QUERIES)


def oracle_sql():
    return dict(base.SQL)
