"""Query registry of the engine."""

from __future__ import annotations

from oblink.queries import base, core, experiments, measured, relational  # noqa: F401


def queries():
    return dict(base.QUERIES)


def oracle_sql():
    return dict(base.ORACLES)
