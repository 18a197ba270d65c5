"""Registered queries: experiments and operators on the given tables, with SQL that gives the same rows."""

from __future__ import annotations

from . import monitors, pyramids, relational, streams


def queries() -> dict:
    return {**monitors.QUERIES, **pyramids.QUERIES, **streams.QUERIES, **relational.QUERIES}


def oracle_sql() -> dict[str, str]:
    return {**monitors.SQL, **pyramids.SQL, **streams.SQL, **relational.SQL}
