"""All queries of the engine by name, and their SQL."""

from __future__ import annotations

from ..streaming import events
from . import methods, surface


def queries() -> dict:
    return {**methods.QUERIES, **surface.QUERIES, **events.QUERIES}


def oracle_sql() -> dict[str, str]:
    return {**methods.SQL, **surface.SQL, **events.SQL}
