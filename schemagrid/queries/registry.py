"""All registered queries of the map engine and their SQL."""

from __future__ import annotations

from . import maps, ops, routes
from .routes import flagship

MODULES = (maps, routes, ops)
__all__ = ["flagship", "oracle_sql", "queries"]


def queries() -> dict:
    return {k: f for m in MODULES for k, f in m.Q.items()}


def oracle_sql() -> dict[str, str]:
    return {k: s for m in MODULES for k, s in m.O.items()}
