"""Registry of the engine's own queries."""

from __future__ import annotations

from .plans import queries_methods, queries_models, queries_operators, registry  # noqa: F401


def queries() -> dict:
    return dict(registry.QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(registry.ORACLES)
