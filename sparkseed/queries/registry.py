"""All registered queries of the aligner, and their SQL twins."""

from __future__ import annotations

from . import alignment, measures, operators


def _all() -> list[tuple]:
    return [*alignment.registry(), *measures.registry(), *operators.registry()]


def queries() -> dict:
    return {name: query for name, query, _ in _all()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, _, sql in _all() if sql}
