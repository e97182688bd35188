"""All queries of the library and their SQL."""

from __future__ import annotations

from . import methods, operators


def queries() -> dict:
    return methods.QUERIES | operators.QUERIES


def oracle_sql() -> dict[str, str]:
    return methods.ORACLES | operators.ORACLES
