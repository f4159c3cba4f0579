"""All registered queries of the library and their SQL."""

from __future__ import annotations

from snapbracket import experiments
from snapbracket.operators import relational


def queries() -> dict:
    return {**experiments.queries(), **relational.queries()}


def oracle_sql() -> dict[str, str]:
    return {**experiments.oracle_sql(), **relational.oracle_sql()}
