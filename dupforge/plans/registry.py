"""Every query of the library by name, with the SQL that checks it."""

from __future__ import annotations

from dupforge.plans import base, evaluation, generation, scoring, support, versions  # noqa: F401  (they register)


def queries() -> dict[str, base.Query]:
    return dict(base.QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(base.ORACLES)
