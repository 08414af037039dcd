"""Value-level helpers as native column expressions."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Spellings of a missing value.
PLACEHOLDERS = ("", "-", "?", "unknown", "none", "null", "n/a")


def is_missing(c: Column, placeholders: Iterable[str] = PLACEHOLDERS) -> Column:
    """Null, blank or a placeholder."""
    return c.isNull() | F.lower(F.trim(c)).isin(*placeholders)


def null_if_missing(c: Column, placeholders: Iterable[str] = PLACEHOLDERS) -> Column:
    return F.when(~is_missing(c, placeholders), c)


def trim_all(df: DataFrame, cols: Iterable[str]) -> DataFrame:
    wanted = set(cols)
    return df.select(*(F.trim(c).alias(c) if c in wanted else F.col(c) for c in df.columns))


def with_birth_year(df: DataFrame, snapshot: str = "snapshot_dt", age: str = "age") -> DataFrame:
    """Adds the derived year of birth; for use inside scores, never for storage."""
    return df.withColumn("birth_year", F.year(snapshot) - F.col(age))


def sanitize_utf8(df: DataFrame, id_col: str, cols: Iterable[str]) -> tuple[DataFrame, DataFrame]:
    """(rows, rejects): invalid bytes in values are replaced, rows with an invalid or missing id are rejected.

    Columns may be binary; an id with damaged bytes can't be trusted to be any object's.
    """
    good = F.try_validate_utf8(F.col(id_col).cast("string")).isNotNull()
    wanted = set(cols)
    fixed = df.where(good).select(*(F.make_valid_utf8(F.col(c).cast("string")).alias(c) if c in wanted else F.col(c) for c in df.columns))
    return fixed, df.where(~good)


def tokens(c: Column) -> Column:
    """White-space separated tokens, empty ones dropped; no tokens for null."""
    return F.coalesce(F.filter(F.split(c, r"\s+"), lambda t: t != ""), F.array().cast("array<string>"))
