"""Checks of incoming logs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def required(df: DataFrame, *columns: str) -> DataFrame:
    """df, or an error that names the columns it lacks."""
    if lacking := [c for c in columns if c not in df.columns]:
        raise ValueError(f"columns missing: {', '.join(lacking)}")
    return df


def split(logins: DataFrame, *columns: str) -> tuple[DataFrame, DataFrame]:
    """(sound rows without repeats, rows with a null in any of the columns)."""
    broken = F.lit(False)
    for c in columns or logins.columns:
        broken = broken | F.col(c).isNull()
    return logins.where(~broken).distinct(), logins.where(broken)
