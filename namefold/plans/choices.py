"""Rewrites that a builder chooses from statistics; each returns an ordinary DataFrame."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BROADCAST_ROWS = 500_000


def small_side(df: DataFrame, rows: int, limit: int = BROADCAST_ROWS) -> DataFrame:
    """``df`` with a broadcast hint if its counted ``rows`` are under the limit; a shuffle join otherwise."""
    return F.broadcast(df) if rows <= limit else df


def plan_text(df: DataFrame) -> str:
    """The formatted physical plan, for guards that assert on it."""
    return df._sc._jvm.PythonSQLUtils.explainString(df._jdf.queryExecution(), "formatted")
