"""Reading physical plans, for plan tests and tuning."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def physical(df: DataFrame) -> str:
    """The plan that Spark would start with, as text."""
    return df._jdf.queryExecution().executedPlan().toString()


def count_nodes(df: DataFrame, pattern: str) -> int:
    return len(re.findall(rf"(?m)^[\s:+\-*()\d]*{pattern}\b", physical(df)))


def exchanges(df: DataFrame) -> int:
    return count_nodes(df, "Exchange")
