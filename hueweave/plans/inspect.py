"""What a plan does: exchanges, joins, pushed filters."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def explain(df: DataFrame) -> str:
    """The formatted physical plan as text."""
    return df.sparkSession._jvm.PythonSQLUtils.explainString(df._jdf.queryExecution(), "formatted")


def simple(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def exchanges(df: DataFrame, required_only: bool = False) -> int:
    """Shuffles of a plan; with ``required_only`` those that Spark added for joins and aggregates."""
    return len(re.findall(r"Exchange \w+partitioning\([^\n]*ENSURE_REQUIREMENTS" if required_only else r"(?<!Broadcast)Exchange (?:hash|range|RoundRobin|Single|\w+)", simple(df)))


def broadcasts(df: DataFrame) -> int:
    return len(re.findall(r"BroadcastExchange", simple(df)))


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]]*)\]", simple(df))


def python_nodes(df: DataFrame) -> int:
    return len(re.findall(r"Python|InPandas|InArrow", simple(df)))
