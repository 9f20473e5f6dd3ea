"""What a plan does, from its physical form: for tests that hold a plan to what it should be."""

from __future__ import annotations

import re
from collections import Counter

from pyspark.sql import DataFrame


def physical(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def operators(df: DataFrame) -> Counter:
    """How often each physical operator stands in the plan."""
    return Counter(re.findall(r"(?m)^[\s:+\-*()0-9]*([A-Z][A-Za-z]+)", physical(df)))


def exchanges(df: DataFrame) -> int:
    return len(re.findall(r"\bExchange\b", physical(df)))


def read_columns(df: DataFrame) -> list[set[str]]:
    """Columns that each file scan reads."""
    return [set(re.findall(r"(\w+):", s)) for s in re.findall(r"ReadSchema: struct<([^\n]*)>", physical(df))]


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]]*)\]", physical(df))


def python_nodes(df: DataFrame) -> int:
    return len(re.findall(r"InPandas|InArrow|ArrowEvalPython|BatchEvalPython", physical(df)))
