"""Reading physical plans: what a test or a reader wants to know about them."""

from __future__ import annotations

import re
from collections import Counter

from pyspark.sql import DataFrame


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def operators(df: DataFrame) -> Counter:
    """How often each physical operator stands in the plan before it runs."""
    names = re.findall(r"[+:\- ]*(?:\*\(\d+\) )?([A-Z]\w+)", "\n".join(line for line in plan_text(df).splitlines()))
    return Counter(names)


def exchanges(df: DataFrame) -> int:
    """Shuffles in the plan; broadcasts do not count."""
    return len(re.findall(r"(?<!Broadcast)Exchange (?:hash|range|Single|Round|rebalance)", plan_text(df)))


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]]*)\]", plan_text(df))


def read_schemas(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: (\S+)", plan_text(df))
