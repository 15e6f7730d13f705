"""Checks on physical plans."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def plan_of(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def count_exchanges(df: DataFrame) -> int:
    return len(re.findall(r"\bExchange (?:hash|range|Single|RoundRobin)", plan_of(df)))


def assert_no_cartesian(df: DataFrame) -> None:
    if re.search(r"CartesianProduct|BroadcastNestedLoopJoin", plan_of(df)):
        raise AssertionError("the plan has a cartesian product")
