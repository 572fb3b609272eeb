"""Checks on physical plans."""

from __future__ import annotations

from pyspark.sql import DataFrame


def physical(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def has_group_limit(df: DataFrame) -> bool:
    """Whether a rank filter is cut short before its exchange."""
    return "WindowGroupLimit" in physical(df)


def has_nested_loop(df: DataFrame) -> bool:
    return "NestedLoop" in physical(df) or "CartesianProduct" in physical(df)


def exchanges(df: DataFrame) -> int:
    return physical(df).count("Exchange hashpartitioning")
