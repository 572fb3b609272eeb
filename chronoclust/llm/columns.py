"""Small helpers over columns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def once(df: DataFrame, name: str, value: Column) -> DataFrame:
    """Add a column that is computed once a row: a generator of one row keeps the optimizer from
    copying its expression into later filters and lambdas."""
    return df.select("*", F.explode(F.array(value)).alias(name))
