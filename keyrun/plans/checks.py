"""Assertions on physical plans."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def executed(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def count(df: DataFrame, node: str) -> int:
    """How often a physical operator occurs (``Exchange`` does not count ``BroadcastExchange``)."""
    return len(re.findall(rf"(?<![A-Za-z]){node}(?![A-Za-z])", executed(df)))


def read_columns(df: DataFrame) -> list[str]:
    """Column names of every ReadSchema in the plan."""
    return [re.sub(r":.*", "", c) for m in re.findall(r"ReadSchema: struct<([^>]*)>", executed(df)) for c in m.split(",") if c]


def rewrite_sort(df: DataFrame, s, buckets: int | None = None) -> DataFrame:
    """Builder-level rewrite: a global sort becomes a bucket exchange with a sort in each bucket."""
    from ..functions.keys import orders
    from ..operators import positions

    placed, _ = positions.bucketed(df, s, buckets)
    return placed.sortWithinPartitions("bucket", *orders(s)).drop("bucket")
