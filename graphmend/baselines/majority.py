"""Conflict resolution without rules: the most frequent trusted value among rows that agree on other columns."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F


def fit_predict(df: DataFrame, key: str, context: list[str], attribute: str, trusted) -> DataFrame:
    """(key, predicted) of every row: majority of the attribute over trusted rows of one context, ties by value; NULL without any."""
    votes = df.where(trusted & F.col(attribute).isNotNull()).groupBy(*context, F.col(attribute).alias("value")).agg(F.count("*").alias("n"))
    best = votes.groupBy(*context).agg(F.min(F.struct((-F.col("n")).alias("minus"), "value")).alias("b")).select(*context, F.col("b.value").alias("predicted"))
    return df.select(key, *context).join(best, context, "left").select(key, "predicted")
