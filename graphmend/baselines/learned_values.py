"""Conflict resolution by a learned model without rules: naive Bayes over other columns, trained on trusted rows."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, functions as F


def fit_predict(df: DataFrame, key: str, context: list[str], attribute: str, trusted) -> DataFrame:
    """(key, predicted) of every row: the likeliest value given the context columns, ties by value; NULL without trusted rows.

    Counts are smoothed by one.  A value never seen beside a context value scores the same in
    every row but for its own frequency, so a row meets only the values seen with its context
    and the one that is likeliest without any.  Rows of equal context are scored once.  A
    missing context value says nothing.
    """
    known = df.where(trusted & F.col(attribute).isNotNull()).select(F.col(attribute).alias("value"), *[F.col(c).cast("string").alias(c) for c in context])
    cells = reduce(DataFrame.unionByName, [known.select("value", F.lit(c).alias("column"), F.col(c).alias("seen")) for c in context]).where("seen is not null")
    kinds = cells.groupBy("column").agg(F.countDistinct("seen").alias("kinds"))
    prior = known.groupBy("value").agg(F.count("*").alias("n"))
    bare = prior.crossJoin(F.broadcast(kinds)).groupBy("value", "n").agg(F.sum(F.log(F.col("n") + F.col("kinds"))).alias("rest"))  # a row per context column
    bare = bare.select("value", (F.log("n") - F.col("rest")).alias("base"))
    beside = cells.groupBy("column", "seen", "value").agg(F.log(F.count("*") + 1).alias("gain"))

    rows = df.select(key, *[F.col(c).cast("string").alias(c) for c in context])
    shapes = rows.select(*context).distinct()
    asked = reduce(DataFrame.unionByName, [shapes.select(*context, F.lit(c).alias("column"), F.col(c).alias("seen")) for c in context])
    scored = asked.join(beside, ["column", "seen"]).groupBy(*context, "value").agg(F.sum("gain").alias("gain")).join(bare, "value")
    scored = scored.select(*context, "value", (F.col("base") + F.col("gain")).alias("score"))
    likeliest = bare.agg(F.min(F.struct((-F.round("base", 9)).alias("minus"), "value")).alias("b")).select("b.value", (-F.col("b.minus")).alias("score"))
    scored = scored.unionByName(shapes.crossJoin(F.broadcast(likeliest)))
    best = scored.groupBy(*context).agg(F.min(F.struct((-F.round("score", 9)).alias("minus"), "value")).alias("b")).select(*context, F.col("b.value").alias("predicted"))
    same = reduce(lambda a, b: a & b, [rows[c].eqNullSafe(best[c]) for c in context])
    return rows.join(best, same, "left").select(rows[key], "predicted")
