"""Precision, recall, F1, and what rules change against a model alone."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F


def f1(found: DataFrame, truth: DataFrame, keys: list[str], task: str) -> DataFrame:
    """(task, found, truth, hit, precision, recall, f1); distinct rows of the key columns count."""
    a = found.select(*keys).distinct().withColumn("in_found", F.lit(1))
    b = truth.select(*keys).distinct().withColumn("in_truth", F.lit(1))
    both = a.join(b, keys, "full").agg(F.coalesce(F.sum("in_found"), F.lit(0)).alias("found"), F.coalesce(F.sum("in_truth"), F.lit(0)).alias("truth"), F.count_if((F.col("in_found") == 1) & (F.col("in_truth") == 1)).alias("hit"))
    return _rates(both, task)


def _rates(both: DataFrame, task: str) -> DataFrame:
    p, r = F.try_divide(F.col("hit"), F.col("found")), F.try_divide(F.col("hit"), F.col("truth"))
    zero = lambda c: F.coalesce(c, F.lit(0.0))
    return both.select(F.lit(task).alias("task"), "found", "truth", "hit", F.round(zero(p), 6).alias("precision"), F.round(zero(r), 6).alias("recall"), F.round(zero(F.try_divide(2 * F.col("hit"), F.col("found") + F.col("truth"))), 6).alias("f1"))


def f1_scored(scored: DataFrame, found: Column, truth: Column, task: str, weight: str | None = None) -> DataFrame:
    """`f1` of rows that come once each, by whether they were found and whether they are true: one pass; weight: how many a row stands for."""
    many = (lambda c: F.count_if(c)) if weight is None else (lambda c: F.coalesce(F.sum(F.when(c, F.col(weight))), F.lit(0)).cast("long"))
    both = scored.agg(many(found).alias("found"), many(truth).alias("truth"), many(found & truth).alias("hit"))
    return _rates(both, task)


def f1_counts(total: DataFrame, hit: DataFrame, truth: DataFrame, keys: list[str], task: str) -> DataFrame:
    """`f1` from one row (n) of how many rows were found and those of the true ones among them."""
    size = lambda df, name: df.select(*keys).distinct().agg(F.count("*").alias(name))
    return _rates(total.select(F.col("n").alias("found")).crossJoin(size(truth, "truth")).crossJoin(size(hit, "hit")), task)


def fp_fn_counts(model: tuple[DataFrame, DataFrame], rules: tuple[DataFrame, DataFrame], truth: DataFrame, keys: list[str]) -> DataFrame:
    """`fp_fn_delta` from one row (n) of how many pairs each gives and those of the true ones among them."""
    size = lambda df, name: df.select(*keys).distinct().agg(F.count("*").alias(name))
    out = size(truth, "n_truth")
    for name, (total, hit) in (("model", model), ("rules", rules)):
        out = out.crossJoin(total.select(F.col("n").alias(f"{name}_n"))).crossJoin(size(hit, f"{name}_hit"))
    wrong = lambda name: (F.col(f"{name}_n") - F.col(f"{name}_hit")).alias(f"{name}_fp")
    missed = lambda name: (F.col("n_truth") - F.col(f"{name}_hit")).alias(f"{name}_fn")
    return out.select(wrong("model"), wrong("rules"), missed("model"), missed("rules"))


def fp_fn_delta(model: DataFrame, rules: DataFrame, truth: DataFrame, keys: list[str]) -> DataFrame:
    """(model_fp, rules_fp, model_fn, rules_fn): false positives and negatives of a model alone and of the rules."""
    wrong = lambda a, b: a.select(*keys).distinct().join(b.select(*keys).distinct(), keys, "left_anti").agg(F.count("*").alias("n"))
    parts = [("model_fp", wrong(model, truth)), ("rules_fp", wrong(rules, truth)), ("model_fn", wrong(truth, model)), ("rules_fn", wrong(truth, rules))]
    out = None
    for name, df in parts:
        one = df.select(F.col("n").alias(name))
        out = one if out is None else out.crossJoin(one)
    return out
