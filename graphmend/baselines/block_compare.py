"""Blocking and pairwise comparison for duplicates only: no stars, no sharing, no compression."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..models import similarity


def run(df: DataFrame, key: str, blocks: list[str], text: str | None = None, theta: float = 1.0, keep: list[str] = ()) -> DataFrame:
    """Pairs (x, y) of rows equal in the block columns and, with a text, of word Jaccard theta or more; keep: columns to hold as x_... and y_..."""
    cols = [F.col(b) for b in blocks]
    left = df.select(F.col(key).alias("x"), *[c.alias(f"l{i}") for i, c in enumerate(cols)], *([F.col(text).alias("lt")] if text else []), *[F.col(c).alias(f"x_{c}") for c in keep])
    right = df.select(F.col(key).alias("y"), *[c.alias(f"r{i}") for i, c in enumerate(cols)], *([F.col(text).alias("rt")] if text else []), *[F.col(c).alias(f"y_{c}") for c in keep])
    pairs = left.join(right, [F.col(f"l{i}") == F.col(f"r{i}") for i in range(len(blocks))]).where("x < y")
    if text:
        pairs = pairs.where(F.coalesce(similarity.score("jaccard", F.col("lt"), F.col("rt")) >= theta, F.lit(False)))
    return pairs.select("x", "y", *[f"{s}_{c}" for c in keep for s in "xy"])


def count(df: DataFrame, blocks: list[str]) -> DataFrame:
    """One row (n): how many pairs `run` gives without a text, from the sizes of blocks."""
    groups = df.where(" and ".join(f"{b} is not null" for b in blocks)).groupBy(*blocks).agg(F.count("*").alias("c"))
    return groups.agg(F.coalesce(F.sum(F.col("c") * (F.col("c") - 1) / 2), F.lit(0)).cast("long").alias("n"))


def among(df: DataFrame, key: str, blocks: list[str], pairs: DataFrame) -> DataFrame:
    """Those of the given pairs (x, y) that `run` would give without a text."""
    side = lambda at, k: df.select(F.col(key).alias(at), *[F.col(b).alias(f"{k}{i}") for i, b in enumerate(blocks)])
    met = pairs.where("x < y").join(side("x", "l"), "x").join(side("y", "r"), "y")
    return met.where(" and ".join(f"l{i} = r{i}" for i in range(len(blocks)))).select("x", "y").distinct()


DEALT = 2048  # rows of a block that are compared in one task with as many others


def dealt(df: DataFrame, key: str, blocks: list[str]) -> DataFrame:
    """The rows of df once for each share (blocks, i, j) of their block's pairs; share: the part of the block a row is from.

    A block falls into parts of about DEALT rows by key; parts i and j meet in a share, so
    every two rows of a block are together in one share that takes one of each part (or both
    of its only part), and a heavy block is dealt to many tasks.
    """
    held = df.where(" and ".join(f"{b} is not null" for b in blocks))
    parts = held.groupBy(*blocks).agg(F.ceil(F.count("*") / F.lit(DEALT)).alias("_parts"))
    share = F.pmod(F.xxhash64(key), F.col("_parts")).cast("int")
    rows = held.join(parts, blocks).withColumn("share", share)
    rows = rows.withColumn("_other", F.explode(F.sequence(F.lit(0), (F.col("_parts") - 1).cast("int"))))
    return rows.withColumns({"i": F.least("share", "_other"), "j": F.greatest("share", "_other")}).drop("_other", "_parts")
