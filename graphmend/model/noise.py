"""Injected errors with known truth: corrupted cells, copied entities (deterministic residues of the key)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F

from ..facts.entities import stage_folder, staged

from .graph import PropertyGraph

COPY_OFFSET = 1_000_000_000


def corrupt_key(vid="vid"):
    return F.pmod(F.col(vid) * 7 + 3, F.lit(10)) == 0


def copied_key(vid="vid"):
    return F.pmod(F.col(vid) * 3 + 1, F.lit(10)) == 0


def followers(table: DataFrame, column: str) -> DataFrame:
    """(value, following): every distinct value and the next one in sorted order, the last followed by the first.

    Values are dealt to ranges; within a range the next value is a window, and only the least
    value of each range reaches the driver, to close the gaps between ranges.
    """
    ranges = table.select(F.col(column).alias("value")).where("value is not null").distinct().repartitionByRange("value")
    ranges = staged(ranges.withColumn("part", F.spark_partition_id()), f"{stage_folder(table.sparkSession)}/values")
    firsts = [(r["part"], r["first"]) for r in ranges.groupBy("part").agg(F.min("value").alias("first")).orderBy("part").collect()]
    if not firsts:
        return ranges.select("value", F.col("value").alias("following"))
    after = F.create_map(*[F.lit(x) for (part, _), (_, first) in zip(firsts, firsts[1:] + firsts[:1], strict=True) for x in (part, first)])
    within = F.lead("value").over(Window.partitionBy("part").orderBy("value"))
    return ranges.select("value", F.coalesce(within, after[F.col("part")]).alias("following"))


def corrupt(graph: PropertyGraph, label: str, attribute: str) -> tuple[PropertyGraph, DataFrame]:
    """Every tenth cell becomes the next value in sorted order; truth: (vid, attr, good)."""
    column = graph.attribute(label, attribute)
    table = graph.table(label)
    hit = corrupt_key() & F.col(column).isNotNull()
    joined = table.join(followers(table, column), hit & (F.col(column) == F.col("value")), "left")
    bad = joined.select(*[F.coalesce("following", c).alias(c) if c == column else F.col(c) for c in table.columns])
    truth = table.where(hit).select("vid", F.lit(column).alias("attr"), F.col(column).alias("good"))
    return graph.with_label(label, bad), truth


def duplicate(graph: PropertyGraph, label: str, key: str, texts: list[str]) -> tuple[PropertyGraph, DataFrame]:
    """Every tenth vertex is copied under key + 10^9, given texts in capitals with doubled spaces; truth: (vid, copy)."""
    table = graph.table(label)
    columns = [graph.attribute(label, t) for t in texts]
    chosen = table.where(copied_key())
    copies = chosen.select(*[
        (F.col(c) + COPY_OFFSET).alias(c) if c in ("vid", key) else F.upper(F.replace(F.col(c), F.lit(" "), F.lit("  "))).alias(c) if c in columns else F.col(c)
        for c in table.columns])
    return graph.with_label(label, table.unionByName(copies)), chosen.select("vid", (F.col("vid") + COPY_OFFSET).alias("copy"))
