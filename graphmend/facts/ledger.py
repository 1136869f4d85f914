"""Trusted facts: which cells and identities are known to be right, and the graph seen through them."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, functions as F

from ..model.graph import PropertyGraph

VALUE_SCHEMA = "label string, vid string, attr string, val string, origin string, round int"
IDENTITY_SCHEMA = "label string, vid string, entity string"


@dataclass(frozen=True)
class TrustLedger:
    """values: one row per trusted cell; identities: vertex -> representative of its entity."""

    values: DataFrame
    identities: DataFrame

    @classmethod
    def empty(cls, spark: SparkSession) -> TrustLedger:
        return cls(spark.createDataFrame([], VALUE_SCHEMA), spark.createDataFrame([], IDENTITY_SCHEMA))


def seed_facts(graph: PropertyGraph, attributes: dict[str, list[str]], percent: int = 3, multiplier: int = 11, offset: int = 5) -> TrustLedger:
    """Trusts the given attributes of a deterministic share of each label's vertices."""
    spark = next(iter(graph.vertices.values())).sparkSession
    values = TrustLedger.empty(spark).values
    for label, names in attributes.items():
        table = graph.table(label)
        chosen = table.where(F.pmod(F.col("vid").cast("long") * multiplier + offset, F.lit(100)) < percent)
        for name in names:
            column = graph.attribute(label, name)
            values = values.unionByName(chosen.where(F.col(column).isNotNull()).select(
                F.lit(label).alias("label"), F.col("vid").cast("string").alias("vid"), F.lit(column).alias("attr"),
                F.col(column).cast("string").alias("val"), F.lit("seed").alias("origin"), F.lit(0).alias("round")))
    return TrustLedger(values, TrustLedger.empty(spark).identities)


def trusted_view(graph: PropertyGraph, ledger: TrustLedger, attributes: dict[str, list[str]]) -> PropertyGraph:
    """The graph with the given attributes reduced to ledger values: NULL where a cell is not trusted.

    One join per label: the label's facts are pivoted to a row per vertex first.
    """
    for label, names in attributes.items():
        columns = [graph.attribute(label, n) for n in names]
        table = graph.table(label)
        facts = ledger.values.where((F.col("label") == label) & F.col("attr").isin(columns))
        wide = facts.groupBy(F.col("vid").alias("fact_vid")).agg(*[
            F.max(F.when(F.col("attr") == c, F.col("val"))).cast(table.schema[c].dataType).alias(f"fact_{c}") for c in columns])
        seen = table.join(wide, F.col("vid").cast("string") == F.col("fact_vid"), "left")
        graph = graph.with_label(label, seen.select(*[F.col(f"fact_{c}").alias(c) if c in columns else F.col(c) for c in table.columns]))
    return graph


TRUSTED = "trusted_"


def with_trusted(graph: PropertyGraph, ledger: TrustLedger, attributes: dict[str, list[str]]) -> PropertyGraph:
    """The graph with a further attribute beside each given one: its ledger value, NULL where the cell is not trusted.

    One join per label serves all rules, whichever of the two readings each of them needs.
    """
    for label, names in attributes.items():
        columns = list(dict.fromkeys(graph.attribute(label, n) for n in names))
        table = graph.table(label)
        facts = ledger.values.where((F.col("label") == label) & F.col("attr").isin(columns))
        wide = facts.groupBy(F.col("vid").alias("fact_vid")).agg(*[
            F.max(F.when(F.col("attr") == c, F.col("val"))).cast(table.schema[c].dataType).alias(TRUSTED + c) for c in columns])
        seen = table.join(wide, F.col("vid").cast("string") == F.col("fact_vid"), "left").drop("fact_vid")
        graph = graph.with_label(label, seen)
    return graph


def seed_counts(ledger: TrustLedger) -> DataFrame:
    return ledger.values.groupBy("label", "attr").agg(F.count("*").alias("n_facts"))
