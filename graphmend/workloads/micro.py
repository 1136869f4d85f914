"""The micro graph of four items: NULL cells, fusing, and a chase of two rounds."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from ..facts.ledger import TrustLedger
from ..model.graph import EdgeSpec, PropertyGraph
from ..rules.rule import Rule, parse_rule


def micro_graph(spark: SparkSession) -> PropertyGraph:
    """Items i1..i4; makers hang on them by rows of an own label, so an item has several."""
    items = spark.createDataFrame(
        [("i1", "Red Lamp", "P1", None, 2016), ("i2", "red lamp", "P1", None, 2016), ("i3", "Blue Desk", "P1", "T", None), ("i4", "Grey Chair", "P1", "T", None)],
        "vid string, title string, place string, topic string, year int",
    )
    made = spark.createDataFrame(
        [(f"{i}-{m}", i, m) for i, ms in (("i1", "m1 m2 m3"), ("i2", "m1 m2 m3"), ("i3", "m3 m4"), ("i4", "m3 m4")) for m in ms.split()], "vid string, item string, maker string"
    )
    return PropertyGraph({"item": items, "made": made}, {"made_of": EdgeSpec("made_of", "made", "item", "item")})


def micro_rules() -> list[Rule]:
    return [
        parse_rule("c1: item[makers <made_of made.maker, place, topic] ~ item[makers <made_of made.maker, place, topic] : l.makers=r.makers & l.place=r.place & r.topic='T' -> l.topic='T'"),
        parse_rule("c2: item[title, place, topic, year] ~ item[title, place, topic, year] : jaccard(l.title,r.title)>=0.8 & l.place=r.place & l.topic=r.topic & l.year=r.year -> l.id=r.id"),
    ]


def micro_ledger(graph: PropertyGraph) -> TrustLedger:
    """All stored values trusted."""
    items = graph.table("item")
    values: DataFrame | None = None
    for column in ("title", "place", "topic", "year"):
        one = items.where(F.col(column).isNotNull()).select(
            F.lit("item").alias("label"), "vid", F.lit(column).alias("attr"), F.col(column).cast("string").alias("val"), F.lit("seed").alias("origin"), F.lit(0).alias("round"))
        values = one if values is None else values.unionByName(one)
    return TrustLedger(values, TrustLedger.empty(items.sparkSession).identities)
