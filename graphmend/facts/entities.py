"""Entity merging: vertices that denote one entity get the least of their ids as representative."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession, functions as F


def stage_folder(spark: SparkSession) -> str:
    """A fresh folder in the shared place the session names; a temporary one only in local mode."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        base = "file://" + tempfile.mkdtemp(prefix="graphmend-")
    return f"{base.rstrip('/')}/{uuid.uuid4().hex}"


def staged(df: DataFrame, path: str) -> DataFrame:
    """Writes df and reads it back: later plans start from files, and lost executors cost no lineage."""
    df.write.mode("overwrite").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def merge_entities(pairs: DataFrame, max_rounds: int = 40) -> DataFrame:
    """Rows (vid, entity) for every vertex of the pairs (x, y): least id of its connected component.

    Each round a vertex takes the least label among itself and its neighbours, then jumps to
    that label's own label, so chains halve.  Minima aggregate partially, whatever a hub's
    degree.  Stops when no label changed.
    """
    spark = pairs.sparkSession
    folder = stage_folder(spark)
    edges = pairs.select(F.col("x").alias("a"), F.col("y").alias("b")).unionByName(pairs.select(F.col("y").alias("a"), F.col("x").alias("b"))).distinct()
    edges = staged(edges, f"{folder}/edges")
    labels = staged(edges.select(F.col("a").alias("vid")).distinct().withColumn("entity", F.col("vid")), f"{folder}/r0")
    for k in range(1, max_rounds):
        seen = edges.join(labels, edges["b"] == labels["vid"]).select("a", "entity")
        low = seen.groupBy("a").agg(F.min("entity").alias("low"))
        near = labels.join(low, labels["vid"] == low["a"]).select("vid", F.least("entity", "low").alias("entity"), F.col("entity").alias("was"))
        jump = near.select(F.col("vid").alias("at"), F.col("entity").alias("next"))
        moved = near.join(jump, near["entity"] == jump["at"], "left").select("vid", F.least("entity", F.coalesce("next", "entity")).alias("entity"), "was")
        moved = staged(moved, f"{folder}/r{k}")
        labels = moved.select("vid", "entity")
        if moved.where("entity <> was").isEmpty():
            return labels
    raise RuntimeError("entity merging did not settle")
