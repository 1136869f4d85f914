"""Clusters of similar texts: similarity pairs, then connected components."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..facts.entities import merge_entities
from .similarity import jaccard_join


def text_clusters(tokens: DataFrame, theta: float) -> DataFrame:
    """(vid, cluster) of every text that some other text resembles; tokens has (vid, t: word list without repeats)."""
    pairs = jaccard_join(tokens.select(F.col("vid").alias("x"), "t"), tokens.select(F.col("vid").alias("y"), "t"), theta).where("x < y")
    return merge_entities(pairs).select("vid", F.col("entity").alias("cluster"))
