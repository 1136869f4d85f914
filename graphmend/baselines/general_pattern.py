"""General patterns, cycles included: a left-deep join over edge views; exponential in the pattern's size."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..model.graph import PropertyGraph


def match(graph: PropertyGraph, edges: list[tuple[str, str, str]]) -> DataFrame:
    """All homomorphisms of a pattern given as (variable, edge label, variable); one column per variable.

    An edge with both ends bound closes a cycle: it joins on both.
    """
    frame, bound = None, set()
    for a, label, b in edges:
        e = graph.edge_frame(label).select(F.col("src").alias("_s"), F.col("dst").alias("_d")).distinct()
        if frame is None:
            frame = e.select(F.col("_s").alias(a), F.col("_d").alias(b))
        else:
            on = [F.col("_s") == F.col(a)] if a in bound else []
            on += [F.col("_d") == F.col(b)] if b in bound else []
            if not on:
                raise ValueError(f"edge {a}-{label}-{b} does not touch what came before")
            frame = frame.join(e, on)
            frame = frame.withColumn(a, F.col("_s")) if a not in bound else frame
            frame = frame.withColumn(b, F.col("_d")) if b not in bound else frame
            frame = frame.drop("_s", "_d")
        bound |= {a, b}
    return frame.select(*sorted(bound))
