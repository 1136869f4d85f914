"""Sharing by common arms: materialise each distinct arm once, then assemble stars by joins on the centre."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..fuse.split import HalfRule
from ..match.reach import meeting, reach
from ..model.graph import PropertyGraph


def match_by_common_arms(graph: PropertyGraph, halves: list[HalfRule], stage=lambda name, df: df) -> dict[tuple[str, str], DataFrame]:
    """Rows (center, one list per arm) of each half; an arm that several halves have is built once."""
    tables: dict[tuple, DataFrame] = {}
    out = {}
    for half in halves:
        frame = graph.table(half.center).select(F.col("vid").alias("center"))
        for slot, name, arm in zip(half.slots, half.names, half.arms, strict=True):
            key = (half.center, slot)
            if key not in tables:
                if arm.steps:
                    pairs = reach(graph, half.center, arm)
                else:
                    pairs = graph.table(half.center).select(F.col("vid").alias("center"), F.col(graph.attribute(half.center, arm.attribute)).alias("leaf")).where("leaf is not null")
                tables[key] = stage(f"arm{len(tables)}", pairs.groupBy("center").agg(F.collect_set("leaf").alias("leaves")))
            own = tables[key]
            tests = [p for s, p in half.unary if s == slot]
            values = meeting("leaves", tests) if tests else F.col("leaves")
            frame = frame.join(own.select("center", values.alias(f"a_{name}")), "center").where(F.size(f"a_{name}") > 0)
        out[half.rule, half.side] = frame
    return out
