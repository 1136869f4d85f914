"""A cluster engine for the same rules without any sharing: one rule after another, hash-partitioned edges, the one-phase way."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..match.enumerate import onephase
from ..model.graph import PropertyGraph
from ..rules.rule import Rule


def run(graph: PropertyGraph, rules: list[Rule], workers: int = 8) -> dict[str, DataFrame]:
    """Pairs (x, y, sat) by rule; every label is dealt to the workers by vertex, then each rule runs alone."""
    dealt = graph
    used = {s.label for r in rules for star in (r.left, r.right) for a in star.arms for s in a.steps} | {star.center for r in rules for star in (r.left, r.right)}
    for label in used:
        dealt = dealt.with_label(label, graph.table(label).repartition(workers, F.col("vid")))
    return {r.name: onephase(dealt, r) for r in rules}
