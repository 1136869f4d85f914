"""Graph-centric fragments: the one-phase enumeration for every pair of hash fragments."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, functions as F

from ..match.enumerate import onephase
from ..model.graph import PropertyGraph
from ..rules.rule import Rule


def run(graph: PropertyGraph, rule: Rule, k: int = 2) -> DataFrame:
    """Pairs (x, y, sat): the centres of each side are dealt to k fragments by hash, each of the k x k pairs runs the one-phase way, all are united."""
    part = lambda c, i: F.pmod(F.xxhash64(F.lit("fragment"), c), F.lit(k)) == i
    parts = [onephase(graph, rule, part("x", i), part("y", j)) for i in range(k) for j in range(k)]
    return reduce(DataFrame.unionByName, parts)  # a pair lies in one pair of fragments, which gives it once
