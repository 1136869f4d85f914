"""Vertex programs without labels or rules: every arm step is a superstep over vertex status, all intermediates at once."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..facts.entities import stage_folder, staged
from ..fuse.split import HalfRule, split
from ..match import cross
from ..match.reach import unary_condition
from ..measure.outcome import BudgetExceeded
from ..model.graph import PropertyGraph
from ..rules.rule import Rule


def run(graph: PropertyGraph, rule: Rule, row_budget: int | None = None) -> DataFrame:
    """Pairs (x, y, sat); raises BudgetExceeded when the status of a superstep holds more rows than the budget.

    A program starts at every centre.  In one superstep a message follows one step of one arm,
    carrying its centre and all that was seen before; the status after it is written out, as a
    barrier.  Messages are never merged: a vertex reached on several paths holds them all.  The
    last supersteps bring the matches of the two sides together and test the predicates.
    """
    folder = stage_folder(next(iter(graph.vertices.values())).sparkSession)
    sides = []
    for half in split(rule):
        status = _side(graph, half, f"{folder}/{half.side}", row_budget)
        sides.append((status, {n: (f"a_{n}", False) for n in half.names}))
    pairs = cross.combine(rule, *sides)
    if row_budget is not None:  # the answer itself is written only to be measured
        pairs = _barrier(pairs, f"{folder}/pairs", row_budget, f"{rule.name}: pairs")
    if all(a.single for s in (rule.left, rule.right) for a in s.arms):
        return pairs  # a centre has one match, so a pair comes once
    return pairs.groupBy("x", "y").agg(F.max("sat").alias("sat"))


def _side(graph: PropertyGraph, half: HalfRule, folder: str, budget: int | None) -> DataFrame:
    status = graph.table(half.center).select(F.col("vid").alias("center"))
    for number, (slot, name, arm) in enumerate(zip(half.slots, half.names, half.arms, strict=True)):
        status = status.withColumn("at", F.col("center"))
        label = half.center
        for hop, step in enumerate(arm.steps):
            edges = graph.edge_frame(step.edge)
            here, there = ("src", "dst") if step.along else ("dst", "src")
            status = status.join(edges.select(F.col(here).alias("_here"), F.col(there).alias("_there")), F.col("at") == F.col("_here")).drop("_here", "at").withColumnRenamed("_there", "at")
            status = _barrier(status, f"{folder}_{number}_{hop}", budget, f"{half.rule}: step {hop + 1} of {name}")
            label = step.label
        ends = graph.table(label).select(F.col("vid").alias("_end"), F.col(graph.attribute(label, arm.attribute)).alias(f"a_{name}"))
        status = status.join(ends, F.col("at") == F.col("_end")).drop("_end", "at")
        if slot not in half.optional:
            status = status.where(F.col(f"a_{name}").isNotNull())
        test = unary_condition(F.col(f"a_{name}"), [p for s, p in half.unary if s == slot])
        status = status if test is None else status.where(test)
    return _barrier(status, f"{folder}_all", budget, f"{half.rule}: matches of one side")


def _barrier(df: DataFrame, path: str, budget: int | None, what: str) -> DataFrame:
    out = staged(df, path)
    guard(out, budget, what)
    return out


def guard(df: DataFrame, budget: int | None, what: str) -> None:
    if budget is not None and df.limit(budget + 1).count() > budget:
        raise BudgetExceeded(what)
