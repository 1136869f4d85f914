"""Leaf reach sets: which leaves a centre sees along an arm, found backward from the leaf."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..model.graph import PropertyGraph
from ..rules.rule import Arm, Unary

COMPARE = {
    "=": lambda a, b: a == b, "!=": lambda a, b: a != b, "<": lambda a, b: a < b,
    "<=": lambda a, b: a <= b, ">": lambda a, b: a > b, ">=": lambda a, b: a >= b,
}


def unary_condition(column, predicates: list[Unary]):
    """Conjunction of constant comparisons for a filter, which a missing value fails; plain, so that scans can take it."""
    out = None
    for p in predicates:
        one = COMPARE[p.op](column, F.lit(p.constant))
        out = one if out is None else out & one
    return out


def meeting(column, predicates: list[Unary]):
    """The elements of a list that meet the predicates."""
    return F.filter(column, lambda x: unary_condition(x, predicates))


def reach(graph: PropertyGraph, center: str, arm: Arm, predicates: list[Unary] | None = None, carry: bool = True) -> DataFrame:
    """Distinct rows (center, leaf) of an arm, leaf being the leaf's attribute; without carry only (center).

    The walk starts at leaves that meet the predicates and steps back one edge at a time.  A
    step that reads the table of a vertex keeps the foreign keys that the next step back
    needs, so two edges of one table (part <- lineitem -> supplier) cost one scan and no
    join.  Pairs are made distinct after a step that reads a table, so path counts never
    multiply.
    """
    labels = [center, *[s.label for s in arm.steps]]
    attribute = graph.attribute(labels[-1], arm.attribute)
    keep = _keys_for(graph, arm, len(arm.steps))
    leaf = graph.table(labels[-1]).select("vid", F.col(attribute).alias("leaf"), *keep)
    leaf = leaf.where(F.col("leaf").isNotNull())
    test = unary_condition(F.col("leaf"), predicates or [])
    if test is not None:
        leaf = leaf.where(test)
    now = leaf if carry else leaf.select("vid", *keep)
    out = ["leaf"] if carry else []
    for i in range(len(arm.steps), 0, -1):
        step, edge = arm.steps[i - 1], graph.edges[arm.steps[i - 1].edge]
        keep = _keys_for(graph, arm, i - 1)
        if step.along:  # the vertex before holds the key of this one
            source = graph.table(edge.source).select(F.col("vid").alias("prior"), F.col(edge.column).alias("fk"), *[k for k in keep if k != edge.column])
            if edge.column in keep:
                source = source.withColumn(edge.column, F.col("fk"))
            ends = now.select("vid", *out)
            ends = ends if i == len(arm.steps) else ends.distinct()  # leaves are distinct as they come
            now = source.join(ends, F.col("fk") == F.col("vid"), "inner" if carry else "left_semi")
            now = now.select(F.col("prior").alias("vid"), *out, *keep)
        else:  # this vertex holds the key of the one before
            now = now.select(F.col(edge.column).alias("vid"), *out).where("vid is not null")
            if i > 1 and keep:
                prior = graph.table(labels[i - 1]).select("vid", *keep)
                now = now.distinct().join(prior, "vid")
    return now.select(F.col("vid").alias("center"), *out).distinct()


def _keys_for(graph: PropertyGraph, arm: Arm, i: int) -> list[str]:
    """Foreign keys of the i-th vertex that the step back from it reads."""
    if i == 0:
        return []
    step = arm.steps[i - 1]
    return [] if step.along else [graph.edges[step.edge].column]


def walk(graph: PropertyGraph, center: str, arm: Arm, simple: bool = False) -> DataFrame:
    """Every path of an arm as rows (v0, v1, ..., vk); simple: no vertex twice."""
    now = graph.table(center).select(F.col("vid").alias("v0"))
    labels = [center, *[s.label for s in arm.steps]]
    for i, step in enumerate(arm.steps, 1):
        e = graph.edge_frame(step.edge)
        e = e if step.along else e.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
        now = now.join(e.withColumnRenamed("dst", f"v{i}"), F.col(f"v{i - 1}") == F.col("src")).drop("src")
        if simple:
            for j in range(i):
                if labels[j] == labels[i]:
                    now = now.where(F.col(f"v{j}") != F.col(f"v{i}"))
    return now


def count_paths(graph: PropertyGraph, center: str, arm: Arm, simple: bool = False) -> DataFrame:
    """One row (n): how many rows `walk` gives.

    Each vertex holds how many paths reach it, so no path is listed.  Where one label is visited
    twice, paths that come back to the same vertex are counted alike and taken off; arms that
    visit more vertices of one label are walked.
    """
    labels = [center, *[s.label for s in arm.steps]]
    twice = [(j, i) for i in range(len(labels)) for j in range(i) if labels[j] == labels[i]] if simple else []
    if len(twice) > 1:
        return walk(graph, center, arm, simple).agg(F.count("*").alias("n"))

    def edges(i: int) -> DataFrame:
        e, along = graph.edge_frame(arm.steps[i].edge), arm.steps[i].along
        return e.select(F.col("src" if along else "dst").alias("a"), F.col("dst" if along else "src").alias("b"))

    def forward(now: DataFrame, first: int, last: int, keep: tuple = ()) -> DataFrame:
        for i in range(first, last):
            now = now.join(edges(i), F.col("at") == F.col("a")).groupBy(*keep, F.col("b").alias("at")).agg(F.sum("n").alias("n"))
        return now

    total = lambda f: f.agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("n"))
    start = graph.table(center).groupBy(F.col("vid").alias("at")).agg(F.count("*").alias("n"))
    out = total(forward(start, 0, len(arm.steps)))
    if not twice:
        return out
    j, i = twice[0]
    left = forward(start, 0, j).withColumn("origin", F.col("at"))
    left = forward(left, j, i - 1, ("origin",))  # no step more than needed: the last one is back to the origin
    back = left.join(edges(i - 1), (F.col("at") == F.col("a")) & (F.col("origin") == F.col("b"))).groupBy(F.col("origin").alias("at")).agg(F.sum("n").alias("n"))
    again = total(forward(back, i, len(arm.steps)))
    return out.crossJoin(again.withColumnRenamed("n", "again")).select((F.col("n") - F.col("again")).alias("n"))
