"""Star tables: one row per centre, a list (or one value) per leaf, NULL where an optional arm is absent."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, functions as F

from ..fuse.split import FusedStar, HalfRule
from ..model.graph import PropertyGraph
from ..rules.rule import Arm
from .reach import meeting, reach, unary_condition


@dataclass
class StarTable:
    """frame: center and one column per slot; columns: slot -> (column, whether it is a list)."""

    frame: DataFrame
    columns: dict[tuple, tuple[str, bool]]
    star: FusedStar


def match_star(graph: PropertyGraph, star: FusedStar) -> StarTable:
    """The compact table of a fused star.

    Arms that follow edges along have one leaf at most: they are columns, joined to small
    label tables, and need no aggregate.  All other arms are reach sets, tagged by slot,
    united and collected by centre in a single shuffle.  Only shared constants filter here;
    a centre that lacks a shared arm is dropped, other absent arms are NULL.  Slots that no
    member reads are kept as presence flags.
    """
    tests = {}
    for slot, op, constant in star.shared_tests:
        tests.setdefault(slot, []).append((op, constant))
    frame = graph.table(star.center)
    chosen, columns, many = [F.col("vid").alias("center")], {}, []
    lookups = []
    for number, (slot, arm) in enumerate(sorted(star.whole, key=lambda w: repr(w[0]))):
        name = f"s{number}"
        if arm.steps and not arm.single:
            many.append((slot, arm, name))
            columns[slot] = (name, True)
        else:
            columns[slot] = (name, False)
            if not arm.steps:
                chosen.append(F.col(graph.attribute(star.center, arm.attribute)).alias(name))
            else:
                chosen.append(F.col(graph.edges[arm.steps[0].edge].column).alias(f"{name}_fk"))
                lookups.append((arm, name))
    frame = frame.select(*chosen)
    for slot, (name, listed) in columns.items():
        arm = dict(star.whole)[slot]
        if not listed and not arm.steps:
            frame = _required(frame, F.col(name), tests.get(slot), slot in star.shared_slots)
    for arm, name in lookups:
        slot = next(s for s, (n, _) in columns.items() if n == name)
        ends = _ends(graph, arm).select(F.col("vid").alias(f"{name}_at"), F.col("leaf").alias(name))
        frame = frame.join(ends, F.col(f"{name}_fk") == F.col(f"{name}_at"), "inner" if slot in star.shared_slots else "left").drop(f"{name}_fk", f"{name}_at")
        frame = _required(frame, F.col(name), tests.get(slot), slot in star.shared_slots)
    if many:
        frame = _collected(graph, star, frame, many, tests)
    return StarTable(frame, columns, star)


def _required(frame: DataFrame, column, tests, shared: bool) -> DataFrame:
    if shared:
        frame = frame.where(column.isNotNull())
    for op, constant in tests or []:
        frame = frame.where(unary_condition(column, [_Test(op, constant)]))
    return frame


@dataclass(frozen=True)
class _Test:
    op: str
    constant: object


def _ends(graph: PropertyGraph, arm: Arm) -> DataFrame:
    """(vid, leaf) from the first vertex behind the centre on, for an arm whose edges all point along."""
    labels = [s.label for s in arm.steps]
    frame = graph.table(labels[0])
    if len(arm.steps) == 1:
        return frame.select("vid", F.col(graph.attribute(labels[0], arm.attribute)).alias("leaf"))
    rest = _ends(graph, Arm(arm.name, arm.steps[1:], arm.attribute))
    key = graph.edges[arm.steps[1].edge].column
    return frame.select("vid", F.col(key).alias("next")).join(rest.withColumnRenamed("vid", "at"), F.col("next") == F.col("at")).select("vid", "leaf")


def _collected(graph: PropertyGraph, star: FusedStar, frame: DataFrame, many: list, tests: dict) -> DataFrame:
    kinds = {}
    tagged = None
    for slot, arm, name in many:
        leaves = reach(graph, star.center, arm, [_Test(op, c) for op, c in tests.get(slot, [])])
        kinds[name] = leaves.schema["leaf"].dataType
        own = leaves.select("center", *[F.col("leaf").alias(n) if n == name else F.lit(None).cast(graph.table(a.steps[-1].label).schema[graph.attribute(a.steps[-1].label, a.attribute)].dataType).alias(n) for _, a, n in many])
        tagged = own if tagged is None else tagged.unionByName(own)
    lists = tagged.groupBy("center").agg(*[F.collect_set(name).alias(name) for _, _, name in many])
    lists = lists.select("center", *[F.when(F.size(name) > 0, F.col(name)).alias(name) for _, _, name in many])
    needed = [name for slot, _, name in many if slot in star.shared_slots]
    if needed:
        lists = lists.where(" and ".join(f"{n} is not null" for n in needed))
    return frame.join(lists, "center", "inner" if needed else "left")


def retrieve(table: StarTable, half: HalfRule) -> tuple[DataFrame, dict[str, tuple[str, bool]]]:
    """One member's rows of a fused table: a filter on NULLs and on the constants that were not shared.

    Lists are narrowed to the elements that meet the member's constants.  Returns the rows with
    columns center and one per arm name, and the arm -> (column, list) map.
    """
    frame, star = table.frame, table.star
    out, columns = [F.col("center")], {}
    for slot, name in zip(half.slots, half.names, strict=True):
        column, listed = table.columns[slot]
        value = F.col(column)
        residual = [p for s, p in half.unary if s == slot and (s, p.op, p.constant) not in star.shared_tests]
        if residual and listed:
            value = meeting(value, residual)
            frame = frame.where(F.coalesce(F.size(value) > 0, F.lit(False)))
        elif residual:
            frame = frame.where(unary_condition(value, residual))
        if slot not in star.shared_slots and slot not in half.optional:
            frame = frame.where(F.col(column).isNotNull())
        columns[name] = (name, listed)
        if slot in half.marked:
            out.append(value.alias(f"a_{name}"))
    return frame.select(*out), {n: (f"a_{n}", listed) for n, (_, listed) in columns.items()}


def match_flat(graph: PropertyGraph, half: HalfRule) -> DataFrame:
    """The uncompressed table of one half-rule: a row per full star match, a column per arm."""
    values = [(n, F.col(graph.attribute(half.center, a.attribute))) for n, a in zip(half.names, half.arms, strict=True) if not a.steps]
    frame = graph.table(half.center).select(F.col("vid").alias("center"), *[v.alias(f"a_{n}") for n, v in values])  # a row's own values need no join
    for slot, name, arm in zip(half.slots, half.names, half.arms, strict=True):
        own, column = [p for s, p in half.unary if s == slot], f"a_{name}"
        if arm.steps:
            frame = frame.join(_paths(graph, half.center, arm).withColumnRenamed("leaf", column), "center")
        if slot not in half.optional:
            frame = frame.where(F.col(column).isNotNull())
        test = unary_condition(F.col(column), own)
        frame = frame.where(test) if test is not None else frame
    return frame


def _paths(graph: PropertyGraph, center: str, arm: Arm) -> DataFrame:
    from .reach import walk

    paths = walk(graph, center, arm)
    last = f"v{len(arm.steps)}"
    ends = graph.table(arm.steps[-1].label)
    ends = ends.select(F.col("vid").alias("end"), F.col(graph.attribute(arm.steps[-1].label, arm.attribute)).alias("leaf"))
    return paths.join(ends, F.col(last) == F.col("end")).select(F.col("v0").alias("center"), "leaf")


def expand(table: StarTable, half: HalfRule) -> DataFrame:
    """Rows of one member with lists unfolded: a row per combination of distinct leaf values."""
    frame, columns = retrieve(table, half)
    for column, listed in columns.values():
        if listed and column in frame.columns:
            frame = frame.withColumn(column, F.explode(column))
    return frame
