"""Two-phase enumeration of many rules: fuse, match each fused star once, combine per rule."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, functions as F

from ..facts.entities import stage_folder, staged
from ..fuse.adaptive import plan
from ..fuse.estimate import Statistics
from ..fuse.split import FusedStar, HalfRule, lift, split
from ..model.graph import PropertyGraph
from ..rules.rule import Cross, Rule
from . import cross, stars


def fused_plan(rules: list[Rule], fuse: str, graph: PropertyGraph | None = None, known: Statistics | None = None) -> list[FusedStar]:
    """Fused stars of all half-rules under a mode: none, all (greedy always), or a mode of the adaptive planner.

    Balanced planning weighs the size of the graph against estimated rows, read from the graph
    unless they are known.
    """
    halves = [h for r in rules for h in split(r)]
    mode = {"none": "off", "all": "greedy", "adaptive": "balanced"}.get(fuse, fuse)
    if mode != "balanced":
        return plan([lift(h) for h in halves], mode, 1, None)
    if known is None:
        if graph is None:
            raise ValueError("balanced fusing needs a graph or its statistics")
        known = Statistics.of(graph, halves)
    return plan([lift(h) for h in halves], mode, known.size, known.rows_of)


def enumerate_rules(
    graph: PropertyGraph, rules: list[Rule], fuse: str = "all", compress: bool = True, strategy: str = "auto", reflexive: bool = False, stage=None, keep: bool = True,
    touched: dict[str, DataFrame] | None = None, text: bool = False,
) -> dict[str, DataFrame]:
    """Pairs (x, y, sat) of every rule; text: ids as text.

    touched: vertices (vid, as text) by label whose values changed.  A rule that reads changed
    labels at its centres alone then gives only pairs with such a centre; other rules, all pairs.
    """
    made = star_sides(graph, rules, fuse, compress, stage, keep)
    return {r.name: _once(combined(r, made[r.name, "l"], made[r.name, "r"], strategy, reflexive, touched, text), r, compress) for r in rules}


def count_rules(graph: PropertyGraph, rules: list[Rule], fuse: str = "all", compress: bool = True, strategy: str = "auto", stage=None, keep: bool = True) -> dict[str, DataFrame]:
    """One row (candidates, satisfied) of every rule; pairs are listed only where groups of equal rows do not decide."""
    made = star_sides(graph, rules, fuse, compress, stage, keep)
    return {r.name: cross.counted(r, made[r.name, "l"], made[r.name, "r"], strategy, flat=not compress) for r in rules}


def star_sides(graph: PropertyGraph, rules: list[Rule], fuse: str = "all", compress: bool = True, stage=None, keep: bool = True) -> dict[tuple[str, str], tuple]:
    """Both sides (rows, arm -> (column, list)) of every rule, by rule and side.

    keep: star tables with lists are written once to the shared folder, since both sides and
    several rules read them; tables of single values stay lazy, being scans.  stage: called
    with (name, DataFrame) instead, for every table that several halves read.
    """
    made: dict[tuple[str, str], tuple] = {}
    if compress:
        for number, star in enumerate(fused_plan(rules, fuse, graph)):
            table = stars.match_star(graph, star)
            if stage and len(star.members) > 1:
                table.frame = stage(f"{star.center}{number}", table.frame)
            elif keep and not stage and any(listed for _, listed in table.columns.values()):
                table.frame = staged(table.frame, f"{stage_folder(table.frame.sparkSession)}/{star.center}{number}")
            for half in star.members:
                made[half.rule, half.side] = stars.retrieve(table, half)
    else:
        for rule in rules:
            for half in split(rule):
                made[half.rule, half.side] = flat_side(graph, half)
    return made


def among(graph: PropertyGraph, rule: Rule, pairs: DataFrame) -> DataFrame:
    """Those of the given pairs (x, y) that the rule's precondition joins."""
    made = star_sides(graph, [rule])
    return cross.among(rule, made[rule.name, "l"], made[rule.name, "r"], pairs)


def combined(rule: Rule, left, right, strategy: str, reflexive: bool, touched: dict[str, DataFrame] | None, text: bool = False) -> DataFrame:
    if touched is None or any(s.label in touched for star in (rule.left, rule.right) for a in star.arms for s in a.steps):
        return cross.combine(rule, left, right, strategy, reflexive, text=text)
    parts = []
    for side, label in ((0, rule.left.center), (1, rule.right.center)):
        if label in touched:
            sides = [left, right]
            rows, columns = sides[side]
            new = touched[label].select(F.col("vid").alias("_new"))
            sides[side] = rows.join(new, F.col("center").cast("string") == F.col("_new"), "left_semi"), columns
            parts.append(cross.combine(rule, *sides, strategy, reflexive, text=text))
    if not parts:
        return cross.combine(rule, (left[0].where("false"), left[1]), right, strategy, reflexive, text=text)
    return reduce(DataFrame.unionByName, parts).distinct()


def flat_side(graph: PropertyGraph, half: HalfRule):
    flat = stars.match_flat(graph, half)
    keep = [f"a_{n}" for s, n in zip(half.slots, half.names, strict=True) if s in half.marked]
    return flat.select("center", *keep), {n: (f"a_{n}", False) for n in half.names}


def _once(pairs: DataFrame, rule: Rule, compress: bool) -> DataFrame:
    """A pair once: flat tables repeat it per leaf combination; it satisfies if some combination does."""
    return pairs if compress else pairs.groupBy("x", "y").agg(F.max("sat").alias("sat"))


def gather(results: dict[str, DataFrame]) -> DataFrame:
    """All rules' pairs in one frame, ids as text."""
    parts = [
        df.select(F.lit(name).alias("rule_id"), F.col("x").cast("string").alias("x"), F.col("y").cast("string").alias("y"), "sat")
        for name, df in results.items()
    ]
    return reduce(DataFrame.unionByName, parts)


def onephase(graph: PropertyGraph, rule: Rule, keep_left=None, keep_right=None) -> DataFrame:
    """The earlier one-phase way: arms of both sides are joined as soon as they can be, carrying pairs throughout.

    Predicates over arms with one leaf at most are decided in one join of both sides.  For every
    other predicate the leaf pairs that meet it become (x, y) pairs at once; these sets are
    intersected predicate by predicate.  keep_left, keep_right: conditions on x and y that cut
    both sides to fragments before anything is joined.
    """
    left, right = split(rule)
    one = lambda p: all(n == "id" or star.arm(n).single for n, star in ((p.left, rule.left), (p.right, rule.right)))
    apart = None
    if left.center == right.center:
        apart = F.col("x") < F.col("y") if rule.symmetric else F.col("x") != F.col("y")
    whole = _all_single(rule)

    def side(half: HalfRule, names: list[str], at: str, prefix: str, keep):
        frame = stars.match_flat(graph, _only(half, [n for n in names if n != "id"]))
        frame = frame.select(F.col("center").alias(at), *[F.col(c).alias(f"{prefix}_{c[2:]}") for c in frame.columns if c != "center"])
        return frame if keep is None else frame.where(keep)

    def met(predicates, names_l=None, names_r=None) -> DataFrame:
        lf = side(left, names_l or [p.left for p in predicates], "x", "l", keep_left)
        rf = side(right, names_r or [p.right for p in predicates], "y", "r", keep_right)
        name = lambda n, at, prefix: F.col(at if n == "id" else f"{prefix}_{n}")
        tests = [name(p.left, "x", "l") == name(p.right, "y", "r") if hasattr(p, "op") and p.op == "=" else cross.condition(p, {}) for p in predicates]
        out = lf.join(rf, reduce(lambda a, b: a & b, tests))
        return out if apart is None else out.where(apart)

    single = [p for p in rule.cross if one(p)]
    if whole and single:  # the first join holds all that the rule reads
        return met(single, list(left.names), list(right.names)).select("x", "y", cross.consequence(rule, {}).alias("sat"))
    pairs = met(single).select("x", "y") if single else None
    for p in rule.cross:
        if p not in single:
            more = met([p]).select("x", "y").distinct()
            pairs = more if pairs is None else pairs.join(more, ["x", "y"])
    rest_l, rest_r = flat_side(graph, left), flat_side(graph, right)
    lf = rest_l[0].select(F.col("center").alias("x"), *[F.col(c).alias(f"l_{c[2:]}") for c in rest_l[0].columns if c != "center"])
    rf = rest_r[0].select(F.col("center").alias("y"), *[F.col(c).alias(f"r_{c[2:]}") for c in rest_r[0].columns if c != "center"])
    full = pairs.join(lf, "x").join(rf, "y").select("x", "y", cross.consequence(rule, {}).alias("sat"))
    return full.groupBy("x", "y").agg(F.max("sat").alias("sat"))


def _all_single(rule: Rule) -> bool:
    """Whether a flat table has one row a centre at most, on either side."""
    return all(a.single for s in (rule.left, rule.right) for a in s.arms)


def _only(half: HalfRule, names: list[str]) -> HalfRule:
    at = [half.names.index(n) for n in names]
    slots = tuple(half.slots[i] for i in at)
    return HalfRule(half.rule, half.side, half.center, slots, tuple(names), tuple(half.arms[i] for i in at), tuple((s, p) for s, p in half.unary if s in slots), frozenset(slots), half.optional & frozenset(slots))


def bruteforce(graph: PropertyGraph, rule: Rule) -> DataFrame:
    """The definition: all star matches of both sides, all pairs, every predicate tested.

    Matches of equal values pass or fail alike, so all pairs of distinct matches are tested and
    those that pass are listed for their centres.
    """
    left, right = (flat_side(graph, half) for half in split(rule))
    if any("id" in (p.left, p.right) for p in rule.cross) or rule.left.center != rule.right.center and isinstance(rule.then, Cross) and "id" in (rule.then.left, rule.then.right):
        pairs = cross.combine(rule, left, right, "product")
        return pairs.groupBy("x", "y").agg(F.max("sat").alias("sat"))
    value = lambda rows: F.struct(*[c for c in rows.columns if c != "center"])
    distinct = lambda side: (side[0].drop("center").distinct().select(value(side[0]).alias("center"), "*"), side[1])
    met = cross.combine(rule, distinct(left), distinct(right), "product", reflexive=True).select(F.col("x").alias("a"), F.col("y").alias("b"), "sat")
    lf, rf = left[0].select(F.col("center").alias("x"), value(left[0]).alias("a")), right[0].select(F.col("center").alias("y"), value(right[0]).alias("b"))
    pairs = met.join(lf, "a").join(rf, "b")
    if rule.left.center == rule.right.center:
        pairs = pairs.where("x < y" if rule.symmetric else "x <> y")
    sat = F.lit(False) if rule.kind == "duplicate" else F.col("sat")  # of two different vertices
    pairs = pairs.select("x", "y", sat.alias("sat"))
    return pairs if _all_single(rule) else pairs.groupBy("x", "y").agg(F.max("sat").alias("sat"))


def exists_match(graph: PropertyGraph, rule: Rule) -> bool:
    """Whether the two stars match at all: each side needs one centre with all arms, found by existence joins."""
    for half in split(rule):
        frame = graph.table(half.center).select(F.col("vid").alias("center"))
        from .reach import reach

        for slot, arm in zip(half.slots, half.arms, strict=True):
            if arm.steps:
                frame = frame.join(reach(graph, half.center, arm, [p for s, p in half.unary if s == slot], carry=False), "center", "left_semi")
        if frame.isEmpty():
            return False
    return True
