"""Detection: pairs that meet a precondition on trusted facts and break the consequence on the graph."""

from __future__ import annotations

from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, functions as F

from ..facts.ledger import TRUSTED, TrustLedger, with_trusted
from ..match.enumerate import count_rules, enumerate_rules
from ..model.graph import PropertyGraph
from ..rules.rule import Arm, Rule, Star, Unary


def precondition_attributes(rule: Rule) -> dict[str, list[str]]:
    """Attributes that the precondition reads, by leaf label."""
    out: dict[str, list[str]] = {}
    for side, star in (("l", rule.left), ("r", rule.right)):
        pick = (lambda p: p.left) if side == "l" else (lambda p: p.right)
        names = {pick(p) for p in rule.cross} | {p.arm for p in rule.unary(side)}
        for arm in star.arms:
            if arm.name in names:
                label = arm.steps[-1].label if arm.steps else star.center
                out.setdefault(label, []).append(arm.attribute)
    return {k: list(dict.fromkeys(v)) for k, v in out.items()}


def on_trusted(graph: PropertyGraph, rule: Rule) -> Rule:
    """The rule with its precondition on ledger values (see with_trusted) and its consequence on stored ones.

    An arm that both read becomes two arms of one path.
    """
    sides, seen = [], {}
    for side, star in (("l", rule.left), ("r", rule.right)):
        pick = (lambda p: p.left) if side == "l" else (lambda p: p.right)
        asked = {pick(p) for p in rule.cross} | {p.arm for p in rule.unary(side)}
        then = rule.then.arm if isinstance(rule.then, Unary) and rule.then.side == side else pick(rule.then) if not isinstance(rule.then, Unary) else None
        arms = []
        for arm in star.arms:
            label = arm.steps[-1].label if arm.steps else star.center
            arms.append(Arm(arm.name, arm.steps, TRUSTED + graph.attribute(label, arm.attribute)) if arm.name in asked else arm)
            if arm.name in asked and arm.name == then:
                arms.append(Arm(f"{arm.name}_seen", arm.steps, arm.attribute))
                seen[side] = f"{arm.name}_seen"
        sides.append(Star(star.center, tuple(arms)))
    if isinstance(rule.then, Unary):
        goal = replace(rule.then, arm=seen.get(rule.then.side, rule.then.arm))
    else:
        goal = replace(rule.then, left=seen.get("l", rule.then.left), right=seen.get("r", rule.then.right))
    return replace(rule, left=sides[0], right=sides[1], then=goal)


def trusted_batch(graph: PropertyGraph, rules: list[Rule], facts: TrustLedger) -> tuple[PropertyGraph, list[Rule]]:
    """One graph and rules over it in which all preconditions read trusted facts: what a batch enumeration takes."""
    attributes: dict[str, list[str]] = {}
    for rule in rules:
        for label, names in precondition_attributes(rule).items():
            held = attributes.setdefault(label, [])
            held += [n for n in names if n not in held]
    return with_trusted(graph, facts, attributes), [on_trusted(graph, r) for r in rules]


def detect(graph: PropertyGraph, rules: list[Rule], facts: TrustLedger | None = None, **options) -> DataFrame:
    """Violations (rule_id, kind, left, right) of all rules; without facts every stored value is trusted.

    With facts the precondition reads ledger values only and the consequence stored ones.  All
    rules are enumerated together, so they share star tables either way.
    """
    by_name = {r.name: r for r in rules}
    if facts is not None:
        graph, rules = trusted_batch(graph, rules, facts)
    found = enumerate_rules(graph, rules, text=True, **options)
    return _gather({n: (r, found[n].where(~F.col("sat"))) for n, r in by_name.items()})


def _gather(found: dict[str, tuple[Rule, DataFrame]]) -> DataFrame:
    parts = [
        df.select(F.lit(name).alias("rule_id"), F.lit(rule.kind).alias("kind"), F.col("x").cast("string").alias("left"), F.col("y").cast("string").alias("right"))
        for name, (rule, df) in found.items()
    ]
    return reduce(DataFrame.unionByName, parts)


def graph_satisfies(graph: PropertyGraph, rules: list[Rule]) -> DataFrame:
    """(rule_id, satisfied): whether no pair breaks the rule."""
    parts = [df.select(F.lit(n).alias("rule_id"), (F.col("candidates") == F.col("satisfied")).alias("satisfied")) for n, df in count_rules(graph, rules).items()]
    return reduce(DataFrame.unionByName, parts)


def counts(graph: PropertyGraph, rules: list[Rule], **options) -> DataFrame:
    """(rule_id, candidates, satisfied, violated) of each rule."""
    parts = [
        df.select(F.lit(n).alias("rule_id"), "candidates", "satisfied", (F.col("candidates") - F.col("satisfied")).alias("violated"))
        for n, df in count_rules(graph, rules, **options).items()
    ]
    return reduce(DataFrame.unionByName, parts)


def resolvable(rule: Rule) -> bool:
    """Whether a violation has one obvious fix: a merge, a constant, or a copy."""
    return rule.kind == "duplicate" or (isinstance(rule.then, Unary) and rule.then.op == "=") or (not isinstance(rule.then, Unary) and rule.then.op == "=")
