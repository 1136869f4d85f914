"""Repair: rounds of detection from trusted facts, fixes, and a growing ledger, to a fixpoint."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, functions as F

from ..facts.entities import merge_entities, stage_folder, staged
from ..facts.ledger import TrustLedger
from ..match.enumerate import combined, star_sides
from ..model.graph import PropertyGraph
from ..rules.rule import Cross, Rule, Unary
from .detect import detect, resolvable, trusted_batch


@dataclass(frozen=True)
class Repair:
    fixes: DataFrame  # round, rule_id, label, vid, attr, old, new, state
    graph: PropertyGraph
    ledger: TrustLedger
    rounds: int
    settled: bool = True  # whether the last round found nothing new


FIX_SCHEMA = "round int, rule_id string, label string, vid string, attr string, old string, new string, state string"


def _target(rule: Rule, side: str) -> tuple[str, str]:
    """Label and column that the consequence writes on a side; only values of the centre itself are written."""
    star = rule.left if side == "l" else rule.right
    name = rule.then.arm if isinstance(rule.then, Unary) else rule.then.left if side == "l" else rule.then.right
    arm = star.arm(name)
    if arm.steps:
        raise ValueError(f"{rule.name}: a consequence on a vertex behind an edge is reported, not written")
    return star.center, arm.attribute


def _cells(graph: PropertyGraph, label: str, column: str, at: str, name: str) -> DataFrame:
    return graph.table(label).select(F.col("vid").cast("string").alias(at), F.col(column).cast("string").alias(name))


def _key_columns(rule: Rule, left, right) -> list[tuple[str, str]] | None:
    """Columns of both sides that must be equal, if single values being equal is all that joins the sides."""
    (_, lc), (_, rc) = left, right
    if not rule.cross or any(not isinstance(p, Cross) or p.op != "=" or "id" in (p.left, p.right) or lc[p.left][1] or rc[p.right][1] for p in rule.cross):
        return None
    return [(lc[p.left][0], rc[p.right][0]) for p in rule.cross]


def proposed_by_key(graph: PropertyGraph, rule: Rule, read: Rule, left, right, ledger: TrustLedger) -> DataFrame | None:
    """What `derive` proposes from the pairs of a rule whose sides meet by equal values, without its pairs.

    read: the rule as it was enumerated, with its sides (rows, arm -> (column, list)).  The
    trusted values of a key are reduced to the least and the greatest, which tell a value that
    all agree on from a contest, and each untrusted cell of the key takes those.  None: the
    rule needs its pairs.
    """
    keys = _key_columns(read, left, right)
    if keys is None:
        return None
    head, names = F.lit(rule.name).alias("rule_id"), [f"k{i}" for i in range(len(keys))]
    present = lambda f: f.where(" and ".join(f"{n} is not null" for n in names))
    sides = [present(rows.select(F.col("center").cast("string").alias("vid"), *[F.col(k[at]).alias(n) for k, n in zip(keys, names, strict=True)])) for at, (rows, _) in enumerate((left, right))]
    if isinstance(rule.then, Unary):
        label, column = _target(rule, rule.then.side)
        own, other = sides if rule.then.side == "l" else sides[::-1]
        partners = other.groupBy(*names).agg(F.min("vid").alias("low"), F.max("vid").alias("high"))
        met = own.join(partners, names)
        if rule.left.center == rule.right.center:  # some partner other than the vertex itself
            met = met.where("low <> vid or high <> vid")
        return met.select(head, F.lit(label).alias("label"), "vid", F.lit(graph.attribute(label, column)).alias("attr"), F.lit(str(rule.then.constant)).alias("new")).distinct()
    ends = [(label, graph.attribute(label, column)) for side in "lr" for label, column in [_target(rule, side)]]
    if ends[0][0] == ends[1][0] and ends[0] != ends[1]:
        return None  # a vertex could copy from itself, which pairs leave out
    trusted = [ledger.values.where((F.col("label") == label) & (F.col("attr") == attr)).select("vid", F.col("val").alias("new")) for label, attr in ends]
    out = None
    for here, there in ((0, 1),) if rule.symmetric else ((0, 1), (1, 0)):
        label, attr = ends[here]
        source = sides[there].join(trusted[there], "vid").groupBy(*names).agg(F.array_distinct(F.array(F.min("new"), F.max("new"))).alias("new"))
        open_rows = sides[here].join(trusted[here].select("vid"), "vid", "left_anti")
        one = open_rows.join(source, names).select(head, F.lit(label).alias("label"), "vid", F.lit(attr).alias("attr"), F.explode("new").alias("new"))
        out = one if out is None else out.unionByName(one)
    return out if rule.symmetric else out.distinct()


def derive(graph: PropertyGraph, rules: list[Rule], found: dict[str, DataFrame], ledger: TrustLedger) -> DataFrame | None:
    """Proposed values (rule_id, label, vid, attr, new) of the rules' pairs, from the ledger as it stands.

    A constant is proposed for its cell; an equality copies from the side whose cell is
    trusted to the one whose cell is not.  The copies of all rules are united before they
    meet the ledger, so a round joins it twice, however many rules there are.
    """
    constants, copies = [], []
    for rule in rules:
        pairs = found[rule.name].select(F.col("x").cast("string").alias("x"), F.col("y").cast("string").alias("y"))
        head = F.lit(rule.name).alias("rule_id")
        if isinstance(rule.then, Unary):
            label, column = _target(rule, rule.then.side)
            at = F.col("x" if rule.then.side == "l" else "y")
            constants.append(pairs.select(head, F.lit(label).alias("label"), at.alias("vid"), F.lit(graph.attribute(label, column)).alias("attr"), F.lit(str(rule.then.constant)).alias("new")))
            continue
        ends = {side: (label, graph.attribute(label, column)) for side in "lr" for label, column in [_target(rule, side)]}
        for side, here, there in (("l", "x", "y"), ("r", "y", "x")):
            (label, column), (other_label, other) = ends[side], ends["r" if side == "l" else "l"]
            copies.append(pairs.select(
                head, F.lit(label).alias("label"), F.col(here).alias("vid"), F.lit(column).alias("attr"),
                F.lit(other_label).alias("from_label"), F.col(there).alias("from_vid"), F.lit(other).alias("from_attr")))
    parts = [reduce(DataFrame.unionByName, constants).distinct()] if constants else []
    if copies:
        source = ledger.values.select(F.col("label").alias("from_label"), F.col("vid").alias("from_vid"), F.col("attr").alias("from_attr"), F.col("val").alias("new"))
        met = reduce(DataFrame.unionByName, copies).join(source, ["from_label", "from_vid", "from_attr"])
        met = met.select("rule_id", "label", "vid", "attr", "new").distinct()
        parts.append(met.join(ledger.values.select("label", "vid", "attr"), ["label", "vid", "attr"], "left_anti").select("rule_id", "label", "vid", "attr", "new"))
    return reduce(DataFrame.unionByName, parts) if parts else None


def repair(graph: PropertyGraph, rules: list[Rule], facts: TrustLedger, max_rounds: int = 1000, everything: bool = False) -> Repair:
    """Chases the rules from the facts until a round finds nothing new, or max_rounds are over (then settled is False).

    A round matches the stars of all rules in one batch.  Rules whose sides meet by equal single values
    propose by key; the pairs of the others are enumerated.  From the second round on
    only vertices that gained a fact are paired anew (rules that read them at the end of an
    arm: all).  Every round derives all fixes from the ledger at its start: the order of rules cannot
    matter.  One value for an untrusted cell is applied and trusted from then on; several
    values make the cell contested, for good, and nothing is written.  Merged vertices get the
    least id as entity.  Each round is written to files.  everything: preconditions read all
    stored values instead of trusted ones, only consequences need trust.
    """
    rules = [r for r in rules if resolvable(r)]
    spark = next(iter(graph.vertices.values())).sparkSession
    folder = stage_folder(spark)
    empty = spark.createDataFrame([], FIX_SCHEMA)
    fixes, values, contested = empty, staged(facts.values, f"{folder}/facts"), empty
    touched, all_same = None, None
    identities = facts.identities
    done, settled = 0, False
    for k in range(1, max_rounds + 1):
        ledger = TrustLedger(values, identities)
        same = None
        view, batch = (graph, rules) if everything else trusted_batch(graph, rules, ledger)
        made = star_sides(view, batch)
        sides = {r.name: (made[r.name, "l"], made[r.name, "r"]) for r in batch}
        by_key = {r.name: proposed_by_key(graph, r, b, *sides[r.name], ledger) for r, b in zip(rules, batch, strict=True) if r.kind != "duplicate"}
        found = {b.name: combined(b, *sides[b.name], "auto", False, touched) for b in batch if by_key.get(b.name) is None}
        for rule in rules:
            if rule.kind == "duplicate":
                own = found[rule.name].select(F.lit(rule.left.center).alias("label"), F.col("x").cast("string").alias("x"), F.col("y").cast("string").alias("y"))
                same = own if same is None else same.unionByName(own)
        ready = [df for df in by_key.values() if df is not None]
        paired = derive(graph, [r for r in rules if r.kind != "duplicate" and by_key[r.name] is None], found, ledger)
        ready += [paired] if paired is not None else []
        proposed = reduce(DataFrame.unionByName, ready) if ready else None
        grown = False
        if same is not None:
            fresh = same.distinct() if all_same is None else same.distinct().join(all_same, ["label", "x", "y"], "left_anti")
            fresh = staged(fresh, f"{folder}/same{k}")
            if not fresh.isEmpty():
                grown = True
                all_same = fresh if all_same is None else all_same.unionByName(fresh)
                merged = merge_entities(all_same.select(F.concat_ws(":", "label", "x").alias("x"), F.concat_ws(":", "label", "y").alias("y")))
                part = lambda c, i: F.split_part(F.col(c), F.lit(":"), F.lit(i))
                identities = merged.select(part("vid", 1).alias("label"), part("vid", 2).alias("vid"), part("entity", 2).alias("entity"))
        touched = {}
        if proposed is not None:
            cell = ["label", "vid", "attr"]
            known = values.select(*cell, F.col("val").alias("known"))
            shut = contested.select(*cell).distinct()
            open_cells = proposed.join(known, cell, "left").where("known is null").join(shut, cell, "left_anti")
            decided = open_cells.groupBy(*cell).agg(F.min("new").alias("new"), F.count_distinct("new").alias("n"), F.min("rule_id").alias("rule_id"))
            old = None
            for label, column in sorted({cell_kind for r in rules if r.kind != "duplicate" for cell_kind in _written(graph, r)}):
                one = _cells(graph, label, column, "vid", "old").select(F.lit(label).alias("label"), "vid", F.lit(column).alias("attr"), "old")
                old = one if old is None else old.unionByName(one)
            decided = decided.join(old, cell, "left").select(
                F.lit(k).alias("round"), "rule_id", *cell, "old", F.when(F.col("n") == 1, F.col("new")).alias("new"), F.when(F.col("n") == 1, F.lit("applied")).otherwise(F.lit("contested")).alias("state"))
            decided = staged(decided, f"{folder}/fixes{k}")
            applied = decided.where("state = 'applied'")
            if not decided.isEmpty():
                grown = grown or not applied.isEmpty()
                fixes = fixes.unionByName(decided)
                contested = contested.unionByName(decided.where("state = 'contested'"))
                values = staged(values.unionByName(applied.select(*cell, F.col("new").alias("val"), F.lit("fix").alias("origin"), "round")), f"{folder}/facts{k}")
                labels = [r["label"] for r in applied.select("label").distinct().collect()]  # schema-sized
                touched = {label: applied.where(F.col("label") == label).select("vid").distinct() for label in labels}
                graph = apply_fixes(graph, applied, folder, k)
        done = k
        if not grown:
            settled = True
            break
    return Repair(fixes, graph, TrustLedger(values, identities), done, settled)


def _written(graph: PropertyGraph, rule: Rule) -> set[tuple[str, str]]:
    sides = [rule.then.side] if isinstance(rule.then, Unary) else ["l", "r"]
    out = set()
    for s in sides:
        label, column = _target(rule, s)
        out.add((label, graph.attribute(label, column)))
    return out


def apply_fixes(graph: PropertyGraph, applied: DataFrame, folder: str, k: int) -> PropertyGraph:
    """The graph with the applied values in their cells: one pivoted join per touched label."""
    touched: dict[str, list[str]] = {}
    for r in applied.select("label", "attr").distinct().collect():  # schema-sized
        touched.setdefault(r["label"], []).append(r["attr"])
    for label, columns in touched.items():
        table = graph.table(label)
        wide = applied.where(F.col("label") == label).groupBy(F.col("vid").alias("fix_vid")).agg(*[
            F.max(F.when(F.col("attr") == c, F.col("new"))).cast(table.schema[c].dataType).alias(f"fix_{c}") for c in columns])
        made = table.join(wide, F.col("vid").cast("string") == F.col("fix_vid"), "left").select(
            *[F.coalesce(F.col(f"fix_{c}"), F.col(c)).alias(c) if c in columns else F.col(c) for c in table.columns])
        graph = graph.with_label(label, staged(made, f"{folder}/graph_{label}_{k}"))
    return graph


def is_clean(graph: PropertyGraph, rules: list[Rule]) -> bool:
    """Whether no rule that has an obvious fix is broken."""
    return detect(graph, [r for r in rules if resolvable(r) and r.kind != "duplicate"]).isEmpty()

