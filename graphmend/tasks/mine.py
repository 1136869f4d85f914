"""Mining: level-wise generation over one star, support and confidence without listing pairs where equality allows."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, functions as F

from ..fuse.split import lift, split
from ..match import cross
from ..match.reach import COMPARE, reach
from ..match.stars import match_star
from ..model.graph import PropertyGraph
from ..rules.rule import Arm, Cross, Rule, Star, Step, Unary, _predicate_text


@dataclass(frozen=True)
class Scored:
    rule: Rule
    level: int
    candidates: int
    satisfied: int

    @property
    def support(self) -> int:
        """Instances (unordered centre pairs) that meet precondition and consequence: falls as predicates are added."""
        return self.satisfied

    @property
    def confidence(self) -> float:
        return self.satisfied / self.candidates if self.candidates else 0.0


def star_rows(graph: PropertyGraph, star: Star) -> DataFrame:
    """One row per centre with the value of each single-leaf arm (NULL where it has none)."""
    if not all(a.single for a in star.arms):
        raise ValueError("only single-leaf arms can be counted without pairs")
    rule = Rule("all", star, star, (), Cross(star.arms[0].name, "=", star.arms[0].name))
    half = split(rule)[0]
    fused = lift(half)
    whole = match_star(graph, type(fused)(fused.center, frozenset(), frozenset(), frozenset(), fused.whole, frozenset(s for s, _ in fused.whole), fused.members))
    return whole.frame.select(*[F.col(whole.columns[s][0]).alias(n) for s, n in zip(half.slots, half.names, strict=True)])


def pair_counts(rows: DataFrame, subsets: list[tuple[str, ...]]) -> dict[frozenset, int]:
    """For each set of columns, the unordered pairs of rows equal in all of them: one pass of grouping sets.

    A group of c rows has c(c-1)/2 pairs, so no pair is listed; rows with a NULL among the
    set's columns are in no pair.  Only one number per set reaches the driver.
    """
    columns = sorted({c for s in subsets for c in s})
    if not columns:
        return {}
    tags = {frozenset(s): sum(1 << (len(columns) - 1 - columns.index(c)) for c in columns if c not in s) for s in subsets}
    grouped = rows.groupingSets([[F.col(c) for c in s] for s in subsets], *[F.col(c) for c in columns]).agg(F.count("*").alias("c"), F.grouping_id().alias("g"), *[
        F.grouping(c).alias(f"g_{c}") for c in columns])
    present = None
    for c in columns:
        one = (F.col(f"g_{c}") == 1) | F.col(c).isNotNull()
        present = one if present is None else present & one
    sums = grouped.where(present).groupBy("g").agg(F.sum(F.col("c") * (F.col("c") - 1) / 2).cast("long").alias("pairs")).collect()
    found = {r["g"]: r["pairs"] for r in sums}
    return {s: found.get(t, 0) for s, t in tags.items()}


def mine(
    graph: PropertyGraph, star: Star, sigma: int, delta: float, max_predicates: int = 5, max_vertices: int = 10, max_rules: int = 100,
) -> list[Scored]:
    """Rules x.A = y.A and ... -> x.B = y.B over two copies of a star, level by level.

    Support below sigma ends a branch (adding a predicate never raises it); support and
    confidence (delta) reached is output and not extended; else one more predicate is tried.
    Within a level: fewer vertices, then text.  Stops at max_rules or an empty level.
    """
    rows = star_rows(graph, star)
    names = [a.name for a in star.arms]
    out: list[Scored] = []
    alive: dict[str, list[frozenset]] = {t: [frozenset([n]) for n in names if n != t] for t in names}
    level = 1
    while level <= max_predicates and any(alive.values()):
        sets = {s for t in alive for s in alive[t]} | {s | {t} for t in alive for s in alive[t]}
        counted = pair_counts(rows, [tuple(sorted(s)) for s in sets])
        scored = []
        for target, sets_of in alive.items():
            for s in sets_of:
                rule = _rule(star, tuple(sorted(s)), target)
                if rule.size() <= 2 * max_vertices:
                    scored.append(Scored(rule, level, counted[s], counted[s | {target}]))
        scored.sort(key=lambda r: (r.rule.size(), len(r.rule.when), r.rule.name))
        done: dict[str, list[frozenset]] = {t: [] for t in names}
        grow: dict[str, list[frozenset]] = {t: [] for t in names}
        for r in scored:
            key, target = frozenset(p.left for p in r.rule.when), r.rule.then.left
            if r.support < sigma:
                continue
            if r.confidence >= delta:
                out.append(r)
                done[target].append(key)
                if len(out) == max_rules:
                    return out
            else:
                grow[target].append(key)
        alive = {t: next_level(grow[t], [n for n in names if n != t]) for t in names}
        level += 1
    return out


def next_level(open_sets: list[frozenset], names: list[str]) -> list[frozenset]:
    """Sets one larger, all of whose subsets of the former size are still open."""
    known = set(open_sets)
    made = {s | {n} for s in known for n in names if n not in s}
    return sorted((s for s in made if all(s - {n} in known for n in s)), key=sorted)


def _rule(star: Star, keys: tuple[str, ...], target: str) -> Rule:
    own = Star(star.center, tuple(star.arm(n) for n in (*keys, target)))
    return Rule(f"{star.center}:{'+'.join(keys)}>{target}", own, own, tuple(Cross(k, "=", k) for k in keys), Cross(target, "=", target))


def vocabulary(graph: PropertyGraph, label: str, attributes: list[str], most: int = 5) -> DataFrame:
    """The most frequent constants (attr, value, n) of each attribute, ties by value."""
    out = None
    for a in attributes:
        column = graph.attribute(label, a)
        one = graph.table(label).where(F.col(column).isNotNull()).groupBy(F.col(column).cast("string").alias("value")).agg(F.count("*").alias("n"))
        one = one.orderBy(F.desc("n"), "value").limit(most).select(F.lit(column).alias("attr"), "value", "n")
        out = one if out is None else out.unionByName(one)
    return out


def seed_pairs(graph: PropertyGraph, seed: Rule, identities: DataFrame | None = None) -> tuple[DataFrame, dict[str, bool]]:
    """Every pair that meets the seed's precondition, with all leaves of both stars (l_arm, r_arm) and both entities.

    Only what the seed reads is required of a centre; an arm that it lacks is NULL.  A leaf of
    an arm with several ends is a list.  identities: (vid, entity) of vertices known to be
    copies; any other vertex is an entity of its own.
    """
    widen = lambda h: type(h)(h.rule, h.side, h.center, h.slots, h.names, h.arms, h.unary, frozenset(h.slots), h.optional)
    sides, asked = [], {}
    for half in map(widen, split(seed)):
        fused = lift(half)
        pick = (lambda p: p.left) if half.side == "l" else (lambda p: p.right)
        read = {pick(p) for p in seed.cross} | {p.arm for p in seed.unary(half.side)}
        needed = frozenset(s for s, n in zip(half.slots, half.names, strict=True) if n in read)
        table = match_star(graph, type(fused)(fused.center, needed, fused.shared_tests, needed, fused.whole, fused.kept, fused.members))
        rows = table.frame.select("center", *[F.col(table.columns[s][0]).alias(f"a_{n}") for s, n in zip(half.slots, half.names, strict=True)])
        sides.append((rows, {n: (f"a_{n}", table.columns[s][1]) for s, n in zip(half.slots, half.names, strict=True)}))
        asked[half.side] = read
    left, right, listed = cross._sides(seed, sides[0], sides[1], seed.symmetric)
    pairs = cross.combine(seed, *sides).select("x", "y").join(left, "x").join(right, "y")
    for c in ("x", "y"):
        if identities is None:
            pairs = pairs.withColumn(f"{c}_entity", F.col(c).cast("string"))
        else:
            named = identities.select(F.col("vid").cast("string").alias("_vid"), F.col("entity").cast("string").alias("_entity"))
            pairs = pairs.join(named, F.col(c).cast("string") == F.col("_vid"), "left").withColumn(f"{c}_entity", F.coalesce("_entity", F.col(c).cast("string"))).drop("_vid", "_entity")
    return pairs, listed


def _holds(p, listed: dict[str, bool]):
    """Any predicate on a row of seed_pairs: six operators, constants on either side, models, equal entities."""
    if p == Cross("id", "=", "id"):
        return F.col("x_entity") == F.col("y_entity")
    if isinstance(p, Unary):
        column = F.col(f"{p.side}_{p.arm}")
        one = lambda v: COMPARE[p.op](v, F.lit(p.constant))
        return F.coalesce(F.exists(column, one) if listed.get(f"{p.side}_{p.arm}") else one(column), F.lit(False))
    return cross.condition(p, listed)


def mask_counts(graph: PropertyGraph, seed: Rule, predicates: list, identities: DataFrame | None = None) -> DataFrame:
    """(mask, n) over the seed's pairs: bit i of mask says whether predicate i holds.

    One pass scores a whole family: whatever precondition and consequence are made of the
    predicates, their instances are sums over this histogram.  It has a row per combination
    that occurs, 2^20 at most.
    """
    if len(predicates) > 20:
        raise ValueError("a family has 20 predicates at most; split it by seed")
    pairs, listed = seed_pairs(graph, seed, identities)
    mask = F.lit(0).cast("long")
    for i, p in enumerate(predicates):
        mask = mask + F.when(_holds(p, listed), F.lit(1 << i)).otherwise(F.lit(0))
    return pairs.select(mask.alias("mask")).groupBy("mask").agg(F.count("*").alias("n"))


def mask_histogram(graph: PropertyGraph, seed: Rule, predicates: list[Cross | Unary]) -> DataFrame:
    """(mask, sat, n) over the seed's pairs: bit i of mask says whether predicate i holds, sat whether the seed's consequence does."""
    arms = [p.left if isinstance(p, Cross) else p.arm for p in predicates]
    if len(set(arms)) != len(arms):
        raise ValueError("two predicates on one leaf need a composite predicate")
    last = 1 << len(predicates)
    counted = mask_counts(graph, seed, [*predicates, seed.then])
    return counted.select((F.col("mask") % last).alias("mask"), (F.col("mask") >= last).alias("sat"), "n")


def mine_family(
    graph: PropertyGraph, seed: Rule, predicates: list, consequences: list, sigma: int, delta: float, max_predicates: int = 5, max_rules: int = 100,
    identities: DataFrame | None = None, every: bool = False,
) -> list[Scored]:
    """Rules: the seed's precondition and some of the predicates -> one of the consequences, level by level.

    The stars may differ, arms may have several leaves, predicates may be any of the six
    operators, constants or models, and id = id is judged by identities.  All levels are
    scored from one mask histogram.  Support below sigma ends a branch; a rule that reaches
    delta is output and not extended.  every: output all sets scored, whatever their confidence.
    """
    bits = [*predicates, *consequences]
    counted = [(r["mask"], r["n"]) for r in mask_counts(graph, seed, bits, identities).collect()]
    held = lambda want: sum(n for mask, n in counted if mask & want == want)
    out: list[Scored] = []
    for number, goal in enumerate(consequences):
        goal_bit = 1 << (len(predicates) + number)
        usable = [i for i, p in enumerate(predicates) if p != goal]
        alive: list[frozenset] = [frozenset()]
        for level in range(len(seed.when), max_predicates + 1):
            grow = []
            for chosen in alive:
                when = (*seed.when, *(predicates[i] for i in sorted(chosen)))
                if not _one_per_leaf(when):
                    continue
                want = sum(1 << i for i in chosen)
                name = f"{seed.name}:{'&'.join(map(_predicate_text, when[len(seed.when):]))}>{_predicate_text(goal)}"
                one = Scored(replace(seed, name=name, when=when, then=goal), level, held(want), held(want | goal_bit))
                if one.support < sigma:
                    continue
                if one.confidence >= delta or every:
                    out.append(one)
                    if len(out) == max_rules:
                        return out
                if one.confidence < delta or every:
                    grow.append(chosen)
            known = set(grow)
            made = {s | {i} for s in known for i in usable if i not in s}
            alive = sorted((s for s in made if all(s - {i} in known for i in s)), key=sorted)
            if not alive:
                break
    return out


def _one_per_leaf(when: tuple) -> bool:
    for pick in (lambda p: p.left, lambda p: p.right):
        leaves = [pick(p) for p in when if not isinstance(p, Unary) and pick(p) != "id"]
        if len(set(leaves)) != len(leaves):
            return False
    return True


def candidate_predicates(graph: PropertyGraph, left: Star, right: Star, constants: int = 2) -> list:
    """Predicates worth trying over two stars: equality of arms that end in comparable attributes, orders of numbers and times, frequent constants.

    Comparable: of one type, with ranges of values that overlap (one aggregate per label).
    """
    def ends(star: Star) -> dict[str, tuple[str, str]]:
        out = {}
        for a in star.arms:
            label = a.steps[-1].label if a.steps else star.center
            out[a.name] = (label, graph.attribute(label, a.attribute))
        return out

    sides = ends(left), ends(right)
    spans: dict[tuple[str, str], tuple] = {}
    for label in {e[0] for side in sides for e in side.values()}:
        columns = sorted({c for side in sides for lab, c in side.values() if lab == label and not graph.table(label).schema[c].dataType.simpleString().startswith("array")})
        row = graph.table(label).agg(*[f(c).alias(f"{n}{i}") for i, c in enumerate(columns) for n, f in (("low", F.min), ("high", F.max))]).head()
        spans |= {(label, c): (graph.table(label).schema[c].dataType, row[f"low{i}"], row[f"high{i}"]) for i, c in enumerate(columns)}
    out = []
    for l_name, l_end in sides[0].items():
        for r_name, r_end in sides[1].items():
            if l_end not in spans or r_end not in spans:
                continue
            (kind, low, high), (other, low2, high2) = spans[l_end], spans[r_end]
            if kind != other or low is None or low2 is None or high < low2 or high2 < low:
                continue
            out.append(Cross(l_name, "=", r_name))
            if kind.simpleString() != "string" and (l_name != r_name or left != right):
                out += [Cross(l_name, "<=", r_name), Cross(l_name, ">=", r_name)]
    for side, star, named in (("l", left, sides[0]), ("r", right, sides[1])):
        for name, (label, column) in named.items():
            if not star.arm(name).steps and spans.get((label, column), (None,))[0] is not None and spans[label, column][0].simpleString() == "string":
                out += [Unary(side, name, "=", r["value"]) for r in vocabulary(graph, label, [column], constants).collect()]
    return out


def frequent_arms(graph: PropertyGraph, center: str, attributes: dict[str, list[str]], max_steps: int = 2, top: int = 5) -> list[tuple[Arm, int]]:
    """The arms that most centres have, with their number of centres: what stands in for a learned choice of paths.

    Paths follow edge labels along or against their direction; attributes: which to end in, by
    label.  Each path is counted by existence joins, no pair of path ends is listed.
    """
    found: list[tuple[Arm, int]] = []
    paths: list[tuple[Step, ...]] = [()]
    for _ in range(max_steps):
        longer = []
        for steps in paths:
            at = steps[-1].label if steps else center
            for edge in graph.edges.values():
                longer += [(*steps, Step(edge.label, True, edge.target))] if edge.source == at else []
                longer += [(*steps, Step(edge.label, False, edge.source))] if edge.target == at and not (steps and steps[-1].edge == edge.label) else []
        paths = [p for p in longer if len({s.edge for s in p}) == len(p)]
        for steps in paths:
            for attribute in attributes.get(steps[-1].label, []):
                arm = Arm("_".join([*(s.edge for s in steps), attribute]), steps, attribute)
                found.append((arm, reach(graph, center, arm, [], carry=False).count()))
    return sorted(found, key=lambda f: (-f[1], len(f[0].steps), f[0].name))[:top]


def score_masks(histogram: list[tuple[int, bool, int]], n: int) -> dict[frozenset, tuple[int, int]]:
    """(candidates, satisfied) of every set of the n predicates: sums over the masks that hold all of them."""
    total, good = [0] * (1 << n), [0] * (1 << n)
    for mask, sat, count in histogram:
        total[mask] += count
        good[mask] += count if sat else 0
    for i in range(n):
        for m in range(1 << n):
            if not m >> i & 1:
                total[m] += total[m | 1 << i]
                good[m] += good[m | 1 << i]
    return {frozenset(i for i in range(n) if m >> i & 1): (total[m], good[m]) for m in range(1 << n)}


def implies(rules: list[Rule], rule: Rule) -> bool:
    """Whether the rules imply one more: chase its own pattern as a tiny graph and look for its consequence.

    Arms are compared by path and attribute, so rules over different stars can combine.
    """
    def text(r: Rule, p) -> tuple:
        key = lambda star, name: ("id",) if name == "id" else star.arm(name).key
        if isinstance(p, Unary):
            star = r.left if p.side == "l" else r.right
            return ("u", p.side, star.center, key(star, p.arm), p.op, p.constant)
        if isinstance(p, Cross):
            return ("c", r.left.center, r.right.center, key(r.left, p.left), p.op, key(r.right, p.right))
        return ("m", p.name, key(r.left, p.left), key(r.right, p.right), p.theta)

    known = {text(rule, p) for p in rule.when}
    goal = text(rule, rule.then)
    while goal not in known:
        new = {text(r, r.then) for r in rules if all(text(r, p) in known for p in r.when)} - known
        if not new:
            return False
        known |= new
    return True


def cover(rules: list[Rule]) -> list[Rule]:
    """A minimal part of the rules that implies all of them; longer rules are dropped first."""
    kept = list(rules)
    for r in sorted(rules, key=lambda r: (-len(r.when), -r.size(), r.name)):
        rest = [k for k in kept if k is not r]
        if implies(rest, r):
            kept = rest
    return kept


def review(rules: list[Scored], accept: Callable[[Scored], bool]) -> list[Rule]:
    """Rules that an expert's function accepts."""
    return [s.rule for s in rules if accept(s)]


def sample_report(full: list[Scored], sampled: list[Scored], percent: int) -> dict[str, float]:
    """Share of the full rules that the sample found, and the mean ratio of supports scaled by the squared rate."""
    by_name = {s.rule.name: s for s in sampled}
    both = [(f, by_name[f.rule.name]) for f in full if f.rule.name in by_name]
    scale = (percent / 100) ** 2
    ratios = [s.support / (f.support * scale) for f, s in both if f.support]
    return {"recall": len(both) / len(full) if full else 1.0, "support_ratio": sum(ratios) / len(ratios) if ratios else 0.0}
