"""Counting rules of one star table together: rules that join by the same values share the pairs that these give."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..fuse.split import HalfRule, split
from ..rules.rule import Cross, Rule
from .reach import unary_condition
from .stars import StarTable

BITS = 60  # half-rules, and slots compared, of one count at most: each is a bit of a long


def keys_of(rule: Rule) -> frozenset | None:
    """The slots that a rule over one label equates, one of them a list; None if pairs of others do not decide it.

    Such a rule equates the same slots of both sides, one list among them, tests constants of
    single values, and has an equality of one single slot to hold.
    """
    left, right = split(rule)
    if rule.left.center != rule.right.center or not isinstance(rule.then, Cross) or rule.then.op != "=" or "id" in (rule.then.left, rule.then.right):
        return None
    if not all(isinstance(p, Cross) and p.op == "=" and "id" not in (p.left, p.right) for p in rule.cross):
        return None
    equated = [*rule.cross, rule.then]
    if any(left.column_of(p.left) != right.column_of(p.right) for p in equated) or not rule.left.arm(rule.then.left).single:
        return None
    if any(p.arm == "id" or not star.arm(p.arm).single for side, star in (("l", rule.left), ("r", rule.right)) for p in rule.unary(side)):
        return None
    if sum(not rule.left.arm(p.left).single for p in rule.cross) != 1:
        return None
    return frozenset(left.column_of(p.left) for p in rule.cross)


def bases(rules: list[Rule]) -> dict[str, tuple[str, frozenset]]:
    """(label, slots) of every rule that can be counted with others: the least keys that some rule has and its own contain.

    The pairs of fewer keys hold those of more, so a rule with more keys is counted on them.
    """
    found: dict[str, tuple[str, frozenset]] = {}
    for rule, keys in sorted(((r, k) for r in rules if (k := keys_of(r))), key=lambda rk: len(rk[1])):
        label = rule.left.center
        lists = {left for left, arm in zip(split(rule)[0].slots, rule.left.arms, strict=True) if not arm.single}
        held = next((b for b in found.values() if b[0] == label and b[1] <= keys and b[1] & lists == keys & lists), None)
        found[rule.name] = held or (label, keys)
    return found


def packed(members: list) -> list[list]:
    """Rules, or what stands for them, in groups whose half-rules fit the bits of a long."""
    size = BITS // 2
    return [members[i : i + size] for i in range(0, len(members), size)]


def _holds(table: StarTable, half: HalfRule):
    """Whether a row of the fused table is one of the half-rule's, as `retrieve` filters it."""
    star, out = table.star, F.lit(True)
    for slot in half.slots:
        value = F.col(table.columns[slot][0])
        residual = [p for s, p in half.unary if s == slot and (s, p.op, p.constant) not in star.shared_tests]
        if residual:
            out = out & F.coalesce(unary_condition(value, residual), F.lit(False))
        if slot not in star.shared_slots and slot not in half.optional:
            out = out & value.isNotNull()
    return out


def counted(rules: list[Rule], table: StarTable, halves: dict[tuple[str, str], HalfRule]) -> DataFrame:
    """One row, candidates and satisfied of each rule in turn: what `cross.counted` gives for each alone.

    All rules have `keys_of`, and both their halves are of this table.  Pairs meet by the keys
    that all rules share, each once; a row says by bits which half-rules it belongs to, a pair
    which further slots are equal.  Pairs alike in all bits are counted, and rules are read off
    these counts.
    """
    keys = {r.name: keys_of(r) for r in rules}
    shared = frozenset.intersection(*keys.values())
    column = lambda slot: table.columns[slot][0]
    base = sorted(column(s) for s in shared if not table.columns[s][1])
    [leaf] = [column(s) for s in shared if table.columns[s][1]]
    goal = {r.name: column(halves[r.name, "l"].column_of(r.then.left)) for r in rules}
    more = {n: {column(s) for s in k - shared} for n, k in keys.items()}
    compared = sorted({*goal.values(), *(c for cs in more.values() for c in cs)} - set(base))
    if len(compared) > BITS:
        half = len(rules) // 2
        return counted(rules[:half], table, halves).crossJoin(counted(rules[half:], table, halves))
    kinds: dict[tuple, int] = {}  # half-rules that hold for the same rows are one bit
    tests = []
    bit = {}
    for at, half in ((at, halves[at]) for at in ((r.name, s) for r in rules for s in "lr")):
        kind = half.tests, frozenset(half.slots) - half.optional
        if kind not in kinds:
            kinds[kind] = len(tests)
            tests.append(_holds(table, half))
        bit[at] = kinds[kind]
    as_bits = lambda conditions: sum((F.when(c, F.lit(1 << i)).otherwise(F.lit(0)).cast("long") for i, c in enumerate(conditions)), F.lit(0).cast("long"))
    rows = table.frame.select("center", *base, *compared, F.col(leaf), as_bits(tests).alias("own")).where("own <> 0").withColumn("leaf", F.explode(leaf)).drop(leaf)
    side = lambda k: rows.select("leaf", *base, F.col("center").alias(f"center_{k}"), F.col("own").alias(f"own_{k}"), *[F.col(c).alias(f"{c}_{k}") for c in compared])
    met = side("l").join(side("r"), ["leaf", *base]).where("center_l < center_r")
    equal = as_bits([F.coalesce(F.col(f"{c}_l") == F.col(f"{c}_r"), F.lit(False)) for c in compared])
    pairs = met.select("center_l", "center_r", "own_l", "own_r", equal.alias("equal")).distinct()
    alike = pairs.groupBy("own_l", "own_r", "equal").agg(F.count("*").alias("n"))
    has = lambda c, i: F.col(c).bitwiseAND(F.lit(1 << i).cast("long")) != 0
    out = []
    for r in rules:
        l, rt = bit[r.name, "l"], bit[r.name, "r"]
        ways = (has("own_l", l) & has("own_r", rt)).cast("long")
        ways = ways if r.symmetric else ways + (has("own_l", rt) & has("own_r", l)).cast("long")
        n = F.col("n") * ways
        for c in sorted(more[r.name]):
            n = F.when(has("equal", compared.index(c)), n).otherwise(F.lit(0))
        sat = n if goal[r.name] in base else F.when(has("equal", compared.index(goal[r.name])), n).otherwise(F.lit(0))
        out += [F.coalesce(F.sum(n), F.lit(0)).cast("long").alias(f"{r.name}_candidates"), F.coalesce(F.sum(sat), F.lit(0)).cast("long").alias(f"{r.name}_satisfied")]
    return alike.agg(*out)
