import pytest
from hypothesis import given, strategies as st

from graphmend.fuse.adaptive import Marks, pick_mode, profile_marks
from graphmend.fuse.split import fuse, fuse_all, lift, saving, split, work_ratio
from graphmend.rules.rule import Arm, Cross, Rule, RuleError, Star, Unary, from_json, parse_rule, rule_text, to_json
from graphmend.rules.special import cfd, denial, matching_dep
from graphmend.tasks.mine import cover, implies, next_level, score_masks
from graphmend.workloads.rules import RULES, hundred


def test_text_and_json_round_trip():
    for rule in RULES.values():
        assert parse_rule(rule_text(rule)) == rule
        assert from_json(to_json(rule)) == rule


@pytest.mark.parametrize("text", [
    "B: part[name] ~ part[name] : l.name=r.name & l.name!=r.name -> l.id=r.id",  # a leaf with two cross predicates
    "B: part[name] ~ part[name] : l.id=r.name -> l.id=r.id",  # centre against leaf
    "B: part[name] ~ part[name] : l.other=r.name -> l.id=r.id",  # no such arm
    "B: part[name, name] ~ part[name] : l.name=r.name -> l.id=r.id",  # one name twice
    "B: part[name] : l.name=r.name -> l.id=r.id",
    "B: part[name] ~ part[name] : magic(l.name,r.name)>=0.5 -> l.id=r.id",
])
def test_inadmissible_rules(text):
    with pytest.raises(RuleError):
        parse_rule(text)


def test_special_cases_compile():
    assert cfd("f", "part", ["p_name"], "p_type", {"p_brand": "Brand#1"}).symmetric
    assert denial("d", "orders", [("o_custkey", "=", "o_custkey"), ("o_orderstatus", "!=", "o_orderstatus")]).then.op == "="
    assert matching_dep("m", "customer", [("jaccard", "c_name", 0.5)], ["c_nationkey"]).kind == "duplicate"
    with pytest.raises(RuleError):
        denial("d", "orders", [("o_custkey", "=", "o_custkey")])


def test_hundred_rules_are_admissible():
    rules = hundred()
    assert len(rules) == 100 and len({r.name for r in rules}) == 100
    for r in rules:
        r.validate()


COLUMNS = ["a", "b", "c", "d", "e"]
keys = st.lists(st.sampled_from(COLUMNS), min_size=1, max_size=4, unique=True)


def _lifted(names):
    star = Star("t", tuple(Arm.value(c) for c in names))
    return lift(split(Rule("r" + "".join(names), star, star, tuple(Cross(c, "=", c) for c in names), Cross("id", "=", "id")))[0])


@given(keys, keys, keys)
def test_fusing_algebra(x, y, z):
    a, b, c = map(_lifted, (x, y, z))
    ab, ba = fuse(a, b), fuse(b, a)
    assert ab.shared_slots == ba.shared_slots and set(dict(ab.whole)) == set(dict(ba.whole))
    left, right = fuse(fuse(a, b), c), fuse(a, fuse(b, c))
    assert left.shared_slots == right.shared_slots and set(dict(left.whole)) == set(dict(right.whole)) and left.kept == right.kept
    assert ab.shared_slots <= a.shared_slots <= set(dict(ab.whole))
    assert 0 <= work_ratio(a, b) <= 0.5 and saving(a, b, 10) >= 0


def test_fuse_all_stops():
    stars = [_lifted(["a", "b"]), _lifted(["a", "b", "c"]), _lifted(["d"])]
    made = fuse_all(stars, lambda p, q: saving(p, q, 1))
    assert sorted(len(s.members) for s in made) == [1, 2]
    assert len(fuse_all(stars, lambda p, q: saving(p, q, 1), lambda score: True)) == 3


def test_three_members_share_less_than_pairs():
    a, b, c = _lifted(["a", "b"]), _lifted(["b", "c"]), _lifted(["a", "c"])
    assert len(fuse(a, b).shared_slots) == 1 and not fuse(fuse(a, b), c).shared_slots


def test_modes_and_marks():
    marks = Marks(10, 20)
    assert [pick_mode(x, marks) for x in (0, 10, 11, 20, 21)] == ["greedy", "greedy", "balanced", "balanced", "off"]
    assert profile_marks([(1, 2, 9.0), (3, 4, 5.0)]) == Marks(3, 4)
    with pytest.raises(ValueError):
        Marks(2, 1)


def test_implication_and_cover():
    rule = lambda a, b: parse_rule(f"C{a}{b}: t[{a}, {b}] ~ t[{a}, {b}] : l.{a}=r.{a} -> l.{b}=r.{b}")
    chain = [rule("a", "b"), rule("b", "c"), rule("a", "c")]
    assert implies(chain[:2], chain[2]) and not implies(chain[:2], rule("c", "a"))
    kept = cover(chain)
    assert len(kept) == 2 and all(implies(kept, r) for r in chain)
    assert not any(implies([k for k in kept if k is not r], r) for r in kept)


def test_level_pruning_and_masks():
    assert next_level([frozenset("a"), frozenset("b")], ["a", "b", "c"]) == [frozenset("ab")]
    scores = score_masks([(0b11, True, 5), (0b01, False, 3), (0b00, True, 2)], 2)
    assert scores[frozenset()] == (10, 7) and scores[frozenset([0])] == (8, 5) and scores[frozenset([0, 1])] == (5, 5)
    for s, (n, good) in scores.items():
        for bigger, (m, _) in scores.items():
            assert not s <= bigger or n >= m
    assert Unary("l", "a", "=", 1) == Unary("l", "a", "=", 1)
