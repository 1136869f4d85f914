"""Semantics on small graphs: missing values, absent arms, lists, strategies that agree, repair that converges."""

import itertools

import pytest

from graphmend.baselines import vertex_programs
from graphmend.facts.entities import merge_entities
from graphmend.facts.ledger import seed_facts
from graphmend.fuse.split import fuse, lift, split
from graphmend.match import stars
from graphmend.match.enumerate import bruteforce, enumerate_rules, onephase
from graphmend.measure.accuracy import f1
from graphmend.measure.cost import compression_ratio, cost_ratio, timed
from graphmend.measure.outcome import BudgetExceeded
from graphmend.model.graph import EdgeSpec, PropertyGraph
from graphmend.rules.rule import parse_rule
from graphmend.tasks.detect import detect
from graphmend.tasks.mine import mine
from graphmend.tasks.repair import repair
from graphmend.workloads.micro import micro_graph, micro_ledger, micro_rules


@pytest.fixture(scope="module")
def graph(spark):
    items = spark.createDataFrame([(i, "ab"[i % 2] if i % 5 else None, i % 3, i * 1.5) for i in range(12)], "vid long, colour string, size int, weight double")
    owns = spark.createDataFrame([(k, k % 12, (k * 7) % 5) for k in range(30) if k % 12 != 4], "vid long, item long, owner long")
    return PropertyGraph({"item": items, "owns": owns}, {"of_item": EdgeSpec("of_item", "owns", "item", "item")})


RULES = [
    "A: item[colour, size] ~ item[colour, size] : l.colour=r.colour -> l.size=r.size",
    "B: item[who <of_item owns.owner, size] ~ item[who <of_item owns.owner, size] : l.who=r.who -> l.size=r.size",
    "C: item[weight, size] ~ item[weight, size] : l.weight<r.weight -> l.size<=r.size",
    "D: item[who <of_item owns.owner, colour] ~ item[who <of_item owns.owner, colour] : l.who<r.who & r.colour='a' -> l.colour='a'",
    "E: item[who <of_item owns.owner, size] ~ item[who <of_item owns.owner, size] : l.who!=r.who & l.size=r.size -> l.id=r.id",
    "F: item[who <of_item owns.owner, also <of_item owns.owner, size] ~ item[who <of_item owns.owner, size] : l.who=r.who & l.also>=3 -> l.size=r.size",
]


def pairs(df):
    return sorted((r["x"], r["y"], r["sat"]) for r in df.collect())


@pytest.mark.parametrize("text", RULES)
def test_strategies_agree_with_the_definition(graph, text):
    rule = parse_rule(text)
    expected = pairs(bruteforce(graph, rule))
    assert expected
    assert pairs(enumerate_rules(graph, [rule])[rule.name]) == expected
    assert pairs(enumerate_rules(graph, [rule], compress=False)[rule.name]) == expected
    assert pairs(enumerate_rules(graph, [rule], strategy="product")[rule.name]) == expected
    if any(p.op == "=" for p in rule.cross):
        assert pairs(onephase(graph, rule)) == expected


def test_fused_rules_give_what_single_rules_give(graph):
    rules = [parse_rule(t) for t in RULES]
    together = enumerate_rules(graph, rules, fuse="all")
    for rule in rules:
        assert pairs(together[rule.name]) == pairs(enumerate_rules(graph, [rule], fuse="none")[rule.name])


def test_self_pairs_are_an_option(graph):
    rule = parse_rule(RULES[0])
    more = enumerate_rules(graph, [rule], reflexive=True)["A"]
    assert more.where("x = y").count() == graph.table("item").where("colour is not null").count()


def test_expand_is_lossless(graph):
    half = split(parse_rule(RULES[1]))[0]
    table = stars.match_star(graph, lift(half))
    flat = stars.match_flat(graph, half).select("center", "a_who").distinct()
    assert sorted(map(tuple, stars.expand(table, half).select("center", "a_who").collect())) == sorted(map(tuple, flat.collect()))


def test_micro_graph_fusing_and_retrieval(spark):
    g = micro_graph(spark)
    c1, c2 = micro_rules()
    right, other = split(c1)[1], split(c2)[0]
    fused = fuse(lift(right), lift(other))
    table = stars.match_star(g, fused)
    assert table.frame.count() == 2  # topic is a shared arm here; a NULL value counts as no leaf for those that test it
    assert sorted(r["center"] for r in stars.retrieve(table, right)[0].collect()) == ["i3", "i4"]


def test_micro_graph_violations_and_confidence(spark):
    g = micro_graph(spark)
    found = enumerate_rules(g, [micro_rules()[0]])["c1"]
    assert (found.count(), found.where("sat").count()) == (6, 2)
    assert detect(g, [micro_rules()[0]]).count() == 4


def test_chase_rounds_and_order(spark):
    g = micro_graph(spark)
    done = repair(g, micro_rules(), micro_ledger(g), everything=True)
    assert sorted((r["vid"], r["attr"], r["new"]) for r in done.fixes.collect()) == [("i1", "topic", "T"), ("i2", "topic", "T")]
    assert sorted((r["vid"], r["entity"]) for r in done.ledger.identities.collect()) == [("i1", "i1"), ("i2", "i1")]
    back = repair(g, micro_rules()[::-1], micro_ledger(g), everything=True)
    assert sorted(map(tuple, back.fixes.collect())) == sorted(map(tuple, done.fixes.collect()))


def test_contested_cells_stay(spark):
    t = spark.createDataFrame([(1, "k", "a"), (27, "k", "b"), (36, "k", "c")], "vid long, key string, val string")
    g = PropertyGraph({"t": t}, {})
    facts = seed_facts(g, {"t": ["val"]})  # keys 27 and 36 are trusted
    done = repair(g, [parse_rule("V: t[key, val] ~ t[key, val] : l.key=r.key -> l.val=r.val")], facts, everything=True)
    assert [(r["vid"], r["state"], r["new"]) for r in done.fixes.collect()] == [("1", "contested", None)]
    assert done.graph.table("t").where("vid = 1").head()["val"] == "a"


def test_merge_entities_chain(spark):
    chain = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 101)], "x long, y long")
    out = {r["vid"]: r["entity"] for r in merge_entities(chain).collect()}
    assert set(out.values()) == {0, 100} and len(out) == 43


def test_empty_label(spark):
    empty = PropertyGraph({"t": spark.createDataFrame([], "vid long, key string, val string")}, {})
    rule = parse_rule("V: t[key, val] ~ t[key, val] : l.key=r.key -> l.val=r.val")
    assert enumerate_rules(empty, [rule])["V"].count() == 0
    assert mine(empty, rule.left, 1, 0.5) == []


def test_budget_and_measures(graph, spark):
    rule = parse_rule(RULES[0])
    with pytest.raises(BudgetExceeded):
        vertex_programs.run(graph, rule, row_budget=3)
    assert timed(lambda: vertex_programs.run(graph, rule, row_budget=3), 2)["outcome"] == "budget"
    assert timed(lambda: 1, 3)["runs"] == 3
    a, b = spark.createDataFrame([(1,), (2,)], "k long"), spark.createDataFrame([(2,), (3,), (4,)], "k long")
    row = f1(a, b, ["k"], "t").head()
    assert (row["hit"], row["precision"], row["recall"], row["f1"]) == (1, 0.5, round(1 / 3, 6), 0.4)
    assert compression_ratio(200, 35) == 0.175 and cost_ratio(10, 2, 100, 4) == 0.05


def test_support_is_antimonotone(graph):
    star = parse_rule("M: item[colour, size, weight] ~ item[colour, size, weight] : l.colour=r.colour -> l.size=r.size").left
    scored = {(s.rule.name): s for s in mine(graph, star, 0, 1.1, max_predicates=3)}
    for a, b in itertools.product(scored.values(), repeat=2):
        if a.rule.then == b.rule.then and set(a.rule.when) <= set(b.rule.when):
            assert a.support >= b.support


def test_experiments_run(spark, sf_dir):
    from graphmend.workloads import experiments as x

    curve = x.mine_support(spark, sf_dir, (1, 5))
    assert curve[0]["rules"] >= curve[1]["rules"]
    assert [r["vertices"] for r in x.mine_pattern_size(spark, sf_dir, (4, 6))] == [4, 6]
    rows = {r["system"]: r for r in x.detect_single(spark, sf_dir, ("engine", "vertex_programs"), 4, row_budget=10)}
    assert rows["engine"]["outcome"] == "ok" and rows["vertex_programs"]["outcome"] == "budget"
    assert len(x.accuracy(spark, sf_dir)) == 4
    assert {r["way"] for r in x.sharing_one_star(spark, sf_dir)} == {"reach_sets", "common_arms"}
    assert x.profile(spark, sf_dir, n_rules=4).low >= 0
