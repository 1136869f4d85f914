"""Placement, estimates, runner, batch repair and mining against plain search and definitions."""

from __future__ import annotations

import random
import time
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from graphmend.facts.ledger import TrustLedger, seed_facts
from graphmend.fuse.estimate import Statistics, graph_size
from graphmend.fuse.split import split
from graphmend.match.enumerate import enumerate_rules, fused_plan
from graphmend.measure.cost import measured
from graphmend.model.graph import PropertyGraph, from_tables
from graphmend.model.noise import followers
from graphmend.plan.run import run
from graphmend.plan.schedule import PlacementGraph, schedule_all, schedule_steps
from graphmend.rules.rule import parse_rule
from graphmend.tasks import mine as mining
from graphmend.tasks.detect import detect
from graphmend.tasks.repair import repair
from graphmend.workloads import graph_queries
from graphmend.workloads.rules import RULES, hundred, star_rules


def _smallest(state: PlacementGraph, rule: str) -> float:
    """The least reload cost of tables still needed that any eviction pays, over all subsets."""
    need = set(state.needs[rule])
    others = sorted(state.memory - need)
    fits = [set(c) for k in range(len(others) + 1) for c in combinations(others, k) if sum(state.sizes[t] for t in (state.memory | need) - set(c)) <= state.capacity]
    return min(sum(state.reload[t] for t in c if state.uses[t] > 0) for c in fits)


def test_eviction_plans_fit_and_are_close_to_the_best():
    rng, worse = random.Random(5), 0
    for _ in range(300):
        n = rng.randint(3, 9)
        sizes = {f"t{i}": float(rng.randint(1, 9)) for i in range(n)}
        reload = {t: float(rng.randint(1, 20)) for t in sizes}
        needs = {f"r{j}": tuple(rng.sample(sorted(sizes), 2)) for j in range(4)}
        memory = frozenset(rng.sample(sorted(sizes), n - 1))
        state = PlacementGraph(sizes, needs, reload, sum(sizes[t] for t in memory), memory=memory)
        for rule in needs:
            plans = state.plans(rule)
            room = sum(sizes[t] for t in needs[rule]) <= state.capacity
            assert bool(plans) == room and len(plans) <= 3
            for plan, after in zip(plans, state.simulate(rule), strict=True):
                assert after.memory_use() <= state.capacity and not plan & set(needs[rule])
                assert all(sum(sizes[t] for t in after.memory | {t}) > state.capacity for t in plan)  # no needless member
                assert abs(after.io_cost() - state.io_cost() - state.io_rise(rule, plan)) < 1e-9 or any(state.uses[t] == 1 for t in needs[rule])
            if plans:
                paid = min(sum(reload[t] for t in p if state.uses[t] > 0) for p in plans)
                worse += paid > 2 * _smallest(state, rule)
    assert worse < 30


def test_hundred_unfused_rules_are_scheduled_at_once():
    sizes = {f"t{i}": 1.0 + i * 7 % 13 for i in range(200)}
    needs = {f"r{i}": (f"t{2 * i}", f"t{(2 * i + 1 + i % 3) % 200}") for i in range(100)}
    began = time.time()
    steps, state, _ = schedule_steps(PlacementGraph(sizes, needs, sizes, 60.0, load=sizes, send=sizes, hot_capacity=40.0))
    assert time.time() - began < 3 and sorted(s.rule for s in steps) == sorted(needs)
    assert state.memory_use() <= 60 and state.memory_use("hot") <= 40 and state.hot <= state.memory
    released = [t for s in steps for t in s.release]
    assert sorted(released) == sorted({t for ts in needs.values() for t in ts})


def test_greedy_order_pays_less_than_random():
    rng = random.Random(2)
    sizes = {f"t{i}": float(rng.randint(1, 5)) for i in range(12)}
    needs = {f"r{i}": tuple(rng.sample(sorted(sizes), 2)) for i in range(24)}
    state = PlacementGraph(sizes, needs, sizes, 14.0)
    paid = [schedule_all(state, "random", s)[2] for s in range(10)]
    assert schedule_all(state)[2] < sum(paid) / 10


def test_balanced_lies_between_off_and_greedy(spark, sf_dir):
    g, rules = from_tables(spark, sf_dir, ["part", "customer", "orders"]), hundred()
    known = Statistics.of(g, [h for r in rules for h in split(r)])
    tables = {mode: len(fused_plan(rules, mode, g, known)) for mode in ("off", "balanced", "greedy")}
    assert tables["greedy"] < tables["balanced"] < tables["off"] == 200
    with pytest.raises(ValueError):
        fused_plan(rules, "balanced")


def test_graph_size_counts_rows_and_links(spark, sf_dir):
    g = from_tables(spark, sf_dir, ["nation", "region"])
    assert graph_size(g) == 25 + 5 + 25


@pytest.mark.parametrize("options", [{"memory": 1.0, "wave": 2}, {"fuse": "none", "wave": 3, "pipelined": False}, {"vectorised": False, "concurrent": 1}, {"compress": False, "schedule": "random"}])
def test_runs_agree_evict_and_release(spark, sf_dir, options):
    g, names = from_tables(spark, sf_dir), ["R4", "R5", "R6", "R11", "R12"]
    rules = [RULES[n] for n in names]
    want = {n: df.agg(F.count("*"), F.count_if("sat")).head() for n, df in enumerate_rules(g, rules).items()}
    report = run(g, rules, **options)
    assert report.counts == {n: tuple(r) for n, r in want.items()} and sorted(report.order) == sorted(names)
    assert report.releases == report.star_tables and report.star_bytes > 0


def test_following_values_close_the_circle(spark):
    table = spark.createDataFrame([(f"v{i:03d}",) for i in range(50)] * 2 + [(None,)], "c string")
    found = {r["value"]: r["following"] for r in followers(table, "c").collect()}
    assert found == {f"v{i:03d}": f"v{(i + 1) % 50:03d}" for i in range(50)}
    assert followers(table.where("false"), "c").count() == 0


def _chain(spark, n: int) -> PropertyGraph:
    rows = [(i, f"a{i}", f"a{i + 1}", "x" if i == 0 else None) for i in range(n)]
    return PropertyGraph({"item": spark.createDataFrame(rows, "vid long, own string, next string, mark string")}, {})


def test_repair_follows_a_chain_of_more_than_ten_rounds(spark):
    """Each round trusts one more cell: the value travels along own = next from the first item to the last."""
    rule = parse_rule("C: item[next, mark] ~ item[own, mark] : l.next=r.own -> l.mark=r.mark")
    g = _chain(spark, 13)
    facts = TrustLedger(
        spark.createDataFrame([("item", "0", "mark", "x", "seed", 0)], "label string, vid string, attr string, val string, origin string, round int"), TrustLedger.empty(spark).identities)
    out = repair(g, [rule], facts, everything=True)
    assert out.settled and out.rounds == 13
    assert {(r["vid"], r["round"]) for r in out.fixes.collect()} == {(str(i), i) for i in range(1, 13)}
    short = repair(g, [rule], facts, max_rounds=2, everything=True)
    assert not short.settled and short.rounds == 2


def test_detection_from_facts_shares_star_tables(spark, sf_dir):
    g = from_tables(spark, sf_dir, ["part"])
    rules = [RULES["R5"], parse_rule("P: part[brand, type, size] ~ part[brand, type, size] : l.brand=r.brand & l.size=r.size -> l.type=r.type")]
    facts = seed_facts(g, {"part": ["name", "brand", "size"]}, percent=90)
    both = {tuple(r) for r in detect(g, rules, facts).collect()}
    alone = {tuple(r) for one in rules for r in detect(g, [one], facts).collect()}
    assert both == alone and {r[0] for r in both} == {"R5", "P"}
    kept = {r["vid"] for r in g.table("part").where(F.pmod(F.col("vid") * 11 + 5, F.lit(100)) < 90).collect()}
    everything = {tuple(r) for r in detect(g, rules).collect()}
    assert both == {r for r in everything if int(r[2]) in kept and int(r[3]) in kept}


def test_workload_rules_are_mined_from_a_sample(spark):
    found = {(r["family"], r["rule_id"]) for r in graph_queries.mine_from_sample(spark, "/root/testdata/sf0.01").collect()}
    assert {("R1", "seedR1:>l.region=r.region"), ("R11", "seedR11:>l.region=r.region"), ("R4", "seedR4:l.brand=r.brand&l.type=r.type>l.id=r.id")} <= found
    assert {f for f, _ in found} == {"R1", "R4", "R7", "R11", "R12"}


def test_candidate_predicates_compare_like_with_like(spark, sf_dir):
    g = from_tables(spark, sf_dir, ["lineitem", "orders"])
    said = {str(p) for p in mining.candidate_predicates(g, RULES["R12"].left, RULES["R12"].right)}
    assert any("left='orderkey', op='=', right='orderkey'" in p for p in said) and not any("left='orderkey', op='=', right='status'" in p for p in said)
    assert any("Unary(side='r', arm='status', op='=', constant='F')" in p for p in said)


def test_star_rules_have_paths_and_lists():
    rules = star_rules()
    assert len(rules) == 100 == len({r.name for r in rules}) and star_rules(7) == rules[:7]
    assert all(any(a.steps and not a.single for a in r.left.arms) for r in rules)


def test_costs_are_of_the_call_alone(spark, sf_dir):
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet")
    job = lambda: orders.groupBy("o_custkey").count().write.format("noop").mode("overwrite").save()
    first, second = measured(spark, job), measured(spark, job)
    assert first["shuffle_read_bytes"] > 0 and first["complete"] == second["complete"] == 1
    assert abs(first["shuffle_read_bytes"] - second["shuffle_read_bytes"]) < 0.1 * first["shuffle_read_bytes"]
    assert measured(spark, lambda: None)["cpu_s"] == 0
