"""The experiments, re-expressed on the given tables; each returns rows (dicts) of what was measured."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import SparkSession

from ..baselines import block_compare, fragments, pair_classifier, rule_at_a_time, vertex_programs
from ..facts.ledger import seed_facts
from ..fuse.adaptive import Marks, profile_marks
from ..match.enumerate import fused_plan
from ..measure.cost import cost_ratio, measured, timed
from ..measure.sweep import sweep
from ..model.graph import from_tables, sample_graph
from ..plan.run import run
from ..rules.rule import Arm, Cross, Rule, Star
from ..tasks.detect import counts
from ..tasks.mine import mine, sample_report
from ..tasks.repair import repair
from . import graph_queries as q
from .rules import hundred, star_rules


SYSTEMS = ("engine", "vertex_programs", "fragments", "rule_at_a_time", "block_compare")


def detect_single(spark: SparkSession, sf_dir: str, systems=SYSTEMS, n_rules: int = 100, row_budget: int = 5_000_000, family: Callable = star_rules) -> list[dict]:
    """Detection time and I/O of the rules by system; a rival stops at its row budget."""
    g, rules, out = from_tables(spark, sf_dir), family(n_rules), []

    def rival(one: Callable) -> Callable:
        return lambda: [one(r).count() for r in rules]

    ways = {
        "engine": lambda: run(g, rules, concurrent=8),
        "vertex_programs": rival(lambda r: vertex_programs.run(g, r, row_budget)),
        "fragments": rival(lambda r: fragments.run(g, r, 2)),
        "rule_at_a_time": lambda: [df.count() for df in rule_at_a_time.run(g, rules).values()],
        "block_compare": lambda: block_compare.run(g.table("part"), "vid", ["p_brand", "p_type"], "p_name", 0.3).count(),
    }
    for name in systems:
        cost = {}
        row = timed(lambda w=ways[name], c=cost: c.update(measured(spark, w)), repeats=1)
        out.append({"system": name, "seconds": row["seconds"], "outcome": row["outcome"], "io_bytes": cost.get("io_bytes", 0.0)})
    return out


def accuracy(spark: SparkSession, sf_dir: str, learned: bool = False) -> list[dict]:
    """F1 of rules against a learned matcher (entities), and against the majority and, if asked, a learned resolver (conflicts)."""
    rows = [("rules", q.f1_entity), ("matcher", q.matcher_only_f1), ("rules", q.f1_conflict), ("majority", q.majority_f1)]
    rows += [("learned", q.learned_values_f1)] if learned else []
    out = []
    for system, fn in rows:
        began = time.time()
        out.append({"system": system, **fn(spark, sf_dir).head().asDict(), "seconds": time.time() - began})
    return out


def mining_vs_training(spark: SparkSession, sf_dir: str) -> dict:
    """Seconds to mine rules, seconds to train the pair matcher, and their ratio."""
    g = from_tables(spark, sf_dir)
    mining = timed(lambda: mine(g, q._MINE_PART, 1, 0.9), repeats=1)["seconds"]
    training = timed(lambda: pair_classifier.fit_counted(q._labelled_counts(spark, sf_dir)[1].where("flag")), repeats=1)["seconds"]
    return {"mining_seconds": mining, "training_seconds": training, "ratio": mining / training}


def scaling(spark_factory: Callable[[int], SparkSession], cores: list[int], job: Callable[[SparkSession], object], price: float = 1.0) -> list[dict]:
    """Seconds, speed-up and cost ratio of a job by number of cores; spark_factory stops the session before and makes one."""
    out: list[dict] = []
    for k in cores:
        spark = spark_factory(k)
        began = time.time()
        job(spark)
        seconds = time.time() - began
        first = out[0]["seconds"] if out else seconds
        out.append({"cores": k, "seconds": seconds, "speed_up": first / seconds, "cost_ratio": cost_ratio(seconds, price * k, first, price * cores[0])})
    return out


def mine_scaling(spark_factory, sf_dir: str, cores=(1, 2, 4)) -> list[dict]:
    return scaling(spark_factory, list(cores), lambda s: mine(from_tables(s, sf_dir), q._MINE_PART, 1, 0.9))


def detect_scaling(spark_factory, sf_dir: str, cores=(1, 2, 4)) -> list[dict]:
    return scaling(spark_factory, list(cores), lambda s: run(from_tables(s, sf_dir), hundred(20)))


def repair_scaling(spark_factory, sf_dir: str, cores=(1, 2, 4)) -> list[dict]:
    return scaling(spark_factory, list(cores), lambda s: q.repair_values(s, sf_dir).count())


def mine_support(spark, sf_dir: str, sigmas=(50, 100, 500, 1000)) -> list[dict]:
    """A higher threshold prunes more: fewer sets are scored, fewer rules come out."""
    g = from_tables(spark, sf_dir)
    return sweep("sigma", sigmas, lambda s: {"rules": len(mine(g, q._MINE_PART, s, 0.05, max_rules=1000))})


def mine_confidence(spark, sf_dir: str, deltas=(0.9, 0.95, 1.0)) -> list[dict]:
    """A higher threshold accepts later: more levels are searched."""
    g = from_tables(spark, sf_dir)
    return sweep("delta", deltas, lambda d: {"rules": len(mine(g, q._MINE_PART, 1, d, max_rules=1000))})


def mine_pattern_size(spark, sf_dir: str, sizes=(4, 6, 8, 10)) -> list[dict]:
    """Rules of both sides together with 4 to 10 pattern vertices, by adding value arms."""
    g = from_tables(spark, sf_dir)
    names = ["p_name", "p_brand", "p_type", "p_size"]

    def one(size: int) -> dict:
        star = Star("part", tuple(Arm.value(c) for c in names[: size // 2 - 1]))
        rule = Rule(f"S{size}", star, star, (Cross("p_name", "=", "p_name"),), Cross("id", "=", "id"))
        row = counts(g, [rule]).head()
        return {"vertices": rule.size(), "candidates": row["candidates"]}

    return sweep("pattern_size", sizes, one)


def mine_sampling(spark, sf_dir: str, percents=(10, 20, 50), sigma: int = 8, delta: float = 0.05) -> list[dict]:
    """Rules found in samples, against those of the whole; a sample's threshold shrinks with the square of its share."""
    g = from_tables(spark, sf_dir)
    full = mine(g, q._MINE_PART, sigma, delta, max_rules=1000)

    def one(p: int) -> dict:
        found = mine(sample_graph(g, p, "part"), q._MINE_PART, max(1, sigma * p * p // 10_000), delta, max_rules=1000)
        return {"rules": len(full)} | sample_report(full, found, p)

    return sweep("percent", percents, one)


#: What the repairs by number of rules trust: keys and consequences of the generated rules, on a share of each label.
_TRUSTED = {"part": ["name", "brand", "type", "size"], "customer": ["c_mktsegment", "c_nationkey"], "orders": ["o_orderstatus", "o_orderpriority"]}


def repair_rule_count(spark, sf_dir: str, sizes=(20, 40, 60, 80, 100), max_rounds: int = 1000) -> list[dict]:
    """Time of repairing with the first n rules, and star tables a round matches: shared stars keep both below proportion."""
    g, rules = from_tables(spark, sf_dir, ["part", "customer", "orders"]), hundred()
    facts = seed_facts(g, _TRUSTED)

    def one(n: int) -> dict:
        done = repair(g, rules[:n], facts, max_rounds=max_rounds, everything=True)
        applied = done.fixes.where("state = 'applied'").count()
        return {"star_tables": len(fused_plan(rules[:n], "greedy", g)), "rounds": done.rounds, "applied": applied, "settled": done.settled}

    return sweep("rules", sizes, one)


def ablation(spark, sf_dir: str, n_rules: int = 100) -> list[dict]:
    """Every switch off in turn: seconds, star bytes, shuffle read, busy share, as multiples of the full system."""
    g, rules, out = from_tables(spark, sf_dir), hundred(n_rules), []
    for name, options in q.VARIANTS.items():
        held = {}
        cost = measured(spark, lambda o=options, h=held: h.update(report=run(g, rules, **o)))
        out.append({"variant": name, "seconds": cost["seconds"], "star_bytes": held["report"].star_bytes, "shuffle_read_bytes": cost["shuffle_read_bytes"], "busy": cost["busy"], "complete": cost["complete"]})
    return [row | {"time_multiple": row["seconds"] / out[0]["seconds"]} for row in out]


def sharing_one_star(spark, sf_dir: str) -> list[dict]:
    """One star matched by reach sets against one assembled from common arms."""
    out = []
    for name, fn in (("reach_sets", q.independent_r7), ("common_arms", q.common_arms_r7)):
        cost = measured(spark, lambda f=fn: f(spark, sf_dir).write.format("noop").mode("overwrite").save())
        out.append({"way": name, "seconds": cost["seconds"], "shuffle_read_bytes": cost["shuffle_read_bytes"]})
    return out


def profile(spark, sf_dir: str, grid=((0, 0), (1e4, 1e6), (1e7, 1e10)), n_rules: int = 20) -> Marks:
    """The marks of the fastest profiled run."""
    g, rules, runs = from_tables(spark, sf_dir), hundred(n_rules), []
    for low, high in grid:
        runs.append((low, high, run(g, rules, marks=Marks(low, high), wave=5).seconds))
    return profile_marks(runs)


def compression(spark, sf_dir: str) -> dict:
    return q.compression(spark, sf_dir).head().asDict()

