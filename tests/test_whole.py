"""Queries over whole tables: rows that a size switch or an id subset would leave out."""

from __future__ import annotations

from itertools import combinations
from pathlib import Path

import pytest

from graphmend.match.enumerate import bruteforce
from graphmend.model.graph import from_tables
from graphmend.workloads import graph_queries, rule_sql
from graphmend.workloads.rules import RULES
from tests.oracle import connect, same


@pytest.fixture(scope="module")
def copies(spark, sf_dir, tmp_path_factory):
    """Near copies of 3, 50 and 600 distinct words, a text without words, a null text, and a copy in another language."""
    word = lambda i: "w" + "".join(chr(97 + int(c)) for c in str(i))
    texts, n = [], 0
    for size in (3, 50, 600):
        words = [word(n * 1000 + i) for i in range(size)]
        texts += [(" ".join(words), "en"), (" ".join(reversed(words)), "en"), (" ".join(words[: size - size // 10]), "en"), (" ".join(words), "de")]
        n += 1
    texts += [("123 !!", "en"), ("456", "en"), ("", "en"), (None, "en"), (None, "en")]
    folder = tmp_path_factory.mktemp("copies")
    for given in Path(sf_dir).glob("*.parquet"):
        if given.stem != "documents":
            (folder / given.name).symlink_to(given)
    folder = str(folder)
    rows = [(i, t, lang, "s", len(t or "")) for i, (t, lang) in enumerate(texts)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{folder}/documents.parquet")
    sets = [set((t or "").split()) if (t or "").startswith("w") else set() for t, _ in texts]
    near = {(a, b): texts[a][1] == texts[b][1] for a, b in combinations(range(len(texts)), 2) if sets[a] and sets[b] and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])}
    return folder, near


@pytest.mark.parametrize("name", ["cross_similarity_R9", "sim_jaccard_documents"])
def test_near_copies_of_any_length(spark, copies, name):
    folder, near = copies
    found = {(r.x, r.y) for r in graph_queries.QUERIES[name](spark, folder).collect()}
    assert found == {pair for pair, one_language in near.items() if one_language} and len(found) == 9


def test_near_copies_detected_and_clustered(spark, copies):
    folder, near = copies
    found = {(int(r.left), int(r.right)) for r in graph_queries.QUERIES["detect_R9"](spark, folder).collect()}
    assert found == {pair for pair, one_language in near.items() if one_language}
    clusters = {(r.vid, r.cluster) for r in graph_queries.QUERIES["text_clusters"](spark, folder).collect()}
    assert clusters == {(i, i // 4 * 4) for i in range(12)}


def test_batch_counts_every_rule(spark, sf_dir):
    found = {r.rule_id for r in graph_queries.QUERIES["rules_batch_counts"](spark, sf_dir).collect()}
    assert found == set(RULES)


def test_product_of_all_parts(spark, sf_dir):
    """The definition of R7 over every part; no registered query runs it on some of them."""
    found = bruteforce(from_tables(spark, sf_dir), RULES["R7"]).toPandas()
    assert same(found, connect(sf_dir).sql(rule_sql.pairs("R7")).df()) == "" and (found["x"] >= 60).any()
    assert "bruteforce_R7" not in graph_queries.QUERIES


def _plans(query, *args, **options) -> list[str]:
    """The rules whose pairs are listed while a query runs, by what `combine` gives to be counted."""
    from graphmend.match import cross

    listed, whole = [], cross.combine

    def watched(rule, left, right, *rest, **more):
        listed.append((rule.name, more.get("reflexive", False)))
        return whole(rule, left, right, *rest, **more)

    cross.combine = watched
    try:
        query(*args, **options)
    finally:
        cross.combine = whole
    return listed


def test_runner_counts_groups_of_equal_rows(spark, sf_dir):
    """the runner lists no pairs of centres for rules over single values, in any variant."""
    from graphmend.plan.run import run

    rules = [RULES[n] for n in ("R4", "R5", "R12")]
    con = connect(sf_dir)
    want = {r.name: con.sql(f"SELECT count(*) AS a, count(*) FILTER (WHERE sat) AS b FROM ({rule_sql.PAIRS[r.name]})").df() for r in rules}
    for options in ({}, {"vectorised": False}, {"compress": False}):
        held = {}
        listed = _plans(lambda o=options, h=held: h.update(run(from_tables(spark, sf_dir), rules, concurrent=1, **o).counts))
        assert sorted(listed) == [(r.name, True) for r in sorted(rules, key=lambda r: r.name)]
        assert held == {n: (int(df["a"][0]), int(df["b"][0])) for n, df in want.items()}


def test_rules_with_common_list_keys_are_counted_together(spark, sf_dir, monkeypatch):
    """rules over lists that join by the same values share their pairs, across waves; counts are those of each rule alone."""
    from graphmend.match import together
    from graphmend.plan.run import run
    from graphmend.workloads.rules import star_rules

    g, rules = from_tables(spark, sf_dir), star_rules()
    rules = [rules[i] for i in (0, 3, 15, 27, 30, 60, 90, 1, 2)]
    shared, alone = {}, {}
    assert sorted(_plans(lambda: shared.update(run(g, rules, concurrent=1, wave=2).counts))) == [("S1", False), ("S2", False)]
    monkeypatch.setattr(together, "bases", lambda _: {})
    assert len(_plans(lambda: alone.update(run(g, rules, concurrent=1, wave=2).counts))) == len(rules)
    assert shared == alone and len(set(shared.values())) > 2 and max(c for c, _ in shared.values()) > 0


def test_statistics_of_all_labels_take_one_query(spark, sf_dir, monkeypatch):
    """every run of the ablation counts the whole graph; its labels are counted side by side."""
    from graphmend.fuse.estimate import Statistics, graph_size
    from graphmend.fuse.split import split

    g = from_tables(spark, sf_dir)
    rows = {label: frame.count() for label, frame in g.vertices.items()}
    promo = g.table("part").where("p_type = 'PROMO'").count()
    kind, asked = type(g.table("part")), []
    for name in ("collect", "count"):
        monkeypatch.setattr(kind, name, lambda self, whole=getattr(kind, name): asked.append(self) or whole(self))
    known = Statistics.of(g, [h for n in ("R4", "R7", "R12") for h in split(RULES[n])])
    assert len(asked) == 1
    assert known.size == graph_size(g) == sum(rows.values()) + sum(rows[e.source] for e in g.edges.values())
    assert known.rows == {n: rows[n] for n in known.rows} and {"part", "orders", "lineitem"} <= set(known.rows)
    assert [v for k, v in known.share.items() if k[3] == "PROMO"] == [promo / rows["part"]]


def test_pattern_size_counts_groups(spark, sf_dir):
    """F8: equal names are counted by group."""
    assert {reflexive for _, reflexive in _plans(lambda: graph_queries.QUERIES["exp_pattern_size"](spark, sf_dir))} == {True}


_REPAIRS = [
    ["A: part[brand, type, size] ~ part[brand, type, size] : l.brand=r.brand & l.type=r.type -> l.size=r.size"],
    ["B: part[brand, type, size] ~ part[brand, type, size] : l.brand=r.brand & l.type='PROMO' -> l.size=r.size",
     "C: part[name, brand, type] ~ part[name, brand, type] : l.name=r.name & l.brand=r.brand -> l.type='PROMO'"],
    ["D: part[name, size, type] ~ part[name, size, type] : l.name=r.name & r.type='SMALL' -> l.size=7", "E: part[size, brand] ~ part[size, brand] : l.size=r.size -> l.brand=r.brand"],
]


@pytest.mark.parametrize("texts", _REPAIRS)
@pytest.mark.parametrize("everything", [True, False])
def test_repairs_by_key_are_those_of_the_pairs(spark, sf_dir, monkeypatch, texts, everything):
    """values proposed by key, over several rounds, equal those that the pairs give."""
    from graphmend.facts.ledger import seed_facts
    from graphmend.rules.rule import parse_rule
    from graphmend.tasks import repair as repairs

    g = from_tables(spark, sf_dir, ["part"])
    facts = seed_facts(g, {"part": ["size", "brand", "type", "name"]}, percent=20)

    def fixes():
        done = repairs.repair(g, [parse_rule(t) for t in texts], facts, max_rounds=3, everything=everything)
        return sorted(map(tuple, done.fixes.collect()), key=repr), done.rounds, done.settled

    by_key = fixes()
    monkeypatch.setattr(repairs, "proposed_by_key", lambda *_: None)
    assert by_key == fixes() and (by_key[0] or not everything)


@pytest.mark.parametrize("name", ["f1_conflict", "repair_copy_fix", "repair_values"])
def test_repair_lists_no_pairs_of_equal_keys(spark, sf_dir, name):
    """the chase over customers of one nation meets by nation."""
    assert _plans(lambda: graph_queries.QUERIES[name](spark, sf_dir).collect()) == []


def _plan(df) -> str:
    return df._jdf.queryExecution().optimizedPlan().toString()


def test_bruteforce_tests_distinct_matches(spark, sf_dir):
    """the product is of distinct values, and pairs of single matches need no aggregate after it."""
    from graphmend.match import cross

    sizes, whole = [], cross.combine

    def watched(rule, left, right, *rest, **more):
        sizes.append((left[0].count(), right[0].count()))
        return whole(rule, left, right, *rest, **more)

    cross.combine = watched
    try:
        frame = graph_queries.QUERIES["bruteforce_R11"](spark, sf_dir)
    finally:
        cross.combine = whole
    assert len(sizes) == 1 and max(sizes[0]) <= 25 and "max(sat" not in _plan(frame)


def test_vertex_program_writes_no_answer(spark, sf_dir, monkeypatch):
    """the pairs of a vertex program are neither staged nor aggregated where a centre has one match."""
    from graphmend.baselines import vertex_programs

    written, staged = [], vertex_programs.staged
    monkeypatch.setattr(vertex_programs, "staged", lambda df, path: written.append(path) or staged(df, path))
    assert "max(sat" not in _plan(graph_queries.QUERIES["vertex_program_R1"](spark, sf_dir))
    assert written and not any(path.endswith("/pairs") for path in written)


def test_fragments_join_single_values_at_once(spark, sf_dir):
    """no predicate over single values makes pairs of its own, and none are aggregated."""
    plan = _plan(graph_queries.QUERIES["fragments_R4"](spark, sf_dir))
    assert plan.count("Join ") == 9 and "Aggregate" not in plan


def test_simple_paths_are_counted_not_listed(spark, sf_dir, monkeypatch):
    """counts equal the walks, with and without a vertex twice, and the query walks no path."""
    from graphmend.match import reach
    from graphmend.rules.rule import Arm, Step

    g = from_tables(spark, sf_dir)
    home, back, orders = Step("customer_nation", True, "nation"), Step("customer_nation", False, "customer"), Step("placed_by", False, "orders")
    for center, steps in (("customer", (home, back, orders)), ("customer", (home, back)), ("nation", (back, orders)), ("orders", (Step("placed_by", True, "customer"), home, back, orders)), ("customer", (orders, Step("placed_by", True, "customer")))):
        arm = Arm("p", steps, "id")
        for simple in (False, True):
            assert reach.count_paths(g, center, arm, simple).head()[0] == reach.walk(g, center, arm, simple).count()
    monkeypatch.setattr(reach, "walk", None)
    monkeypatch.setattr(graph_queries, "walk", None)
    assert graph_queries.QUERIES["graph_simple_path_walk"](spark, sf_dir).head()[0] > 0


def test_model_and_rules_are_compared_without_their_pairs(spark, sf_dir, monkeypatch):
    """false positives and negatives come from counts, equal to those of the listed pairs."""
    from graphmend.baselines import block_compare
    from graphmend.match.enumerate import enumerate_rules
    from graphmend.measure.accuracy import fp_fn_delta

    g, truth = graph_queries._noisy_parts(spark, sf_dir)
    listed = fp_fn_delta(block_compare.run(g.table("part"), "vid", ["p_folded"]), enumerate_rules(g, [graph_queries._COPY_RULE])["D"], truth, ["x", "y"]).head()
    monkeypatch.setattr(block_compare, "run", None)
    monkeypatch.setattr(graph_queries, "enumerate_rules", None)
    assert graph_queries.QUERIES["fp_fn_vs_model"](spark, sf_dir).head() == listed


def test_variants_that_are_not_timed_run_side_by_side(spark, sf_dir, monkeypatch):
    """each variant waits until another one runs."""
    from threading import Barrier

    both, whole = Barrier(2, timeout=60), graph_queries.run
    monkeypatch.setattr(graph_queries, "run", lambda *args, **options: both.wait() >= 0 and whole(*args, **options))
    found = graph_queries.QUERIES["ablation_same_pairs"](spark, sf_dir).toPandas()
    assert same(found, connect(sf_dir).sql(graph_queries.ORACLE_SQL["ablation_same_pairs"]).df()) == ""


def test_cost_report_runs_every_variant_over_the_whole_family(spark, sf_dir, monkeypatch):
    """F8: all variants, and all rules of the family."""
    ran = []
    monkeypatch.setattr(graph_queries, "run", lambda g, rules, **options: ran.append(([r.name for r in rules], options)))
    monkeypatch.setattr(graph_queries, "measured", lambda spark, fn: fn() or dict.fromkeys(("seconds", "io_bytes", "shuffle_read_bytes", "busy"), 0.0))
    assert [r["variant"] for r in graph_queries.cost_report(spark, sf_dir).collect()] == list(graph_queries.VARIANTS)
    assert ran == [(graph_queries.FAMILIES["FAM-part"], options) for options in graph_queries.VARIANTS.values()]


def test_ablation_runs_all_generated_rules(spark, sf_dir, monkeypatch):
    """every variant runs over all 100 rules."""
    from types import SimpleNamespace

    from graphmend.workloads import experiments

    ran = []
    monkeypatch.setattr(experiments, "run", lambda g, rules, **options: ran.append((len(rules), options)) or SimpleNamespace(star_bytes=0))
    monkeypatch.setattr(experiments, "measured", lambda spark, fn: fn() or {"seconds": 1.0, "shuffle_read_bytes": 0.0, "busy": 0.0, "complete": 1.0})
    assert [r["variant"] for r in graph_queries.exp_ablation(spark, sf_dir).collect()] == list(graph_queries.VARIANTS)
    assert ran == [(100, options) for options in graph_queries.VARIANTS.values()]


def test_accuracy_lists_no_pairs(spark, sf_dir, monkeypatch):
    """F1: rules and matcher are scored by counts, equal to the f1 of the listed pairs."""
    from graphmend.baselines import block_compare
    from graphmend.match.enumerate import enumerate_rules
    from graphmend.measure.accuracy import f1

    g, truth = graph_queries._noisy_parts(spark, sf_dir)
    listed = f1(enumerate_rules(g, [graph_queries._COPY_RULE])["D"].select("x", "y"), truth, ["x", "y"], "entity").head()
    monkeypatch.setattr(block_compare, "run", None)
    monkeypatch.setattr(graph_queries, "enumerate_rules", None)
    assert graph_queries.f1_entity(spark, sf_dir).head() == listed
    assert graph_queries.matcher_only_f1(spark, sf_dir).head()["truth"] > 0


@pytest.mark.parametrize("name", ["cross_range_R20", "detect_R20b"])
def test_bins_of_a_range_join_are_dealt_over_all_cores(spark, sf_dir, name):
    """both sides go by bin to a set number of tasks, which adaptive execution does not merge."""
    plan = _plan(graph_queries.QUERIES[name](spark, sf_dir))
    assert sum("RepartitionByExpression [bin" in line and int(line.rsplit(", ", 1)[1]) >= 32 for line in plan.splitlines()) == 2
