"""Learned resolver, matcher as a predicate, buckets: against plain Python and definitions."""

from __future__ import annotations

import math
import random
from collections import Counter

import pytest
from pyspark.sql import functions as F

from graphmend.baselines import learned_values, pair_classifier
from graphmend.match import buckets
from graphmend.match.cross import CannotBound
from graphmend.match.enumerate import enumerate_rules
from graphmend.models import similarity
from graphmend.rules.rule import RuleError, parse_rule
from graphmend.workloads import graph_queries


def _bayes(rows, row):
    """The likeliest value of one row by the definition, over all values."""
    known = [r for r in rows if r[4] and r[3] is not None]
    prior = Counter(r[3] for r in known)
    best = None
    for value, n in prior.items():
        score = math.log(n)
        for i in (1, 2):
            kinds = len({r[i] for r in known if r[i] is not None})
            seen = sum(r[3] == value and r[i] == row[i] for r in known) if row[i] is not None else 0
            score += math.log((seen + 1) / (n + kinds))
        best = min(best or (math.inf,), (-round(score, 9), value))
    return best[1] if best else None


def test_learned_values_equal_the_definition(spark):
    rng = random.Random(3)
    rows = [(i, rng.choice(["a", "b", "c", None]), rng.choice([1, 2, 3, 4, None]), rng.choice(["x", "y", "z", None]), rng.random() < 0.4) for i in range(150)]
    rows.append((150, "never", 9, "x", False))
    df = spark.createDataFrame(rows, "id long, p string, q int, v string, t boolean")
    got = {r["id"]: r["predicted"] for r in learned_values.fit_predict(df, "id", ["p", "q"], "v", F.col("t")).collect()}
    assert got == {r[0]: _bayes(rows, r) for r in rows}
    none = learned_values.fit_predict(df, "id", ["p", "q"], "v", F.lit(False)).collect()
    assert len(none) == len(rows) and all(r["predicted"] is None for r in none)
    assert learned_values.fit_predict(df.limit(0), "id", ["p", "q"], "v", F.col("t")).count() == 0


def test_matcher_in_a_rule_is_the_matcher(spark, sf_dir):
    _, pairs, fold = graph_queries._labelled_pairs(spark, sf_dir)
    alone = pair_classifier.fit_predict(pairs.where(fold < 8), pairs).where("predicted = 1.0")
    inside = {tuple(r) for r in graph_queries.matcher_in_rule(spark, sf_dir).collect()}
    assert inside == {(r["x"], r["y"]) for r in alone.collect()}
    truth = {(r["x"], r["y"]) for r in pairs.where("label = 1").collect()}
    assert len(inside & truth) >= 0.95 * max(len(inside), len(truth)) > 0


def test_a_learned_score_finds_no_candidates_itself(spark, sf_dir):
    with pytest.raises(RuleError):
        parse_rule("A: part[name] ~ part[name] : unknown_model(l.name,r.name)>=0.5 -> l.id=r.id")
    similarity.register("same_length", lambda a, b: (F.length(a) == F.length(b)).cast("double"))
    rule = parse_rule("A: part[name] ~ part[name] : same_length(l.name,r.name)>=0.5 -> l.id=r.id")
    with pytest.raises(CannotBound):
        enumerate_rules(graph_queries.from_tables(spark, sf_dir, ["part"]), [rule])["A"].count()
    with pytest.raises(ValueError):
        similarity.register("jaccard", lambda a, b: a)


def test_the_cheapest_key_and_packing(spark):
    rng = random.Random(8)
    rows = [(i, [rng.randrange(3) for _ in range(4)], [rng.randrange(50) for _ in range(3)] if i % 7 else None) for i in range(120)]
    df = spark.createDataFrame(rows, "center long, l_a array<int>, l_b array<int>")
    other = df.select(F.col("l_a").alias("r_a"), F.col("l_b").alias("r_b"))
    listed = {"l_a": True, "l_b": True, "r_a": True, "r_b": True}
    sizes = Counter(v for _, a, _ in rows for v in set(a))
    assert buckets.key_cost(df, other, "l_a", "r_a", listed) == sum(n * n for n in sizes.values())
    assert buckets.choose_key(df, other, [("l_a", "r_a"), ("l_b", "r_b")], listed) == 1
    weight = {i: 16 + 8 + 8 * (len(a) + len(b or [])) for i, a, b in rows}
    own = {r["bucket"]: (r["n_rows"], r["bytes"], r["parts"]) for r in buckets.loads(df, "l_a", ["l_a", "l_b"], True, 1000).collect()}
    for v, n in sizes.items():
        total = sum(weight[i] for i, a, _ in rows if v in a)
        assert own[v] == (n, total, -(-total // 1000))
    packed = buckets.pack(df, "l_a", ["l_a", "l_b"], is_list=True, target_bytes=1000)
    assert packed.rdd.getNumPartitions() > 1 and packed.count() == sum(sizes.values())
    assert {r["bucket"]: r["n"] for r in packed.groupBy("bucket").agg(F.countDistinct("part").alias("n")).collect()} == {v: own[v][2] for v in sizes}


def test_two_list_predicates_give_the_same_pairs(spark, sf_dir):
    g = graph_queries.from_tables(spark, sf_dir)
    text = "L: part[sup <of_part lineitem >from_supplier supplier.s_suppkey, in_order <of_part lineitem.l_orderkey] ~ part[sup <of_part lineitem >from_supplier supplier.s_suppkey, in_order <of_part lineitem.l_orderkey] : {} -> l.id=r.id"
    one, two = (parse_rule(text.format(" & ".join(p))) for p in (("l.sup=r.sup", "l.in_order=r.in_order"), ("l.in_order=r.in_order", "l.sup=r.sup")))
    pairs = [{(r["x"], r["y"]) for r in enumerate_rules(g, [r])["L"].select("x", "y").collect()} for r in (one, two)]
    lists = g.table("lineitem").groupBy("l_partkey").agg(F.collect_set("l_suppkey").alias("s"), F.collect_set("l_orderkey").alias("o"))
    both = lists.alias("a").join(lists.alias("b"), F.expr("a.l_partkey < b.l_partkey and arrays_overlap(a.s, b.s) and arrays_overlap(a.o, b.o)"))
    assert pairs[0] == pairs[1] == {(r[0], r[1]) for r in both.select("a.l_partkey", "b.l_partkey").collect()} and pairs[0]


@pytest.mark.parametrize("theta", [0.3, 0.5, 0.8, 1.0])
def test_similar_sets_equal_all_pairs(spark, theta):
    rng = random.Random(int(theta * 10))
    words = [f"w{i}" for i in range(30)]
    lists = [sorted(set(rng.choices(words, weights=range(1, 31), k=rng.randint(1, 14)))) for _ in range(120)]
    lists += [rng.sample(x, len(x)) for x in rng.choices(lists, k=30)] + [[], [], ["w1"]]
    rows = list(enumerate(lists))
    a = spark.createDataFrame(rows, "id long, t array<string>")
    own = similarity.jaccard_join(a.select(F.col("id").alias("x"), "t"), a.select(F.col("id").alias("y"), "t"), theta)
    near = lambda p, q: p and q and len(set(p) & set(q)) / len(set(p) | set(q)) >= theta - 1e-12
    got = [tuple(r) for r in own.collect()]
    assert len(got) == len(set(got)) and set(got) == {(i, j) for i, p in rows for j, q in rows if near(p, q)}
    b = spark.createDataFrame([(f"r{i}", t) for i, t in rows if i % 3], "id string, t array<string>")
    two = similarity.jaccard_join(a.where("id % 2 = 0").select(F.col("id").alias("x"), "t"), b.select(F.col("id").alias("y"), "t"), theta)
    got = [tuple(r) for r in two.collect()]
    assert len(got) == len(set(got)) and set(got) == {(i, f"r{j}") for i, p in rows for j, q in rows if i % 2 == 0 and j % 3 and near(p, q)}


def test_matcher_is_fitted_on_weighted_features(spark, sf_dir, monkeypatch):
    """the rounds of the fit read a row per features and label, which weighs as many pairs; it equals the fit on all pairs."""
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.feature import VectorAssembler

    from graphmend.baselines import pair_classifier

    _, pairs, fold = graph_queries._labelled_pairs(spark, sf_dir)
    train, seen = pairs.where(fold < 8), []
    made = pair_classifier.features(train).withColumn("label", F.col("label").cast("double"))
    whole = LogisticRegression(labelCol="label", maxIter=50).fit(VectorAssembler(inputCols=pair_classifier.FEATURES, outputCol="features").transform(made))
    fit = LogisticRegression.fit
    monkeypatch.setattr(LogisticRegression, "fit", lambda self, rows: seen.append(rows) or fit(self, rows))
    mine = pair_classifier.fit(train)
    assert seen[0].agg(F.sum("weight")).head()[0] == train.count() > seen[0].count()
    rows = VectorAssembler(inputCols=pair_classifier.FEATURES, outputCol="features").transform(pair_classifier.features(pairs))
    said = lambda m, n: m.transform(rows).select("x", "y", F.col("prediction").alias(n))
    assert said(mine, "a").join(said(whole, "b"), ["x", "y"]).where("a <> b").count() == 0


def _near_sets(spark):
    """A family of 40 near copies of 60 words, and 40 sets of 60 words that each share one of them with the next."""
    base = [f"a{i}" for i in range(60)]
    family = [sorted({*base, f"own{k}"} - {base[k]}) for k in range(40)]
    others = [sorted({*(f"f{k}_{i}" for i in range(58)), f"rare{k}", f"rare{k + 1}"}) for k in range(40)]
    return spark.createDataFrame(list(enumerate(family + others)), "vid long, t array<string>")


def test_sets_are_compared_only_if_they_share_several_rare_words(spark, monkeypatch):
    """one shared rare word is no candidate, and a family of near copies is compared where each set was sent once."""
    seen, whole = [], similarity._verified
    monkeypatch.setattr(similarity, "_verified", lambda pairs, *rest: seen.append(pairs.collect()) or whole(pairs, *rest))
    rows = _near_sets(spark)
    got = {tuple(r) for r in similarity.jaccard_join(rows.select(F.col("vid").alias("x"), "t"), rows.select(F.col("vid").alias("y"), "t"), 0.8).collect()}
    assert got == {(i, j) for i in range(40) for j in range(40)} | {(i, i) for i in range(40, 80)}
    assert len(seen[0]) == 40 * 39 // 2


def test_words_are_taken_once_a_row(spark, sf_dir):
    """F16: the pairs of R19md are tested on word lists that its sides bring along, and ids become text before they meet."""
    plan = graph_queries.QUERIES["detect_R19md"](spark, sf_dir)._jdf.queryExecution().optimizedPlan().toString()
    join = next(line for line in plan.splitlines() if "Join " in line)
    assert "regexp_extract_all" not in join and "_words" in join and "cast(" not in plan[: plan.index("Join ")].replace("cast(count", "")


@pytest.mark.parametrize("theta", [0.0, 0.3, 0.5, 0.8, 1.0])
def test_enough_shared_words_are_the_jaccard(spark, theta):
    rng = random.Random(5)
    lists = [rng.sample([f"w{i}" for i in range(12)], rng.randint(0, 10)) for _ in range(60)] + [None]
    rows = spark.createDataFrame(list(enumerate(lists)), "id long, t array<string>")
    both = rows.crossJoin(rows.select(F.col("id").alias("id2"), F.col("t").alias("u")))
    right = F.coalesce(similarity.jaccard(F.col("t"), F.col("u")) >= theta, F.lit(False))
    assert both.where(F.coalesce(similarity.jaccard_reaches(F.col("t"), F.col("u"), theta), F.lit(False)) != right).count() == 0


@pytest.mark.parametrize("share", [7, 2048])
def test_features_of_pairs_are_counted_without_the_pairs(spark, sf_dir, monkeypatch, share):
    """the counts equal those of the listed pairs, and no query that reads them alone lists pairs."""
    from graphmend.baselines import block_compare

    monkeypatch.setattr(block_compare, "DEALT", share)
    _, pairs, fold = graph_queries._labelled_pairs(spark, sf_dir)
    listed = pair_classifier.features(pairs.withColumn("flag", fold < 8)).groupBy(*pair_classifier.FEATURES, "label", "flag").agg(F.count("*").alias("weight"))
    _, made = graph_queries._labelled_counts(spark, sf_dir)
    rounded = lambda df: sorted((*[round(v, 12) for v in r[:4]], int(r["label"]), r["flag"], int(r["weight"])) for r in df.collect())
    assert rounded(made) == rounded(listed) and sum(r["weight"] for r in made.collect()) == pairs.count()
    scored = graph_queries.matcher_predictions(spark, sf_dir)
    expected = scored.agg(*[F.count_if(F.expr(c)) for c in ("predicted = 1", "label = 1", "predicted = 1 and label = 1")]).head()
    monkeypatch.setattr(block_compare, "run", None)
    said = graph_queries.matcher_only_f1(spark, sf_dir).head()
    assert (said["found"], said["truth"], said["hit"]) == tuple(expected)


def test_distances_of_long_and_short_texts(spark):
    """a column of the table in 32 or 64 bits, and row by row for longer texts."""
    def plain(a, b):
        row = list(range(len(b) + 1))
        for i, c in enumerate(a, 1):
            new = [i]
            for j, d in enumerate(b, 1):
                new.append(min(new[-1] + 1, row[j] + 1, row[j - 1] + (c != d)))
            row = new
        return row[-1]

    rng = random.Random(1)
    for longest in (0, 5, 32, 33, 64, 65, 80):
        a, b = ([*("".join(rng.choice("abé7 ") for _ in range(rng.randint(0, longest))) for _ in range(n)), "ab" * (longest // 2), "b" * longest] for n in (6, 12))
        b.sort(key=len)
        assert pair_classifier._distances(a, b).tolist() == [[plain(x, y) for x in a] for y in b]


def test_a_matcher_in_a_rule_reads_what_is_made_once_a_row(spark, sf_dir, monkeypatch):
    """words are taken before rows meet, the fit lists no pairs, and for any weights and theta the rule gives what the score says."""
    from types import SimpleNamespace

    from graphmend.baselines import block_compare

    monkeypatch.setattr(block_compare, "run", None)
    found = graph_queries.matcher_in_rule(spark, sf_dir)
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    join = next(line for line in plan.splitlines() if "Join " in line)
    assert "regexp_extract_all" not in join and "levenshtein" in join and found.count() > 0
    g, _, _ = graph_queries._labelled_parts(spark, sf_dir)
    part = g.table("part")
    for weights, bias, theta in (([1.0, 4.0, 3.0, -1.0], -2.5, 0.5), ([1.0, 4.0, -3.0, 2.0], -0.2, 0.7), ([0.0, 0.0, 5.0, 0.0], -2.0, 0.4)):
        model = SimpleNamespace(coefficients=weights, intercept=bias)
        similarity.register("trial", pair_classifier.as_score(model), pair_classifier.as_made(model))
        rule = parse_rule(f"T: part[type, size, text] ~ part[type, size, text] : l.type=r.type & l.size=r.size & trial(l.text,r.text)>={theta} -> l.id=r.id")
        got = {(r["x"], r["y"]) for r in enumerate_rules(g, [rule])["T"].collect()}
        both = part.alias("a").join(part.alias("b"), F.expr("a.p_type = b.p_type and a.p_size = b.p_size and a.vid < b.vid"))
        score = pair_classifier.as_score(model)(F.col("a.p_text"), F.col("b.p_text"))
        assert got == {(r[0], r[1]) for r in both.where(score >= theta).select("a.vid", "b.vid").collect()} and got
