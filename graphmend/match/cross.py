"""Second phase: combine two star tables into centre pairs that meet a rule's precondition."""

from __future__ import annotations

import operator
import sys
from dataclasses import replace

from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, functions as F

from ..models import similarity
from ..rules.rule import LEARNED, Cross, Model, Rule, Unary
from . import buckets
from .reach import COMPARE

cloudpickle.register_pickle_by_value(sys.modules[__name__])  # executors need no copy of this package

PREFIX_THETA = 0.6  # from here on a prefix join is taken to be more selective than any equality
SCALAR = {"=": operator.eq, "!=": operator.ne, "<": operator.lt, "<=": operator.le, ">": operator.gt, ">=": operator.ge}
STRATEGIES = ("auto", "bucket", "product", "range", "similarity")


class CannotBound(ValueError):
    """The chosen strategy does not apply to the rule."""


def _sides(rule: Rule, left, right, symmetric: bool):
    lf, lc = left
    rf, rc = right
    lf = lf.select(F.col("center").alias("x"), *[F.col(c).alias(f"l_{n}") for n, (c, _) in lc.items() if c in lf.columns])
    rf = rf.select(F.col("center").alias("y"), *[F.col(c).alias(f"r_{n}") for n, (c, _) in rc.items() if c in rf.columns])
    listed = {f"l_{n}": k for n, (_, k) in lc.items()} | {f"r_{n}": k for n, (_, k) in rc.items()}
    return lf, rf, listed


def condition(p, listed: dict[str, bool], vectorised: bool = True) -> Column:
    """A cross predicate on a pair of rows: lists hold if some pair of elements does; NULL never holds."""
    name = lambda side, arm: ("x" if side == "l" else "y") if arm == "id" else f"{side}_{arm}"
    a, b = name("l", p.left), name("r", p.right)
    la, lb = listed.get(a, False), listed.get(b, False)
    ca, cb = F.col(a), F.col(b)
    if isinstance(p, Model):
        if la or lb:
            raise CannotBound("models compare single leaves")
        if p.name == "token_jaccard":
            return F.coalesce(similarity.jaccard_reaches(ca, cb, p.theta), F.lit(False))
        if p.name.endswith(similarity.OF_MADE):
            return F.coalesce(similarity.MADE[p.name.removesuffix(similarity.OF_MADE)][1](ca, cb, p.theta), F.lit(False))
        return F.coalesce(similarity.score(p.name, ca, cb) >= p.theta, F.lit(False))
    if not la and not lb:
        out = COMPARE[p.op](ca, cb)
    elif p.op == "=":
        out = F.arrays_overlap(ca, cb) if la and lb else F.array_contains(ca, cb) if la else F.array_contains(cb, ca)
    elif p.op == "!=":
        one = lambda c, k: F.array_max(c) if k else c
        differ = one(ca, la) != one(cb, lb)
        several = (F.size(ca) > 1 if la else F.lit(False)) | (F.size(cb) > 1 if lb else F.lit(False))
        out = differ | several
    else:  # an order holds for some pair exactly if it holds for the extreme elements
        low, high = (F.array_min, F.array_max) if p.op in ("<", "<=") else (F.array_max, F.array_min)
        out = COMPARE[p.op](low(ca) if la else ca, high(cb) if lb else cb)
    return F.coalesce(out, F.lit(False))


def consequence(rule: Rule, listed: dict[str, bool]) -> Column:
    """Whether the consequence holds; a missing value makes it false."""
    t = rule.then
    if isinstance(t, Unary):
        column = f"{t.side}_{t.arm}"
        value = F.col(column)
        if listed.get(column):
            return F.coalesce(F.exists(value, lambda v: COMPARE[t.op](v, F.lit(t.constant))), F.lit(False))
        return F.coalesce(COMPARE[t.op](value, F.lit(t.constant)), F.lit(False))
    return condition(t, listed)


def _holds(op: str, left, right) -> bool:
    """A cross predicate or constant test in plain Python, lists holding if some pair of elements does."""
    test = SCALAR[op]
    for a in left if isinstance(left, list) else [left]:
        for b in right if isinstance(right, list) else [right]:
            if a is not None and b is not None and test(a, b):
                return True
    return False


def scalar_condition(p, listed: dict[str, bool]) -> Column:
    """`condition` row by row in Python: what a run without vectorised checks pays."""
    name = lambda side, arm: ("x" if side == "l" else "y") if arm == "id" else f"{side}_{arm}"
    a, b = F.col(name("l", p.left)), F.col(name("r", p.right))
    if isinstance(p, Model):
        if p.name in LEARNED:
            return condition(p, listed)
        model, theta = similarity.SCALAR[p.name], p.theta
        return F.udf(lambda u, v: u is not None and v is not None and model(u, v) >= theta, "boolean")(a, b)
    op = p.op
    return F.udf(lambda u, v: _holds(op, u, v), "boolean")(a, b)


def scalar_consequence(rule: Rule, listed: dict[str, bool]) -> Column:
    t = rule.then
    if isinstance(t, Unary):
        op, constant = t.op, t.constant
        return F.udf(lambda u: _holds(op, u, constant), "boolean")(F.col(f"{t.side}_{t.arm}"))
    return scalar_condition(t, listed)


def _worded(rule: Rule, lf, rf, listed):
    """The rule and its sides with word Jaccard over word lists, and learned scores over what they need, made once a row and not once a pair."""
    when = []
    for p in rule.when:
        if isinstance(p, Model) and p.name == "jaccard" and not listed.get(_column("l", p.left)) and not listed.get(_column("r", p.right)):
            lf = lf.withColumn(_column("l", f"{p.left}_words"), similarity.tokens(F.col(_column("l", p.left))))
            rf = rf.withColumn(_column("r", f"{p.right}_words"), similarity.tokens(F.col(_column("r", p.right))))
            p = Model("token_jaccard", f"{p.left}_words", f"{p.right}_words", p.theta)
        elif isinstance(p, Model) and p.name in similarity.MADE and not listed.get(_column("l", p.left)) and not listed.get(_column("r", p.right)):
            make = similarity.MADE[p.name][0]
            lf = lf.withColumn(_column("l", f"{p.left}_{p.name}"), make(F.col(_column("l", p.left))))
            rf = rf.withColumn(_column("r", f"{p.right}_{p.name}"), make(F.col(_column("r", p.right))))
            p = Model(f"{p.name}{similarity.OF_MADE}", f"{p.left}_{p.name}", f"{p.right}_{p.name}", p.theta)
        when.append(p)
    return replace(rule, when=tuple(when)), lf, rf


SMALL = 64 << 20  # bytes of a table that is dealt out before its rows meet others


def _dealt(lf: DataFrame) -> DataFrame:
    """A small table by id over all cores: it is read and shuffled by few tasks, but its few rows may make many pairs."""
    spark = lf.sparkSession
    if int(str(lf._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())) > SMALL:
        return lf
    return lf.repartition(max(int(spark.conf.get("spark.sql.shuffle.partitions")), 4 * spark.sparkContext.defaultParallelism), "x")


def _dealt_by_keys(lf: DataFrame, rf: DataFrame, equal: list[Cross], listed: dict[str, bool]) -> tuple[DataFrame, DataFrame]:
    """Both sides by their single keys over all cores, whatever their bytes: a learned score of a pair costs more than its rows."""
    keys = [(a, b) for a, b in ((_column("l", p.left), _column("r", p.right)) for p in equal) if not listed.get(a) and not listed.get(b)]
    if not keys:
        return lf, rf
    spark = lf.sparkSession
    tasks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 4 * spark.sparkContext.defaultParallelism)
    return lf.repartition(tasks, *[a for a, _ in keys]), rf.repartition(tasks, *[b for _, b in keys])


def combine(rule: Rule, left, right, strategy: str = "auto", reflexive: bool = False, vectorised: bool = True, text: bool = False) -> DataFrame:
    """Pairs (x, y, sat) of centres that meet the precondition; sat: the consequence holds.

    left, right: (rows, arm -> (column, list)) as retrieve returns them.  A pair appears once.
    A symmetric rule gives x < y; pairs of a vertex with itself are left out unless reflexive.

    bucket: equal values meet by a hash join; a list leaf unfolds into its values, pairs are
    made distinct on ids, and what else the rule asks is tested on the joined row.
    range: order comparisons alone meet by quantile bins, output-bound.
    similarity: a model alone finds its candidates by prefix tokens.
    product: every pair (the oracle, and the fallback for != alone).
    vectorised=False tests every predicate that is no join key, and the consequence, row by row
    in Python.
    text: pairs are listed with ids as text, made once a row where rows meet whole.
    """
    if not vectorised:
        return _scalar(rule, left, right, reflexive)
    lf, rf, listed = _sides(rule, left, right, rule.symmetric)
    strategy = chosen_strategy(rule, strategy)
    if strategy != "similarity":
        rule, lf, rf = _worded(rule, lf, rf, listed)
    if text:
        lf, rf = lf.withColumn("x_text", F.col("x").cast("string")), rf.withColumn("y_text", F.col("y").cast("string"))
    cross = rule.cross
    equal = [p for p in cross if isinstance(p, Cross) and p.op == "="]
    ordered = [p for p in cross if isinstance(p, Cross) and p.op in ("<", "<=", ">", ">=")]
    if text and strategy == "bucket" and not any(listed.values()):
        lf = _dealt(lf)
    same_label = rule.left.center == rule.right.center
    apart = None
    if same_label and not reflexive:
        apart = F.col("x") < F.col("y") if rule.symmetric else F.col("x") != F.col("y")
    if strategy == "bucket" and any(isinstance(p, Model) and p.name.endswith(similarity.OF_MADE) for p in cross):
        lf, rf = _dealt_by_keys(lf, rf, equal, listed)
    if strategy == "bucket":
        if not equal:
            raise CannotBound("no equality to bucket by")
        pairs = _bucket(rule, lf, rf, listed, equal, apart)
    elif strategy == "range":
        pairs = _range(rule, lf, rf, listed, ordered, apart)
    elif strategy == "similarity":
        pairs = _similarity(rule, lf, rf, apart)
    else:
        pairs = lf.crossJoin(rf)
        pairs = pairs.where(apart) if apart is not None else pairs
        for p in cross:
            pairs = pairs.where(condition(p, listed))
    ids = [(F.col(f"{c}_text") if f"{c}_text" in pairs.columns else F.col(c).cast("string")).alias(c) for c in "xy"] if text else ["x", "y"]
    return pairs.select(*ids, consequence(rule, listed).alias("sat"))


def chosen_strategy(rule: Rule, strategy: str = "auto") -> str:
    """The strategy that "auto" stands for, from the kinds of predicates the rule has."""
    if strategy != "auto":
        return strategy
    cross = rule.cross
    models = [p for p in cross if isinstance(p, Model) and p.name not in LEARNED]
    tight = any(p.name in ("jaccard", "token_jaccard") and p.theta >= PREFIX_THETA for p in models)
    equal = any(isinstance(p, Cross) and p.op == "=" for p in cross)
    ordered = any(isinstance(p, Cross) and p.op in ("<", "<=", ">", ">=") for p in cross)
    if any(isinstance(p, Model) for p in cross) and not (models or equal or ordered):
        raise CannotBound("a learned score needs an equality, an order or an indexed model beside it")
    return "similarity" if tight else "bucket" if equal else "range" if ordered else "similarity" if models else "product"


def counted(rule: Rule, left, right, strategy: str = "auto", vectorised: bool = True, flat: bool = False) -> DataFrame:
    """One row (candidates, satisfied): how many pairs `combine` gives, and how many of them are satisfied.

    Centres of equal values meet the same partners.  So each side is grouped by the values that
    the rule reads, a pair of groups stands for all pairs of their centres, and pairs of a
    vertex with itself, met by a join on ids, are taken off.  Rules over lists or ids, and those
    whose candidates a model finds, are counted pair by pair.  flat: rows are of flat tables,
    which repeat a centre per leaf combination.
    """
    if not _grouped(rule, left, right, strategy, flat):
        pairs = combine(rule, left, right, strategy, vectorised=vectorised)
        pairs = pairs.groupBy("x", "y").agg(F.max("sat").alias("sat")) if flat else pairs
        return pairs.agg(F.count("*").alias("candidates"), F.count_if("sat").alias("satisfied"))
    same_label, by_id = rule.left.center == rule.right.center, rule.kind == "duplicate"

    def groups(side):
        rows, columns = side
        names = [c for c in rows.columns if c != "center"]
        many = rows.groupBy(*names).agg(F.count("*").alias("many"))
        return many.select((F.col("many") if vectorised else F.struct("many", *names)).alias("center"), *names), columns

    weight = (lambda c: F.col(c)) if vectorised else (lambda c: F.col(f"{c}.many"))
    total = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long")
    met = combine(rule, groups(left), groups(right), strategy, reflexive=True, vectorised=vectorised)
    met = met.select((weight("x") * weight("y")).alias("n"), "sat")
    out = met.agg(total(F.col("n")).alias("candidates"), total(F.when(F.col("sat"), F.col("n"))).alias("satisfied"))
    if not same_label:
        return out
    lf, rf, listed = _sides(rule, left, right, rule.symmetric)
    own = lf.hint("merge").join(rf, F.col("x") == F.col("y"))  # a row per centre is no table to broadcast
    for p in rule.cross:
        own = own.where(condition(p, listed))
    own = own.agg(F.count("*").alias("own"), F.count_if(consequence(rule, listed)).alias("own_sat"))
    half = 2 if rule.symmetric else 1
    apart = lambda c, o: ((F.col(c) - F.col(o)) / half).cast("long").alias(c)
    return out.crossJoin(own).select(apart("candidates", "own"), F.lit(0).cast("long").alias("satisfied") if by_id else apart("satisfied", "own_sat"))


def among(rule: Rule, left, right, pairs: DataFrame) -> DataFrame:
    """Those of the given pairs (x, y) of centres that `combine` would give."""
    lf, rf, listed = _sides(rule, left, right, rule.symmetric)
    met = pairs.join(lf, "x").join(rf, "y")
    if rule.left.center == rule.right.center:
        met = met.where("x < y" if rule.symmetric else "x <> y")
    for p in rule.cross:
        met = met.where(condition(p, listed))
    return met.select("x", "y").distinct()


def _grouped(rule: Rule, left, right, strategy: str, flat: bool) -> bool:
    """Whether groups of equal rows decide the rule: single values alone are read, and no ids but to tell vertices apart."""
    if any(listed for rows, columns in (left, right) for c, listed in columns.values() if c in rows.columns):
        return False
    if flat and not all(a.single for s in (rule.left, rule.right) for a in s.arms):
        return False
    reads_id = any("id" in (p.left, p.right) for p in rule.cross) or (isinstance(rule.then, Cross) and "id" in (rule.then.left, rule.then.right) and (rule.kind != "duplicate" or rule.left.center != rule.right.center))
    return not reads_id and not (isinstance(rule.then, Unary) and rule.then.arm == "id") and chosen_strategy(rule, strategy) in ("bucket", "range")


def _scalar(rule: Rule, left, right, reflexive: bool) -> DataFrame:
    """The pairs with equal values of one predicate (or all pairs), every other predicate tested per row in Python."""
    lf, rf, listed = _sides(rule, left, right, rule.symmetric)
    equal = [p for p in rule.cross if isinstance(p, Cross) and p.op == "="]
    equal.sort(key=lambda p: bool(listed.get(_column("l", p.left)) or listed.get(_column("r", p.right))))  # single values first
    if equal:
        a, b = _column("l", equal[0].left), _column("r", equal[0].right)
        left_key = lf.withColumn("lk", F.explode(a) if listed.get(a) else F.col(a))
        right_key = rf.withColumn("rk", F.explode(b) if listed.get(b) else F.col(b))
        ids = left_key.select("x", "lk").join(right_key.select("y", "rk"), F.col("lk") == F.col("rk")).select("x", "y").distinct()
        pairs = ids.join(lf, "x").join(rf, "y")
    else:
        pairs = lf.crossJoin(rf)
    if rule.left.center == rule.right.center and not reflexive:
        pairs = pairs.where(F.col("x") < F.col("y") if rule.symmetric else F.col("x") != F.col("y"))
    for p in rule.cross:
        if not equal or p is not equal[0]:
            pairs = pairs.where(scalar_condition(p, listed))
    return pairs.select("x", "y", scalar_consequence(rule, listed).alias("sat"))


def _column(side: str, arm: str) -> str:
    return ("x" if side == "l" else "y") if arm == "id" else f"{side}_{arm}"


def _bucket(rule, lf, rf, listed, equal, apart):
    plain = [p for p in equal if not listed.get(_column("l", p.left), False) and not listed.get(_column("r", p.right), False)]
    lists = [p for p in equal if p not in plain]
    keys = [(_column("l", p.left), _column("r", p.right)) for p in plain]
    rest = [p for p in rule.cross if p not in plain]
    if not lists:
        on = [F.col(a) == F.col(b) for a, b in keys]
        pairs = lf.join(rf, on)
        for c in [apart, *[condition(p, listed) for p in sorted(rest, key=_weight)]]:
            pairs = pairs.where(c) if c is not None else pairs
        return pairs
    first = lists[0]  # one list predicate unfolds into keys, the one that lets the fewest pairs meet; the others are tested on lists
    if len(lists) > 1:
        first = lists[buckets.choose_key(lf, rf, [(_column("l", p.left), _column("r", p.right)) for p in lists], listed)]
    a, b = _column("l", first.left), _column("r", first.right)
    read_l = {f"l_{n}" for n in _read(rule, rest, first, "l")}
    read_r = {f"r_{n}" for n in _read(rule, rest, first, "r")}
    plain_l, plain_r = (sorted(c for c in read if not listed.get(c)) for read in (read_l, read_r))
    left_key = lf.select(*dict.fromkeys(["x", *(k for k, _ in keys), *plain_l]), (F.explode(a) if listed.get(a) else F.col(a)).alias("lk"))
    right_key = rf.select(*dict.fromkeys(["y", *(k for _, k in keys), *plain_r]), (F.explode(b) if listed.get(b) else F.col(b)).alias("rk"))
    met = left_key.join(right_key, [F.col("lk") == F.col("rk"), *[F.col(p) == F.col(q) for p, q in keys]])
    met = met.where(apart) if apart is not None else met
    # ids decide single values, so these go through the distinct; lists join back by id
    pairs = met.select("x", "y", *plain_l, *plain_r).distinct()
    wide_l, wide_r = sorted(read_l - set(plain_l)), sorted(read_r - set(plain_r))
    pairs = pairs.join(lf.select("x", *wide_l), "x") if wide_l else pairs
    pairs = pairs.join(rf.select("y", *wide_r), "y") if wide_r else pairs
    for p in sorted((p for p in rest if p != first), key=_weight):
        pairs = pairs.where(condition(p, listed))
    return pairs


def _read(rule, rest, first, side) -> set[str]:
    pick = (lambda p: p.left) if side == "l" else (lambda p: p.right)
    out = {pick(p) for p in rest if p != first}
    out |= {rule.then.arm} if isinstance(rule.then, Unary) and rule.then.side == side else {pick(rule.then)} if isinstance(rule.then, Cross) else set()
    return out - {"id"}


def _weight(p) -> int:
    return 2 if isinstance(p, Model) else 1 if p.op != "=" else 0


BIN = 10_000  # rows of the right side in a bin of the range strategy


def _range(rule, lf, rf, listed, ordered, apart, bins: int | None = None):
    if not ordered:
        raise CannotBound("no order comparison")
    first = ordered[0]
    a, b = _column("l", first.left), _column("r", first.right)
    up = first.op in ("<", "<=")
    edge_l = (F.array_min if up else F.array_max)(F.col(a)) if listed.get(a) else F.col(a)
    edge_r = (F.array_max if up else F.array_min)(F.col(b)) if listed.get(b) else F.col(b)
    lf = lf.withColumn("lv", edge_l.cast("double")).where("lv is not null")
    rf = rf.withColumn("rv", edge_r.cast("double")).where("rv is not null")
    bins = bins or min(8192, max(64, rf.count() // BIN))  # a left row is copied once per bin, for up to BIN pairs each time
    cuts = rf.agg(F.percentile_approx("rv", F.array(*[F.lit(i / bins) for i in range(1, bins)]), 10_000).alias("cuts"))
    bin_of = lambda v: F.size(F.filter("cuts", lambda c: c <= v))
    left = lf.crossJoin(F.broadcast(cuts))  # one row of at most 8191 numbers
    spread = F.sequence(bin_of(F.col("lv")), F.lit(bins)) if up else F.sequence(F.lit(0), bin_of(F.col("lv")))
    left = left.withColumn("bin", F.explode(spread)).drop("cuts")
    right = rf.crossJoin(F.broadcast(cuts)).withColumn("bin", bin_of(F.col("rv"))).drop("cuts")
    spark = left.sparkSession  # few rows make many pairs: bins are dealt over all cores whatever their bytes
    tasks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 4 * spark.sparkContext.defaultParallelism)
    pairs = left.repartition(tasks, "bin").join(right.repartition(tasks, "bin"), "bin")
    for c in [apart, *[condition(p, listed) for p in sorted(rule.cross, key=_weight)]]:
        pairs = pairs.where(c) if c is not None else pairs
    return pairs


def _similarity(rule, lf, rf, apart):
    models = [p for p in rule.cross if isinstance(p, Model) and p.name not in LEARNED]
    if not models:
        raise CannotBound("no model that finds its candidates")
    first = models[0]
    a, b = _column("l", first.left), _column("r", first.right)
    met = similarity.candidates(first.name, lf.select("x", F.col(a).alias("value")), rf.select("y", F.col(b).alias("value")), first.theta)
    met = met.where(apart) if apart is not None else met
    pairs = met.join(lf, "x").join(rf, "y")
    for p in rule.cross:
        if p != first:
            pairs = pairs.where(condition(p, {}))
    return pairs
