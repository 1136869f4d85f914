"""Model predicates: word Jaccard, cosine, containment; scores of pairs and candidate joins."""

from __future__ import annotations

import math
import re
import sys
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, functions as F

from ..facts.entities import stage_folder, staged
from ..rules.rule import LEARNED, MODELS

cloudpickle.register_pickle_by_value(sys.modules[__name__])  # executors need no copy of this package


def tokens(value: Column) -> Column:
    """Distinct lower-case words."""
    return F.array_distinct(F.regexp_extract_all(F.lower(value), F.lit("([a-zà-ÿ0-9]+)"), 1))


def jaccard(a: Column, b: Column) -> Column:
    """Of two token lists without repeats."""
    shared = F.size(F.array_intersect(a, b))
    return F.try_divide(shared, F.size(a) + F.size(b) - shared)


FEW = 6  # words up to which a list is compared word by word, without sets made for each pair


def shared_words(a: Column, b: Column) -> Column:
    """How many words two lists without repeats share."""
    each = F.lit(0)
    for i in range(FEW):
        each = each + F.coalesce(F.array_contains(b, F.get(a, F.lit(i))), F.lit(False)).cast("int")
    return F.when(F.size(a) <= FEW, each).otherwise(F.size(F.array_intersect(a, b)))


def jaccard_reaches(a: Column, b: Column, theta: float) -> Column:
    """Whether `jaccard` is theta or more: the shared words, counted once, are enough of all."""
    shared = shared_words(a, b)
    total = F.size(a) + F.size(b)
    return a.isNotNull() & b.isNotNull() & (total > 0) & (shared >= F.ceil(total * (theta / (1 + theta)) - 1e-9))


def cosine(u: Column, v: Column) -> Column:
    dot = lambda p, q: F.aggregate(F.zip_with(p, q, lambda s, t: s.cast("double") * t.cast("double")), F.lit(0.0), lambda s, t: s + t)
    return F.try_divide(dot(u, v), F.sqrt(dot(u, u)) * F.sqrt(dot(v, v)))


MADE: dict = {}  # learned score -> (what is made of a leaf once a row, whether two leaves so made reach theta)
OF_MADE = " of made"  # ends the name of a learned score over leaves that were made


def register(name: str, expression: Callable[[Column, Column], Column], made: tuple[Callable[[Column], Column], Callable[[Column, Column, float], Column]] | None = None) -> None:
    """Makes a learned score a predicate: name(l.arm, r.arm)>=theta in rules.

    It must not change when its arguments change places.  It finds no candidates itself, so a
    rule needs an equality or an indexed model beside it.
    made: what of a leaf can be made once a row, and whether the score of two leaves so made
    reaches theta; it must say what the expression does.
    """
    if name in MODELS:
        raise ValueError(f"{name} is a model already")
    LEARNED[name] = expression
    MADE.pop(name, None)
    if made is not None:
        MADE[name] = made


def score(name: str, a: Column, b: Column) -> Column:
    if name in LEARNED:
        return LEARNED[name](a, b)
    if name == "jaccard":
        return jaccard(tokens(a), tokens(b))
    if name == "token_jaccard":
        return jaccard(a, b)
    if name == "cosine":
        return cosine(a, b)
    if name == "contains":
        return F.contains(a, b).cast("double")
    raise ValueError(name)


def _words(text: str) -> set[str]:
    return set(re.findall("[a-zà-ÿ0-9]+", text.lower()))


def _set_jaccard(a: set, b: set) -> float:
    return len(a & b) / len(a | b) if a or b else -1.0


def _angle(u: list, v: list) -> float:
    norm = math.sqrt(sum(x * x for x in u)) * math.sqrt(sum(x * x for x in v))
    return sum(x * y for x, y in zip(u, v, strict=True)) / norm if norm else -1.0


#: The same scores pair by pair in plain Python: the run without vectorised checks.
SCALAR = {
    "jaccard": lambda a, b: _set_jaccard(_words(a), _words(b)), "token_jaccard": lambda a, b: _set_jaccard(set(a), set(b)),
    "cosine": _angle, "contains": lambda a, b: float(b in a),
}


def candidates(name: str, left: DataFrame, right: DataFrame, theta: float) -> DataFrame:
    """Pairs (x, y) of two value tables (x|y, value) with score theta or more."""
    if name == "jaccard":
        lt, rt = left.select("x", tokens(F.col("value")).alias("t")), right.select("y", tokens(F.col("value")).alias("t"))
        return jaccard_join(lt, rt, theta)
    if name == "token_jaccard":
        return jaccard_join(left.withColumnRenamed("value", "t"), right.withColumnRenamed("value", "t"), theta)
    if name == "cosine":
        return cosine_join(left, right, theta)
    if name == "contains":
        return contains_join(left, right)
    raise ValueError(name)


BUCKETS = 1 << 20  # words by hash; how often a bucket's words occur orders them, from the rarest
SHARED = 4  # words of the prefixes that two similar sets must share, if they have as many


def _ceil(x: float) -> int:
    return math.ceil(x - 1e-9)


def _shared(n: int, theta: float) -> int:
    """How many words of their prefixes a set of n words and a longer similar one share at least."""
    return min(SHARED, max(1, _ceil(n * theta)))


def _prefixes(rows: DataFrame, theta: float) -> DataFrame:
    """The rarest words of each row's set (r, u, v, in_l, in_r, s): numbers p, of which the first m make the shorter prefix; n words in all.

    A word in p is 32 bits of its hash: words that share a number only make more candidates.
    A word that no other row has is left out of p.
    """
    sc = rows.sparkSession.sparkContext
    counted = rows.select(F.explode("s").alias("w")).groupBy(F.pmod("w", F.lit(BUCKETS)).cast("int").alias("bucket")).agg(F.count("*").alias("n")).toArrow()
    counts = np.zeros(BUCKETS, np.int64)  # the same size whatever the input
    counts[counted["bucket"].to_numpy()] = counted["n"].to_numpy()
    held, share = sc.broadcast(counts), 2 * theta / (1 + theta)

    def prefix(batches):
        import pyarrow as pa

        seen = held.value
        for batch in batches:
            at = batch.schema.get_field_index("s")
            flat, ends = batch.column(at).flatten().to_numpy(), np.cumsum([0, *batch.column(at).value_lengths().to_pylist()])
            sizes, words, short = [], [], []
            for i, j in zip(ends, ends[1:], strict=False):
                s, n = flat[i:j], int(j - i)
                c, need = seen[s % BUCKETS], _shared(int(j - i), theta)
                rare = np.lexsort((s, c))[: max(0, n - _ceil(n * theta) + need)]
                met = c[rare] > 1
                sizes.append(n)
                short.append(int(met[: max(0, n - _ceil(n * share) + need)].sum()))
                words.append((s[rare[met]] & 0xFFFFFFFF).astype(np.uint32).view(np.int32))
            cut = pa.array(np.cumsum([0, *map(len, words)]), pa.int32())
            p = pa.ListArray.from_arrays(cut, pa.array(np.concatenate([*words, np.zeros(0, np.int32)]), pa.int32()))
            yield pa.RecordBatch.from_arrays([*[batch.column(k) for k in range(at)], pa.array(sizes, pa.int32()), pa.array(short, pa.int32()), p], [*batch.schema.names[:at], "n", "m", "p"])

    return rows.select("r", "u", "v", "in_l", "in_r", "s").mapInArrow(prefix, "r long, u long, v long, in_l boolean, in_r boolean, n int, m int, p array<int>")


def _candidates(sets: DataFrame, theta: float, one_table: bool) -> DataFrame:
    """Pairs (a, b) of ids of different sets (id, n, m, p, in_l, in_r) that share enough rare words to be similar.

    Prefix filter: words are ordered from the rarest.  The shorter of two similar sets shares
    k of its first n - ceil(2 theta / (1 + theta) n) + k words with the first n - ceil(theta n) + k
    of the other, for every k up to the words that they share; k is SHARED or, in small sets, less.
    """
    side = lambda words, k: sets.select(F.explode(words).alias("token"), *[F.col(c).alias(f"{c}_{k}") for c in ("id", "n", *(() if one_table else ("in_l", "in_r")))])
    met = side(F.slice("p", F.lit(1), F.col("m")), "a").join(side(F.col("p"), "b"), "token")
    met = met.where(f"(n_a < n_b or (n_a = n_b and id_a < id_b)) and n_a >= {theta!r} * n_b - 1e-9")
    met = met if one_table else met.where("(in_l_a and in_r_b) or (in_r_a and in_l_b)")
    need = F.greatest(F.lit(1), F.least(F.lit(SHARED), F.ceil(F.col("n_a") * theta - 1e-9)))
    whole = math.lcm(*range(1, SHARED + 1))
    met = met.groupBy(F.col("id_a").alias("a"), F.col("id_b").alias("b")).agg(F.sum(F.floor(F.lit(whole) / need)).alias("parts"))
    return met.where(f"parts >= {whole}").select("a", "b")


def _verified(pairs: DataFrame, rows: DataFrame, theta: float) -> DataFrame:
    """Those pairs (a, b) of row numbers whose word sets (r, s) have Jaccard theta or more.

    Sets of a family of near copies meet in one task, that of the least set a pair's first
    set is paired with, so a set is sent there once and not once a pair.
    """
    ends = pairs.select(F.col("a").alias("x"), F.col("b").alias("o")).unionByName(pairs.select(F.col("b").alias("x"), F.col("a").alias("o")))
    at = ends.groupBy("x").agg(F.min("o").alias("o")).select(F.col("x").alias("a"), F.least("x", "o").alias("pivot"))
    keyed = pairs.join(at, "a")
    wanted = keyed.select(F.col("pivot").alias("at"), F.col("a").alias("r")).unionByName(keyed.select(F.col("pivot").alias("at"), F.col("b").alias("r"))).distinct()
    bucket = lambda c: F.pmod(F.xxhash64(c), F.lit(BUCKETS)).cast("int")
    asked = np.zeros(BUCKETS, bool)  # rows outside these buckets are in no pair and stay where they are
    asked[ends.select(bucket("x").alias("bucket")).distinct().toArrow()["bucket"].to_numpy()] = True
    held = rows.sparkSession.sparkContext.broadcast(asked)

    def in_pairs(batches):
        import pyarrow as pa

        for batch in batches:
            yield batch.filter(pa.array(held.value[batch.column(0).to_numpy()])).select([1, 2])

    near = rows.select(bucket("r").alias("bucket"), "r", "s").mapInArrow(in_pairs, "r long, s array<long>")

    def compare(sets, own):
        import pyarrow as pa

        lists = sets["s"].combine_chunks()
        flat, ends = lists.flatten().to_numpy(), np.cumsum([0, *lists.value_lengths().to_pylist()])
        held = {r: flat[i:j] for r, i, j in zip(sets["r"].to_pylist(), ends, ends[1:], strict=False)}
        ids, hits = (own["a"].to_pylist(), own["b"].to_pylist()), []
        for a, b in zip(*ids, strict=True):
            s, t = held[a], held[b]
            both = np.sort(np.concatenate((s, t)), kind="stable")
            shared = int((both[1:] == both[:-1]).sum())
            hits.append(shared / (len(s) + len(t) - shared) >= theta - 1e-12)
        return own.select(["a", "b"]).filter(pa.array(hits, pa.bool_()))

    return wanted.join(near, "r").groupBy("at").cogroup(keyed.groupBy("pivot")).applyInArrow(lambda sets, own: compare(sets, own), "a long, b long")


def jaccard_join(left: DataFrame, right: DataFrame, theta: float) -> DataFrame:
    """All pairs (x, y) of token lists (x|y, t) with Jaccard theta or more; exact, empty lists match nothing.

    Words are told apart by 64 bits, lists by 128.  Equal lists are one set, so copies are
    compared once and only their members are listed, as the answer has it.  A table joined with
    itself is read once.  Word lists are written once and read where they are: what is dealt out by a
    key are prefixes, pairs, and the sets of pairs that share several rare words.
    """
    spark = left.sparkSession
    folder = stage_folder(spark)
    one_table = left.toDF("k", "t").sameSemantics(right.toDF("k", "t"))
    s = F.sort_array(F.transform("t", lambda w: F.xxhash64(w)))
    named = lambda f, key, in_l, in_r: f.where("size(t) > 0").select(F.col(key), F.lit(in_l).alias("in_l"), F.lit(in_r).alias("in_r"), s.alias("s"))
    rows = named(left, "x", True, one_table)
    rows = rows if one_table else rows.unionByName(named(right, "y", False, True), allowMissingColumns=True)
    keys = [c for c in ("x", "y") if c in rows.columns]
    rows = rows.select(F.monotonically_increasing_id().alias("r"), *keys, "in_l", "in_r", F.xxhash64("s").alias("u"), F.xxhash64(F.lit(1), "s").alias("v"), "s")
    rows.write.option("parquet.dictionary.page.size", 8 << 20).mode("overwrite").parquet(f"{folder}/rows")  # words repeat: numbers of a dictionary are a quarter of their hashes
    rows = spark.read.schema(rows.schema).parquet(f"{folder}/rows")
    least = [F.min("r").alias("id"), *[F.max(c).alias(c) for c in ("in_l", "in_r")], *[F.first(c).alias(c) for c in ("n", "m", "p")]]
    sets = staged(_prefixes(rows, theta).groupBy("u", "v").agg(*least), f"{folder}/sets")
    found = staged(_candidates(sets, theta, one_table), f"{folder}/candidates")
    pairs = staged(_verified(found, rows, theta), f"{folder}/pairs")
    both = pairs.unionByName(pairs.select(F.col("b").alias("a"), F.col("a").alias("b")))
    if theta <= 1:
        both = both.unionByName(sets.where("in_l and in_r").select(F.col("id").alias("a"), F.col("id").alias("b")))
    members = staged(rows.select(*keys, "in_l", "in_r", "u", "v").join(sets.select("u", "v", "id"), ["u", "v"]).select("id", *keys, "in_l", "in_r"), f"{folder}/members")
    member = lambda side, at, key: members.where(f"in_{side}").select(F.col("id").alias(at), F.col(key).alias("xy"["lr".index(side)]))
    return both.join(member("l", "a", "x"), "a").join(member("r", "b", keys[-1]), "b").select("x", "y")


def cosine_join(left: DataFrame, right: DataFrame, theta: float, block: int = 2_000) -> DataFrame:
    """All pairs (x, y) with cosine theta or more: blocks of rows meet blocks of rows as matrix products.

    Every pair is compared (the measure has no exact index), in block x block tasks of bounded
    size; a row is copied once per block of the other side.
    """
    n_l, n_r = left.count(), right.count()
    k_l, k_r = max(1, -(-n_l // block)), max(1, -(-n_r // block))
    lb = left.where("value is not null").withColumn("i", F.pmod(F.xxhash64("x"), F.lit(k_l))).withColumn("j", F.explode(F.sequence(F.lit(0), F.lit(k_r - 1))))
    rb = right.where("value is not null").withColumn("j", F.pmod(F.xxhash64("y"), F.lit(k_r)).cast("int")).withColumn("i", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(k_l - 1).cast("long"))))

    def product(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        if not len(a) or not len(b):
            return pd.DataFrame({"x": a["x"][:0], "y": b["y"][:0]})
        u, v = np.stack(a["value"]).astype(float), np.stack(b["value"]).astype(float)
        norm = np.outer(np.linalg.norm(u, axis=1), np.linalg.norm(v, axis=1))
        hit = np.argwhere((u @ v.T >= theta * norm) & (norm > 0))
        return pd.DataFrame({"x": a["x"].to_numpy()[hit[:, 0]], "y": b["y"].to_numpy()[hit[:, 1]]})

    kind = lambda f, c: f.schema[c].dataType.simpleString()
    return lb.groupBy("i", "j").cogroup(rb.groupBy("i", "j")).applyInPandas(product, f"x {kind(left, 'x')}, y {kind(right, 'y')}")


def contains_join(left: DataFrame, right: DataFrame) -> DataFrame:
    """Pairs (x, y) where x's text holds y's.

    A word of y that is neither its first nor its last must be a whole word of x: texts meet by
    y's longest such word, then wholly.  Texts of y without an inner word are compared with
    every x (a nested loop over those few).
    """
    words = F.split("value", " ")
    inner = F.slice(words, F.lit(2), F.greatest(F.size(words) - 2, F.lit(0)))
    longest = F.array_max(F.transform(inner, lambda w: F.struct(F.length(w).alias("n"), w.alias("w"))))
    probe = right.select("y", F.col("value").alias("needle"), longest["w"].alias("word")).where("needle is not null and needle <> ''")
    keyed = probe.where("coalesce(word, '') <> ''")
    spread = left.select("x", "value", F.explode(F.array_distinct(words)).alias("word")).join(keyed.select("word").distinct(), "word", "left_semi")
    met = spread.join(keyed, "word").where(F.contains("value", F.col("needle"))).select("x", "y")
    short = probe.where("coalesce(word, '') = ''").select("y", "needle")
    return met.unionByName(left.join(short, F.contains("value", F.col("needle"))).select("x", "y")).distinct()
