"""A supervised pair matcher: logistic regression over similarity features, alone or as a predicate inside rules."""

from __future__ import annotations

import math
import sys
from collections.abc import Callable

import numpy as np
from pyspark import cloudpickle
from pyspark.ml.classification import LogisticRegression, LogisticRegressionModel
from pyspark.ml.feature import VectorAssembler
from pyspark.sql import Column, DataFrame, functions as F

from ..models import similarity
from . import block_compare

cloudpickle.register_pickle_by_value(sys.modules[__name__])  # executors need no copy of this package

FEATURES = ["same_text", "word_jaccard", "edit", "length_gap"]


def feature_columns(left: Column, right: Column) -> dict[str, Column]:
    """The features of two texts; each is the same when the texts change places."""
    a, b = F.lower(F.trim(left)), F.lower(F.trim(right))
    longest = F.greatest(F.length(a), F.length(b), F.lit(1))
    return {
        "same_text": (a == b).cast("double"),
        "word_jaccard": F.coalesce(similarity.score("jaccard", left, right), F.lit(0.0)),
        "edit": 1 - F.levenshtein(a, b) / longest,
        "length_gap": F.abs(F.length(a) - F.length(b)) / longest,
    }


def features(pairs: DataFrame) -> DataFrame:
    """pairs with columns a_text, b_text get the feature columns."""
    return pairs.withColumns(feature_columns(F.col("a_text"), F.col("b_text")))


def _assembled(pairs: DataFrame) -> DataFrame:
    return VectorAssembler(inputCols=FEATURES, outputCol="features", handleInvalid="keep").transform(features(pairs))


def fit(train: DataFrame) -> LogisticRegressionModel:
    """train has a_text, b_text and label.

    Pairs of equal features and label are one row that weighs as many, so features are made
    in one pass and the rounds of the fit read a small table.
    """
    return fit_counted(features(train).groupBy(*FEATURES, F.col("label").cast("double").alias("label")).agg(F.count("*").cast("double").alias("weight")))


def fit_counted(made: DataFrame) -> LogisticRegressionModel:
    """made has the features, label and weight: how many pairs have them."""
    return LogisticRegression(labelCol="label", weightCol="weight", maxIter=50).fit(_vectors(made))


def predict_counted(model: LogisticRegressionModel, made: DataFrame) -> DataFrame:
    """made with predicted (0.0 or 1.0)."""
    return model.transform(_vectors(made)).select(*made.columns, F.col("prediction").alias("predicted"))


def _vectors(made: DataFrame) -> DataFrame:
    return VectorAssembler(inputCols=FEATURES, outputCol="features", handleInvalid="keep").transform(made)


def _long_distances(one: str, others: list[str]) -> np.ndarray:
    """Edit distances of a text to others, row by row of the table of all of them."""
    n, length = max(map(len, others), default=0), np.array([len(o) for o in others])
    codes = np.array([[ord(c) for c in o] + [-1] * (n - len(o)) for o in others], np.int64).reshape(len(others), n)
    own, steps = np.array([ord(c) for c in one], np.int64), np.arange(len(one) + 1)
    row = np.tile(steps, (len(others), 1))
    out = row[:, -1].copy()
    for t in range(n):
        best = np.empty_like(row)
        best[:, 0] = t + 1
        best[:, 1:] = np.minimum(row[:, :-1] + (codes[:, t, None] != own), row[:, 1:] + 1)
        row = np.minimum.accumulate(best - steps, axis=1) + steps
        out[length == t + 1] = row[length == t + 1, -1]
    return out


def _coded(letters: dict[str, int], texts: list[str]) -> np.ndarray:
    """Numbers of the letters of texts (columns), place by place (rows); the number after the last is of letters that are not known."""
    codes = np.full((max(map(len, texts), default=0), len(texts)), len(letters), np.int32)
    for k, text in enumerate(texts):
        codes[: len(text), k] = [letters.get(c, len(letters)) for c in text]
    return codes


def _distances(a: list[str], b: list[str], letters: dict[str, int] | None = None, codes: np.ndarray | None = None) -> np.ndarray:
    """Edit distances of every text of b (rows, from the shortest) to every one of a (columns), a column of the table held in the bits of a word.

    letters: numbers of all letters of a; codes: b's texts by them.
    """
    longest = max(map(len, a), default=0)
    if longest > 64:
        out = np.empty((len(b), len(a)), np.int64)
        short = [k for k, t in enumerate(a) if len(t) <= 64]
        out[:, short] = _distances([a[k] for k in short], b)
        for k, t in enumerate(a):
            if len(t) > 64:
                out[:, k] = _long_distances(t, b)
        return out
    kind = np.uint32 if longest <= 32 else np.uint64
    if codes is None:
        letters = {c: k for k, c in enumerate(sorted(set().union(*a)))}
        codes = _coded(letters, b)
    where = np.zeros((len(letters) + 1, len(a)), np.uint64)  # of each letter the places in each text of a; the last row is for letters that a has not
    for k, text in enumerate(a):
        for place, c in enumerate(text):
            where[letters[c], k] |= np.uint64(1 << place)
    where, length = where.astype(kind), np.array([len(t) for t in b], np.int64)
    up, down = np.full((len(b), len(a)), ~kind(0), kind), np.zeros((len(b), len(a)), kind)
    room = [np.empty((len(b), len(a)), kind) for _ in range(3)]
    for t, starts in enumerate(np.searchsorted(length, np.arange(1, len(codes) + 1))):
        p, m = up[starts:], down[starts:]  # steps of 1 up and down between the rows of the column; texts that ended keep theirs
        same, diagonal, across = (r[starts:] for r in room)
        np.take(where, codes[t, starts:], axis=0, out=same, mode="clip")
        np.bitwise_and(same, p, out=diagonal)
        diagonal += p
        diagonal ^= p
        diagonal |= same
        diagonal |= m
        np.bitwise_or(diagonal, p, out=across)
        np.invert(across, out=across)
        across |= m
        np.bitwise_and(p, diagonal, out=same)  # steps down along the row
        across <<= kind(1)
        across |= kind(1)
        same <<= kind(1)
        np.bitwise_and(across, diagonal, out=m)
        across |= diagonal
        np.invert(across, out=across)
        np.bitwise_or(same, across, out=p)
    mask = np.array([(1 << len(t)) - 1 for t in a], kind)
    up &= mask
    down &= mask
    return length.astype(np.int32)[:, None] + np.bitwise_count(up) - np.bitwise_count(down)


TILE = 32  # texts that the other side is compared with at once
COUNTED = ["distance", "longest", "gap", "shared", "words", "label", "flag"]


def _share_counts(i: int, j: int, table):
    """How many pairs of a share have the same distance, longer length, gap of lengths, shared words, words of both texts, label and flag."""
    import pyarrow as pa

    key, flag, part = (table[c].to_numpy() for c in ("key", "flag", "share"))
    copy, texts, words = (table[c].to_pylist() for c in ("copy", "text", "words"))
    length, many = np.array([len(t) for t in texts], np.int64), np.array([len(w) for w in words], np.int64)
    order = np.argsort(length, kind="stable")
    left, right = order[part[order] == i], order[part[order] == j]
    top = int(length.max(initial=0)) + 1
    sizes = (top, top, top, int(many.max(initial=0)) + 1, 2 * int(many.max(initial=0)) + 1, 2, 2)
    rows_of: dict[str, list[int]] = {}
    for k, r in enumerate(right):
        for w in words[r]:
            rows_of.setdefault(w, []).append(k)
    rows_of = {w: np.array(rows) for w, rows in rows_of.items()}
    letters = {c: k for k, c in enumerate(sorted(set().union(*(texts[r] for r in left))))}
    codes = _coded(letters, [texts[r] for r in right])
    number = np.int32 if math.prod(sizes) < 1 << 31 else np.int64
    found: list[np.ndarray] = []
    for start in range(0, len(left), TILE):
        own, after = left[start : start + TILE], start if i == j else 0  # a part meets itself from the tile on
        others = right[after:]
        if not len(others):
            break
        distance = _distances([texts[r] for r in own], [texts[r] for r in others], letters, codes[:, after:]).astype(number, copy=False)
        shared, asked = np.zeros(distance.shape, number), {}
        for k, r in enumerate(own):
            for w in words[r]:
                asked.setdefault(w, []).append(k)
        for w in asked.keys() & rows_of.keys():
            rows = rows_of[w][np.searchsorted(rows_of[w], after) :] - after
            if len(rows) == len(others) and len(asked[w]) == len(own):
                shared += 1
            else:
                shared[np.ix_(rows, asked[w])] += 1
        ours, theirs = key[own], key[others]
        first = ours[None, :] < theirs[:, None]
        label = np.zeros(distance.shape, bool)
        for mine, yours, wide in ((own, theirs, label.T), (others, ours, label)):  # the copy of the lesser key makes the true pair
            has = [k for k, r in enumerate(mine) if copy[r] is not None and copy[r] > key[r]]
            wide[has] |= yours[None, :] == np.array([copy[mine[k]] for k in has], np.int64)[:, None]
        short, longer = length[own].astype(number)[None, :], length[others].astype(number)[:, None]
        longest = np.maximum(short, longer)
        code = distance
        for value, size in zip((longest, 2 * longest - short - longer, shared, (many[own].astype(number)[None, :] + many[others].astype(number)[:, None]), label, np.where(first, flag[own][None, :], flag[others][:, None])), sizes[1:], strict=True):
            code = code * number(size)
            code += value
        found.append(code[np.arange(len(others))[:, None] > np.arange(len(own))[None, :]] if i == j else code.ravel())
    code, n = np.unique(np.concatenate(found or [np.zeros(0, number)]), return_counts=True)
    code = code.astype(np.int64)
    columns = []
    for size in reversed(sizes):
        code, value = np.divmod(code, size)
        columns.append(value)
    return pa.table(dict(zip([*COUNTED, "n"], [*reversed(columns), n], strict=True)))


def counted(rows: DataFrame, key: str, blocks: list[str], text: str, copy: str, flag: Column) -> DataFrame:
    """(features, label, flag, weight): how many pairs of rows of one block have them, without a pair being listed.

    label: the greater key is the copy of the lesser one's row; flag: that of the row of the
    lesser key.  Equals the features of the pairs that `block_compare.run` gives, if no text is missing.
    """
    value = F.col(text)
    rows = rows.select(F.col(key).alias("key"), *blocks, F.lower(F.trim(value)).alias("text"), similarity.tokens(value).alias("words"), F.col(copy).alias("copy"), flag.alias("flag"))
    shares = block_compare.dealt(rows, "key", blocks).select(*blocks, "i", "j", "share", "key", "text", "words", "copy", "flag")
    spark = rows.sparkSession  # a few rows make many pairs: shares are dealt over all cores whatever their bytes
    shares = shares.repartition(max(int(spark.conf.get("spark.sql.shuffle.partitions")), 4 * spark.sparkContext.defaultParallelism), *blocks, "i", "j")
    made = shares.groupBy(*blocks, "i", "j").applyInArrow(lambda at, table: _share_counts(at[-2].as_py(), at[-1].as_py(), table), ", ".join(f"{c} long" for c in [*COUNTED, "n"]))
    made = made.groupBy(*COUNTED).agg(F.sum("n").alias("n"))
    longest = F.greatest("longest", F.lit(1))
    exact = {
        "same_text": (F.col("distance") == 0).cast("double"), "word_jaccard": F.coalesce(F.try_divide("shared", F.col("words") - F.col("shared")), F.lit(0.0)),
        "edit": 1 - F.col("distance") / longest, "length_gap": F.col("gap") / longest,
    }
    made = made.select(*[c.alias(f) for f, c in exact.items()], F.col("label").cast("double").alias("label"), (F.col("flag") == 1).alias("flag"), "n")
    return made.groupBy(*FEATURES, "label", "flag").agg(F.sum("n").cast("double").alias("weight"))


def as_score(model: LogisticRegressionModel) -> Callable[[Column, Column], Column]:
    """The fitted matcher as an expression over two texts (0 to 1): what `similarity.register` takes."""
    weights, bias = dict(zip(FEATURES, map(float, model.coefficients), strict=True)), float(model.intercept)

    def score(left: Column, right: Column) -> Column:
        made = feature_columns(left, right)
        return 1 / (1 + F.exp(-(F.lit(bias) + sum(made[f] * F.lit(w) for f, w in weights.items()))))

    return score


def as_made(model: LogisticRegressionModel) -> tuple[Callable[[Column], Column], Callable[[Column, Column, float], Column]]:
    """The fitted matcher over what is made of a text once a row: text, words and length; `made` of `similarity.register`.

    The score is made only if its words and lengths let it reach theta with some edit distance.
    """
    weights, bias = dict(zip(FEATURES, map(float, model.coefficients), strict=True)), float(model.intercept)

    def make(value: Column) -> Column:
        text = F.lower(F.trim(value))
        return F.struct(text.alias("text"), similarity.tokens(value).alias("words"), F.length(text).alias("length"))

    def reaches(a: Column, b: Column, theta: float) -> Column:
        longest = F.greatest(a["length"], b["length"], F.lit(1))
        made = {
            "same_text": (a["text"] == b["text"]).cast("double"), "word_jaccard": F.coalesce(similarity.jaccard(a["words"], b["words"]), F.lit(0.0)),
            "edit": 1 - F.levenshtein(a["text"], b["text"]) / longest, "length_gap": F.abs(a["length"] - b["length"]) / longest,
        }
        exact = 1 / (1 + F.exp(-(F.lit(bias) + sum(made[f] * F.lit(w) for f, w in weights.items())))) >= theta
        if not 0 < theta < 1:
            return exact
        most = F.lit(max(0.0, weights["edit"])) * (1 - made["length_gap"])  # texts differ by their gap at least
        lacks = math.log(theta / (1 - theta)) - bias - 1e-6 - most - sum(made[f] * F.lit(weights[f]) for f in ("same_text", "length_gap"))
        if weights["word_jaccard"] > 0:  # what the words must bring, asked of their shared number, which is made once
            least = F.greatest(lacks / weights["word_jaccard"], F.lit(0.0))
            possible = similarity.shared_words(a["words"], b["words"]) * (1 + least) >= least * (F.size(a["words"]) + F.size(b["words"])) - 1e-6
        else:
            possible = lacks <= 0
        return F.when(possible, exact).otherwise(F.lit(False))

    return make, reaches


def fit_predict(train: DataFrame, pairs: DataFrame) -> DataFrame:
    """pairs with predicted (0.0 or 1.0); train has a_text, b_text and label."""
    scored = fit(train).transform(_assembled(pairs))
    return scored.select(*pairs.columns, F.col("prediction").alias("predicted"))
