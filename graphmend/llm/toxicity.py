"""Toxicity: a learned lexicon, dense features, boosted trees, isotonic calibration."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

from . import common, hashing
from .boosting import Isotonic, Trees

PREFIXES = (4, 5, 6, 7)  # bytes
#: Words of address in the second person.
SECOND_PERSON = "you your yours u ur tu te toi vous votre vos ton ta tes du dich dir dein deine ihr euch euer usted ustedes vosotros tus"
#: Signs that stand for letters.
LEET = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "@": "a", "$": "s"}
FEATURES = 15
THRESHOLD = 0.7


def _word_bytes() -> np.ndarray:
    ok = np.zeros(256, bool)
    ok[128:] = True
    for c in b"0123456789@$":
        ok[c] = True
    ok[65:91] = ok[97:123] = True
    return ok


def _words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    plain = np.where(_word_bytes()[data], data, 32).astype(np.uint8)
    return hashing.word_bounds(plain, offsets)


def _folded(data: np.ndarray) -> np.ndarray:
    fold = np.arange(256, dtype=np.uint8)
    fold[65:91] = np.arange(97, 123)
    for sign, letter in LEET.items():
        fold[ord(sign)] = ord(letter)
    return fold[data]


def _terms(ranges: hashing.Ranges, start: np.ndarray, stop: np.ndarray):
    """Hash of each word, then of each prefix length for the words that are longer."""
    yield np.arange(len(start)), ranges(start, stop)
    for size in PREFIXES:
        long = np.flatnonzero(stop - start > size)
        yield long, hashing.mix(ranges(start[long], start[long] + size) + hashing.U(size))


def features(data: np.ndarray, offsets: np.ndarray, powers: hashing.Powers, terms: np.ndarray, weights: np.ndarray) -> np.ndarray:
    """Dense features of each text; terms: the lexicon's hashes, ascending."""
    n = len(offsets) - 1
    out = np.zeros((n, FEATURES))
    size = np.maximum(np.diff(offsets), 1)
    per_text = lambda flag: np.diff(np.concatenate([[0], np.cumsum(flag)])[offsets])
    upper = (data >= 65) & (data <= 90)
    letters = per_text(upper | ((data >= 97) & (data <= 122)) | (data >= 128))
    solid = ~hashing.SPACE[data]
    sign = (data >= 33) & (data < 127) & ~((data >= 48) & (data <= 57)) & ~upper & ~((data >= 97) & (data <= 122))
    out[:, 0] = per_text(upper) / np.maximum(letters, 1)
    out[:, 1] = per_text(sign) / np.maximum(per_text(solid), 1)
    out[:, 2] = per_text(data == 33) / size
    out[:, 3] = per_text(data == 63) / size
    same = np.zeros(len(data), bool)
    same[2:] = (data[2:] == data[1:-1]) & (data[2:] == data[:-2]) & solid[2:]
    out[:, 4] = per_text(same) / size
    out[:, 5] = np.log1p(np.diff(offsets))
    start, stop, row = _words(data, offsets)
    if not len(start):
        return out
    words = np.maximum(np.bincount(row, minlength=n), 1)
    ranges = hashing.Ranges(_folded(data), powers)
    weight = np.zeros(len(start))
    whole = np.zeros(len(start), bool)
    for k, (word, value) in enumerate(_terms(ranges, start, stop)):
        if not len(terms) or not len(word):
            continue
        at = np.minimum(np.searchsorted(terms, value), len(terms) - 1)
        hit = terms[at] == value
        weight[word[hit]] = np.maximum(weight[word[hit]], weights[at[hit]])
        if k == 0:
            whole = hit
    toxic = weight > 0
    hits = np.bincount(row, toxic, n)
    out[:, 6] = hits / words
    out[:, 7] = np.log1p(hits)
    out[:, 8] = np.bincount(row, whole, n) / words
    out[:, 9] = np.bincount(row, weight, n) / words
    np.maximum.at(out[:, 10], row, weight)
    person_hash = np.sort(_hashes(SECOND_PERSON.split(), powers))
    value = ranges(start, stop)
    person = np.isin(value, person_hash)
    out[:, 11] = np.bincount(row, person, n) / words
    near = np.zeros(len(start), bool)
    for d in range(1, 6):
        pair = row[d:] == row[:-d]
        near[d:] |= person[:-d] & pair
        near[:-d] |= person[d:] & pair
    out[:, 12] = np.bincount(row, near & toxic, n) / np.maximum(hits, 1)
    digit = np.concatenate([[0], np.cumsum(((data >= 48) & (data <= 57)) | (data == 64) | (data == 36))])
    letter = np.concatenate([[0], np.cumsum(upper | ((data >= 97) & (data <= 122)))])
    signs = digit[stop] - digit[start]
    mixed = (signs > 0) & (letter[stop] - letter[start] >= 2 * signs)
    out[:, 13] = np.bincount(row, mixed, n) / words
    out[:, 14] = np.bincount(row, mixed & toxic, n) / words
    return out


def _hashes(words: list[str], powers: hashing.Powers) -> np.ndarray:
    data = np.frombuffer("\n".join(words).encode(), np.uint8)
    start, stop, _ = hashing.word_bounds(data, np.array([0, len(data)]))
    return hashing.Ranges(_folded(data), powers)(start, stop)


class Model:
    def __init__(self, terms: np.ndarray, weights: np.ndarray, trees: Trees | None, scale: Isotonic | None) -> None:
        self.terms, self.weights, self.trees, self.scale = terms, weights, trees, scale

    def score(self, data: np.ndarray, offsets: np.ndarray, powers: hashing.Powers) -> np.ndarray:
        if self.trees is None:
            return np.zeros(len(offsets) - 1)
        return self.scale(self.trees.margin(features(data, offsets, powers, self.terms, self.weights)))


def train(docs: DataFrame, labels: DataFrame, label: str, rows: Column, bound: int = 24_000, lexicon: int = 4_000) -> Model:
    """Fits on at most `bound` labelled rows that `rows` admits, those of least hash of doc_id.

    Half of them teach the lexicon (words and word beginnings that mark the label, `lexicon`
    at most), 3 in 10 the trees, 2 in 10 the calibration.  Null labels do not count; of several
    labels of a doc_id the largest does.  Without both labels every score is 0.
    """
    order = F.xxhash64(F.lit("toxicity sample"), F.col("doc_id"))
    known = labels.where(rows & F.col("doc_id").isNotNull() & F.col(label).isNotNull()).groupBy("doc_id").agg(F.max(label).alias("y"))
    known = known.orderBy(order, "doc_id").limit(bound).withColumn("part", F.pmod(order, F.lit(10)).cast("int"))
    texts = docs.select("doc_id", "text").join(F.broadcast(known), "doc_id")
    spark = docs.sparkSession
    texts = common.staged(texts.select("y", "part", "text"), f"{common.scratch(spark)}/sample")

    def count(batches):
        powers = hashing.Powers()
        for piece in common.pieces(batches, "text"):
            data, offsets = common.utf8(piece.column(1))
            start, stop, row = _words(data, offsets)
            y = piece.column(0).to_numpy(zero_copy_only=False)
            ranges = hashing.Ranges(_folded(data), powers)
            values, owners = [], []
            for word, value in _terms(ranges, start, stop):
                values.append(value)
                owners.append(row[word])
            value, owner, _ = hashing.counted(np.concatenate(values), np.concatenate(owners))
            toxic = y[owner] == 1
            kinds, inverse = np.unique(value, return_inverse=True)
            yield pa.RecordBatch.from_arrays(
                [pa.array(kinds.view(np.int64)), pa.array(np.bincount(inverse, toxic, len(kinds)).astype(np.int64)), pa.array(np.bincount(inverse, ~toxic, len(kinds)).astype(np.int64))],
                names=["term", "toxic", "clean"],
            )

    sizes = {r["y"]: r["n"] for r in texts.where("part < 5").groupBy("y").agg(F.count("*").alias("n")).collect()}
    n_toxic, n_clean = sizes.get(1, 0), sum(v for k, v in sizes.items() if k != 1)
    if not n_toxic or not n_clean:
        return Model(np.zeros(0, np.uint64), np.zeros(0), None, None)
    odds = F.log((F.col("toxic") + 0.2) / (n_toxic + 1)) - F.log((F.col("clean") + 0.2) / (n_clean + 1))
    counts = texts.where("part < 5").select("y", "text").mapInArrow(count, "term long, toxic long, clean long")
    counts = counts.groupBy("term").agg(F.sum("toxic").alias("toxic"), F.sum("clean").alias("clean"))
    least = max(2, n_toxic // 150)
    chosen = counts.where(F.col("toxic") >= least).withColumn("w", odds).where("w > 2.5").orderBy(F.desc(F.col("w") * F.log1p("toxic")), "term").limit(lexicon).toArrow().to_pandas()
    terms = chosen["term"].to_numpy(np.int64).view(np.uint64) if len(chosen) else np.zeros(0, np.uint64)
    place = np.argsort(terms)
    terms, weights = terms[place], chosen["w"].to_numpy(float)[place] if len(chosen) else np.zeros(0)

    def describe(batches):
        powers = hashing.Powers()
        for piece in common.pieces(batches, "text"):
            x = features(*common.utf8(piece.column(2)), powers, terms, weights)
            yield pa.RecordBatch.from_arrays([piece.column(0), piece.column(1), common.string_lists(x.ravel(), np.full(len(x), FEATURES), pa.float64())], names=["y", "part", "x"])

    kind = texts.schema["y"].dataType.simpleString()
    rest = texts.where("part >= 5").select("y", "part", "text").mapInArrow(describe, f"y {kind}, part int, x array<double>").toArrow().to_pandas()
    x = np.array(rest["x"].tolist()).reshape(-1, FEATURES)
    y = (rest["y"].to_numpy() == 1).astype(float)
    order = np.lexsort((*x.T, y))
    x, y, part = x[order], y[order], rest["part"].to_numpy()[order]
    trees = Trees().fit(x[part < 8], y[part < 8])
    held = part >= 8
    if not held.any():
        held = part < 8
    return Model(terms, weights, trees, Isotonic().fit(trees.margin(x[held]), y[held]))


def score(docs: DataFrame, model: Model, out: str = "score", text: str = "text") -> DataFrame:
    """docs with a score from 0 to 1 of every whole text; null and empty texts are scored as empty.

    All columns of docs stay, but one named like out is replaced.
    """
    keep = [c for c in docs.columns if c != out]
    shared = common.Shared(docs.sparkSession, model)

    def run(batches):
        powers, fitted = hashing.Powers(), shared.value
        for piece in common.pieces(batches, "_text"):
            values = fitted.score(*common.utf8(piece.column(piece.num_columns - 1)), powers)
            yield pa.RecordBatch.from_arrays([*piece.columns[:-1], pa.array(values)], names=[*keep, out])

    schema = docs.select(*keep).schema.add(out, "double")
    return docs.select(*[F.col(f"`{c}`") for c in keep], F.col(f"`{text}`").alias("_text")).mapInArrow(run, schema)
