"""Quality: a factorisation machine over hashed words, structure statistics and length."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

from . import common, hashing
from .boosting import Factorisation

WORD_BITS = 14
STATS = 17
THRESHOLD = 0.3


def entries(data: np.ndarray, offsets: np.ndarray, powers: hashing.Powers) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sparse rows (row, feature, value): word buckets at unit length, then statistics of structure and length."""
    n = len(offsets) - 1
    stats = np.zeros((n, STATS))
    size = np.diff(offsets)
    per_text = lambda flag: np.diff(np.concatenate([[0], np.cumsum(flag)])[offsets])
    upper, lower, digit = (data >= 65) & (data <= 90), (data >= 97) & (data <= 122), (data >= 48) & (data <= 57)
    other = data >= 128
    sign = (data > 32) & (data < 127) & ~upper & ~lower & ~digit
    letters = np.maximum(per_text(upper | lower | other), 1)
    filled = np.maximum(size, 1)
    stats[:, 0] = per_text(upper) / letters
    stats[:, 1] = 5 * per_text(sign) / filled
    stats[:, 2] = 5 * per_text(digit) / filled
    stats[:, 3] = 10 * per_text(data == ord("!")) / filled
    stats[:, 4] = 10 * per_text(data == ord("|")) / filled
    stats[:, 5] = 10 * per_text(np.isin(data, np.frombuffer(b"#$%&*~^=_<>\\", np.uint8))) / filled
    stats[:, 6] = 10 * per_text(np.isin(data, np.frombuffer(b".,;:?", np.uint8))) / filled
    stats[:, 7] = 10 * per_text(data == 10) / filled
    double = np.zeros(len(data), bool)
    double[1:] = sign[1:] & sign[:-1]
    stats[:, 8] = 10 * per_text(double) / filled
    stats[:, 9] = np.log1p(size) / 10
    stats[:, 10] = per_text(other) / letters
    stats[:, 14] = size < 200
    stats[:, 15] = 1.0
    start, stop, row = hashing.word_bounds(data, offsets)
    words = np.bincount(row, minlength=n)
    if len(start):
        value = hashing.Ranges(data, powers, fold_case=True)(start, stop)
        kinds, owner, count = hashing.counted(value, row)
        stats[:, 11] = np.bincount(owner, minlength=n) / np.maximum(words, 1)
        stats[:, 12] = np.bincount(row, stop - start, n) / np.maximum(words, 1) / 10
        again = (value[1:] == value[:-1]) & (row[1:] == row[:-1])
        stats[:, 16] = 2 * np.bincount(row[1:], again, n) / np.maximum(words, 1)
        ends = sign[stop - 1] & ~np.isin(data[stop - 1], np.frombuffer(b".,;:?)\"'", np.uint8))
        stats[:, 13] = np.bincount(row, ends, n) / np.maximum(words, 1)
        bucket = (kinds >> hashing.U(64 - WORD_BITS)).astype(np.int64)
        weight = np.log1p(count)
        norm = np.sqrt(np.bincount(owner, weight**2, n))
        row_w, feature_w, value_w = owner, bucket, weight / norm[owner]
    else:
        row_w, feature_w, value_w = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
    r, f = np.nonzero(stats)
    row = np.concatenate([row_w, r])
    order = np.argsort(row, kind="stable")
    return row[order], np.concatenate([feature_w, f + (1 << WORD_BITS)])[order], np.concatenate([value_w, stats[r, f]])[order]


def train(docs: DataFrame, labels: DataFrame, label: str, rows: Column, bound: int = 5_000) -> Factorisation:
    """Fits on at most `bound` labelled rows that `rows` admits, those of least hash of doc_id.

    Null labels do not count; of several labels of a doc_id the largest does.  Without any
    label the machine is untrained and scores 0.5 throughout.
    """
    order = F.xxhash64(F.lit("quality sample"), F.col("doc_id"))
    known = labels.where(rows & F.col("doc_id").isNotNull() & F.col(label).isNotNull()).groupBy("doc_id").agg(F.max(label).alias("y"))
    known = known.orderBy(order, "doc_id").limit(bound)
    sample = docs.select("doc_id", "text").join(F.broadcast(known), "doc_id").select("doc_id", "y", "text")

    def describe(batches):
        powers = hashing.Powers()
        for piece in common.pieces(batches, "text"):
            row, feature, value = entries(*common.utf8(piece.column(2)), powers)
            per_row = np.bincount(row, minlength=piece.num_rows)
            yield pa.RecordBatch.from_arrays(
                [piece.column(0), piece.column(1), common.string_lists(feature.astype(np.int32), per_row, pa.int32()), common.string_lists(value.astype(np.float32), per_row, pa.float32())],
                names=["doc_id", "y", "f", "v"],
            )

    kinds = {c: sample.schema[c].dataType.simpleString() for c in ("doc_id", "y")}
    got = sample.mapInArrow(describe, f"doc_id {kinds['doc_id']}, y {kinds['y']}, f array<int>, v array<float>").toArrow().to_pandas()
    got = got.sort_values("doc_id", kind="stable")
    machine = Factorisation((1 << WORD_BITS) + STATS)
    if not len(got):
        machine.factors[:] = 0.0
        return machine
    row = np.repeat(np.arange(len(got)), got["f"].map(len))
    y = (got["y"].to_numpy() == 1).astype(float)
    return machine.fit(row, np.concatenate(got["f"].tolist()).astype(np.int64), np.concatenate(got["v"].tolist()).astype(float), y)


def score(docs: DataFrame, machine: Factorisation, out: str = "score", text: str = "text") -> DataFrame:
    """docs with a score from 0 to 1 of every whole text; null and empty texts are scored as empty.

    All columns of docs stay, but one named like out is replaced.
    """
    keep = [c for c in docs.columns if c != out]
    shared = common.Shared(docs.sparkSession, machine)

    def run(batches):
        powers, fitted = hashing.Powers(), shared.value
        for piece in common.pieces(batches, "_text"):
            row, feature, value = entries(*common.utf8(piece.column(piece.num_columns - 1)), powers)
            margin = fitted.margin(row, feature, value, piece.num_rows)
            values = 1 / (1 + np.exp(-np.clip(margin, -30, 30)))
            yield pa.RecordBatch.from_arrays([*piece.columns[:-1], pa.array(values)], names=[*keep, out])

    schema = docs.select(*keep).schema.add(out, "double")
    return docs.select(*[F.col(f"`{c}`") for c in keep], F.col(f"`{text}`").alias("_text")).mapInArrow(run, schema)
