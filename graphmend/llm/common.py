"""Shared plumbing of the corpus operators: tables, scratch folder, filters, components."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession, functions as F

FILTER_BITS = 1 << 26  # 8 MB when every bit is set: the fixed bound of a membership filter


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables; Arrow batches are kept to 4 MB, which bounds what a Python task holds."""
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", "4m")
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch(spark: SparkSession) -> str:
    """A fresh folder below the one that the cluster shares (spark.checkpoint.dir).

    Only where that setting is absent (tests on one machine) a temporary folder is used.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        base = "file://" + tempfile.mkdtemp(prefix="graphmend-")
    return f"{base.rstrip('/')}/{uuid.uuid4().hex}"


def staged(df: DataFrame, path: str) -> DataFrame:
    """Write df once to the shared folder and continue from the files: lineage ends there."""
    df.write.mode("overwrite").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def remove(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def member_filter(df: DataFrame, key: str, members: DataFrame, member: str) -> DataFrame:
    """Rows of df whose key may be in members: a bitmap of fixed size, no false negatives.

    It only thins a side before a shuffle; the exact join follows.  The bitmap has
    FILTER_BITS bits in blocks of 4 KB, so what is broadcast has a fixed bound, and a
    bitmap that fills up lets more rows pass but loses none.
    """
    slot = lambda c: F.xxhash64(c).bitwiseAND(F.lit(FILTER_BITS - 1))  # noqa: E731  never null: no null test is inferred below it
    words = (
        members.select(slot(F.col(member)).alias("_s")).groupBy(F.expr("shiftright(_s, 6)").alias("_w"))
        .agg(F.expr("bit_or(shiftleft(1L, cast(_s & 63 as int)))").alias("_bits"))
    )
    blocks = words.groupBy(F.expr("shiftright(_w, 9)").alias("_block")).agg(F.map_from_entries(F.collect_list(F.struct(F.expr("cast(_w & 511 as int)"), "_bits"))).alias("_m"))
    blocks = blocks.select("_block", F.expr("transform(sequence(0, 511), w -> coalesce(element_at(_m, w), 0L))").alias("_words"))
    probe = df.withColumn("_p", slot(F.col(key))).withColumn("_block", F.expr("shiftright(_p, 15)"))
    hit = F.expr("shiftright(element_at(_words, cast(shiftright(_p, 6) & 511 as int) + 1), cast(_p & 63 as int)) & 1L = 1L")
    return probe.join(F.broadcast(blocks), "_block").where(hit).drop("_p", "_block", "_words")


def meet(left: DataFrame, right: DataFrame, key: str | list[str], count: str, total: int) -> DataFrame:
    """Inner join of left with right on keys that are never null; `count` of right: how many left rows have its key.

    total: rows of left.  Keys that hold a thousandth of left or more (and 1000 rows at least)
    would each fill one task; there are at most 1024 of them, so their rows of right are
    broadcast and left stays where it is.  All other keys meet by a shuffle.  right is a
    written table, so both parts agree on which keys are hot.
    """
    keys = [key] if isinstance(key, str) else list(key)
    bound = max(1000, total // 1024)
    hot = F.broadcast(right.where(F.col(count) >= bound))
    cold = left.join(F.broadcast(right.where(F.col(count) >= bound).select(*keys).distinct()), keys, "left_anti")
    return left.join(hot, keys).unionByName(cold.join(right.where(F.col(count) < bound), keys))


def row_key(doc_id: str = "doc_id", text: str = "text") -> list[Column]:
    """Two columns, never null, that tell rows apart by id and text: 96 bits, so even 10^11 rows do not collide."""
    return [F.xxhash64(doc_id, text).alias("uid"), F.hash(text, doc_id).alias("uid2")]


def components(edges: DataFrame, folder: str, a: str = "a", b: str = "b") -> DataFrame:
    """Connected components of an undirected edge list: rows (node, root), root = least node.

    Alternating star contraction: each round points the larger neighbours of a node at its
    least neighbour, then each node's smaller neighbours at the least of them.  Minima are
    partial aggregates, and nodes with very many edges meet their minimum by broadcast (meet).
    A round is one written table; rounds grow with the logarithm of the component size.
    """
    spark = edges.sparkSession
    pairs = edges.select(F.greatest(a, b).alias("v"), F.least(a, b).alias("u")).where("u <> v").distinct()
    at = f"{folder}/cc0"
    now = staged(pairs, at)
    mark = _mark(now)
    for k in range(1, 64):
        both = now.select("u", "v").unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m"), F.count_if(F.col("v") > F.col("u")).alias("c")).where("c > 0")
        low = staged(low.select("u", F.least("u", "m").alias("m"), "c"), f"{folder}/low{k}")
        large = meet(both.where("v > u"), low, "u", "c", mark[0]).select("v", F.col("m").alias("u")).where("u <> v").distinct()
        least = large.groupBy("v").agg(F.min("u").alias("m"))
        small = large.join(least, "v").select(
            F.explode(F.array(F.struct(F.col("v").alias("v"), F.col("m").alias("u")), F.struct(F.col("u").alias("v"), F.col("m").alias("u")))).alias("e")
        ).select("e.v", "e.u").where("u <> v").distinct()
        path = f"{folder}/cc{k}"
        now = staged(small, path)
        remove(spark, at)
        remove(spark, f"{folder}/low{k}")
        at, before, mark = path, mark, _mark(now)
        if before == mark:
            break
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("v").alias("node"), F.col("u").alias("root")).unionByName(
        now.select(F.col("u").alias("node"), F.col("u").alias("root")).distinct()
    )


def _mark(df: DataFrame) -> tuple:
    row = df.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v")), F.sum(F.xxhash64("v", "u").cast("decimal(38,0)"))).head()
    return tuple(row)


# Arrow batches ---------------------------------------------------------------


def pieces(batches, column: str, most: int = 1 << 20):
    """Record batches cut so that the texts of a piece hold about `most` bytes (one long text may hold more)."""
    for batch in batches:
        if batch.num_rows == 0:
            continue
        _, offsets = utf8(batch.column(batch.schema.get_field_index(column)))
        start = 0
        while start < batch.num_rows:
            stop = int(np.searchsorted(offsets, offsets[start] + most, "right")) - 1
            stop = max(start + 1, min(stop, batch.num_rows))
            yield batch.slice(start, stop - start)
            start = stop


def stretches(data: np.ndarray, offsets: np.ndarray, most: int, overlap: int):
    """(row, start in that row, bytes, offsets) parts of a piece: a text over `most` bytes comes in parts that share `overlap` bytes.

    row and start belong to the first text of the part; a piece without a long text is one part.
    """
    if len(data) <= 2 * most or len(offsets) != 2:
        yield 0, 0, data, offsets
        return
    for low in range(0, max(1, len(data) - overlap), most):
        part = data[low : low + most + overlap]
        yield 0, low, part, np.array([0, len(part)])


def utf8(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string or binary column end to end and the n+1 offsets, without a copy; null counts as empty."""
    if column.null_count:
        column = pc.fill_null(column, b"" if pa.types.is_binary(column.type) or pa.types.is_large_binary(column.type) else "")
    n = len(column)
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    offsets = np.frombuffer(column.buffers()[1], np.int64 if wide else np.int32)[column.offset : column.offset + n + 1]
    data = column.buffers()[2]
    whole = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return whole[offsets[0] : offsets[-1]], offsets.astype(np.int64) - offsets[0]


def string_lists(values: list, per_row: np.ndarray, kind: pa.DataType) -> pa.Array:
    offsets = np.concatenate([[0], np.cumsum(per_row)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(values, kind))


class Shared:
    """A broadcast of any object, pickled with its class, so that executors need no copy of this package."""

    def __init__(self, spark: SparkSession, what) -> None:
        self.sent = spark.sparkContext.broadcast(cloudpickle.dumps(what))

    @property
    def value(self):
        return cloudpickle.loads(self.sent.value)
