"""A corpus pipeline over the table documents: five filtering and encoding stages, each written before the next."""

from __future__ import annotations

from graphmend import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession, functions as F

from graphmend.llm import bagminhash, bpe, decontaminate, exact, queries, toxicity
from graphmend.llm.common import scratch, staged, table


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents scored under the threshold; the model learns from the labelled documents outside the held-out fold."""
    model = toxicity.train(docs, table(spark, sf_dir, "labels"), "toxic", queries.fold(3) != 1)
    return toxicity.score(docs, model, "_toxicity").where(F.col("_toxicity") < toxicity.THRESHOLD).drop("_toxicity")


def drop_exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts one row: that of most code points, then least doc_id; rows without a doc_id go first."""
    found = staged(exact.dedup(docs), f"{scratch(spark)}/exact")
    sha = F.sha2(exact.normalised(F.col("text")), 256)
    gone = found.where("not kept and keep_id is not null").select(F.col("doc_id").alias("_gone"), F.col("text_sha256").alias("_sha")).distinct()
    kept = docs.join(gone, docs["doc_id"].eqNullSafe(F.col("_gone")) & (sha == F.col("_sha")), "left_anti")
    again = found.where("kept or keep_id is null").groupBy("doc_id", "text_sha256").agg(F.count("*").alias("_n")).where("_n > 1")
    again = staged(again.select(F.col("doc_id").alias("_again"), F.col("text_sha256").alias("_sha")), f"{scratch(spark)}/again")
    if again.isEmpty():
        return kept
    same = docs["doc_id"].eqNullSafe(F.col("_again")) & (sha == F.col("_sha"))
    order = F.struct((-F.char_length("text")).alias("_o"), *[F.col(c) for c in docs.columns])
    one = kept.join(again, same).groupBy("_again", "_sha").agg(F.min(order).alias("_top")).select(*[F.col("_top").getField(c).alias(c) for c in docs.columns])
    return kept.join(again, same, "left_anti").unionByName(one)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each class of near copies one document; a doc_id of several texts is judged text by text."""
    gone = bagminhash.near_dedup(docs).where("not kept").select(F.col("doc_id").alias("_gone"), F.col("text_hash").alias("_hash")).distinct()
    return docs.join(gone, (docs["doc_id"] == F.col("_gone")) & (F.xxhash64(docs["text"]) == F.col("_hash")), "left_anti")


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a benchmark item."""
    return decontaminate.decontaminate(docs, table(spark, sf_dir, "benchmark"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every document, checked by decoding."""
    ranks = bpe.read_ranks(_tokenizer_assets.path(queries.TOKENIZER))
    ids = bpe.encode(docs.select("doc_id", "lang", "source", "text"), "text", ranks, _tokenizer_assets.PATTERN)
    decoded = bpe.decode(ids.withColumn("text_sha256", F.sha2(F.coalesce("text", F.lit("")), 256)).drop("text"), "ids", ranks)
    return decoded.select(
        "doc_id", "lang", "source", F.size("ids").cast("long").alias("n_tokens"), "ids", (F.sha2("decoded", 256) == F.col("text_sha256")).alias("round_trip")
    )


STAGES = [
    ("toxicity", drop_toxic), ("exact_dedup", drop_exact_copies), ("near_dedup", drop_near_copies),
    ("decontaminate", drop_contaminated), ("encode", encode),
]

#: The first stage is a learned score, which SQL cannot express; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each written as Parquet to the shared folder and read again."""
    folder = scratch(spark)
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES[:-1]):
        docs = staged(stage(spark, docs, sf_dir), f"{folder}/{k}")
    return STAGES[-1][1](spark, docs, sf_dir)
