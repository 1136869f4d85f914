"""Exact deduplication by an extendible-hash index kept on shared files (built-in functions only)."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, functions as F

from . import common

#: Characters that do not count when texts are compared: space and U+0009 to U+000D.
BLANKS = (" ", "\t", "\n", "\x0b", "\x0c", "\r")
CAPACITY = 200_000  # keys of a bucket


def normalised(text: Column) -> Column:
    out = F.coalesce(text, F.lit(""))
    for blank in BLANKS:
        out = F.replace(out, F.lit(blank), F.lit(""))
    return out


def directory(slots: DataFrame, depth: int, capacity: int) -> DataFrame:
    """Rows (slot, bucket) of a directory of 2^depth slots from rows (slot, n): n keys lie in a slot.

    Doubling starts from one bucket and splits every bucket over capacity in two by one more
    leading bit, so a bucket is the shortest prefix that holds no more than capacity keys.
    Its number is a one followed by the bits of the prefix.  A slot that alone holds more
    keeps a bucket of its own.  All of it is one aggregation over the non-empty slots: no
    directory is held on the driver, so no depth is too great.
    """
    prefix = F.transform(F.sequence(F.lit(0), F.lit(depth)), lambda d: F.struct(
        d.alias("d"), (F.call_function("shiftleft", F.lit(1).cast("long"), d) + F.call_function("shiftright", F.col("slot"), F.lit(depth) - d)).alias("bucket")))
    listed = slots.select("slot", "n", F.explode(prefix).alias("p")).select("slot", "n", "p.d", "p.bucket")
    fits = listed.groupBy("bucket", "d").agg(F.sum("n").alias("held")).where((F.col("held") <= capacity) | (F.col("d") == depth))
    return listed.join(fits.select("bucket"), "bucket").groupBy("slot").agg(F.min("bucket").alias("bucket"))


def dedup(docs: DataFrame, capacity: int = CAPACITY, verify: bool = True) -> DataFrame:
    """One row per row of docs: doc_id, keep_id, group_size, kept, text_sha256.

    Texts are equal when identical without blanks; null counts as empty.  Of equal texts the
    row with the most code points, then the least doc_id, stays.  A null doc_id loses every
    tie.  Rows that repeat a doc_id with the same text share their fate.  doc_id may be of any
    type that has an order.

    1. One pass over the texts writes the entries (key, digest, id, length), no texts.  A
       key is 64 bits; its leading bits are the slot of the directory.
    2. The directory is doubled until buckets fit and written as a table of slots.
    3. Entries are routed to their bucket and collapse there to one link per digest; the
       links of one key are a chain.  Partial aggregation makes a group of any size one row
       per task before it travels.  The chains are written as index files in bucket ranges,
       each bucket wholly in one file.
    4. Every entry looks up its bucket and key and walks the chain to its digest.
    5. verify: the bytes of every row of a group of two or more are compared; where they differ
       the chain is told apart by the bytes themselves.  Only rows that pass a membership
       filter of fixed size have their text shuffled.
    """
    spark = docs.sparkSession
    folder = common.scratch(spark)
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select(F.col("doc_id"), F.char_length(text).cast("long").alias("n_points"), normalised(F.col("text")).alias("norm"))
    keyed = rows.withColumn("key", F.xxhash64("norm")).withColumn("digest", F.unhex(F.sha2("norm", 256)))
    entries = common.staged(keyed.drop("norm"), f"{folder}/entries")
    total = entries.count()

    depth = max(1, math.ceil(math.log2(max(1, total) / capacity)) + 6)
    slot = F.shiftrightunsigned("key", 64 - depth)
    slots = entries.groupBy(slot.alias("slot")).agg(F.approx_count_distinct("key").alias("n"))
    where = common.staged(directory(slots, depth, capacity), f"{folder}/directory")
    first = F.min(_order()).alias("top")
    links = entries.groupBy("key", "digest").agg(F.count("*").alias("group_size"), first)
    routed = links.withColumn("slot", slot).join(where, "slot").drop("slot")
    chain = F.sort_array(F.collect_list(F.struct("digest", "group_size", F.col("top.doc_id").alias("keep_id")))).alias("chain")
    chains = routed.groupBy("bucket", "key").agg(F.sum("group_size").alias("size"), chain)
    index = common.staged(chains.repartitionByRange("bucket", "key").sortWithinPartitions("bucket", "key"), f"{folder}/index")

    met = common.meet(entries, index, "key", "size", total)
    found = met.select("doc_id", "digest", F.filter("chain", lambda c: c["digest"] == F.col("digest"))[0].alias("link"))
    found = found.select("doc_id", "link.keep_id", "link.group_size", "digest")
    if verify:
        several = index.where(F.exists("chain", lambda c: c["group_size"] > 1))
        unequal = common.staged(_unequal(rows, several), f"{folder}/unequal")
        if not unequal.isEmpty():
            found = _rechained(keyed, unequal)
    return found.select(
        "doc_id", "keep_id", "group_size",
        F.coalesce(F.col("doc_id") == F.col("keep_id"), F.lit(False)).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
    )


def _order() -> Column:
    """Least for the row that stays: most code points, a doc_id at all, the least doc_id."""
    return F.struct((-F.col("n_points")).alias("minus_points"), F.col("doc_id").isNull().alias("nameless"), F.col("doc_id"))


def _unequal(rows: DataFrame, index: DataFrame) -> DataFrame:
    """Groups whose rows' bytes are not all the same (none, short of a SHA-256 collision).

    The least and the greatest text of a group are compared; both are partial aggregates, so
    copies that meet in one task cross the network once.
    """
    texts = common.member_filter(rows.select("norm").withColumn("key", F.xxhash64("norm")), "key", index, "key")
    ends = texts.withColumn("digest", F.unhex(F.sha2("norm", 256))).groupBy("key", "digest").agg(F.min("norm").alias("low"), F.max("norm").alias("high"))
    return ends.where("low <> high").select("key", "digest")


def _rechained(keyed: DataFrame, unequal: DataFrame) -> DataFrame:
    """The grouping with the bytes themselves as the chain's key in the slots that need it."""
    marked = keyed.join(unequal.withColumn("open", F.lit(True)), ["key", "digest"], "left")
    marked = marked.withColumn("chain", F.when(F.col("open"), F.col("norm")))
    best = marked.groupBy("key", "digest", "chain").agg(F.count("*").alias("group_size"), F.min(_order()).alias("top"))
    best = best.select(F.col("key").alias("k"), F.col("digest").alias("d"), F.col("chain").alias("link"), "group_size", F.col("top.doc_id").alias("keep_id"))
    same = (F.col("key") == F.col("k")) & (F.col("digest") == F.col("d")) & F.col("chain").eqNullSafe(F.col("link"))
    return marked.join(best, same).select("doc_id", "keep_id", "group_size", "digest")
