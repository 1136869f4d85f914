"""Buckets of star rows: keyed rows, the cheapest key of a rule, and packing of buckets into tasks."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

ROW, ELEMENT = 16, 8  # bytes of a compressed row and of each value in it


def keyed(rows: DataFrame, column: str, is_list: bool) -> DataFrame:
    """A row for each bucket that a star row falls into (column `bucket`): one, or one per element of a list; none if absent."""
    value = F.explode(F.array_distinct(column)) if is_list else F.col(column)
    return rows.withColumn("bucket", value).where("bucket is not null")


def key_cost(left: DataFrame, right: DataFrame, a: str, b: str, listed: dict[str, bool]) -> int:
    """Pairs that meet if rows are keyed by a and b: products of bucket sizes, summed, without listing a pair."""
    count = lambda f, c, n: keyed(f.select(c), c, listed.get(c, False)).groupBy("bucket").agg(F.count("*").alias(n))
    both = count(left, a, "n_l").join(count(right, b, "n_r"), "bucket")
    return both.agg(F.coalesce(F.sum(F.col("n_l") * F.col("n_r")), F.lit(0)).cast("long")).head()[0]


def choose_key(left: DataFrame, right: DataFrame, columns: list[tuple[str, str]], listed: dict[str, bool]) -> int:
    """Which pair of columns lets the fewest pairs meet; the first of equals."""
    costs = [key_cost(left, right, a, b, listed) for a, b in columns]
    return costs.index(min(costs))


def loads(rows: DataFrame, column: str, lists: list[str], is_list: bool = False, target_bytes: int = 1 << 26) -> DataFrame:
    """(bucket, n_rows, bytes, parts): what a bucket weighs compressed, and the tasks it is dealt to."""
    weight = F.lit(ROW + ELEMENT * (len(rows.columns) - len(lists)))
    for c in lists:
        weight = weight + ELEMENT * F.coalesce(F.greatest(F.size(c), F.lit(0)), F.lit(0))
    own = keyed(rows.withColumn("_w", weight), column, is_list).groupBy("bucket").agg(F.count("*").alias("n_rows"), F.sum("_w").cast("long").alias("bytes"))
    return own.withColumn("parts", F.ceil(F.col("bytes") / target_bytes).cast("int"))


def pack(rows: DataFrame, column: str, lists: list[str], center: str = "center", is_list: bool = False, target_bytes: int = 1 << 26) -> DataFrame:
    """Keyed rows dealt to tasks of about target_bytes: a heavy bucket goes to several (column `part`), light ones share one.

    The other side of a combination joins on bucket and every part of it.
    """
    own = loads(rows, column, lists, is_list, target_bytes)
    total = own.agg(F.coalesce(F.sum("bytes"), F.lit(0))).head()[0]
    dealt = keyed(rows, column, is_list).join(own.select("bucket", "parts"), "bucket").withColumn("part", F.pmod(F.xxhash64(center), F.col("parts")).cast("int"))
    return dealt.drop("parts").repartition(max(1, -(-total // target_bytes)), "bucket", "part")
