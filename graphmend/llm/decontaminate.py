"""Benchmark decontamination: SimHash windows, multi-index Hamming blocks, exact checks (built-in functions only)."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame, functions as F

from . import common

WORDS, SIMILARITY = 5, 0.8
BLOCKS, BLOCK_BITS, RADIUS = 8, 8, 23  # pigeonhole: within 23 bits some block of 8 differs in 2 bits at most


def words_of(text: Column) -> Column:
    """Lower-case runs of letters and digits."""
    spaced = F.regexp_replace(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+", " ")
    return F.filter(F.split(spaced, " "), lambda w: w != "")


def shingle_hashes(words: Column, k: int = WORDS) -> Column:
    n = F.size(words)
    many = F.when(n >= k, n - k + 1).otherwise(F.least(n, F.lit(1)))
    at = F.when(many > 0, F.sequence(F.lit(1), many)).otherwise(F.array().cast("array<int>"))
    return F.transform(at, lambda i: F.xxhash64(F.array_join(F.slice(words, i, F.lit(k)), " ")))


def simhash(hashes: Column) -> Column:
    """64 bits: each the majority of that bit over the shingles, with multiplicity; a tie is 0."""
    return F.aggregate(F.sequence(F.lit(0), F.lit(63)), F.lit(0).cast("long"), lambda acc, b: acc.bitwiseOR(bit_at(hashes, b)))


def _bit(h: Column, b) -> Column:
    return F.call_function("shiftrightunsigned", h, b).bitwiseAND(F.lit(1).cast("long"))


def bit_at(hashes: Column, b: Column) -> Column:
    votes = F.aggregate(hashes, F.lit(0).cast("long"), lambda s, h: s + _bit(h, b) * 2 - 1)
    return F.when(votes > 0, F.call_function("shiftleft", F.lit(1).cast("long"), b)).otherwise(F.lit(0).cast("long"))


def weighted_jaccard(left: Column, right: Column) -> Column:
    """Of two multisets given as arrays with repeats; without repeats the intersection is one hashed pass."""
    a, b = F.array_distinct(left), F.array_distinct(right)
    plain = (F.size(a) == F.size(left)) & (F.size(b) == F.size(right))
    often = F.aggregate(
        F.array_intersect(a, b), F.lit(0).cast("long"),
        lambda s, v: s + F.least(F.size(F.filter(left, lambda x: x == v)), F.size(F.filter(right, lambda x: x == v))),
    )
    shared = F.when(plain, F.size(F.array_intersect(left, right)).cast("long")).otherwise(often)
    return F.when(F.size(left) + F.size(right) > 0, shared / (F.size(left) + F.size(right) - shared)).otherwise(F.lit(0.0))


def neighbour_masks(bits: int, radius: int) -> list[int]:
    return [sum(1 << i for i in at) for r in range(radius + 1) for at in combinations(range(bits), r)]


def window_starts(theta: float) -> Column:
    """Every start at which a window can be at theta, from the sorted hit positions at, words n, shingles m and document length.

    A window at theta holds at least theta / (1 + theta) of its own and the item's shingles
    together as hits, and no fewer than theta m.  So c hits in a row of the sorted positions
    lie within m places: the starts from which a window spans them are taken, with c for whole
    windows, and with theta m for windows that the document's end cuts short.
    """
    m, last = F.col("m"), F.col("length") - F.col("n")

    def spans(least: Column, low: Column, high: Column | None) -> Column:
        c = F.greatest(F.ceil(least - 1e-9).cast("int"), F.lit(1))
        ahead = F.slice("at", c, F.greatest(F.size("at") - c + 1, F.lit(0)))
        pairs = F.filter(F.arrays_zip(F.col("at").alias("p"), ahead.alias("q")), lambda z: z["q"].isNotNull())
        ends = F.transform(pairs, lambda z: F.struct(F.greatest(z["q"] - m + 1, low).alias("a"), (z["p"] if high is None else F.least(z["p"], high)).alias("b")))
        return F.flatten(F.transform(F.filter(ends, lambda e: e["a"] <= e["b"]), lambda e: F.sequence(e["a"], e["b"])))

    whole = spans(m * (2 * theta / (1 + theta)), F.lit(0), last)
    short = spans(m * theta, F.greatest(last + 1, F.lit(0)), None)
    return F.array_distinct(F.concat(whole, short))


def contaminated(docs: DataFrame, benchmark: DataFrame, theta: float = SIMILARITY, radius: int = RADIUS) -> DataFrame:
    """Rows (doc_id, item_id, n_windows, similarity): documents with a window of an item's size whose similarity to it is theta or more.

    Similarity: weighted Jaccard of five-word shingles, words being lower-case runs of letters
    and digits.  A window has as many words as the item (fewer at the document's end) and may
    start at any word; windows with too few hits to reach theta are not built.  An item or
    text of one to four words counts as one shingle.  Items without words match nothing; null
    texts are empty, rows with a null doc_id are not reported.  A doc_id with several texts
    has the windows of all of them; repeated rows count once.  n_windows counts the windows
    found, similarity is the largest.
    """
    found = _found(docs, benchmark, theta, radius)
    return found.where("doc_id is not null").groupBy("doc_id", "item_id").agg(F.count("*").alias("n_windows"), F.max("similarity").alias("similarity"))


def _found(docs: DataFrame, benchmark: DataFrame, theta: float, radius: int) -> DataFrame:
    """(uid, uid2, doc_id, start, item_id, similarity) of every window that reaches theta.

    1. The shingles of all items are one set, which does not tell items apart: a shingle only
       knows the item sizes it occurs in.  Documents stream past a bitmap of fixed size, then
       the exact set.  Wherever enough hits for some size lie close together, every window of
       that size over them is cut in a second scan of the documents concerned.
    2. Each distinct window and each item has a 64-bit SimHash.  Windows find their items by
       the blocks alone: an item is listed under every value within radius // BLOCKS bits of
       each of its blocks, so no pair within the radius is missed; the whole distance is then
       tested.
    3. What is left is checked by the exact similarity.
    """
    spark = docs.sparkSession
    folder = common.scratch(spark)
    items = benchmark.select("item_id", words_of(F.col("text")).alias("item_words")).where(F.size("item_words") > 0)
    items = items.withColumn("item_hashes", shingle_hashes(F.col("item_words"))).select("item_id", "item_hashes", F.size("item_words").alias("n"))
    items = common.staged(items.withColumn("item_print", simhash(F.col("item_hashes"))), f"{folder}/items")
    seeds = items.select("n", F.least(F.col("n"), F.lit(WORDS)).alias("k"), F.explode("item_hashes").alias("shingle"))
    seeds = common.staged(seeds.groupBy("shingle", "k").agg(F.collect_set("n").alias("sizes")), f"{folder}/seeds")
    lengths = sorted(r["k"] for r in seeds.select("k").distinct().collect())  # 1 to 5

    texts = docs.select(*common.row_key(), "doc_id", "text")
    worded = texts.select("uid", "uid2", words_of(F.col("text")).alias("words"))
    hits = None
    for k in lengths:  # 5, and below it one pass for each short length that some item has
        many = F.greatest(F.size("words") - (k - 1), F.lit(0))
        parts = [F.slice("words", j + 1, many) for j in range(k)]
        rows = worded.where(F.size("words") >= k).select("uid", "uid2", F.size("words").alias("length"), F.posexplode(F.arrays_zip(*parts)).alias("pos", "gram"))
        rows = rows.select("uid", "uid2", "length", "pos", F.xxhash64(F.concat_ws(" ", *[F.col("gram").getField(str(j)) for j in range(k)])).alias("shingle"))
        own = seeds.where(F.col("k") == k).select("shingle", "sizes")
        met = common.member_filter(rows, "shingle", own, "shingle").join(own, "shingle")
        met = met.select("uid", "uid2", "length", "pos", F.explode("sizes").alias("n")).withColumn("m", F.col("n") - (k - 1))
        hits = met if hits is None else hits.unionByName(met)
    if hits is None:
        nothing = texts.where("false").select("uid", "uid2", "doc_id", F.lit(0).alias("start"))
        return nothing.select("*", F.lit(None).cast(items.schema["item_id"].dataType).alias("item_id"), F.lit(0.0).alias("similarity"))
    places = hits.groupBy("uid", "uid2", "length", "n", "m").agg(F.array_sort(F.collect_set("pos")).alias("at"))
    places = places.select("uid", "uid2", "n", window_starts(theta).alias("starts")).where(F.size("starts") > 0)
    places = common.staged(places.groupBy("uid", "uid2").agg(F.collect_list(F.struct("n", "starts")).alias("found")), f"{folder}/places")

    held = common.member_filter(texts, "uid", places, "uid").join(places, ["uid", "uid2"])
    held = held.select("uid", "uid2", "doc_id", words_of(F.col("text")).alias("words"), F.explode("found").alias("f")).select("uid", "uid2", "doc_id", "words", "f.n", F.explode("f.starts").alias("start"))
    cut = held.select("uid", "uid2", "doc_id", "start", "n", F.slice("words", F.col("start") + 1, F.col("n")).alias("window"))
    cut = common.staged(cut.withColumn("w", F.xxhash64("window")).withColumn("w2", F.hash("window")).dropDuplicates(["uid", "uid2", "start", "n"]), f"{folder}/windows")
    name = ["n", "w", "w2"]
    kinds = cut.groupBy(*name).agg(F.count("*").alias("copies"), F.any_value("window").alias("window"))
    spread = int(spark.conf.get("spark.sql.shuffle.partitions"))
    kinds = kinds.repartition(spread, *name)  # few bytes, much work: no merging of partitions by size
    kinds = kinds.withColumn("hashes", shingle_hashes(F.col("window"))).drop("window")
    kinds = common.staged(kinds.withColumn("print", simhash(F.col("hashes"))), f"{folder}/prints")

    block = lambda c: F.explode(F.transform(F.sequence(F.lit(0), F.lit(BLOCKS - 1)), lambda b: F.struct(
        b.alias("block"), F.call_function("shiftrightunsigned", c, b * BLOCK_BITS).bitwiseAND(F.lit((1 << BLOCK_BITS) - 1).cast("long")).alias("value"))))
    masks = F.array(*[F.lit(m).cast("long") for m in neighbour_masks(BLOCK_BITS, radius // BLOCKS)])
    near = items.select("item_id", "n", "item_print", block(F.col("item_print")).alias("b"))
    near = near.select("item_id", "n", "item_print", "b.block", F.explode(F.transform(masks, lambda m: F.col("b.value").bitwiseXOR(m))).alias("value"))
    listed = kinds.select(*name, "print", block(F.col("print")).alias("b")).select(*name, "print", "b.block", "b.value")
    close = listed.join(near, ["n", "block", "value"]).where(F.bit_count(F.col("print").bitwiseXOR(F.col("item_print"))) <= radius).select(*name, "item_id").distinct()
    both = close.join(kinds, name).join(items.select("item_id", "n", "item_hashes"), ["item_id", "n"])
    both = both.withColumn("similarity", weighted_jaccard(F.col("hashes"), F.col("item_hashes"))).where(F.col("similarity") >= theta)
    sure = common.staged(both.groupBy(*name, "copies", "item_id").agg(F.max("similarity").alias("similarity")), f"{folder}/sure")
    return common.meet(cut.drop("window"), sure, name, "copies", cut.count()).select("uid", "uid2", "doc_id", "start", "item_id", "similarity")


def decontaminate(docs: DataFrame, benchmark: DataFrame, theta: float = SIMILARITY) -> DataFrame:
    """docs without the rows whose own text has a contaminated window; all columns stay, a null doc_id is judged like any other."""
    bad = _found(docs, benchmark, theta, RADIUS).select(F.col("uid").alias("_bad"), F.col("uid2").alias("_bad2")).distinct()
    uid, uid2 = common.row_key()
    return docs.join(bad, (uid == F.col("_bad")) & (uid2 == F.col("_bad2")), "left_anti")
