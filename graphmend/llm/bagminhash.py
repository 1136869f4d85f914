"""Near-duplicate detection: BagMinHash signatures, banding, exact weighted-Jaccard checks."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from . import common, hashing
from .hashing import U, mix

BANDS, ROWS = 20, 4  # a pair at similarity 0.8 meets in no band with probability 2.6e-5
WORDS, SIMILARITY = 5, 0.8
BLOCK = 500  # members of a bucket that a task holds at once, on either side


def _uniform(seed: np.ndarray) -> np.ndarray:
    return ((mix(seed) >> U(11)).astype(np.float64) + 0.5) * 2.0**-53


def signatures(values: np.ndarray, rows: np.ndarray, counts: np.ndarray, n_rows: int, size: int) -> np.ndarray:
    """BagMinHash signatures (n_rows, size) of weighted sets given as (row, value, whole weight).

    Each value owns independent Poisson processes over the weight ranges [0,1), [1,2), [2,4),
    [4,8) ...; a process' points come in the order of their times, each with a component and a
    place in the range, whose leading bits are the successive halvings of the range.  A point
    counts if its place lies below the weight, so ranges wholly below it need no halving.
    A component is the least time of its points; a process ends once its time exceeds the
    row's largest component.  Two rows agree in a component with the probability of their
    weighted Jaccard similarity.
    """
    level = np.zeros(len(counts), np.int64)
    big = counts > 1
    level[big] = np.floor(np.log2(counts[big] - 0.5)).astype(np.int64) + 1  # last range that reaches below the weight
    per = level + 1
    owner = np.repeat(np.arange(len(values)), per)
    k = np.arange(len(owner)) - np.repeat(np.cumsum(per) - per, per)
    start = np.where(k == 0, 0.0, 2.0 ** (k - 1))
    length = np.where(k == 0, 1.0, start)
    seed = mix(values[owner] + mix(k.astype(U) + U(0x51ED270B)))
    row, limit = rows[owner], counts[owner].astype(np.float64)
    time = np.zeros(len(owner))
    best = np.full(n_rows * size, np.inf)
    step = 0
    with np.errstate(over="ignore"):
        while len(seed):
            step += 1
            s = seed + U(step) * U(0xA0761D6478BD642F)
            time = time - np.log(_uniform(s)) / length
            draw = mix(s ^ U(0xE7037ED1A0B428DB))
            component = (draw % U(size)).astype(np.int64)
            place = start + length * _uniform(draw)
            hit = place < limit
            np.minimum.at(best, row[hit] * size + component[hit], time[hit])
            top = best.reshape(n_rows, size).max(axis=1)
            alive = time < top[row]
            seed, time, row, start, length, limit = (x[alive] for x in (seed, time, row, start, length, limit))
    return best.reshape(n_rows, size)


def _profile(docs: DataFrame, bands: int, rows: int) -> DataFrame:
    """doc_id, mark (hash of the text), n (shingles), two sums that tell shingle multisets apart, and the band keys."""
    size = bands * rows

    def run(batches):
        powers = hashing.Powers()
        for piece in common.pieces(batches, "text", 1 << 19):
            data, offsets = common.utf8(piece.column(2))
            n_rows = len(offsets) - 1
            value, row = hashing.shingles(data, offsets, powers, WORDS)
            value, row, count = hashing.counted(value, row)
            best = signatures(value, row, count, n_rows, size)
            n = np.bincount(row, count, n_rows).astype(np.int64)
            sums = []
            with np.errstate(over="ignore"):
                for salt in (0x2545F4914F6CDD1D, 0x9FB21C651E98DF25):
                    total = np.zeros(n_rows, U)
                    np.add.at(total, row, mix(value ^ U(salt)) * count.astype(U))
                    sums.append(total.view(np.int64))
                bits = best.view(U).reshape(n_rows, bands, rows)
                keys = np.broadcast_to(mix(np.arange(1, bands + 1, dtype=U)), (n_rows, bands)).copy()
                for j in range(rows):
                    keys = mix(keys * U(0x9E3779B97F4A7C15) + bits[:, :, j])
            full = n > 0
            yield pa.RecordBatch.from_arrays(
                [
                    piece.column(0), piece.column(1), pa.array(n), pa.array(sums[0]), pa.array(sums[1]),
                    common.string_lists(keys[full].view(np.int64).ravel(), np.where(full, bands, 0), pa.int64()),
                ],
                names=["doc_id", "mark", "n", "sum_a", "sum_b", "bands"],
            )

    kind = docs.schema["doc_id"].dataType.simpleString()
    schema = f"doc_id {kind}, mark long, n long, sum_a long, sum_b long, bands array<long>"
    return docs.select("doc_id", F.xxhash64("text").alias("mark"), "text").mapInArrow(run, schema)


def _texts(docs: DataFrame, nodes: DataFrame, ids: DataFrame) -> DataFrame:
    """(node, text) of the nodes whose numbers are in ids (column node): the text of the row that stands for the node."""
    own = nodes.join(ids, "node", "left_semi").select("node", "doc_id", "mark")
    rows = docs.select("doc_id", F.xxhash64("text").alias("mark"), "text").where("doc_id is not null")
    return common.member_filter(rows, "mark", own, "mark").join(own, ["doc_id", "mark"]).select("node", "text").dropDuplicates(["node"])


def _similar(pairs: DataFrame, docs: DataFrame, nodes: DataFrame, theta: float) -> DataFrame:
    """The pairs (a, b) of nodes whose weighted Jaccard similarity is theta or more, from the whole texts."""
    left = _texts(docs, nodes, pairs.select(F.col("a").alias("node")).distinct())
    right = _texts(docs, nodes, pairs.select(F.col("b").alias("node")).distinct())
    left = left.select(F.col("node").alias("a"), F.col("text").alias("text_a"))
    right = right.select(F.col("node").alias("b"), F.col("text").alias("text_b"))
    both = pairs.select("a", "b").join(right, "b").join(left, "a").select("a", "b", "text_a", "text_b")

    def run(batches):
        powers = hashing.Powers()
        for piece in common.pieces(batches, "text_a", 1 << 18):
            sides = []
            for k in (2, 3):
                data, offsets = common.utf8(piece.column(k))
                value, row = hashing.shingles(data, offsets, powers, WORDS)
                sides.append((value, row))
            n = piece.num_rows
            value = np.concatenate([sides[0][0], sides[1][0]])
            row = np.concatenate([sides[0][1] * 2, sides[1][1] * 2 + 1])
            v, r, c = hashing.counted(value, row)
            order = np.lexsort((r, v, r >> 1))
            v, r, c = v[order], r[order], c[order]
            same = (v[1:] == v[:-1]) & (r[1:] >> 1 == r[:-1] >> 1)
            shared = np.bincount(r[1:][same] >> 1, np.minimum(c[1:], c[:-1])[same], n)
            total = np.bincount(r >> 1, c, n)
            similarity = np.divide(shared, total - shared, out=np.zeros(n), where=total > shared)
            good = similarity >= theta - 1e-12
            yield pa.RecordBatch.from_arrays(
                [piece.column(0).filter(pa.array(good)), piece.column(1).filter(pa.array(good)), pa.array(similarity[good])],
                names=["a", "b", "similarity"],
            )

    return both.mapInArrow(run, "a long, b long, similarity double")


def near_dedup(docs: DataFrame, theta: float = SIMILARITY, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """One row per row of docs: doc_id, class_id (least doc_id of its class), n_shingles, kept, text_hash.

    A class is a connected component of the pairs at similarity theta or more, by multisets of
    five-word shingles (words: runs of bytes that are not ASCII white space).  Texts of one to
    four words are one shingle.  Texts without words (null, empty, blank) join no class.  Only
    the least doc_id of a class is kept; rows that repeat it share its fate.  A null doc_id
    joins no class and stays.  Classes are of texts: a doc_id with several texts has a row,
    and a class, for each of them (text_hash tells them apart).  doc_id may be of any type
    that has an order.

    Texts with one shingle multiset collapse to one node before banding.  Within a band,
    members meet the least of them, not each other; what then remains apart in a bucket is
    compared in blocks, so that no link found by a band is lost.  Keys of very many members
    meet their one partner row by broadcast (common.meet).
    """
    spark = docs.sparkSession
    folder = common.scratch(spark)
    docs = docs.select("doc_id", "text")
    profile = common.staged(_profile(docs, bands, rows), f"{folder}/profile")
    identity = ["n", "sum_a", "sum_b"]
    heads = profile.where("n > 0 and doc_id is not null").groupBy(*identity).agg(F.min(F.struct("doc_id", "mark")).alias("h"), F.any_value("bands").alias("bands"), F.count("*").alias("copies"))
    heads = common.staged(heads.select(*identity, "h.doc_id", "h.mark", "bands", "copies"), f"{folder}/heads")
    nodes = common.staged(heads.withColumn("node", F.monotonically_increasing_id()), f"{folder}/nodes")
    common.remove(spark, f"{folder}/heads")
    members = common.staged(nodes.select("node", "n", F.explode("bands").alias("key")), f"{folder}/members")
    pivots = members.groupBy("key").agg(F.count("*").alias("c"), F.min(F.struct(F.col("node").alias("pivot"), F.col("n").alias("n_b"))).alias("p")).where("c > 1")
    pivots = common.staged(pivots.select("key", "c", "p.pivot", "p.n_b"), f"{folder}/pivots")
    members = common.staged(common.meet(members, pivots, "key", "c", members.count()), f"{folder}/crowded")
    common.remove(spark, f"{folder}/members")

    pairs = members.where("node <> pivot").where(f"least(n, n_b) >= {theta!r} * greatest(n, n_b)")
    pairs = common.staged(pairs.select(F.col("pivot").alias("a"), F.col("node").alias("b")).distinct(), f"{folder}/pairs")
    links = common.staged(_similar(pairs, docs, nodes, theta), f"{folder}/star")
    # members of one component of the star's links need not meet again
    near = common.components(links, f"{folder}/near").select(F.col("node").alias("near"), "root")
    placed = members.join(near, members["node"] == near["near"], "left").select("key", "node", "n", F.coalesce("root", "node").alias("root"))
    sizes = placed.groupBy("key", "root").agg(F.count("*").alias("c")).groupBy("key").agg(F.count("*").alias("roots"), F.sum("c").alias("total"), F.max(F.struct("c", "root")).alias("most"))
    apart = sizes.where("roots > 1").select("key", "total", F.col("most.c").alias("most"), F.col("most.root").alias("main"))
    apart = common.staged(apart, f"{folder}/apart")
    placed = common.staged(common.meet(placed, apart, "key", "total", members.count()), f"{folder}/placed")  # buckets of one root are settled for good
    links = links.unionByName(common.staged(_across(placed, docs, nodes, theta), f"{folder}/across"))
    roots = common.components(links, f"{folder}/all")
    joined = nodes.join(roots.withColumnRenamed("node", "at"), F.col("node") == F.col("at"), "left").select(*identity, "copies", "doc_id", F.coalesce("root", "node").alias("root"))
    least = joined.groupBy("root").agg(F.min("doc_id").alias("class_id"))
    classes = common.staged(joined.drop("doc_id").join(least, "root").drop("root"), f"{folder}/classes")
    for name in ("crowded", "pivots", "pairs", "star", "near", "apart", "placed", "across", "all"):
        common.remove(spark, f"{folder}/{name}")
    named = profile.where("n > 0 and doc_id is not null").select("doc_id", "mark", *identity)
    out = common.meet(named, classes, identity, "copies", named.count()).select("doc_id", "class_id", "n", "mark")
    alone = profile.where("n = 0 or doc_id is null").select("doc_id", F.col("doc_id").alias("class_id"), "n", "mark")
    return out.unionByName(alone).select(
        "doc_id", "class_id", F.col("n").alias("n_shingles"), F.coalesce(F.col("class_id") == F.col("doc_id"), F.lit(True)).alias("kept"), F.col("mark").alias("text_hash")
    )


def _across(placed: DataFrame, docs: DataFrame, nodes: DataFrame, theta: float) -> DataFrame:
    """Similar pairs that join all components of one bucket that any pair joins, every such pair compared.

    Members outside a bucket's largest component meet all its members, in blocks of bounded
    size: a block's texts are cut into shingles once, and a member is compared with the whole
    block by one pass over its shingle codes.  Of a block's links only a spanning forest of its
    components is listed: the others join what these join.  A pair that shares several bands is
    compared in the first.
    """
    wanted = placed.select("node").distinct()
    whole = _texts(docs, nodes, wanted).join(nodes.select("node", "bands"), "node")
    cut = placed.withColumn("few", F.ceil((F.col("total") - F.col("most")) / BLOCK).cast("int")).withColumn("many", F.ceil(F.col("total") / BLOCK).cast("int"))
    slot = lambda n, salt: F.pmod(F.xxhash64("node", F.lit(salt)), F.col(n)).cast("int")
    spread = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    first = cut.where("root <> main").withColumn("i", slot("few", 1)).withColumn("j", spread("many")).withColumn("side", F.lit(0))
    second = cut.withColumn("j", slot("many", 2)).withColumn("i", spread("few")).withColumn("side", F.lit(1))
    columns = ["key", "i", "j", "side", "node", "root", "main"]
    rows = first.select(*columns).unionByName(second.select(*columns))
    rows = rows.join(whole, "node").select(*columns, "bands", "text")
    dealt = rows.repartition("key", "i", "j").sortWithinPartitions("key", "i", "j", "side")

    def run(batches):
        powers, held = hashing.Powers(), None
        for batch in batches:
            if not batch.num_rows:
                continue
            one = pa.Table.from_batches([batch])
            held = one if held is None else pa.concat_tables([held, one])
            name = np.stack([held.column(c).to_numpy().astype(np.int64) for c in ("key", "i", "j")])
            begins = np.concatenate([[0], np.flatnonzero((name[:, 1:] != name[:, :-1]).any(axis=0)) + 1])
            for low, high in zip(begins[:-1], begins[1:], strict=True):
                yield from _block_links(held.slice(low, high - low), powers, theta)
            held = held.slice(begins[-1])  # the last block may go on in the next batch
        if held is not None:
            yield from _block_links(held, powers, theta)

    return dealt.mapInArrow(run, "a long, b long, similarity double").distinct()


def _block_links(block: pa.Table, powers: hashing.Powers, theta: float):
    side, doc, root, main, key = (block.column(c).to_numpy() for c in ("side", "node", "root", "main", "key"))
    if not (side == 0).any() or not (side == 1).any():
        return
    values, rows, counts, done = [], [], [], 0
    for piece in common.pieces(block.combine_chunks().to_batches(), "text", 1 << 19):
        data, offsets = common.utf8(piece.column("text"))
        value, row = hashing.shingles(data, offsets, powers, WORDS)
        value, row, count = hashing.counted(value, row)
        values.append(value)
        rows.append(row + done)
        counts.append(count)
        done += piece.num_rows
    count, row = np.concatenate(counts), np.concatenate(rows)
    kinds, code = np.unique(np.concatenate(values), return_inverse=True)
    begin = np.searchsorted(row, np.arange(done + 1))
    total = np.bincount(row, count, done)
    bands = block.column("bands").combine_chunks().flatten().to_numpy().reshape(done, -1)
    second = np.flatnonzero(side == 1)
    low = begin[second[0]]  # entries of the second side come last
    weight = np.zeros(len(kinds))
    _, part = np.unique(root, return_inverse=True)  # parts of the block that are known to be joined
    out = []
    for x in np.flatnonzero(side == 0):
        open_ = (part[second] != part[x]) & ((root[second] == main[x]) | (doc[second] > doc[x]))
        if not open_.any():
            continue
        own = slice(begin[x], begin[x + 1])
        weight[code[own]] = count[own]
        shared = np.add.reduceat(np.minimum(weight[code[low:]], count[low:]), begin[second] - low)
        weight[code[own]] = 0
        similarity = shared / (total[x] + total[second] - shared)
        for k in np.flatnonzero((similarity >= theta - 1e-12) & open_):
            y = second[k]
            if part[x] == part[y]:
                continue
            same = bands[x] == bands[y]
            if bands[x][same.argmax()] == key[x]:
                out.append((min(doc[x], doc[y]), max(doc[x], doc[y]), float(similarity[k])))
                part[part == part[y]] = part[x]
    if out:
        a, b, s = zip(*out, strict=True)
        yield pa.RecordBatch.from_arrays([pa.array(np.array(a)), pa.array(np.array(b)), pa.array(np.array(s))], names=["a", "b", "similarity"])
