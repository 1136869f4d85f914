"""Repeated-substring removal: anchored contexts, shard Burrows-Wheeler transforms, merge by interleave refinement."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from . import common, hashing
from .hashing import U, mix

GRAM = 32
DEPTH = 2  # symbols of a window
SOME = 1 << 17  # bytes of contexts that one merge takes, unless one gram has more
SHARD = 1 << 10  # strings of a shard: a merge takes as many shards as it has strings
LONG = 1 << 20  # bytes of a text that are hashed at once
SPLIT = 1 << 25  # bytes of a gram's contexts from which on its remainders are dealt to several tasks
_PLACE = (1 << 28) - 1


def anchors(data: np.ndarray, offsets: np.ndarray, ranges: hashing.Ranges, length: int):
    """For every anchor: row, first and last window start, anchor position (absolute), gram hash.

    A window of `length` bytes is anchored at its least gram hash (ties: the last), which only
    its own bytes decide; equal windows have equal anchors at equal distances, wherever they
    stand.  Every window belongs to exactly one anchor of its text.
    """
    empty = np.zeros(0, np.int64)
    width = length - GRAM + 1
    per = np.maximum(np.diff(offsets) - length + 1, 0)  # windows of a text
    total = len(data) - GRAM + 1
    if not per.sum():
        return empty, empty, empty, empty, np.zeros(0, U)
    at = np.arange(total)
    key = ranges(at, at + GRAM)
    hashes = key
    key = (key & ~U(_PLACE)) | (U(_PLACE) - (at & _PLACE).astype(U))
    padded = np.full(-(-total // width) * width + width, np.iinfo(np.uint64).max, U)
    padded[:total] = key
    blocks = padded.reshape(-1, width)
    ahead = np.minimum.accumulate(blocks, axis=1).ravel()
    behind = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    row = np.repeat(np.arange(len(per)), per)
    start = np.repeat(offsets[:-1] - (np.cumsum(per) - per), per) + np.arange(per.sum())
    least = np.minimum(behind[start], ahead[start + width - 1])
    new = np.ones(len(start), bool)
    new[1:] = (least[1:] != least[:-1]) | (row[1:] != row[:-1])
    first = np.flatnonzero(new)
    last = np.concatenate([first[1:], [len(start)]]) - 1
    low = (U(_PLACE) - (least[first] & U(_PLACE))).astype(np.int64)
    s0 = start[first]
    place = s0 + ((low - s0) & _PLACE)
    return row[first], s0, start[last], place, hashes[place]


class Shard:
    """Suffixes of a few strings in order, with the symbol before each: a Burrows-Wheeler transform.

    A string ends with a sentinel of its own, below every symbol and ordered by string.
    """

    def __init__(self, symbols: np.ndarray, string: np.ndarray, n_strings: int) -> None:
        count = np.bincount(string, minlength=n_strings)
        # all suffixes, sentinels first; rank 0..n-1 for sentinels
        length = count + 1
        base = np.cumsum(length) - length
        text = np.zeros(length.sum(), np.int64)
        inner = np.arange(len(symbols)) - np.repeat(np.cumsum(count) - count, count)
        body = np.repeat(base, count) + inner
        text[body] = symbols + n_strings
        stops = base + count
        text[stops] = np.arange(n_strings)
        rank, step = text, 1
        end = np.repeat(stops, length)
        longest = int(length.max(initial=1))
        while step < longest:
            after = np.minimum(np.arange(len(text)) + step, end)
            second = np.where(np.arange(len(text)) + step <= end, rank[after], -1)
            order = np.lexsort((second, rank))
            a, b = rank[order], second[order]
            fresh = np.zeros(len(text), np.int64)
            fresh[order] = np.cumsum(np.concatenate([[0], (a[1:] != a[:-1]) | (b[1:] != b[:-1])])) if len(a) else a
            rank, step = fresh, step * 2
        self.order = np.argsort(rank, kind="stable")
        first = np.zeros(len(text), bool)
        first[base] = True
        before = np.where(first, -1, np.concatenate([[0], text[:-1]]) - n_strings)[self.order]
        self.before = before  # symbol before the suffix, -1 at a string's start
        self.source = np.full(len(text), -1, np.int64)  # place of the suffix' first symbol among the input symbols
        self.source[body] = np.arange(len(symbols))
        self.source = self.source[self.order]
        self.strings = n_strings


def merge(shards: list[Shard], depth: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Shard number, place in the shard, and common prefix with the line above (up to depth), in merged order.

    Only the interleave of the shards is refined, never the suffixes: each round sends every
    line to the bucket of the symbol before it, keeping order, which settles one more symbol.
    The round in which a line first parts from the one above is their common prefix.
    """
    sizes = np.array([len(s.order) for s in shards])
    strings = np.array([s.strings for s in shards])
    before = np.concatenate([s.before for s in shards])
    heads = np.repeat(np.arange(len(shards)), strings)  # the sentinel lines stay first, by shard
    kind = np.uint16 if len(shards) < 1 << 16 else np.int64  # few shards sort by radix
    interleave = np.concatenate([heads, np.repeat(np.arange(len(shards)), sizes - strings)]).astype(kind)
    common_prefix = np.full(len(before), depth, np.int64)
    block = np.zeros(len(before), np.int64)  # lines that agree so far; sentinels part in round 1
    top = int(strings.sum())
    common_prefix[:top] = 0
    if len(before) > top:
        common_prefix[top] = 0
    for t in range(1, depth + 1):
        lines = np.empty(len(before), np.int64)
        lines[np.argsort(interleave, kind="stable")] = before
        go = np.argsort(lines, kind="stable")[top:]  # lines at a string's start lead to the sentinels, which are in place
        interleave = np.concatenate([heads.astype(kind), interleave[go]])
        symbol, origin = lines[go], block[go]
        new = np.ones(len(go), bool)
        new[1:] = (symbol[1:] != symbol[:-1]) | (origin[1:] != origin[:-1])
        parted = common_prefix[top:]
        parted[new & (parted == depth)] = t - 1
        block = np.concatenate([np.arange(top), top + np.cumsum(new) - 1])
    place = np.empty(len(before), np.int64)
    place[np.argsort(interleave, kind="stable")] = np.arange(len(before)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
    return interleave, place, common_prefix


def repeated_windows(
    data: np.ndarray, offsets: np.ndarray, lead: np.ndarray, group: np.ndarray, weight: np.ndarray, length: int, most: int = 1 << 17, shard_strings: int = SHARD, powers: hashing.Powers | None = None
) -> tuple[np.ndarray, np.ndarray]:
    """(context, window start) of every window of `length` bytes that its group of contexts holds twice or more.

    A symbol is length / DEPTH bytes wide.  A context is cut into one string of symbols for
    each remainder of the distance from its anchor (lead: the anchor's place), so a window is
    DEPTH symbols of one string, and equal windows lie in strings of one remainder.  Remainders
    are therefore independent; about `most` symbols are merged at a time, which bounds the
    memory of a group of many contexts.  weight: how often a context occurs.
    """
    width, powers = length // DEPTH, powers or hashing.Powers()
    sizes = np.diff(offsets)
    total = int(np.maximum(sizes - width + 1, 0).sum())
    rounds = min(width, max(1, -(-total // most)))
    cuts = np.linspace(0, width, rounds + 1).astype(np.int64)
    out = []
    for low, high in zip(cuts[:-1], cuts[1:], strict=True):
        symbols = _symbols(data, offsets, lead, group, width, np.arange(low, high), powers)
        out.append(_repeated_of(*symbols, int(high - low), sizes, weight, width, shard_strings))
    return np.concatenate([o[0] for o in out]), np.concatenate([o[1] for o in out])


def _symbols(data, offsets, lead, group, width, remainders, powers):
    """Symbol hashes of the strings of some remainders: hash, string (context-major), place in the context."""
    sizes = np.diff(offsets)
    low, parts = 0, []
    while low < len(sizes):
        high = max(low + 1, int(np.searchsorted(offsets, offsets[low] + (1 << 20), "right")) - 1)
        high = min(high, len(sizes))
        ranges = hashing.Ranges(data[offsets[low] : offsets[high]], powers)
        first = (remainders[None, :] + lead[low:high, None]) % width
        count = np.maximum((sizes[low:high, None] - width - first) // width + 1, 0).ravel()
        string = np.repeat(np.arange(len(count)), count)
        step = np.arange(len(string)) - np.repeat(np.cumsum(count) - count, count)
        within = first.ravel()[string] + step * width
        at = (offsets[low:high] - offsets[low])[string // len(remainders)] + within
        name = hashing.mix(group[low:high].astype(np.int64).view(U))[string // len(remainders)]
        parts.append((mix(ranges(at, at + width) ^ name), string + low * len(remainders), within))
        low = high
    return (np.concatenate(x) for x in zip(*parts, strict=True))


def _repeated_of(value, string, within, n_remainders, sizes, weight, width, shard_strings):
    """Merges the symbol strings shard by shard and reads the repeated windows off the common prefixes."""
    empty = np.zeros(0, np.int64)
    if not len(value):
        return empty, empty
    code = np.unique(value, return_inverse=True)[1]
    context = string // n_remainders
    often = np.bincount(code, weight[context])[code] >= 2
    run = often.copy()
    for d in range(1, DEPTH):
        run[:-d] &= often[d:] & (string[d:] == string[:-d])
        run[len(run) - d :] = False
    if not run.any():
        return empty, empty
    keep = np.zeros(string[-1] + 1, bool)
    keep[string[run]] = True  # other strings hold no window of symbols that all occur twice
    at = np.flatnonzero(keep[string])
    code, context, within = np.unique(code[at], return_inverse=True)[1], context[at], within[at]
    string = (np.cumsum(keep) - 1)[string[at]]
    edges = np.searchsorted(string, np.arange(0, string[-1] + 1 + shard_strings, shard_strings))
    shards = []
    for low, high in zip(edges[:-1], edges[1:], strict=True):
        own = string[low:high] - string[low]
        shards.append(Shard(code[low:high], own, int(own[-1]) + 1))
    shard, place, shared = merge(shards, DEPTH)
    lines = np.array([len(s.source) for s in shards])
    start = np.cumsum(lines) - lines
    source = np.concatenate([np.where(s.source < 0, -1, s.source + b) for s, b in zip(shards, edges, strict=False)])[start[shard] + place]
    block = np.cumsum(shared < DEPTH) - 1
    real = source >= 0
    held = np.bincount(block[real], weight[context[source[real]]], block[-1] + 1)
    whole = np.zeros(len(source), bool)
    whole[real] = (within + width * DEPTH <= sizes[context])[source[real]]
    hit = source[whole & (held[block] >= 2)]
    return context[hit], within[hit]


class _Runs:
    """Collects the symbols of some remainders of one gram batch by batch; the bytes are not kept."""

    def __init__(self, gram: int, length: int, remainders: np.ndarray, powers: hashing.Powers) -> None:
        self.gram, self.width, self.remainders, self.powers = gram, length // DEPTH, remainders, powers
        self.parts, self.sizes, self.weight, self.names, self.done = [], [], [], [], 0

    def add(self, table: pa.Table) -> None:
        data, offsets = common.utf8(table.column("bytes").combine_chunks())
        value, string, within = _symbols(data, offsets, table.column("lead").to_numpy(), table.column("gram").to_numpy(), self.width, self.remainders, self.powers)
        self.parts.append((value, string + self.done * len(self.remainders), within))
        self.sizes.append(np.diff(offsets))
        self.weight.append(table.column("n").to_numpy())
        self.names.append(table.select(["gram", "context", "extent"]))
        self.done += table.num_rows

    def found(self) -> tuple[pa.Table, np.ndarray, np.ndarray, np.ndarray]:
        value, string, within = (np.concatenate(x) for x in zip(*self.parts, strict=True))
        weight = np.concatenate(self.weight)
        context, start = _repeated_of(value, string, within, len(self.remainders), np.concatenate(self.sizes), weight, self.width, SHARD)
        return pa.concat_tables(self.names), weight, context, start


def cut_repeats(docs: DataFrame, length: int = 400, split: int = SPLIT) -> DataFrame:
    """One row per row of docs: doc_id, n_bytes, n_removed, spans (start, stop), kept (bytes).

    Removes each byte covered by a string of `length` bytes that also starts anywhere else in
    docs, the same text included; all judged on the input, overlaps joined.  Texts are UTF-8,
    null is empty, shorter texts keep everything.  Repeated rows are repeats of each other.
    length: an even number.  doc_id may be of any type.

    1. Texts are cut into anchored contexts, about one per 185 bytes; (gram, context) hashes
       are counted, and grams that occur once are done with.  A very long text is cut in
       stretches, which only makes more contexts: every window lies in exactly one.
    2. Equal contexts collapse to one, with a count; a context that occurs twice is repeated
       throughout.  The others need bytes: one copy each is fetched.
    3. Tasks own ranges of grams.  Each builds transforms of small shards of contexts, merges
       them by interleave refinement and reads repeated windows off the common prefixes.  The
       contexts of a gram that has more than `split` bytes of them go to several tasks, each
       of which takes some of the remainders (see repeated_windows) and keeps symbols, no bytes.
    4. Windows go back to all occurrences and are cut from the texts.

    Equality is decided on hashes of 128 bits or more: gram and context, or gram and two symbols.
    """
    if length % DEPTH or length < 2 * GRAM:
        raise ValueError(f"length must be a multiple of {DEPTH}, {2 * GRAM} at least")
    spark = docs.sparkSession
    folder = common.scratch(spark)
    named = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).select("doc_id", "text", *common.row_key())
    row_name = ["uid", "uid2"]

    def find(batches):
        powers = hashing.Powers()
        for piece in common.pieces(batches, "text", 1 << 19):
            whole_data, whole_offsets = common.utf8(piece.column(2))
            for first, begin, data, offsets in common.stretches(whole_data, whole_offsets, LONG, length - 1):
                ranges = hashing.Ranges(data, powers)
                row, s0, s1, place, gram = anchors(data, offsets, ranges, length)
                if not len(row):
                    continue
                whole = mix(ranges(s0, s1 + length) + (place - s0).astype(U))
                which = pa.array(row + first)
                numbers = (s0 - offsets[row] + begin, s1 - s0, place - s0)
                yield pa.RecordBatch.from_arrays(
                    [piece.column(0).take(which), piece.column(1).take(which), *(pa.array(x.astype(np.int32)) for x in numbers), pa.array(gram.view(np.int64)), pa.array(whole.view(np.int64))],
                    names=["uid", "uid2", "at", "extent", "lead", "gram", "context"],
                )

    spots = named.select("uid", "uid2", "text").mapInArrow(find, "uid long, uid2 int, at int, extent int, lead int, gram long, context long")
    spots = common.staged(spots, f"{folder}/spots")
    again = spots.groupBy("gram").agg(F.count("*").alias("c")).where("c > 1")
    again = common.staged(again, f"{folder}/again")
    twice = common.meet(common.member_filter(spots, "gram", again, "gram"), again, "gram", "c", spots.count()).drop("c")
    twice = common.staged(twice, f"{folder}/twice")
    common.remove(spark, f"{folder}/spots")
    key = ["gram", "context", "extent"]
    kinds = twice.groupBy(*key, "lead").agg(F.count("*").alias("n"), F.min(F.struct("uid", "uid2", "at")).alias("one"))
    kinds = common.staged(kinds, f"{folder}/kinds")
    mixed = kinds.groupBy("gram").agg(F.count("*").alias("kinds"), F.min("n").alias("least"), F.sum(F.col("extent") + length).alias("bytes")).where("kinds > 1 and least = 1")
    parts = F.least(F.lit(length // DEPTH), F.ceil(F.col("bytes") / split)).cast("int")
    mixed = common.staged(mixed.select("gram", "kinds", parts.alias("parts")), f"{folder}/mixed")
    wanted = common.meet(kinds, mixed, "gram", "kinds", kinds.count())
    wanted = wanted.groupBy(F.col("one.uid").alias("uid"), F.col("one.uid2").alias("uid2")).agg(
        F.collect_list(F.struct(F.col("one.at").alias("at"), "extent", "lead", "gram", "context", "n", "parts")).alias("w"))
    wanted = common.staged(wanted, f"{folder}/wanted")
    fetched = common.member_filter(named.select("uid", "uid2", "text"), "uid", wanted, "uid").dropDuplicates(row_name).join(wanted, row_name)
    bytes_of = fetched.select(F.col("text").cast("binary").alias("bytes"), F.explode("w").alias("w")).select(
        "w.gram", "w.context", "w.extent", "w.lead", "w.n", "w.parts", F.substring(F.col("bytes"), F.col("w.at") + 1, F.col("w.extent") + length).alias("bytes")
    )
    bytes_of = bytes_of.withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))

    def windows(batches):
        powers, width = hashing.Powers(), length // DEPTH

        def spans(table, weight, context, start):
            """Runs of neighbouring windows; a context that occurs twice is repeated as a whole and not listed."""
            once = weight[context] == 1
            context, start = context[once], start[once]
            order = np.lexsort((start, context))
            context, start = context[order], start[order]
            new = np.ones(len(context), bool)
            new[1:] = (context[1:] != context[:-1]) | (start[1:] != start[:-1] + 1)
            first = np.flatnonzero(new)
            last = np.concatenate([first[1:], [len(context)]])[: len(first)].astype(np.int64) - 1
            which = pa.array(context[first])
            return pa.RecordBatch.from_arrays(
                [table.column(c).take(which).combine_chunks() for c in key]
                + [pa.array(start[first].astype(np.int32)), pa.array((start[last] + length).astype(np.int32))],
                names=[*key, "start", "stop"],
            )

        def flush(table):
            data, offsets = common.utf8(table.column("bytes").combine_chunks())
            weight = table.column("n").to_numpy()
            return spans(table, weight, *repeated_windows(data, offsets, table.column("lead").to_numpy(), table.column("gram").to_numpy(), weight, length, powers=powers))

        def portions(table):
            """Cuts before a gram begins, about SOME bytes apart."""
            grams = table.column("gram").to_numpy()
            size = np.concatenate([[0], np.cumsum(table.column("extent").to_numpy() + length)])
            begins = np.concatenate([[0], np.flatnonzero(grams[1:] != grams[:-1]) + 1])
            cuts, low = [0], 0
            for k in begins[1:]:
                if size[k] - size[low] >= SOME:
                    cuts.append(int(k))
                    low = k
            return cuts, int(begins[-1])

        held, runs = None, None
        for batch in batches:
            if not batch.num_rows:
                continue
            table = pa.Table.from_batches([batch])
            cut = table.column("parts").to_numpy() > 1
            if cut.any():
                shared = table.filter(pa.array(cut))
                table = table.filter(pa.array(~cut))
                name = np.stack([shared.column("gram").to_numpy(), shared.column("part").to_numpy().astype(np.int64)])
                begins = np.concatenate([[0], np.flatnonzero((name[:, 1:] != name[:, :-1]).any(axis=0)) + 1, [shared.num_rows]])
                for low, high in zip(begins[:-1], begins[1:], strict=True):
                    gram, part, of = int(name[0, low]), int(name[1, low]), shared.column("parts")[int(low)].as_py()
                    if runs is None or runs[0] != (gram, part):
                        if runs is not None:
                            yield spans(*runs[1].found())
                        runs = (gram, part), _Runs(gram, length, np.arange(part * width // of, (part + 1) * width // of), powers)
                    runs[1].add(shared.slice(low, high - low))
                if not table.num_rows:
                    continue
            held = table if held is None else pa.concat_tables([held, table])
            cuts, last = portions(held)
            for low, high in zip(cuts, [*cuts[1:], last], strict=True):
                if low < high <= last:
                    yield flush(held.slice(low, high - low))
            held = held.slice(last)  # the last gram may go on in the next batch
        if held is not None:
            yield flush(held)
        if runs is not None:
            yield spans(*runs[1].found())

    dealt = bytes_of.repartition("gram", "part").sortWithinPartitions("gram", "part")
    found = dealt.mapInArrow(windows, "gram long, context long, extent int, start int, stop int").withColumn("n", F.lit(1).cast("long"))
    sure = kinds.where("n > 1").select(*key, F.lit(0).alias("start"), (F.col("extent") + length).alias("stop"), "n")
    runs = common.staged(found.unionByName(sure), f"{folder}/found")
    spans = common.meet(twice, runs, key, "n", twice.count())
    spans = spans.select(*row_name, F.struct((F.col("at") + F.col("start")).alias("start"), (F.col("at") + F.col("stop")).alias("stop")).alias("s"))
    cuts = common.staged(spans.groupBy(*row_name).agg(F.collect_set("s").alias("cuts")), f"{folder}/cuts")
    for name in ("again", "twice", "kinds", "mixed", "wanted", "found"):
        common.remove(spark, f"{folder}/{name}")

    def remove(batches):
        for piece in common.pieces(batches, "text"):
            data, offsets = common.utf8(piece.column(1))
            lists = piece.column(2)
            edge = lists.offsets.to_numpy()
            begin, end = (lists.values.field(c).to_numpy().astype(np.int64) for c in ("start", "stop"))
            spans, kept, removed = [], [], []
            for i in range(piece.num_rows):
                own = data[offsets[i] : offsets[i + 1]]
                a, b = begin[edge[i] : edge[i + 1]], end[edge[i] : edge[i + 1]]
                if not len(a):
                    spans.append([])
                    kept.append(own.tobytes())
                    removed.append(0)
                    continue
                order = np.argsort(a, kind="stable")
                a, b = a[order], np.maximum.accumulate(b[order])
                fresh = np.concatenate([[True], a[1:] > b[:-1]])
                a, b = a[fresh], b[np.concatenate([np.flatnonzero(fresh)[1:] - 1, [len(b) - 1]])]
                spans.append([{"start": int(x), "stop": int(y)} for x, y in zip(a, b, strict=True)])
                kept.append(b"".join(own[x:y].tobytes() for x, y in zip(np.concatenate([[0], b]), np.concatenate([a, [len(own)]]), strict=True)))
                removed.append(int((b - a).sum()))
            yield pa.RecordBatch.from_arrays(
                [piece.column(0), pa.array(np.diff(offsets)), pa.array(removed, pa.int64()), pa.array(spans, pa.list_(pa.struct([("start", pa.int32()), ("stop", pa.int32())]))), pa.array(kept, pa.binary())],
                names=["doc_id", "n_bytes", "n_removed", "spans", "kept"],
            )

    kind = docs.schema["doc_id"].dataType.simpleString()
    return named.join(cuts, row_name, "left").select("doc_id", "text", "cuts").mapInArrow(
        remove, f"doc_id {kind}, n_bytes long, n_removed long, spans array<struct<start:int,stop:int>>, kept binary"
    )
