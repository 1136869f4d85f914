"""Language identification: script ranges, per-word n-gram scores, Viterbi spans."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame, functions as F

from . import common, hashing
from .hashing import U

BUCKETS = 1 << 15
SIZES = (2, 3, 4)  # bytes of an n-gram inside a word with one mark at either end
LEADS = (1.0, 1.5, 2.0, 3.0, 4.0)
SWITCH = 6.0  # nats that a change of language costs
CHUNK = 64
#: First bytes of the UTF-8 letters of a script.
SCRIPTS = {
    "latin": [*range(0x41, 0x5B), *range(0x61, 0x7B), *range(0xC3, 0xCA)], "greek": [0xCD, 0xCE, 0xCF],
    "cyrillic": [*range(0xD0, 0xD5)], "hebrew": [0xD6, 0xD7], "arabic": [*range(0xD8, 0xDC)], "indic": [0xE0],
    "han_kana": [*range(0xE3, 0xEA)], "hangul": [*range(0xEA, 0xEE)],
}
N_SCRIPTS = len(SCRIPTS) + 1  # the last one: anything else


def _script_table() -> np.ndarray:
    out = np.full(256, N_SCRIPTS - 1, np.int64)
    for i, lead in enumerate(SCRIPTS.values()):
        out[lead] = i
    return out


def _marked(data: np.ndarray, start: np.ndarray, stop: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The words end to end, ASCII capitals folded, each between two zero bytes; and where each begins."""
    n = stop - start
    begin = np.concatenate([[0], np.cumsum(n + 2)])
    out = np.zeros(begin[-1], np.uint8)
    at = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
    chars = data[np.repeat(start, n) + at]
    out[np.repeat(begin[:-1] + 1, n) + at] = np.where((chars >= 65) & (chars <= 90), chars + 32, chars)
    return out, begin


def _grams(marked: np.ndarray, begin: np.ndarray):
    """Word and bucket of every n-gram, one size at a time."""
    n = np.diff(begin)
    word = np.repeat(np.arange(len(n)), n)
    left = begin[1:][word] - np.arange(len(marked))
    wide = marked.astype(np.uint32)
    for size in SIZES:
        ok = np.flatnonzero(left >= size)
        code = np.full(len(ok), size, np.uint32)
        with np.errstate(over="ignore"):
            for j in range(size):
                code = code * np.uint32(0x01000193) + wide[ok + j]
            code ^= code >> np.uint32(15)
            code = code * np.uint32(0x2C1B3C6D)
        yield word[ok], (code >> np.uint32(17)).astype(np.int64)


def _word_script(data: np.ndarray, start: np.ndarray, stop: np.ndarray, table: np.ndarray) -> np.ndarray:
    """Script of a word's first letter byte; words without one are of the last script."""
    kinds = table[data]
    place = np.where(kinds < N_SCRIPTS - 1, np.arange(len(data)), len(data))
    following = np.minimum.accumulate(place[::-1])[::-1] if len(data) else place
    first = following[start]
    return np.where(first < stop, kinds[np.minimum(first, len(data) - 1)], N_SCRIPTS - 1)


def viterbi(score: np.ndarray, row: np.ndarray, penalty: float) -> np.ndarray:
    """Best state of every word: maximal sum of scores minus penalty per change, each row by itself.

    Words are cut in chunks; the max-plus transfer of all chunks advances one word at a time
    for all of them together, chunks are then chained, and a forward and a backward pass give
    each word its best total over paths through each state.
    """
    n, states = score.shape
    if not n:
        return np.zeros(0, np.int64)
    rows, first, count = np.unique(row, return_index=True, return_counts=True)
    chunks = -(-count // CHUNK)
    of = np.repeat(np.arange(len(rows)), chunks)
    within = np.arange(len(of)) - np.repeat(np.cumsum(chunks) - chunks, chunks)
    begin = first[of] + within * CHUNK
    size = np.minimum(count[of] - within * CHUNK, CHUNK)
    order = np.argsort(-size, kind="stable")
    live = np.searchsorted(-size[order], -np.arange(CHUNK), "left")  # chunks with more than t words

    def sweep(step_at, initial):
        """Totals after each word, from initial totals before the chunk, in the given direction."""
        out, now = np.empty((n, states)), initial.copy()
        for t in range(CHUNK):
            c = order[: live[t]]
            if not len(c):
                break
            at = step_at(c, t)
            now[c] = np.maximum(now[c], now[c].max(axis=1, keepdims=True) - penalty) + score[at]
            out[at] = now[c]
        return out

    def carried(step_at, links):
        """Totals that enter every chunk; links: per row depth, the chunks at that depth in walking order."""
        transfer = np.full((len(of), states, states), -np.inf)
        transfer[:, np.arange(states), np.arange(states)] = 0.0
        for t in range(CHUNK):
            c = order[: live[t]]
            if not len(c):
                break
            m = transfer[c]
            transfer[c] = np.maximum(m, m.max(axis=2, keepdims=True) - penalty) + score[step_at(c, t)][:, None, :]
        enter = np.zeros((len(of), states))
        for now, after in links:
            if not len(now):
                continue
            enter[after] = (enter[now][:, :, None] + transfer[now]).max(axis=1)
            enter[after] -= enter[after].max(axis=1, keepdims=True)
        return enter

    last = (np.cumsum(chunks) - 1)[of]
    index = np.arange(len(of))
    deepest = int(chunks.max())
    by_depth = np.argsort(within, kind="stable")
    cuts = np.searchsorted(within[by_depth], np.arange(deepest + 1))
    depth = lambda d: by_depth[cuts[d] : cuts[d + 1]]
    forward_links = [((x := depth(d))[x < last[x]], x[x < last[x]] + 1) for d in range(deepest - 1)]
    from_end = last - index
    by_end = np.argsort(from_end, kind="stable")
    ends = np.searchsorted(from_end[by_end], np.arange(deepest + 1))
    backward_links = []
    for d in range(deepest - 1):
        x = by_end[ends[d] : ends[d + 1]]
        x = x[within[x] > 0]
        backward_links.append((x, x - 1))
    ahead = lambda c, t: begin[c] + t
    back = lambda c, t: begin[c] + size[c] - 1 - t
    total = sweep(ahead, carried(ahead, forward_links)) + sweep(back, carried(back, backward_links)) - score
    return total.argmax(axis=1)


class Model:
    """Log probabilities of n-gram buckets and allowed scripts, by language; lead: how much a byte of the first span counts."""

    def __init__(self, languages: list[str], logs: np.ndarray, scripts: np.ndarray, lead: float = 1.0) -> None:
        self.languages, self.logs, self.scripts, self.lead = languages, logs, scripts, lead

    def words(self, data, offsets, table):
        start, stop, row = hashing.word_bounds(data, offsets)
        if not len(start):
            return start, stop, row, np.zeros((0, len(self.languages))), np.zeros(0, np.int64)
        marked, begin = _marked(data, start, stop)
        score = np.zeros((len(start), len(self.languages)))
        for word, bucket in _grams(marked, begin):
            values = self.logs[bucket]
            for k in range(len(self.languages)):
                score[:, k] += np.bincount(word, values[:, k], len(start))
        script = _word_script(data, start, stop, table)
        score += np.where(self.scripts[:, script].T, 0.0, -50.0) * (script != N_SCRIPTS - 1)[:, None]
        score[script == N_SCRIPTS - 1] = 0.0
        return start, stop, row, score, script


def train(docs: DataFrame, rows: Column, per_language: int = 3_000) -> Model:
    """Counts over a sample of the rows that `rows` admits, about per_language texts of each language.

    A text is taken by the hash of its doc_id, at a rate that gives per_language texts in
    expectation: this bounded sample is the documented limit of training.
    """
    admitted = docs.where(rows & F.col("lang").isNotNull())
    sizes = {r["lang"]: r["n"] for r in admitted.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    languages = sorted(sizes)
    if not languages:
        return Model([], np.zeros((BUCKETS, 0)), np.zeros((0, N_SCRIPTS), bool))
    share = F.pmod(F.xxhash64(F.lit("language sample"), F.col("doc_id")), F.lit(1_000_000))
    taken = None
    for i, lang in enumerate(languages):
        keep = (F.col("lang") == lang) & (share < max(1, int(1e6 * min(1.0, per_language / sizes[lang]))))
        taken = F.when(keep, F.lit(i)) if taken is None else taken.when(keep, F.lit(i))
    sample = admitted.select(taken.alias("k"), "text").where("k is not null and text is not null")

    def count(batches):
        table = _script_table()
        grams = np.zeros((len(languages), BUCKETS), np.int64)
        scripts = np.zeros((len(languages), N_SCRIPTS), np.int64)
        for piece in common.pieces(batches, "text"):
            data, offsets = common.utf8(piece.column(1))
            start, stop, row = hashing.word_bounds(data, offsets)
            if not len(start):
                continue
            language = piece.column(0).to_numpy(zero_copy_only=False)[row]
            np.add.at(scripts, (language, _word_script(data, start, stop, table)), 1)
            for word, bucket in _grams(*_marked(data, start, stop)):
                grams += np.bincount(language[word] * BUCKETS + bucket, minlength=grams.size).reshape(grams.shape)
        where = np.argwhere(grams)
        if len(where):
            yield pa.RecordBatch.from_arrays([pa.array(where[:, 0]), pa.array(where[:, 1]), pa.array(grams[tuple(where.T)])], names=["k", "bucket", "n"])
        where = np.argwhere(scripts)
        if len(where):
            yield pa.RecordBatch.from_arrays([pa.array(where[:, 0]), pa.array(-1 - where[:, 1]), pa.array(scripts[tuple(where.T)])], names=["k", "bucket", "n"])

    counts = sample.mapInArrow(count, "k long, bucket long, n long").groupBy("k", "bucket").agg(F.sum("n").alias("n")).toArrow().to_pandas()
    grams, scripts = np.zeros((BUCKETS, len(languages))), np.zeros((len(languages), N_SCRIPTS))
    real = counts["bucket"] >= 0
    grams[counts["bucket"][real], counts["k"][real]] = counts["n"][real]
    scripts[counts["k"][~real], -1 - counts["bucket"][~real]] = counts["n"][~real]
    logs = np.log((grams + 0.5) / (grams.sum(axis=0) + 0.5 * BUCKETS))
    allowed = scripts >= 0.001 * np.maximum(1, scripts[:, :-1].sum(axis=1, keepdims=True))
    model = Model(languages, logs - logs.max(axis=1, keepdims=True), allowed)
    model.lead = _lead(sample.where(F.pmod(F.xxhash64("text"), F.lit(4)) == 0), model)
    return model


def _lead(sample: DataFrame, model: Model) -> float:
    """The weight of the first span, of LEADS, that names most of a quarter of the sample rightly (ties: the least)."""
    shared = common.Shared(sample.sparkSession, model)

    def right(batches):
        m, table = shared.value, _script_table()
        hits = np.zeros(len(LEADS), np.int64)
        for piece in common.pieces(batches, "text", 1 << 19):
            start, stop, row, score, script = m.words(*common.utf8(piece.column(1)), table)
            if len(start):
                state = viterbi(score, row, SWITCH)
                truth = piece.column(0).to_numpy(zero_copy_only=False)
                for i, lead in enumerate(LEADS):
                    hits[i] += (_masses(state, row, start, stop, script, piece.num_rows, len(m.languages), lead).argmax(axis=1) == truth).sum()
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(LEADS))), pa.array(hits)], names=["i", "hits"])

    hits = {r["i"]: r["hits"] for r in sample.mapInArrow(right, "i long, hits long").groupBy("i").agg(F.sum("hits").alias("hits")).collect()}
    return LEADS[max(range(len(LEADS)), key=lambda i: (hits.get(i, 0), -i))]


def _masses(state, row, start, stop, script, n: int, k: int, lead: float) -> np.ndarray:
    """Bytes of words with letters by row and language; those of a row's first span count `lead` times."""
    weight = np.where(script < N_SCRIPTS - 1, stop - start, 0).astype(float)
    opening = np.searchsorted(row, np.arange(n))
    turned = np.cumsum(np.concatenate([[0], (state[1:] != state[:-1]) & (row[1:] == row[:-1])]))
    weight = np.where(turned == turned[np.minimum(opening, len(row) - 1)][row], weight * lead, weight)
    return np.bincount(row * k + state, weight, n * k).reshape(n, k)


def identify(docs: DataFrame, model: Model, penalty: float = SWITCH) -> DataFrame:
    """One row per row of docs: doc_id, lang_pred, score, spans.

    spans: runs of words of one language as (start, stop, lang), byte offsets in the UTF-8
    text.  lang_pred has the most bytes in spans of words with letters (ties: the first in the
    model's order; the first span's bytes count as often as training found best), score is
    its share of them.  und and 0.0 when the text is null, has no
    letter, or nothing was learned.  Letters of scripts that are not listed count by words.
    """
    shared = common.Shared(docs.sparkSession, model)

    def run(batches):
        m, table, letter = shared.value, _script_table(), regex.compile(r"\p{L}")
        k = len(m.languages)
        for piece in common.pieces(batches, "text", 1 << 19):
            data, offsets = common.utf8(piece.column(1))
            n = piece.num_rows
            ascii_letter = ((data | 32) >= 97) & ((data | 32) <= 122)
            sums = np.concatenate([[0], np.cumsum(ascii_letter)])
            lettered = sums[offsets[1:]] > sums[offsets[:-1]]
            for i in np.flatnonzero(~lettered):
                text = piece.column(1)[int(i)].as_py()
                lettered[i] = bool(text) and letter.search(text) is not None
            start, stop, row, score, script = m.words(data, offsets, table)
            if not k or not len(start):
                best, share = np.zeros(n, np.int64), np.zeros(n)
                lettered &= k > 0
                spans = pa.ListArray.from_arrays(pa.array(np.zeros(n + 1, np.int32)), pa.array([], SPAN))
            else:
                state = viterbi(score, row, penalty)
                mass = _masses(state, row, start, stop, script, n, k, m.lead)
                silent = mass.sum(axis=1) == 0
                if silent.any():  # letters of no listed script: by words
                    mass[silent] = np.bincount(row * k + state, minlength=n * k).reshape(n, k)[silent]
                best = mass.argmax(axis=1)
                total = mass.sum(axis=1)
                share = np.divide(mass.max(axis=1), total, out=np.zeros(n), where=total > 0)
                new = np.ones(len(state), bool)
                new[1:] = (state[1:] != state[:-1]) | (row[1:] != row[:-1])
                at = np.flatnonzero(new)
                end = np.concatenate([at[1:], [len(state)]]) - 1
                base = offsets[row[at]]
                parts = pa.StructArray.from_arrays(
                    [pa.array((start[at] - base).astype(np.int32)), pa.array((stop[end] - base).astype(np.int32)), pa.array(np.array(m.languages, object)[state[at]], pa.string())],
                    fields=list(SPAN),
                )
                cuts = np.concatenate([[0], np.cumsum(np.bincount(row[at], minlength=n))]).astype(np.int32)
                spans = pa.ListArray.from_arrays(pa.array(cuts), parts)
            names = np.array([*m.languages, "und"], object)
            found = names[np.where(lettered, best, k)]
            yield pa.RecordBatch.from_arrays(
                [piece.column(0), pa.array(found, pa.string()), pa.array(np.where(lettered, share, 0.0)), spans], names=["doc_id", "lang_pred", "score", "spans"]
            )

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, lang_pred string, score double, spans array<struct<start:int,stop:int,lang:string>>")


SPAN = pa.struct([("start", pa.int32()), ("stop", pa.int32()), ("lang", pa.string())])
