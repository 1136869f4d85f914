"""Byte-level BPE: a minimal perfect hash for known pre-tokens, a heap over linked bytes for the rest."""

from __future__ import annotations

import base64
from array import array
from heapq import heapify, heappop, heappush

import numpy as np
import pyarrow as pa
import regex
import xxhash
from pyspark.sql import DataFrame, functions as F, types as T

from . import common


def read_ranks(path: str) -> dict[bytes, int]:
    """A rank file: one base64 token and its rank a line."""
    with open(path, "rb") as lines:
        return {base64.b64decode(token): int(rank) for token, rank in (line.split() for line in lines if line.strip())}


class PerfectHash:
    """A minimal perfect hash over a fixed set of byte strings (hash, displace, compare).

    Keys fall into small buckets; buckets are placed from the largest down, each with the
    first pilot that sends its keys to free slots.  A lookup is one hash, one pilot and one
    comparison, so a string outside the set is told from a member.
    """

    def __init__(self, keys: list[bytes]) -> None:
        self.size = max(1, len(keys))
        self.buckets = max(1, self.size // 3)
        hashes = np.array([xxhash.xxh64_intdigest(k) for k in keys], np.uint64)
        groups: dict[int, list[int]] = {}
        for i, b in enumerate((hashes >> np.uint64(32)) % np.uint64(self.buckets)):
            groups.setdefault(int(b), []).append(i)
        self.pilots = [0] * self.buckets
        self.slots: list[int] = [-1] * self.size
        for b, members in sorted(groups.items(), key=lambda g: (-len(g[1]), g[0])):
            own = [int(hashes[i]) for i in members]
            pilot = 0
            while True:
                at = [self._slot(h, pilot) for h in own]
                if len(set(at)) == len(at) and all(self.slots[x] < 0 for x in at):
                    break
                pilot += 1
            self.pilots[b] = pilot
            for x, i in zip(at, members, strict=True):
                self.slots[x] = i
        self.keys = [keys[i] if i >= 0 else None for i in self.slots]

    def _slot(self, h: int, pilot: int) -> int:
        return ((h ^ (pilot * 0x9E3779B97F4A7C15)) * 0xBF58476D1CE4E5B9 >> 17 & 0x7FFFFFFFFFFF) % self.size

    def find(self, key: bytes) -> int:
        """Position of key in the list of keys, or -1."""
        h = xxhash.xxh64_intdigest(key)
        at = self._slot(h, self.pilots[(h >> 32) % self.buckets])
        return self.slots[at] if self.keys[at] == key else -1


class Vocabulary:
    """What a task needs: ranks, the perfect hash over whole tokens, and token bytes by id."""

    def __init__(self, ranks: dict[bytes, int], pattern: str) -> None:
        missing = [bytes([b]) for b in range(256) if bytes([b]) not in ranks]
        if missing:
            raise ValueError(f"a byte-level vocabulary needs all 256 bytes; {len(missing)} are missing")
        self.ranks, self.pattern = ranks, pattern
        keys = list(ranks)
        self.ids = [ranks[k] for k in keys]
        self.hash = PerfectHash(keys)
        size = max(self.ids) + 1
        lengths = np.full(size, -1, np.int64)
        for k, i in ranks.items():
            lengths[i] = len(k)
        self.lengths = lengths
        by_id = sorted(ranks.items(), key=lambda kv: kv[1])
        self.flat = np.frombuffer(b"".join(k for k, _ in by_id), np.uint8)
        self.starts = np.concatenate([[0], np.cumsum(np.maximum(lengths, 0))[:-1]])

    def split(self, piece: bytes) -> list[int]:
        """Ids of one pre-token: whole when known, else merged pair by pair, lowest rank and leftmost first."""
        known = self.hash.find(piece)
        if known >= 0:
            return [self.ids[known]]
        n, get = len(piece), self.ranks.get
        after = list(range(1, n + 2))  # start of the part behind each part; n ends the list
        after[n] = -1
        before = list(range(-1, n))
        bits = max(20, n.bit_length())  # a heap entry is one number: rank, start and end of the joined part
        mask, high = (1 << bits) - 1, 2 * bits
        heap = [r << high | i << bits | i + 2 for i in range(n - 1) if (r := get(piece[i : i + 2])) is not None]
        heapify(heap)
        while heap:
            entry = heappop(heap)
            i, end = entry >> bits & mask, entry & mask
            middle = after[i]
            if after[middle] != end:
                continue  # a part of this pair has changed since; parts that are gone point to n
            after[i], after[middle] = end, n
            if end < n:
                before[end] = i
                r = get(piece[i : after[end]])
                if r is not None:
                    heappush(heap, r << high | i << bits | after[end])
            p = before[i]
            if p >= 0:
                r = get(piece[p:end])
                if r is not None:
                    heappush(heap, r << high | p << bits | end)
        out, i = [], 0
        while i < n:
            out.append(get(piece[i : after[i]]))
            i = after[i]
        return out


class _Memo(dict):
    """Pre-token to its place in a flat store of ids; emptied when it is full, so its memory is bounded."""

    def __init__(self, vocabulary: Vocabulary, most: int) -> None:
        super().__init__()
        self.vocabulary, self.most = vocabulary, most
        self.store, self.ends = array("i"), array("q", [0])

    def __missing__(self, token: str) -> int:
        self.store.extend(self.vocabulary.split(token.encode()))
        self.ends.append(len(self.store))
        self[token] = at = len(self.ends) - 2
        return at

    def renew(self) -> None:
        if len(self) > self.most:
            self.clear()
            self.store, self.ends = array("i"), array("q", [0])


def encode(df: DataFrame, text: str, ranks: dict[bytes, int], pattern: str, out: str = "ids", memo: int = 300_000) -> DataFrame:
    """df with a column of token ids: array<int>, empty for null and empty texts.

    Every match of pattern is encoded by itself; special tokens are ordinary text.  Whole
    texts are encoded: a text of any length is one row.  Columns of df stay as they are,
    but a column named like out is replaced.
    """
    keep = [c for c in df.columns if c != out]
    vocabulary = common.Shared(df.sparkSession, Vocabulary(ranks, pattern))

    def run(batches):
        v = vocabulary.value
        find, places = regex.compile(v.pattern).findall, _Memo(v, memo)
        for piece in common.pieces(batches, "_text", 1 << 19):
            counts, codes = [], []
            for s in piece.column(piece.num_columns - 1).to_pylist():
                tokens = find(s) if s else []
                codes.append(np.fromiter(map(places.__getitem__, tokens), np.int64, len(tokens)))
            ends = np.array(places.ends, np.int64)
            store = np.array(places.store, np.int32)
            per_row = []
            flat = []
            for c in codes:
                start, n = ends[c], ends[c + 1] - ends[c]
                total = int(n.sum())
                at = np.arange(total) + np.repeat(start - np.concatenate([[0], np.cumsum(n)[:-1]]) if len(n) else start, n)
                flat.append(store[at])
                counts.append(total)
            per_row = np.array(counts, np.int64)
            ids = np.concatenate(flat) if flat else np.zeros(0, np.int32)
            yield pa.RecordBatch.from_arrays(
                [*piece.columns[:-1], common.string_lists(ids, per_row, pa.int32())], names=[*keep, out]
            )
            places.renew()

    schema = df.select(*keep).schema.add(out, T.ArrayType(T.IntegerType()))
    return df.select(*[F.col(f"`{c}`") for c in keep], F.col(f"`{text}`").alias("_text")).mapInArrow(run, schema)


def decode(df: DataFrame, ids: str, ranks: dict[bytes, int], out: str = "decoded") -> DataFrame:
    """df with the bytes that the ids stand for; null ids give empty bytes, an unknown id fails the job."""
    keep = [c for c in df.columns if c != out]
    place = df.columns.index(ids)
    by_id = sorted(ranks.items(), key=lambda kv: kv[1])
    lengths = np.full(by_id[-1][1] + 1, -1, np.int64)
    for token, i in by_id:
        lengths[i] = len(token)
    shared = df.sparkSession.sparkContext.broadcast((np.frombuffer(b"".join(t for t, _ in by_id), np.uint8), lengths))

    def run(batches):
        flat, lengths = shared.value
        starts = np.concatenate([[0], np.cumsum(np.maximum(lengths, 0))[:-1]])
        for whole in batches:
            step = 64
            for low in range(0, whole.num_rows, step):
                batch = whole.slice(low, step)
                lists = batch.column(place)
                values = lists.flatten().to_numpy(zero_copy_only=False)
                per_row = np.array([len(x) if x is not None else 0 for x in lists], np.int64) if lists.null_count else np.diff(
                    np.asarray(lists.offsets)
                )
                if len(values) and ((values < 0).any() or (values >= len(lengths)).any() or (lengths[values] < 0).any()):
                    raise ValueError("an id outside the vocabulary")
                n = lengths[values]
                ends = np.concatenate([[0], np.cumsum(n)])
                data = flat[np.arange(ends[-1]) + np.repeat(starts[values] - ends[:-1], n)]
                cuts = ends[np.concatenate([[0], np.cumsum(per_row)])].astype(np.int32)
                decoded = pa.Array.from_buffers(pa.binary(), len(cuts) - 1, [None, pa.py_buffer(cuts), pa.py_buffer(np.ascontiguousarray(data))])
                columns = [c for c, name in zip(batch.columns, batch.schema.names, strict=True) if name != out]
                yield pa.RecordBatch.from_arrays([*columns, decoded], names=[*keep, out])

    return df.mapInArrow(run, df.select(*[F.col(f"`{c}`") for c in keep]).schema.add(out, T.BinaryType()))
