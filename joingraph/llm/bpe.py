"""Byte-level BPE by given ranks, over whole batches of distinct pieces.

The pattern cuts a text into pieces; each distinct piece is encoded once.  Pieces of like length
stand in one padded matrix of token ids; in every round each row merges its leftmost pair of least
rank, closes the gap, and rows without a mergeable pair leave the matrix.  Ranks of pairs come from
an open-addressing hash table over (left id, right id).  A piece longer than LONG bytes would make
wide matrices of few rows; such pieces are merged one by one with a heap, with the same result.

Defined results: a null or empty text has no ids and decodes to no bytes; rows keep their ids,
repeated and null ones too.
"""

from __future__ import annotations

import base64
import heapq
from collections.abc import Iterator
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from joingraph.llm.common import chunks, documents, flat, gather, mix64, table

LONG = 256
NONE = np.int32(2**31 - 1)
#: Distinct pieces that a worker keeps encoded before it starts afresh.
CACHED_PIECES = 200_000


class Ranks:
    """The vocabulary: token bytes by id, whole-piece lookup, and the hashed pair table."""

    def __init__(self, path: str):
        with open(path, "rb") as f:
            self.by_bytes = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.single = np.array([self.by_bytes[bytes([b])] for b in range(256)], np.int32)
        size = max(self.by_bytes.values()) + 1
        spelled = [b""] * size
        for token, rank in self.by_bytes.items():
            spelled[rank] = token
        self.spelled = spelled
        self.length = np.array([len(t) for t in spelled], np.int64)
        self.start = np.cumsum(self.length) - self.length
        self.letters = np.frombuffer(b"".join(spelled), np.uint8)
        get = self.by_bytes.get
        pairs = [(a, b, rank) for token, rank in self.by_bytes.items() for i in range(1, len(token)) if (a := get(token[:i])) is not None and (b := get(token[i:])) is not None]
        left, right, rank = (np.array(x, np.int64) for x in zip(*pairs, strict=True))
        self._hash(left.astype(np.uint64) << np.uint64(32) | right.astype(np.uint64), rank.astype(np.int32))

    def _hash(self, keys: np.ndarray, values: np.ndarray) -> None:
        bits = int(len(keys) * 4).bit_length()
        self.mask = np.uint64((1 << bits) - 1)
        self.keys, self.values = np.full(1 << bits, np.uint64(2**64 - 1)), np.full(1 << bits, NONE, np.int32)
        at = mix64(keys) & self.mask
        while len(keys):
            free = self.keys[at] == np.uint64(2**64 - 1)
            slot, first = np.unique(at[free], return_index=True)  # of those that want a slot, one gets it
            took = np.flatnonzero(free)[first]
            self.keys[slot], self.values[slot] = keys[took], values[took]
            left = np.ones(len(keys), bool)
            left[took] = False
            keys, values, at = keys[left], values[left], (at[left] + np.uint64(1)) & self.mask

    def pair(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Rank of each pair's merge; NONE where there is none, as beside padding (id -1)."""
        out = np.full(left.shape, NONE, np.int32)
        todo = np.flatnonzero((left >= 0) & (right >= 0))
        key = left.ravel()[todo].astype(np.uint64) << np.uint64(32) | right.ravel()[todo].astype(np.uint64)
        at = mix64(key) & self.mask
        flat_out = out.reshape(-1)
        while len(todo):
            there = self.keys[at]
            hit = there == key
            flat_out[todo[hit]] = self.values[at[hit]]
            more = ~hit & (there != np.uint64(2**64 - 1))
            todo, key, at = todo[more], key[more], (at[more] + np.uint64(1)) & self.mask
        return out

    def encode(self, pieces: list[bytes]) -> list[np.ndarray]:
        out: list[np.ndarray | None] = [None] * len(pieces)
        buckets: dict[int, list[int]] = {}
        for i, piece in enumerate(pieces):
            if (rank := self.by_bytes.get(piece)) is not None:
                out[i] = np.array([rank], np.int32)
            elif len(piece) > LONG:
                out[i] = self._by_heap(piece)
            else:
                buckets.setdefault(max(4, 1 << (len(piece) - 1).bit_length()), []).append(i)
        for width, rows in buckets.items():
            ids = np.full((len(rows), width), -1, np.int32)
            for k, i in enumerate(rows):
                b = pieces[i]
                ids[k, : len(b)] = self.single[np.frombuffer(b, np.uint8)]
            for i, row in zip(rows, self._rounds(ids), strict=True):
                out[i] = row
        return out  # type: ignore[return-value]

    def _rounds(self, ids: np.ndarray) -> list[np.ndarray]:
        done: list[np.ndarray] = [None] * len(ids)  # type: ignore[list-item]
        row_of, width = np.arange(len(ids)), ids.shape[1]
        rank = self.pair(ids[:, :-1], ids[:, 1:])
        column = np.arange(width)
        while len(row_of):
            j = rank.argmin(axis=1)
            each = np.arange(len(row_of))
            best = rank[each, j]
            stuck = best == NONE
            if stuck.any():
                for k in np.flatnonzero(stuck):
                    done[row_of[k]] = ids[k][ids[k] >= 0]
                row_of, ids, rank, j, best = row_of[~stuck], ids[~stuck], rank[~stuck], j[~stuck], best[~stuck]
                if not len(row_of):
                    break
                each = np.arange(len(row_of))
            ids[each, j] = best
            # close the gap right of the merge: ids from j + 2 on, and their pairs, move left by one
            shift = np.minimum(column[None, :] + (column[None, :] > j[:, None]), width - 1)
            ids = np.take_along_axis(ids, shift, axis=1)
            ids[:, -1] = -1
            rank = np.take_along_axis(rank, np.minimum(shift[:, :-1], width - 2), axis=1)
            rank[:, -1] = NONE
            inner = np.flatnonzero(j < width - 1)
            rank[inner, j[inner]] = self.pair(ids[inner, j[inner]], ids[inner, j[inner] + 1])
            inner = np.flatnonzero(j > 0)
            rank[inner, j[inner] - 1] = self.pair(ids[inner, j[inner] - 1], ids[inner, j[inner]])
        return done

    def _by_heap(self, piece: bytes) -> np.ndarray:
        spelled, get = self.spelled, self.by_bytes.get
        ids = self.single[np.frombuffer(piece, np.uint8)].tolist()
        n = len(ids)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        join = lambda i, k: get(spelled[ids[i]] + spelled[ids[k]])
        heap = [(r, i, ids[i], ids[i + 1]) for i in range(n - 1) if (r := join(i, i + 1)) is not None]
        heapq.heapify(heap)
        while heap:
            rank, i, a, b = heapq.heappop(heap)
            k = after[i] if ids[i] >= 0 else n
            if k >= n or ids[i] != a or ids[k] != b:
                continue
            ids[i], ids[k] = rank, -1
            after[i] = after[k]
            if after[k] < n:
                before[after[k]] = i
            for left, right in ((before[i], i), (i, after[i])):
                if left >= 0 and right < n and (r := join(left, right)) is not None:
                    heapq.heappush(heap, (r, left, ids[left], ids[right]))
        return np.array([x for x in ids if x >= 0], np.int32)

    def decode(self, ids: np.ndarray) -> np.ndarray:
        return gather(self.letters, self.start[ids], self.length[ids])


@lru_cache(4)
def ranks_at(path: str) -> Ranks:
    return Ranks(path)


class Encoder:
    """Ids of whole texts, with the distinct pieces seen so far kept encoded."""

    def __init__(self, path: str, pattern: str):
        self.ranks, self.find = ranks_at(path), regex.compile(pattern).findall
        self._clear()

    def _clear(self) -> None:
        self.index: dict[str, int] = {}
        self.ids, self.start, self.length = np.zeros(0, np.int32), np.zeros(0, np.int64), np.zeros(0, np.int64)

    def __call__(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Flat ids, and the bounds of each text's."""
        found = [self.find(t) for t in texts]
        if len(self.index) > CACHED_PIECES:
            self._clear()
        new = list(set(chain.from_iterable(found)).difference(self.index))
        if new:
            coded = self.ranks.encode([p.encode("utf-8", "surrogatepass") for p in new])
            size = np.array([len(x) for x in coded], np.int64)
            self.index.update(zip(new, range(len(self.index), len(self.index) + len(new)), strict=True))
            self.start = np.concatenate([self.start, len(self.ids) + np.cumsum(size) - size])
            self.ids, self.length = np.concatenate([self.ids, *coded]), np.concatenate([self.length, size])
        at = np.fromiter(map(self.index.__getitem__, chain.from_iterable(found)), np.int64, sum(map(len, found)))
        size = self.length[at]
        upto = np.concatenate([[0], np.cumsum(size)])
        return gather(self.ids, self.start[at], size), upto[np.concatenate([[0], np.cumsum([len(f) for f in found])]).astype(np.int64)]


def encode(docs: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, ids array<int>) of every whole text, special tokens being ordinary text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder(path, pattern)
        for batch in batches:
            _, bounds = flat(batch.column("text"))
            for a, b in chunks(bounds):
                ids, upto = encoder(batch.column("text").slice(a, b - a).to_pylist())
                lists = pa.ListArray.from_arrays(pa.array(upto.astype(np.int32)), pa.array(ids))
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(a, b - a), lists], ["doc_id", "ids"])

    return documents(docs, id_col, text_col).mapInArrow(run, "doc_id long, ids array<int>")


def decode(encoded: DataFrame, path: str) -> DataFrame:
    """`encoded` (doc_id, ids) with the column decoded: the bytes that the ids spell."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ranks = ranks_at(path)
        for batch in batches:
            lists = batch.column("ids").cast(pa.large_list(pa.int32()))
            if lists.null_count:
                lists = pa.array([x or [] for x in lists.to_pylist()], pa.large_list(pa.int32()))
            edges = lists.offsets.to_numpy()
            for a, b in chunks(edges * 4):
                ids = lists.values.slice(edges[a], edges[b] - edges[a]).to_numpy()
                upto = np.concatenate([[0], np.cumsum(ranks.length[ids])])[edges[a : b + 1] - edges[a]]
                spelled = pa.Array.from_buffers(pa.binary(), b - a, [None, pa.py_buffer(upto.astype(np.int32)), pa.py_buffer(ranks.decode(ids))])
                part = batch.slice(a, b - a)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("ids"), spelled], ["doc_id", "ids", "decoded"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, ids array<int>, decoded binary")


def op3(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document encoded, and decoded again."""
    from joingraph import _tokenizer_assets

    path = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    both = decode(encode(table(spark, sf_dir, "documents"), path, _tokenizer_assets.PATTERN), path)
    decimal = F.concat_ws(",", F.col("ids").cast("array<string>")).cast("binary")
    return both.select(
        "doc_id",
        F.size("ids").cast("long").alias("n_tokens"),
        F.sha2(decimal, 256).alias("ids_sha256"),
        F.sha2("decoded", 256).alias("decoded_sha256"),
    )
