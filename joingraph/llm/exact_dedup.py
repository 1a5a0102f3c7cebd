"""Exact duplicates: incoming digests are looked up in a minimal perfect hash over the distinct
digests of the history; what it does not hold is grouped on its own.

The index is a table with one row for each digest shard, so it can be stored and probed by later
batches, which read the hash's levels and do not build it again.  A shard's slots hold the whole
digest, the winner's id and the number of rows, and a lookup counts only if all 32 bytes agree.
Shards follow a digest prefix and number in proportion to the distinct digests, so each one fits a
task at any size.

Defined results: a null text counts as empty; rows with a null id never win against others; of
repeated rows (equal id and text) one stays; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from joingraph.llm.common import NO_ID, cut, documents, mix64, parts_for, table

#: White space that counts as one space.
BLANK = r"[\x20\x09-\x0D]+"
DIGESTS_PER_SHARD = 400_000
GAMMA = 1.7


class PerfectHash:
    """Levels of bit arrays: a key rests in the first level where no other key shares its bit, and
    its slot is the number of set bits before its own."""

    size = 0

    def __init__(self, keys: np.ndarray):
        self.levels: list[tuple[int, np.ndarray, np.ndarray]] = []
        left = keys
        while len(left):
            size = max(64, int(GAMMA * len(left)) + 1)
            bit = self._bit(left, len(self.levels), size)
            alone = np.bincount(bit, minlength=size) == 1
            self._add(size, np.packbits(alone, bitorder="little"))
            left = left[~alone[bit]]

    def _add(self, size: int, bits: np.ndarray) -> None:
        """One more level; its slots follow those of the levels before it."""
        at = self.size
        words = np.zeros(-(-len(bits) // 8) * 8, np.uint8)
        words[: len(bits)] = bits
        held = np.bitwise_count(words.view(np.uint64)).astype(np.int64)
        self.levels.append((size, words, at + np.cumsum(held) - held))
        self.size = at + int(held.sum())

    def dump(self) -> bytes:
        """The levels as bytes: each one's size, then its bits."""
        return b"".join(np.int64(size).tobytes() + words.tobytes() for size, words, _ in self.levels)

    @classmethod
    def load(cls, body: bytes) -> PerfectHash:
        out, at = cls(np.zeros((0, 2), np.uint64)), 0
        while at < len(body):
            size = int(np.frombuffer(body, np.int64, 1, at)[0])
            length = -(-size // 64) * 8
            out._add(size, np.frombuffer(body, np.uint8, length, at + 8))
            at += 8 + length
        return out

    @staticmethod
    def _bit(keys: np.ndarray, level: int, size: int) -> np.ndarray:
        # each level draws on both words, so distinct digests part sooner or later
        h = mix64(keys[:, 0] ^ mix64(keys[:, 1] + np.uint64(level * 0x9E3779B9 + 1)))
        return (h % np.uint64(size)).astype(np.int64)

    def slots(self, keys: np.ndarray) -> np.ndarray:
        """The slot of each key; -1 where no level has it.  A foreign key may get a slot."""
        out = np.full(len(keys), -1, np.int64)
        open_at = np.arange(len(keys))
        for level, (size, bits, before) in enumerate(self.levels):
            if not len(open_at):
                break
            bit = self._bit(keys[open_at], level, size)
            hit = (bits[bit >> 3] >> (bit & 7).astype(np.uint8)) & 1 == 1
            at, row = bit[hit], open_at[hit]
            word = bits.view(np.uint64)[at >> 6]
            low = word & ((np.uint64(1) << (at & 63).astype(np.uint64)) - np.uint64(1))
            out[row] = before[at >> 6] + np.bitwise_count(low)
            open_at = open_at[~hit]
        return out


def _keys(digests: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(digests).view(np.uint64).reshape(-1, 4)[:, 1:3]


def _matrix(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.uint8).reshape(-1, 32)


def digests(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, digest): SHA-256 of each text with its white space made single spaces."""
    d = documents(docs, id_col, text_col)
    return d.select("doc_id", F.unhex(F.sha2(F.regexp_replace("text", BLANK, " ").cast("binary"), 256)).alias("digest"))


def _distinct(d: DataFrame) -> DataFrame:
    return d.groupBy("digest").agg(F.min("doc_id").alias("winner"), F.count(F.lit(1)).alias("n"))


def _sharded(groups: DataFrame, shards: int) -> DataFrame:
    prefix = F.conv(F.hex(F.substring("digest", 1, 4)), 16, 10).cast("long")
    return groups.withColumn("shard", F.pmod(prefix, F.lit(shards)).cast("int"))


def build_index(history: DataFrame, shards: int) -> DataFrame:
    """(shard, n, levels, slots): for each shard the perfect hash and, in the order of their slots, the
    distinct digests of `history` (doc_id, digest), as 32 bytes of digest, winner and row count each."""

    def pack(t: pa.Table) -> pa.Table:
        d = _matrix(t.column("digest"))
        perfect = PerfectHash(_keys(d))
        slot = perfect.slots(_keys(d))
        order = np.empty(len(d), np.int64)
        order[slot] = np.arange(len(d))
        winner = t.column("winner").fill_null(int(NO_ID)).to_numpy().astype(np.int64)
        body = b"".join((d[order].tobytes(), winner[order].tobytes(), t.column("n").to_numpy()[order].astype(np.int64).tobytes()))
        return pa.table({"shard": pa.array([t.column("shard")[0].as_py()], pa.int32()), "n": pa.array([len(d)], pa.int64()), "levels": pa.array([perfect.dump()], pa.binary()), "slots": pa.array([body], pa.binary())})

    return _sharded(_distinct(history), shards).groupBy("shard").applyInArrow(pack, "shard int, n long, levels binary, slots binary")


def probe(index: DataFrame, incoming: DataFrame, shards: int) -> DataFrame:
    """(digest, winner, n) over history and incoming rows together, one row for each digest."""

    def look(left: pa.Table, right: pa.Table) -> pa.Table:
        own = _matrix(right.column("digest")) if right.num_rows else np.zeros((0, 32), np.uint8)
        winner = right.column("winner").fill_null(int(NO_ID)).to_numpy().astype(np.int64) if right.num_rows else np.zeros(0, np.int64)
        n = right.column("n").to_numpy().astype(np.int64) if right.num_rows else np.zeros(0, np.int64)
        if left.num_rows:
            size, body = left.column("n")[0].as_py(), left.column("slots")[0].as_py()
            held = np.frombuffer(body, np.uint8, size * 32).reshape(-1, 32)
            best, count = np.frombuffer(body, np.int64, size, size * 32).copy(), np.frombuffer(body, np.int64, size, size * 40).copy()
            slot = PerfectHash.load(left.column("levels")[0].as_py()).slots(_keys(own))
            member = (slot >= 0) & (slot < size)
            member[member] = (held[slot[member]] == own[member]).all(axis=1)
            at = slot[member]
            best[at] = np.minimum(best[at], winner[member])
            count[at] += n[member]
            own, winner, n = np.concatenate([held, own[~member]]), np.concatenate([best, winner[~member]]), np.concatenate([count, n[~member]])
        packed = pa.Array.from_buffers(pa.binary(32), len(own), [None, pa.py_buffer(np.ascontiguousarray(own))])
        return pa.table({"digest": packed.cast(pa.binary()), "winner": pa.array(winner, mask=winner == NO_ID), "n": pa.array(n)})

    new = _sharded(_distinct(incoming), shards)
    return index.groupBy("shard").cogroup(new.groupBy("shard")).applyInArrow(look, "digest binary, winner long, n long")


def exact_dedup(history: DataFrame, incoming: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each row of both frames: doc_id, keep_id, group_size, kept, text_sha256.

    The rows are hashed once and written to the checkpoint folder; the join back to the groups is
    a plain equi-join whose hot digests Spark splits.
    """
    spark = incoming.sparkSession
    old = digests(history, id_col, text_col).withColumn("old", F.lit(True))
    d = cut(old.unionByName(digests(incoming, id_col, text_col).withColumn("old", F.lit(False))))
    shards = parts_for(spark, d.count(), DIGESTS_PER_SHARD)
    index = build_index(d.where("old"), shards)
    groups = probe(index, d.where("NOT old"), shards)
    # repeated rows share id and digest: the first of them can stay
    again = F.row_number().over(Window.partitionBy("digest", "doc_id").orderBy("old"))
    rows = d.select("doc_id", "digest", again.alias("again"))
    return rows.join(groups, "digest").select(
        "doc_id",
        F.col("winner").alias("keep_id"),
        F.col("n").alias("group_size"),
        (F.col("doc_id").eqNullSafe(F.col("winner")) & (F.col("again") == 1)).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
    )


def op8(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents: the lower half of the ids is the history, the upper half the new batch."""
    docs = table(spark, sf_dir, "documents")
    half = docs.agg(F.percentile_approx("doc_id", 0.5, 1000)).first()[0]
    first = F.coalesce(F.col("doc_id") <= F.lit(half), F.lit(False))
    return exact_dedup(docs.where(first), docs.where(~first))


OP8_SQL = r"""
WITH n AS (SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g')) AS text_sha256 FROM documents)
SELECT doc_id, min(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, doc_id = min(doc_id) OVER w AS kept, text_sha256
FROM n WINDOW w AS (PARTITION BY text_sha256)
"""
