"""What the operators of this subpackage share: reading tables, cutting lineage in the shared
folder, and flat numpy views of Arrow text columns.

Every operator first projects its input to the columns it names, so extra columns, and columns
whose names clash with its own, never reach its plan.
"""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from joingraph.recovery import cut

__all__ = ["NO_ID", "chunks", "cut", "documents", "flat", "gather", "mix64", "parts_for", "powers", "table", "trimmed", "union_of", "word_hashes", "words"]

#: Text that one vectorised step works on at most, unless a single text is longer.
CHUNK_BYTES = 1 << 20
#: Bytes or pieces that index arithmetic takes at once.
BLOCK_UNITS = 1 << 19
#: Stands for a null id wherever ids are compared: a row without id comes after all others.
NO_ID = np.iinfo(np.int64).max


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id long, text string); other columns go, a null text counts as empty."""
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))


def parts_for(spark: SparkSession, rows: int, rows_each: int) -> int:
    """How many shards keep each below `rows_each` rows, never under the session's parallelism."""
    floor = int(spark.conf.get("spark.sql.shuffle.partitions"))
    return max(floor, -(-int(rows) // rows_each))


def _trim() -> None:
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # another C library
        pass


def trimmed(run: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """`run`, after which what it has freed goes back to the system: a worker outlives its task by a
    minute, beside the executor's next stages."""

    def out(batches: Iterator) -> Iterator:
        yield from run(batches)
        _trim()

    return out


def flat(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of a string column end to end, and the n + 1 bounds of its rows."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if isinstance(column, pa.ChunkedArray):
        column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.large_string())
    kind = pa.large_binary() if pa.types.is_binary(column.type) or pa.types.is_large_binary(column.type) else pa.large_string()
    column = column.cast(kind)
    if column.null_count:
        column = column.fill_null(b"" if kind == pa.large_binary() else "")
    n = len(column)
    _, offsets, data = column.buffers()
    bounds = np.frombuffer(offsets, np.int64, n + 1, column.offset * 8) if offsets is not None and n else np.zeros(n + 1, np.int64)
    base, end = int(bounds[0]), int(bounds[-1])
    raw = np.frombuffer(data, np.uint8, end - base, base) if data is not None and end > base else np.zeros(0, np.uint8)
    return raw, bounds - base


def chunks(bounds: np.ndarray, most: int = CHUNK_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges [a, b) of about `most` bytes, one row at least."""
    a, n = 0, len(bounds) - 1
    while a < n:
        b = int(np.searchsorted(bounds, bounds[a] + most, side="right")) - 1
        b = min(max(b, a + 1), n)
        yield a, b
        a = b


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scramble of 64-bit words (xor-shift and odd multipliers)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(32)
    return x


_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True


def powers(base: int, n: int) -> np.ndarray:
    """base ** 0 ... base ** (n - 1), modulo 2 ** 64."""
    out = np.full(n, np.uint64(base), np.uint64)
    if n:
        out[0] = 1
    return np.cumprod(out, dtype=np.uint64)


def words(raw: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the words `[^\\x20\\x09-\\x0D]+` of flat texts, and the n + 1 bounds of
    each text's words.  A text's end ends a word too."""
    n = len(raw)
    if not n:
        zero = np.zeros(0, np.int64)
        return zero, zero, np.zeros(len(bounds), np.int64)
    inside = ~_SPACE[raw]
    first = inside.copy()
    first[1:] &= ~inside[:-1]
    inner = bounds[1:-1]
    inner = inner[inner < n]
    first[inner] = inside[inner]
    starts = np.flatnonzero(first)
    last = inside.copy()
    last[:-1] &= ~inside[1:]
    cut_at = inner[inner > 0] - 1
    last[cut_at] = inside[cut_at]
    ends = np.flatnonzero(last) + 1
    return starts, ends, np.searchsorted(starts, bounds)


@lru_cache(2)
def _tables(size: int) -> tuple[np.ndarray, np.ndarray]:
    base = 0x9E3779B97F4A7C15
    return powers(base, size), powers(pow(base, -1, 1 << 64), size)


def word_hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each word, the same wherever the word stands."""
    out = np.empty(len(starts), np.uint64)
    seeds = mix64(np.arange(256, dtype=np.uint64) + np.uint64(0x51))
    i = 0
    while i < len(starts):  # blocks of words, so that memory does not grow with the text
        j = max(i + 1, int(np.searchsorted(starts, starts[i] + BLOCK_UNITS)))
        low, high = int(starts[i]), int(ends[j - 1])
        s, e = starts[i:j] - low, ends[i:j] - low
        # a polynomial over the bytes: prefix sums give each word's own, then its place is divided out
        p, back = _tables(1 << max(20, (high - low).bit_length()))
        total = np.zeros(high - low + 1, np.uint64)
        np.cumsum(seeds[raw[low:high]] * p[: high - low], out=total[1:], dtype=np.uint64)
        h = (total[e] - total[s]) * back[s]
        out[i:j] = mix64(h ^ (e - s).astype(np.uint64) * np.uint64(0xA24BAED4963EE407))
        i = j
    return out


def gather(raw: np.ndarray, starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """The pieces [start, start + length) of `raw`, end to end."""
    lengths, starts = np.asarray(lengths, np.int64), np.asarray(starts, np.int64)
    upto = np.concatenate([[0], np.cumsum(lengths)])
    out = np.empty(int(upto[-1]), raw.dtype)
    i = 0
    while i < len(starts):  # blocks of pieces, so that the index of places stays small
        j = max(i + 1, int(np.searchsorted(upto, upto[i] + BLOCK_UNITS, side="right")) - 1)
        a, b = int(upto[i]), int(upto[j])
        if j == i + 1:
            out[a:b] = raw[starts[i] : starts[i] + lengths[i]]
        else:
            out[a:b] = raw[np.repeat(starts[i:j] - upto[i:j], lengths[i:j]) + np.arange(a, b)]
        i = j
    return out


def union_of(starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Maximal runs covered by the intervals; touching intervals join."""
    if not len(starts):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    order = np.argsort(starts, kind="stable")
    s, e = starts[order], np.maximum.accumulate(ends[order])
    new = np.ones(len(s), bool)
    new[1:] = s[1:] > e[:-1]
    at = np.flatnonzero(new)
    return s[at], e[np.append(at[1:], len(s)) - 1]
