"""Substring duplicates through a logarithmic family of suffix arrays.

Within a shard (see `windows`) segments arrive in batches by document id.  A batch gets a suffix
array over its window starts, sorted to the window's length.  It is merged once with the array of
every level, both sorted, in linear time; equal neighbours are long matches with an earlier
document.  What is new to the family becomes a level, and levels of like size are merged in the same
linear way, so n windows are merged log(n) times.  Levels hold distinct windows only; a passage in
very many documents takes one entry.

Defined results: a null or empty text has no bytes; a row with a null id counts as the last; rows of
one id do not match each other; texts shorter than the window stay whole.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from joingraph.llm.common import gather, table
from joingraph.llm.windows import Shape, first_stays

BYTES = Shape("bytes", 50, 8)
#: Windows of one batch, far fewer than a shard has.
BATCH_WINDOWS = 1 << 15


@dataclass
class Level:
    """Distinct windows in the order of their suffix array, each with the least id that has it."""

    body: np.ndarray
    starts: np.ndarray
    docs: np.ndarray

    def __len__(self) -> int:
        return len(self.starts)

    def keys(self, length: int) -> np.ndarray:
        """The windows themselves, as byte strings of one size."""
        if not len(self):
            return np.zeros(0, f"S{length}")
        return np.ascontiguousarray(np.lib.stride_tricks.sliding_window_view(self.body, length)[self.starts]).view(f"S{length}").ravel()


class SuffixFamily:
    """Levels of suffix arrays over the windows seen so far; `scans` and `merges` count what was done."""

    def __init__(self, length: int):
        self.length, self.levels = length, []
        self.scans = self.merges = 0

    def _distinct(self, body: np.ndarray, starts: np.ndarray, docs: np.ndarray) -> tuple[Level, np.ndarray]:
        """The windows as a level, and for each window its entry there."""
        key = Level(body, starts, docs).keys(self.length)
        order = np.argsort(key, kind="stable")
        key = key[order]
        new = np.append(True, key[1:] != key[:-1])
        first = np.flatnonzero(new)
        entry = np.empty(len(starts), np.int64)
        entry[order] = np.cumsum(new) - 1
        return Level(body, starts[order[first]], np.minimum.reduceat(docs[order], first)), entry

    def _merged(self, a: Level, b: Level) -> tuple[np.ndarray, np.ndarray]:
        """Both levels' entries in one order, those of `a` first among equals, and which of them equal
        the one before.  A stable sort of two sorted runs is one linear merge."""
        key = np.concatenate([a.keys(self.length), b.keys(self.length)])
        order = np.argsort(key, kind="stable")
        key = key[order]
        return order, np.append(False, key[1:] == key[:-1])

    def _scan(self, level: Level, new: Level) -> np.ndarray:
        """For each window of `new` the least id in `level`, or the greatest number."""
        self.scans += 1
        order, same = self._merged(level, new)
        at = np.flatnonzero(same)
        out = np.full(len(new), np.iinfo(np.int64).max)
        out[order[at] - len(level)] = level.docs[order[at - 1]]
        return out

    def _merge(self, a: Level, b: Level) -> Level:
        self.merges += 1
        order, same = self._merged(a, b)
        starts, docs = np.concatenate([a.starts, b.starts + len(a.body)])[order], np.concatenate([a.docs, b.docs])[order]
        at = np.flatnonzero(same)
        docs[at - 1] = np.minimum(docs[at - 1], docs[at])
        return self._compact(Level(np.concatenate([a.body, b.body]), starts[~same], docs[~same]))

    @staticmethod
    def _cover(starts: np.ndarray, length: int, size: int) -> np.ndarray:
        used = np.bincount(starts, minlength=size + 1) - np.bincount(starts + length, minlength=size + 1)
        return np.cumsum(used[:size]) > 0

    def _compact(self, level: Level) -> Level:
        """The level with only the bytes that its windows cover."""
        on = self._cover(level.starts, self.length, len(level.body))
        return Level(level.body[on], (np.cumsum(on) - 1)[level.starts], level.docs)

    def least(self, body: np.ndarray, starts: np.ndarray, docs: np.ndarray) -> np.ndarray:
        """Takes a batch of windows in; for each of them the least id seen so far that has it."""
        new, entry = self._distinct(body, starts, docs)
        seen = np.full(len(new), np.iinfo(np.int64).max)
        for level in self.levels:
            seen = np.minimum(seen, self._scan(level, new))
        fresh = new.docs < seen
        if fresh.any():
            self.levels.append(self._compact(Level(new.body, new.starts[fresh], new.docs[fresh])))
            while len(self.levels) > 1 and len(self.levels[-2]) <= 2 * len(self.levels[-1]):
                b, a = self.levels.pop(), self.levels.pop()
                self.levels.append(self._merge(a, b))
        return np.minimum(seen, new.docs)[entry]

    def add(self, body: np.ndarray, starts: np.ndarray, docs: np.ndarray) -> np.ndarray:
        """Takes a batch in; which of its windows a document with a smaller id has too."""
        return self.least(body, starts, docs) < docs


def search(shape: Shape, meta: np.ndarray, begin: np.ndarray, body: np.ndarray, family: SuffixFamily | None = None) -> np.ndarray:
    family = family or SuffixFamily(shape.length)
    windows = meta["units"].astype(np.int64) - shape.length + 1
    upto = np.cumsum(windows)
    out, a = [], 0
    while a < len(meta):
        b = max(a + 1, int(np.searchsorted(upto, upto[a] - windows[a] + BATCH_WINDOWS, side="right")))
        n = windows[a:b]
        size = meta["size"][a:b].astype(np.int64)
        own = np.repeat(np.arange(a, b), n)
        at = np.arange(len(own)) - np.repeat(np.cumsum(n) - n, n)
        starts = np.repeat(np.cumsum(size) - size, n) + at
        out.append(family.least(gather(body, begin[a:b], size), starts, meta["doc"][own]))
        a = b
    return np.concatenate(out)


def substring_dedup(docs: DataFrame, length: int = 50, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_bytes, n_removed, spans (removed byte runs), kept (remaining bytes) of each document."""
    return first_stays(docs, Shape("bytes", length, BYTES.gram), search, id_col, text_col).withColumnRenamed("n_units", "n_bytes")


def op6(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents without the strings of 50 bytes that an earlier document has."""
    out = substring_dedup(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_bytes", "n_removed", F.size("spans").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))
