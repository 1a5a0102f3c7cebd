"""Repeated word windows through a compressed full-text index per shard.

Within a shard (see `windows`) the segments that stand for their classes are indexed: their words become numbers, the
suffix array (sorted to SORTED words, enough for every shorter pattern) gives the Burrows-Wheeler
transform, and the transform is kept as a wavelet matrix of packed bits with counts.  The documents'
segments are then streamed against it: backward search narrows each window's interval word by word,
all windows of a batch at once, and a window leaves as soon as its interval holds itself alone; how
far it came is its matching statistic.  Windows that reach the threshold report their interval, and
the least document id in it decides.  Beside the transform the index keeps the document of each
suffix, as a rank among the index's documents in as few bytes as hold it.

Defined results: a null or empty text has no words; a row with a null id counts as the last; rows of
one id do not match each other; texts shorter than the window stay whole.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from joingraph.llm.common import gather, table, word_hashes, words
from joingraph.llm.windows import Shape, first_stays

WORDS = Shape("words", 13, 2)
#: Words of one index, and windows that are searched at once.
INDEX_WORDS, STREAM_WINDOWS = 2_000_000, 200_000


class WaveletMatrix:
    """Counts of a symbol in any prefix of a sequence, from one bit vector for each bit of a symbol."""

    def __init__(self, symbols: np.ndarray, bits: int):
        self.bits, self.n = bits, len(symbols)
        self.words, self.counts, self.zeros = [], [], []
        now = symbols
        for level in range(bits - 1, -1, -1):
            bit = (now >> level) & 1
            packed = np.packbits(bit.astype(np.uint8), bitorder="little")
            padded = np.zeros((len(packed) // 8 + 1) * 8, np.uint8)
            padded[: len(packed)] = packed
            word = padded.view(np.uint64)
            self.words.append(word)
            self.counts.append((np.cumsum(np.bitwise_count(word), dtype=np.int64) - np.bitwise_count(word)).astype(np.int32))
            self.zeros.append(int(len(now) - bit.sum()))
            now = np.concatenate([now[bit == 0], now[bit == 1]])

    def _ones(self, level: int, at: np.ndarray) -> np.ndarray:
        word = at >> 6
        below = (np.uint64(1) << (at & 63).astype(np.uint64)) - np.uint64(1)
        return self.counts[level][word] + np.bitwise_count(self.words[level][word] & below)

    def rank(self, symbol: np.ndarray, at: np.ndarray) -> np.ndarray:
        """Occurrences of each symbol among the first `at` symbols."""
        low, high = np.zeros(len(at), np.int64), at.astype(np.int64)
        for level in range(self.bits):
            one = (symbol >> (self.bits - 1 - level)) & 1 == 1
            both = self._ones(level, np.concatenate([low, high]))
            a, b = both[: len(at)], both[len(at) :]
            low, high = np.where(one, self.zeros[level] + a, low - a), np.where(one, self.zeros[level] + b, high - b)
        return high - low


def suffix_array(text: np.ndarray, depth: int) -> np.ndarray:
    """Places of `text` in the order of their suffixes, compared over at least `depth` symbols."""
    rank, have = np.unique(text, return_inverse=True)[1].astype(np.int64), 1
    n = len(text)
    while have < depth:
        tail = np.zeros(n, np.int64)
        tail[: n - have] = rank[have:] + 1
        key = rank * (int(rank.max()) + 2) + tail
        order = np.argsort(key, kind="stable")
        rank = np.empty(n, np.int64)
        rank[order] = np.cumsum(np.append(False, key[order][1:] != key[order][:-1]))
        have *= 2
    return np.argsort(rank, kind="stable")


class FmIndex:
    """Backward search over `text`, in which 0 parts the segments."""

    def __init__(self, text: np.ndarray, docs: np.ndarray, depth: int):
        order = suffix_array(text, depth)
        # ids as ranks in the fewest bytes that hold them: least rank is least id
        self.ids, rank = np.unique(docs, return_inverse=True)
        self.n, self.docs = len(text), rank.astype(np.min_scalar_type(len(self.ids)))[order]
        bits = max(1, int(text.max()).bit_length())
        self.before = np.concatenate([[0], np.cumsum(np.bincount(text, minlength=1 << bits))])
        self.transform = WaveletMatrix(text[order - 1], bits)

    def widen(self, symbol: np.ndarray, low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Intervals of the patterns with `symbol` put before them."""
        got = self.transform.rank(np.concatenate([symbol, symbol]), np.concatenate([low, high]))
        start = self.before[symbol]
        return start + got[: len(symbol)], start + got[len(symbol) :]

    def matches(self, text: np.ndarray, starts: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Matching statistic of each window of `text` at `starts` (how many of its last words stand
        elsewhere too, up to `length`), and the interval of those that reach it."""
        reached = np.zeros(len(starts), np.int64)
        last = text[starts + length - 1]
        low, high = self.before[last], self.before[last + 1]
        live = np.arange(len(starts))
        ok = high - low > 1
        live, low, high = live[ok], low[ok], high[ok]
        reached[live] = 1
        for back in range(2, length + 1):
            if not len(live):
                break
            low, high = self.widen(text[starts[live] + length - back], low, high)
            ok = high - low > 1
            live, low, high = live[ok], low[ok], high[ok]
            reached[live] = back
        full_low, full_high = np.zeros(len(starts), np.int64), np.zeros(len(starts), np.int64)
        full_low[live], full_high[live] = low, high
        return reached, full_low, full_high

    def least(self, low: np.ndarray, high: np.ndarray) -> np.ndarray:
        """The least document id of each interval; intervals of one pattern length do not overlap."""
        first, inverse = np.unique(low, return_inverse=True)
        last = np.empty(len(first), np.int64)
        last[inverse] = high
        edges = np.stack([first, last], 1).ravel()
        return self.ids[np.minimum.reduceat(np.append(self.docs, self.docs.dtype.type(len(self.ids))), edges)[::2][inverse]]


def search(shape: Shape, meta: np.ndarray, begin: np.ndarray, body: np.ndarray) -> np.ndarray:
    size = meta["size"].astype(np.int64)
    own = gather(body, begin, size)
    s, e, _ = words(own, np.array([0, len(own)]))
    units = word_hashes(own, s, e)
    del own, s, e
    count = meta["units"].astype(np.int64)
    first = np.cumsum(count) - count
    windows = count - shape.length + 1
    upto = np.cumsum(windows) - windows
    out = np.repeat(meta["doc"], windows)
    # windows match only within one minimizer, so an index takes whole minimizers
    family = units[first + meta["anchor"]] ^ (units[first + meta["anchor"] + 1] << np.uint64(1))
    groups = max(1, -(-len(units) // INDEX_WORDS))
    home = (family % np.uint64(groups)).astype(np.int64)
    for g in range(groups):
        mine = np.flatnonzero(home == g)
        if len(mine) < 2:
            continue
        n = count[mine]
        part = gather(units, first[mine], n)
        text = np.zeros(len(part) + len(mine), np.int64)
        seg_of = np.repeat(np.arange(len(mine)), n)
        text[np.arange(len(part)) + seg_of] = np.unique(part, return_inverse=True)[1] + 1
        index = FmIndex(text, np.repeat(meta["doc"][mine], n + 1), shape.length + 1)
        at0 = np.cumsum(n + 1) - (n + 1)
        seg = np.repeat(np.arange(len(mine)), windows[mine])
        at = np.arange(len(seg)) - np.repeat(np.cumsum(windows[mine]) - windows[mine], windows[mine])
        for a in range(0, len(seg), STREAM_WINDOWS):
            sg, pl = seg[a : a + STREAM_WINDOWS], at[a : a + STREAM_WINDOWS]
            reached, low, high = index.matches(text, at0[sg] + pl, shape.length)
            hit = np.flatnonzero(reached >= shape.length)
            if len(hit):
                out[upto[mine[sg[hit]]] + pl[hit]] = index.least(low[hit], high[hit])
    return out


def passage_dedup(docs: DataFrame, length: int = 13, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_words, n_removed, spans (removed runs of words), kept (the other words, by one space)."""
    return first_stays(docs, Shape("words", length, WORDS.gram), search, id_col, text_col).withColumnRenamed("n_units", "n_words")


def op10(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents without the windows of 13 words that an earlier document has."""
    out = passage_dedup(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))
