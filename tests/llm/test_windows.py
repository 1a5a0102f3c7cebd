"""Repeated byte and word windows against plain Python over every window."""

import random
import re
from collections import Counter

import numpy as np
import pytest
from joingraph.llm import fm_dedup, suffix_dedup, windows
from joingraph.llm.common import table

from tests.llm.cases import docs

WORD = re.compile(rb"[^\x20\x09-\x0D]+")


def brute(rows, length, split):
    """doc -> removed unit flags; rows of (id, text bytes)."""
    far = 1 << 62
    first = {}
    units = [(i if i is not None else far, split(t)) for i, t in rows]
    for i, u in units:
        for k in range(len(u) - length + 1):
            w = tuple(u[k : k + length]) if isinstance(u, list) else u[k : k + length]
            first[w] = min(first.get(w, far), i)
    out = []
    for i, u in units:
        gone = [False] * len(u)
        for k in range(len(u) - length + 1):
            w = tuple(u[k : k + length]) if isinstance(u, list) else u[k : k + length]
            if first[w] < i:
                gone[k : k + length] = [True] * length
        out.append((i, u, gone))
    return out


def check(df, by_words, length):
    rows = [(r.doc_id, (r.text or "").encode()) for r in df.select("doc_id", "text").collect()]
    want = Counter()
    for i, u, gone in brute(rows, length, WORD.findall if by_words else (lambda t: t)):
        if by_words:
            kept = b" ".join(w for w, g in zip(u, gone) if not g)
        else:
            kept = bytes(b for b, g in zip(u, gone) if not g)
        runs = sum(g and (k == 0 or not gone[k - 1]) for k, g in enumerate(gone))
        want[(i if i != 1 << 62 else None, len(u), sum(gone), runs, kept)] += 1
    got = fm_dedup.passage_dedup(df, length) if by_words else suffix_dedup.substring_dedup(df, length)
    have = Counter((r.doc_id, r.n_words if by_words else r.n_bytes, r.n_removed, len(r.spans), bytes(r.kept)) for r in got.collect())
    assert have == want


def noisy(seed, n=60):
    rng = random.Random(seed)
    base = [" ".join(rng.choice(["ab", "cd", "efé", "g", "hij"]) for _ in range(rng.randint(0, 90))) for _ in range(12)]
    rows = []
    for i in range(n):
        text = "".join(t[rng.randint(0, len(t)) :][: rng.randint(20, 300)] + rng.choice([" ", "\n", "", "\t "]) for t in rng.sample(base, 3))
        rows.append((rng.randint(0, 40) if i % 3 else i + 100, text))
    return rows


@pytest.mark.parametrize("seed", [1, 2])
def test_noisy(spark, seed, monkeypatch):
    df = docs(spark, noisy(seed)).repartition(3)
    check(df, True, 13)
    check(df, False, 50)


def test_odd_rows(spark, small):
    check(docs(spark), True, 13)
    check(docs(spark), False, 50)
    assert suffix_dedup.substring_dedup(docs(spark).limit(0)).count() == 0
    assert fm_dedup.passage_dedup(docs(spark).limit(0)).count() == 0


def test_documents(spark, small):
    check(table(spark, small, "documents"), True, 13)
    check(table(spark, small, "documents"), False, 50)


@pytest.mark.parametrize("batch", [1, 7, 50])
def test_family_in_small_batches(batch):
    rng = np.random.default_rng(3)
    body = rng.integers(97, 99, 600, dtype=np.uint8)
    docs_of = np.sort(rng.integers(0, 9, 591))
    family, got = suffix_dedup.SuffixFamily(10), []
    for a in range(0, 591, batch):
        got += family.add(body, np.arange(a, min(a + batch, 591)), docs_of[a : a + batch]).tolist()
    first = {}
    for k in range(591):
        first.setdefault(bytes(body[k : k + 10]), docs_of[k])
    assert got == [bool(first[bytes(body[k : k + 10])] < docs_of[k]) for k in range(591)]
    assert len(family.levels) <= 12


def test_index_counts():
    rng = np.random.default_rng(5)
    text = rng.integers(1, 6, 400)
    text[::17] = 0
    index = fm_dedup.FmIndex(text, np.arange(400), 6)
    starts = np.array([k for k in range(395) if (text[k : k + 5] > 0).all()])
    reached, low, high = index.matches(text, starts, 5)
    for s, r, a, b in zip(starts, reached, low, high):
        w = text[s : s + 5].tolist()
        n = sum(text[k : k + 5].tolist() == w for k in range(396))
        assert (r == 5) == (n > 1) and (n == 1 or b - a == n)


def test_sliding_min():
    x = np.random.default_rng(0).integers(0, 1 << 40, 200).astype(np.uint64)
    for w in (1, 2, 3, 7, 8, 43):
        assert windows.sliding_min(x, w).tolist() == [x[i : i + w].min() for i in range(200 - w + 1)]


def test_the_query_scans_and_merges_levels(monkeypatch, spark, small):
    """On a shard of the query's own making the family holds several levels and merges some."""
    families = []

    class Seen(suffix_dedup.SuffixFamily):
        def __init__(self, length):
            super().__init__(length)
            self.most = 0
            families.append(self)

        def least(self, *batch):
            out = super().least(*batch)
            self.most = max(self.most, len(self.levels))
            return out

    monkeypatch.setattr(suffix_dedup, "SuffixFamily", Seen)
    shape, shards = suffix_dedup.BYTES, 1  # 2.5 MB of text, less than a shard of the query
    import pyarrow as pa
    from pyspark.sql import functions as F

    rows = table(spark, "/root/testdata/sf0.01", "documents").select("text", F.col("doc_id").alias("key"), F.lit(0).cast("long").alias("twin")).toArrow()
    blocks = pa.Table.from_batches([b for part in np.array_split(np.arange(rows.num_rows), 6) for b in windows._blocks(shape, shards)(iter(rows.take(pa.array(part)).combine_chunks().to_batches()))])
    shard = np.array([-1 if s is None else s for s in blocks.column("shard").to_pylist()])
    for k in range(shards):
        windows._shard(shape, suffix_dedup.search)(blocks.take(pa.array(np.flatnonzero(shard == k))))
    assert len(families) == shards and max(f.most for f in families) > 2
    assert sum(f.scans for f in families) > 10 and sum(f.merges for f in families) > 0
