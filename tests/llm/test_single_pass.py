"""Sharding, quality rules, tokenising, packing and exact duplicates against plain Python."""

import hashlib
import re
import struct
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from joingraph.llm import bpe, exact_dedup, packing, quality, sharding
from joingraph.llm.common import table

from tests.llm.cases import TEXTS, docs

P = pytest.importorskip("joingraph._tokenizer_assets")
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def test_words_and_hashes():
    from joingraph.llm.common import word_hashes, words

    texts = ["ab cd ab", "", "ab", " cdé", "x"]
    raw = np.frombuffer("".join(texts).encode(), np.uint8)
    bounds = np.cumsum([0] + [len(t.encode()) for t in texts])
    s, e, upto = words(raw, bounds)
    assert [bytes(raw[a:b]).decode() for a, b in zip(s, e)] == [w for t in texts for w in WORD.findall(t)]
    assert np.diff(upto).tolist() == [3, 0, 1, 1, 1]
    h = word_hashes(raw, s, e)
    assert h[0] == h[2] == h[3] and h[1] != h[4]


def test_perfect_hash():
    rng = np.random.default_rng(1)
    digests = rng.integers(0, 256, (5000, 32), dtype=np.uint8)
    index = exact_dedup.PerfectHash(exact_dedup._keys(digests))
    assert sorted(index.slots(exact_dedup._keys(digests)).tolist()) == list(range(5000))
    # the stored form gives every key, held or foreign, the same slot
    foreign = rng.integers(0, 256, (1000, 32), dtype=np.uint8)
    stored = exact_dedup.PerfectHash.load(index.dump())
    assert stored.size == index.size == 5000
    for some in (digests, foreign):
        assert stored.slots(exact_dedup._keys(some)).tolist() == index.slots(exact_dedup._keys(some)).tolist()
    assert exact_dedup.PerfectHash.load(b"").slots(exact_dedup._keys(foreign)).max() == -1


def test_exact_dedup(spark):
    df = docs(spark)
    norm = lambda t: hashlib.sha256(re.sub(r"[\x20\x09-\x0D]+", " ", t or "").encode()).hexdigest()
    groups = defaultdict(list)
    for i, t in TEXTS:
        groups[norm(t)].append(i)
    for cut_at in (0, 4, 99):
        first = df.doc_id <= cut_at
        rows = exact_dedup.exact_dedup(df.where(first), df.where(~first | df.doc_id.isNull())).collect()
        assert len(rows) == len(TEXTS)
        assert Counter(r.text_sha256 for r in rows) == Counter({h: len(g) for h, g in groups.items()})
        for r in rows:
            ids = [i for i in groups[r.text_sha256] if i is not None]
            assert r.keep_id == (min(ids) if ids else None) and r.group_size == len(groups[r.text_sha256])
        assert Counter(r.text_sha256 for r in rows if r.kept) == Counter(groups.keys())
    assert exact_dedup.exact_dedup(df.limit(0), df.limit(0)).count() == 0


@pytest.mark.parametrize("shards", [1, 5, 16])
def test_sharding(spark, small, shards):
    rows = sharding.kd_shards(table(spark, small, "documents"), sharding.text_dims(), shards=shards).collect()
    texts = {r.doc_id: r.text for r in table(spark, small, "documents").collect()}
    assert sorted(r.doc_id for r in rows) == sorted(texts)
    load, slots, home = Counter(), defaultdict(list), {}
    for r in rows:
        raw = (texts[r.doc_id] or "").encode()
        assert r["size"] == len(raw) + 1 and r.text_crc32 == zlib.crc32(raw)
        load[r.shard] += r["size"]
        slots[r.shard].append(r.slot)
        assert home.setdefault(raw, r.shard) == r.shard
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert set(load) <= set(range(shards))
    largest = max(Counter({t: sum(r["size"] for r in rows if (texts[r.doc_id] or "").encode() == t) for t in home}).values())
    assert max(load.values()) <= sum(load.values()) / shards + largest


def test_sharding_odd_rows(spark):
    df = docs(spark)
    rows = sharding.kd_shards(df, sharding.text_dims(), shards=4).collect()
    assert Counter(r.doc_id for r in rows) == Counter(i for i, _ in TEXTS)
    assert len({(r.shard, r.slot) for r in rows}) == len(rows)
    by_bytes = sharding.kd_shards(df, sharding.text_dims(), target_bytes=4000).collect()
    assert len({r.shard for r in by_bytes}) > 1
    assert sharding.kd_shards(df.limit(0), sharding.text_dims(), shards=4).count() == 0


def base_brute(text):
    found = WORD.findall(text or "")
    lines = [x for x in (text or "").split("\n") if WORD.search(x)]
    windows = Counter(tuple(found[i : i + 3]) for i in range(len(found) - 2))
    hit = {k for i in range(len(found) - 2) if windows[tuple(found[i : i + 3])] > 1 for k in (i, i + 1, i + 2)}
    return len(found), sum(map(len, found)), sum(c in "#*$%&|<>" for c in text or ""), len(lines) - len(set(lines)), len(hit)


def test_quality_counts(spark, small):
    for df in (docs(spark), table(spark, small, "documents")):
        rows = quality.judge(df, None).collect()
        texts = defaultdict(list)
        for r in df.select("doc_id", "text").collect():
            texts[r.doc_id].append(r.text)
        assert len(rows) == sum(map(len, texts.values()))
        for r in rows:
            n, c, s, d, w = base_brute(texts[r.doc_id][0])
            assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == (n, c, s, d, w), r.doc_id
            assert r.base_failed == (n < 50 or 100 * w > 50 * n) and r.kept == (not r.base_failed)
    assert quality.judge(docs(spark).limit(0), None).count() == 0


def test_quality_model(spark):
    where = "/root/testdata/sf0.01"
    d, labels = table(spark, where, "documents"), table(spark, where, "labels")
    model = quality.train(d.where("doc_id % 2 = 0"), labels)
    marks = {r.doc_id: r.quality for r in labels.where("doc_id % 2 = 1").collect()}
    rows = [r for r in quality.judge(d, model).collect() if r.doc_id in marks]
    right = sum(r.kept == (marks[r.doc_id] == 1) for r in rows)
    assert right / len(rows) > 0.9
    assert quality.train(d, labels.limit(0)) is None


def test_bpe(spark, small):
    tiktoken = pytest.importorskip("tiktoken")
    path = P.path("byte_bpe_multi_50k.tiktoken")
    real = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=bpe.ranks_at(path).by_bytes, special_tokens={})
    for df in (docs(spark), table(spark, small, "documents")):
        rows = bpe.decode(bpe.encode(df, path, P.PATTERN), path).collect()
        texts = {r.doc_id: r.text or "" for r in df.select("doc_id", "text").collect()}
        assert len(rows) == df.count()
        for r in rows:
            assert list(r.ids) == real.encode_ordinary(texts[r.doc_id]), r.doc_id
            assert bytes(r.decoded) == texts[r.doc_id].encode()
    ranks = bpe.ranks_at(path)
    for piece in (b"a" * 300, b"abcabcabd" * 60, bytes(range(256)) * 2):
        assert ranks._by_heap(piece).tolist() == ranks._rounds(ranks.single[np.frombuffer(piece, np.uint8)][None])[0].tolist()
    assert bpe.encode(docs(spark).limit(0), path, P.PATTERN).count() == 0


def test_packing(spark, small):
    from tokenizers import Tokenizer

    path = P.path("word_bpe_49k.json")
    tokenizer = Tokenizer.from_file(path)
    for df in (docs(spark), table(spark, small, "documents")):
        rows = packing.pack(df, path).collect()
        want = Counter((r.doc_id, tuple([*tokenizer.encode(r.text or "", add_special_tokens=False).ids, 1])) for r in df.select("doc_id", "text").collect())
        pieces, sequences = defaultdict(list), defaultdict(list)
        for r in rows:
            ids = struct.unpack(f"<{len(r.ids) // 4}I", r.ids)
            assert len(ids) == r.length > 0
            pieces[r.doc_id].append((r.start, ids, r.doc_tokens))
            sequences[r.sequence_id].append((r.offset, r.length))
        for (i, ids), n in want.items():
            got = sorted(p for p in pieces[i] if p[2] == len(ids))
            assert sum(len(p[1]) for p in got) == n * len(ids)
            if n == 1:
                assert tuple(x for p in got for x in p[1]) == ids
        padding = 0
        for parts in sequences.values():
            at = 0
            for offset, length in sorted(parts):
                assert offset == at
                at += length
            assert at <= 2048
            padding += 0 if at & (at - 1) == 0 else 2048 - at
        assert padding == 0
    assert packing.pack(docs(spark).limit(0), path).count() == 0


def test_pieces_are_encoded_as_whole_texts():
    import random

    from tokenizers import Tokenizer

    path = P.path("word_bpe_49k.json")
    tokenizer, encoder, rng = Tokenizer.from_file(path), packing.PieceEncoder(path), random.Random(4)
    parts = ["it's", "I'LL,", "word", "Word.", "É", "é", "é", "=", "̸", "<|endoftext|>", "<|startoftext|>x", "12", "3.5", "!?", ".", ",", " ", "\n", " ", " ", "\x1c", "Σ", "ΟΔΟΣ", "İ", "ß", "ﬁ", "ÿ", "'", "s", "中文", "​", "́", "ⅷ", "-", "_", "\x00", "😀", "ñ;"]
    texts = ["".join(rng.choice(parts) for _ in range(rng.randint(1, 14))) for _ in range(4000)]
    ids, upto = encoder(texts, 1)
    for k, text in enumerate(texts):
        assert ids[upto[k] : upto[k + 1]].tolist() == [*tokenizer.encode(text, add_special_tokens=False).ids, 1], repr(text)
