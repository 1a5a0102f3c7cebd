"""Windows that repeat across documents, found shard by shard.

A window is a fixed number of consecutive units (bytes or words) of one document.  Each window is
keyed by its minimizer, the gram of least hash in it, leftmost among equals; windows side by side
with one minimizer form a segment.  Equal windows have equal minimizers, so shards by minimizer see
all copies of a window, and one shuffle of segments is all that a search needs.  Segments travel as
compressed blocks, one row for each shard and flush, not as rows of their own.

Hot passages: of equal segments in one block only those of the least id are sent; the others are
covered for certain, and their spans are known at once (a map-side combine, so a passage in a third
of all documents sends one segment a block).  In a shard equal segments form a class, which the one
of least id stands for.  A class goes into the search if it has several documents or shares the
context of its minimizer, to one side or the other, with another class (every window holds one of
the two, so others match nothing).  The search gives the least id that holds each of its windows,
and these ids alone decide for every segment of the class.

The number of shards grows with the bytes of the table, so a shard's size does not.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from joingraph.llm.common import NO_ID, chunks, documents, flat, gather, mix64, parts_for, powers, union_of, word_hashes, words

#: Text whose segments form one shard, and segment bytes that a task gathers before it sends them.
SHARD_BYTES, FLUSH_BYTES = 4 << 20, 32 << 20
BLOCK = "shard int, meta binary, body binary, key long, twin long, spans binary"
SPANS = "key long, twin long, spans binary"
META = np.dtype([("doc", "<i8"), ("twin", "<u4"), ("pos", "<u4"), ("anchor", "<u2"), ("units", "<u2"), ("size", "<u4")])
_POLY = 0x9E3779B97F4A7C15


@dataclass(frozen=True)
class Shape:
    """Windows of `length` units, minimizers over grams of `gram` units."""

    unit: str
    length: int
    gram: int

    @property
    def reach(self) -> int:
        """Units of context that a window has beyond its minimizer on at least one side."""
        return (self.length - self.gram) // 2


def _words64(raw: np.ndarray) -> np.ndarray:
    """The 8 bytes from each place on, as a number; zeros follow the end."""
    wide = np.concatenate([raw, np.zeros(8, np.uint8)])
    return np.ndarray((len(raw),), "<u8", wide.data, 0, (1,))


def gram_hashes(shape: Shape, raw: np.ndarray, units: np.ndarray | None) -> np.ndarray:
    """32-bit hash of the gram that starts at each unit."""
    if shape.unit == "bytes":
        h = _words64(raw) * np.uint64(0xD6E8FEB86659FD93)
        h ^= h >> np.uint64(29)
        h *= np.uint64(0xA24BAED4963EE407)
    else:
        h = mix64(units * np.uint64(3) + np.append(units[1:], np.uint64(0)))
    return h >> np.uint64(32)


def sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum over x[i : i + width] for each i that has so many."""
    have, out = 1, x
    while have * 2 <= width:
        out = np.minimum(out[:-have], out[have:])
        have *= 2
    return np.minimum(out[: len(x) - width + 1], out[width - have : width - have + len(x) - width + 1]) if have < width else out


def segments(shape: Shape, grams: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Segments of flat documents: first unit, end, minimizer's place, minimizer's hash."""
    n, w = len(grams), shape.length - shape.gram + 1
    none = np.zeros(0, np.int64)
    if n < shape.length:
        return none, none, none, none.astype(np.uint64)
    least = sliding_min(grams << np.uint64(32) | np.arange(n, dtype=np.uint64), w)[: n - shape.length + 1]
    whole = np.ones(n + 1, bool)
    for end in bounds[1:]:
        whole[max(int(end) - shape.length + 1, 0) : int(end)] = False
    at = np.flatnonzero(whole[: len(least)])
    if not len(at):
        return none, none, none, none.astype(np.uint64)
    own = least[at]
    new = np.ones(len(at), bool)
    new[1:] = (own[1:] != own[:-1]) | (at[1:] != at[:-1] + 1)
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(at)) - 1
    return at[first], at[last] + shape.length, (own[first] & np.uint64(0xFFFFFFFF)).astype(np.int64), own[first] >> np.uint64(32)


def same_bytes(raw: np.ndarray, a: np.ndarray, b: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Which pieces of `raw` at a and b, of `size` > 0 bytes each, are equal."""
    if not len(a):
        return np.zeros(0, bool)
    same = gather(raw, a, size) == gather(raw, b, size)
    return np.logical_and.reduceat(same, np.cumsum(size) - size)


def leads(raw: np.ndarray, start: np.ndarray, size: np.ndarray, doc: np.ndarray) -> np.ndarray:
    """For each piece, the one of least id (then the first) among the pieces equal to it, byte for byte."""
    out = np.arange(len(start))
    if len(start) < 2:
        return out
    u, h = _words64(raw), size.astype(np.uint64) * np.uint64(_POLY)
    left = np.arange(len(start))
    at = 0
    while len(left):  # eight bytes a round; the last eight overlap the ones before
        place = np.minimum(start[left] + at, start[left] + np.maximum(size[left] - 8, 0))
        word = u[place]
        short = size[left] < 8
        word[short] &= (np.uint64(1) << (8 * size[left][short]).astype(np.uint64)) - np.uint64(1)
        h[left] = mix64(h[left] ^ word)
        at += 8
        left = left[size[left] > at]
    order = np.lexsort((doc, h))
    head = np.ones(len(order), bool)
    head[1:] = h[order][1:] != h[order][:-1]
    lead = order[np.maximum.accumulate(np.where(head, np.arange(len(order)), 0))]
    like = np.flatnonzero((order != lead) & (size[order] == size[lead]))
    like = like[same_bytes(raw, start[order[like]], start[lead[like]], size[order[like]])]
    out[order[like]] = lead[like]
    return out


def _blocks(shape: Shape, shards: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    names = [c.split()[0] for c in BLOCK.split(", ")]
    kinds = [pa.int32(), pa.binary(), pa.binary(), pa.int64(), pa.int64(), pa.binary()]

    def batch_of(rows: list[tuple]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pack = zstandard.ZstdCompressor(level=3)
        held: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        weight = 0

        def flush() -> Iterator[pa.RecordBatch]:
            shard, meta, body = (np.concatenate(x) for x in zip(*held, strict=True))
            begin = np.cumsum(meta["size"].astype(np.int64)) - meta["size"]
            order = np.argsort(shard, kind="stable")
            edge = np.flatnonzero(np.append(True, shard[order][1:] != shard[order][:-1]))
            for part in np.split(np.arange(len(edge)), range(64, len(edge), 64)):
                rows = []
                for k in part:
                    own = order[edge[k] : edge[k + 1] if k + 1 < len(edge) else len(order)]
                    m = meta[own]
                    columns = b"".join(np.ascontiguousarray(m[f]).tobytes() for f in META.names)
                    rows.append((int(shard[own[0]]), pack.compress(columns), pack.compress(gather(body, begin[own], m["size"]).tobytes()), None, None, None))
                yield batch_of(rows)

        for batch in batches:
            keys = batch.column("key").to_numpy()
            twins = batch.column("twin").to_numpy()
            raw_all, bounds_all = flat(batch.column("text"))
            for a, b in chunks(bounds_all):
                raw, bounds = raw_all[bounds_all[a] : bounds_all[b]], bounds_all[a : b + 1] - bounds_all[a]
                units = None
                if shape.unit == "words":  # the words with one space after each
                    s, e, bounds = words(raw, bounds)
                    units = word_hashes(raw, s, e)
                    raw = gather(np.append(raw, np.uint8(32)), s, e - s + 1)
                    place = np.concatenate([[0], np.cumsum(e - s + 1)])
                    raw[place[1:] - 1] = 32
                else:
                    place = np.arange(len(raw) + 1)
                first, end, anchor, h = segments(shape, gram_hashes(shape, raw, units), bounds)
                if not len(first):
                    continue
                row = np.searchsorted(bounds, first, side="right") - 1
                doc = keys[a + row]
                start, size = place[first], place[end] - place[first]
                late = doc > doc[leads(raw, start, size, doc)]
                known = []
                order = np.flatnonzero(late)
                edges = np.flatnonzero(np.append(True, row[order][1:] != row[order][:-1])) if len(order) else []
                for k, own in zip(edges, np.split(order, edges[1:]) if len(order) else [], strict=True):
                    r = row[order[k]]
                    s2, e2 = union_of(first[own] - bounds[r], end[own] - bounds[r])
                    known.append((int(mix64(np.array([keys[a + r]]))[0] % np.uint64(shards)), None, None, int(keys[a + r]), int(twins[a + r]), np.stack([s2, e2], 1).tobytes()))
                if known:
                    yield batch_of(known)
                keep = np.flatnonzero(~late)
                meta = np.empty(len(keep), META)
                meta["doc"], meta["twin"], meta["pos"] = doc[keep], twins[a + row[keep]], first[keep] - bounds[row[keep]]
                meta["anchor"], meta["units"], meta["size"] = anchor[keep] - first[keep], end[keep] - first[keep], size[keep]
                held.append(((mix64(h[keep]) % np.uint64(shards)).astype(np.int32), meta, gather(raw, start[keep], size[keep])))
                weight += len(held[-1][2])
                if weight >= FLUSH_BYTES:
                    yield from flush()
                    held, weight = [], 0
        if held:
            yield from flush()

    return run


def _open(t: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """Segments of a shard in the order of their ids: what is known of each, and their bytes."""
    unpack = zstandard.ZstdDecompressor()
    metas, bodies = [], []
    for packed, body in zip(t.column("meta").to_pylist(), t.column("body").to_pylist(), strict=True):
        if packed is None:
            continue
        columns = unpack.decompress(packed)
        n, at = len(columns) // META.itemsize, 0
        m = np.empty(n, META)
        for f in META.names:
            m[f] = np.frombuffer(columns, META[f], n, at)
            at += n * META[f].itemsize
        metas.append(m)
        bodies.append(np.frombuffer(unpack.decompress(body), np.uint8))
    if not metas:
        return np.zeros(0, META), np.zeros(0, np.uint8)
    meta, body = np.concatenate(metas), np.concatenate(bodies)
    begin = np.cumsum(meta["size"].astype(np.int64)) - meta["size"]
    order = np.lexsort((meta["pos"], meta["doc"]))
    return meta[order], gather(body, begin[order], meta["size"][order])


def _context(shape: Shape, meta: np.ndarray, body: np.ndarray, unit_at: np.ndarray, units: np.ndarray | None) -> np.ndarray:
    """Which segments share the context of their minimizer, to the left or to the right, with another."""
    reach, gram = shape.reach, shape.gram
    place = unit_at + meta["anchor"]  # the minimizer, counted in units of all segments
    out = np.zeros(len(meta), bool)
    if shape.unit == "words":
        p = powers(_POLY, len(units) + 1)
        run = np.concatenate([[np.uint64(0)], np.cumsum(mix64(units) * p[:-1], dtype=np.uint64)])
        back = powers(pow(_POLY, -1, 1 << 64), len(units) + 1)
        span = lambda x, n: (run[x + n] - run[x]) * back[x]
    else:
        u = _words64(body)

        def span(x: np.ndarray, n: int) -> np.ndarray:
            h = np.zeros(len(x), np.uint64)
            for o in [*range(0, n - 8, 8), n - 8]:
                h = mix64(h ^ u[x + o])
            return h

    ahead, behind = meta["anchor"] >= reach, meta["units"].astype(np.int64) - meta["anchor"] - gram >= reach
    for side, shift in ((ahead, reach), (behind, 0)):
        at = np.flatnonzero(side)
        _, inverse, count = np.unique(span(place[at] - shift, reach + gram), return_inverse=True, return_counts=True)
        out[at[count[inverse] > 1]] = True
    return out


#: Gets segments in the order of their ids (what is known of each, where its bytes start in the body,
#: the body); returns the least id that holds each of their windows, one after the other.
Search = Callable[[Shape, np.ndarray, np.ndarray, np.ndarray], np.ndarray]


def _decided(shape: Shape, search: Search, meta: np.ndarray, body: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Runs to remove: the segment that each belongs to, its first unit and its end in the document."""
    size = meta["size"].astype(np.int64)
    begin = np.cumsum(size) - size
    lead = leads(body, begin, size, meta["doc"])
    heads = np.flatnonzero(lead == np.arange(len(meta)))
    body = gather(body, begin[heads], size[heads])
    begin = np.cumsum(size[heads]) - size[heads]
    units, unit_at = None, begin
    if shape.unit == "words":
        s, e, _ = words(body, np.array([0, len(body)]))
        units = word_hashes(body, s, e)
        unit_at = np.cumsum(meta["units"][heads].astype(np.int64)) - meta["units"][heads]
    several = np.zeros(len(meta), bool)
    several[lead[meta["doc"] > meta["doc"][lead]]] = True
    go = np.flatnonzero(several[heads] | _context(shape, meta[heads], body, unit_at, units))
    del units
    if not len(go):
        none = np.zeros(0, np.int64)
        return none, none, none
    least = search(shape, meta[heads[go]], begin[go], body)
    count = meta["units"][heads[go]].astype(np.int64) - shape.length + 1
    upto = np.cumsum(count) - count
    most = np.maximum.reduceat(least, upto)
    class_of = np.full(len(meta), -1)
    class_of[heads[go]] = np.arange(len(go))
    class_of = class_of[lead]
    mine = np.flatnonzero(class_of >= 0)
    cls, doc = class_of[mine], meta["doc"][mine]
    every = most[cls] < doc  # all windows stand in documents with smaller ids
    some, whole = mine[~every], mine[every]
    n = count[class_of[some]]
    seg = np.repeat(some, n)
    at = np.arange(len(seg)) - np.repeat(np.cumsum(n) - n, n)
    hit = least[upto[class_of[seg]] + at] < meta["doc"][seg]
    seg, at = seg[hit], at[hit]
    first = np.concatenate([meta["pos"][whole].astype(np.int64), meta["pos"][seg].astype(np.int64) + at])
    length = np.concatenate([meta["units"][whole].astype(np.int64), np.full(len(seg), shape.length)])
    return np.concatenate([whole, seg]), first, first + length


def _shard(shape: Shape, search: Search) -> Callable[[pa.Table], pa.Table]:
    def run(t: pa.Table) -> pa.Table:
        out: list[tuple[int, int, bytes]] = [(k, w, s) for k, w, s in zip(t.column("key").to_pylist(), t.column("twin").to_pylist(), t.column("spans").to_pylist(), strict=True) if s is not None]
        meta, body = _open(t)
        if len(meta):
            hit, first, end = _decided(shape, search, meta, body)
            order = np.lexsort((first, meta["twin"][hit], meta["doc"][hit]))
            hit, first, end = hit[order], first[order], end[order]
            new = np.ones(len(hit), bool)
            new[1:] = (meta["doc"][hit][1:] != meta["doc"][hit][:-1]) | (meta["twin"][hit][1:] != meta["twin"][hit][:-1])
            edge = np.append(np.flatnonzero(new), len(hit))
            for a, b in zip(edge[:-1], edge[1:], strict=True):
                s, e = union_of(first[a:b], end[a:b])
                out.append((int(meta["doc"][hit[a]]), int(meta["twin"][hit[a]]), np.stack([s, e], 1).tobytes()))
        cols = list(zip(*out, strict=True)) if out else [(), (), ()]
        return pa.table({"key": pa.array(cols[0], pa.int64()), "twin": pa.array(cols[1], pa.int64()), "spans": pa.array(cols[2], pa.binary())})

    return run


KEPT = "doc_id long, n_units long, n_removed long, spans array<struct<start:long,end:long>>, kept binary"


def _strip(shape: Shape) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    spans_type = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unpack = zstandard.ZstdDecompressor()
        for batch in batches:
            rows: list[tuple[int, int, list, bytes]] = []
            ids, at, weight = batch.column("doc_id"), 0, 0

            def out() -> pa.RecordBatch:
                n, gone, spans, kept = zip(*rows, strict=True)
                columns = [ids.slice(at, len(rows)), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(spans, spans_type), pa.array(kept, pa.binary())]
                return pa.RecordBatch.from_arrays(columns, [c.split()[0] for c in KEPT.split(", ")][:5])

            for body, blobs in zip(batch.column("body"), batch.column("blobs"), strict=True):
                text = unpack.decompress(body.as_py())
                units = text.split() if shape.unit == "words" else text
                pairs = np.frombuffer(b"".join(blobs.as_py() or []), np.int64).reshape(-1, 2)
                s, e = union_of(pairs[:, 0], pairs[:, 1])
                s, e = s.tolist(), e.tolist()
                parts = [units[a:b] for a, b in zip([0, *e], [*s, len(units)], strict=True)]
                kept = b" ".join(w for p in parts for w in p) if shape.unit == "words" else b"".join(parts)
                rows.append((len(units), sum(e) - sum(s), [{"start": a, "end": b} for a, b in zip(s, e, strict=True)], kept))
                weight += len(kept)
                if weight > 8 << 20:
                    yield out()
                    at, weight, rows = at + len(rows), 0, []
            if rows:
                yield out()

    return run


def _squeeze(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    pack = zstandard.ZstdCompressor(level=3)
    for batch in batches:
        raw, bounds = flat(batch.column("text"))
        view = memoryview(raw)
        packed = pa.array([pack.compress(view[a:b]) for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True)], pa.binary())
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("key"), batch.column("twin"), packed], ["doc_id", "key", "twin", "body"])


def first_stays(docs: DataFrame, shape: Shape, search: Search, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each document: doc_id, n_units, n_removed, the removed runs (in units) and what is
    kept.  A unit goes if a window over it also starts in a document with a smaller id."""
    spark = docs.sparkSession
    d = documents(docs, id_col, text_col).withColumn("key", F.coalesce("doc_id", F.lit(int(NO_ID))))
    facts = d.agg(F.sum(F.octet_length("text")).alias("bytes"), F.count(F.lit(1)).alias("n")).first()
    shards = parts_for(spark, int(facts.bytes or 0), SHARD_BYTES)
    # rows that share an id are told apart by their text; else this column is constant
    shared = d.groupBy("key").count().where("count > 1").limit(1).count()
    d = d.withColumn("twin", F.crc32(F.col("text").cast("binary")) if shared else F.lit(0).cast("long"))
    found = d.mapInArrow(_blocks(shape, shards), BLOCK).groupBy("shard").applyInArrow(_shard(shape, search), SPANS)
    spans = found.groupBy("key", "twin").agg(F.collect_list("spans").alias("blobs"))
    rows = d.mapInArrow(_squeeze, "doc_id long, key long, twin long, body binary")
    return rows.join(spans, ["key", "twin"], "left").select("doc_id", "body", "blobs").mapInArrow(_strip(shape), KEPT)
