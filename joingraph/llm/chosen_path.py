"""N-gram Jaccard join by chosen paths.

A document is the set of its word n-grams.  Sets are embedded by POSITIONS minima; documents of
similarity s agree at a position with probability s.  A run splits all documents by their value at
one position; a bucket above SMALL rows is split again and again, by its two positions that come
first in a hash order of its own path, and every document follows both.  A bucket is brute-forced on
the embedded sets once it is small, once a split has left it nearly whole (its documents agree
almost everywhere, so more splits would not part them), or at DEPTH.  Runs repeat until a pair at
the threshold is missed with a chance below 1 - RECALL, were it split DEPTH times in each.  Before
the first split large buckets are compared block by block; what that has connected is one part from
then on.  A bucket that is one part needs nothing more, and one with at most SMALL documents outside
its largest part is not split: those meet all of it.  Buckets that stay large are brute-forced in blocks, so no bucket is ever one task's: first each block within
itself, dealt anew in each run, then, where a bucket's documents are not all connected by now, those
outside its largest part against all of it.

A task emits a spanning forest of its likely pairs, never the pairs, and what is connected already
counts as one there.  All documents connected by likely pairs form a cluster; within clusters each
pair of classes (equal sets) is compared once, exactly, on the whole n-gram sets, block against
block.  Links are counted there, with copies.  No document is in more than GRID blocks' pairs a side,
so the rows moved and made are linear in a group's size; the comparisons inside a task are not.

Defined results: a null, empty or blank text has no n-grams, and so a class of its own and no links;
a text of fewer words than n is one n-gram; repeated rows are copies; null ids come last.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from joingraph.llm.common import NO_ID, chunks, cut, documents, flat, mix64, table, trimmed, word_hashes, words
from joingraph.operators.star_components import star_components

N, SIMILARITY = 5, (4, 5)
POSITIONS, RECALL, DEPTH = 64, 0.99999, 4
#: A bucket up to this size is not split further; blocks of brute force hold so many rows.
SMALL, BLOCK = 256, 512
#: A part that holds this share of the bucket above it is not split further.
WHOLE = 0.9
#: How far the agreement of embedded sets may fall short of the similarity (five deviations): a pair at
#: the threshold agrees at fewer places with a chance of 3e-6.
SLACK = 0.25
#: Documents compared exactly in one block, and documents of small clusters in one task.
EXACT_BLOCK, TASK_DOCS = 256, 2000
#: Blocks that a bucket or cluster is dealt to at most when all are compared with all; larger ones go tile by tile.
GRID = 16
SKETCHED = "doc_id long, key long, twin long, cls long, n long, sketch binary"


def runs_for(similarity: float, recall: float, depth: int) -> int:
    """Runs after which a pair at `similarity` has been in one bucket with probability `recall`."""
    once = similarity * (1 - (1 - similarity) ** 2) ** (depth - 1)
    return max(1, math.ceil(math.log(1 - recall) / math.log(1 - once)))


def gram_sets(raw: np.ndarray, bounds: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct n-gram hashes of each flat text, sorted, and the bounds of each text's."""
    s, e, upto = words(raw, bounds)
    h = word_hashes(raw, s, e)
    count = np.diff(upto)
    size = np.where(count >= n, count - n + 1, np.minimum(count, 1))
    row = np.repeat(np.arange(len(count)), size)
    first = upto[:-1][row] + np.arange(len(row)) - np.repeat(np.cumsum(size) - size, size)
    gram = np.full(len(row), np.uint64(0x5BD1E995))
    for k in range(n):
        at = first + k
        inside = at < upto[1:][row]
        gram = mix64(gram * np.uint64(31) + np.where(inside, h[np.minimum(at, max(len(h) - 1, 0))], np.uint64(0))) if len(h) else gram
    order = np.argsort(gram, kind="stable")
    order = order[np.argsort(row[order], kind="stable")]
    gram, row = gram[order], row[order]
    new = np.ones(len(gram), bool)
    new[1:] = (gram[1:] != gram[:-1]) | (row[1:] != row[:-1])
    return gram[new], np.searchsorted(row[new], np.arange(len(count) + 1))


def class_hashes(gram: np.ndarray, upto: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each set, 0 for empty ones."""
    out = np.zeros(len(upto) - 1, np.uint64)
    some = np.flatnonzero(np.diff(upto))
    if len(some):
        start = upto[:-1][some]
        out[some] = mix64(np.add.reduceat(mix64(gram + np.uint64(0x1234567)), start) ^ mix64(np.bitwise_xor.reduceat(gram, start)))
    return out.view(np.int64)


def _sketch(n: int):
    factors = mix64(np.arange(1, POSITIONS + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw_all, bounds_all = flat(batch.column("text"))
            for a, b in chunks(bounds_all, 1 << 20):
                gram, upto = gram_sets(raw_all[bounds_all[a] : bounds_all[b]], bounds_all[a : b + 1] - bounds_all[a], n)
                size, out = np.diff(upto), np.zeros((b - a, POSITIONS), "<u4")
                some = np.flatnonzero(size)
                if len(some):
                    start = upto[:-1][some]
                    for k, f in enumerate(factors):
                        out[some, k] = np.minimum.reduceat((gram * f) >> np.uint64(32), start)
                blobs = pa.Array.from_buffers(pa.binary(), b - a, [None, pa.py_buffer(np.arange(b - a + 1, dtype=np.int32) * (4 * POSITIONS)), pa.py_buffer(out)])
                part = batch.slice(a, b - a)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("key"), part.column("twin"), pa.array(class_hashes(gram, upto)), pa.array(size.astype(np.int64)), blobs], [c.split()[0] for c in SKETCHED.split(", ")])

    return run


def _value(position) -> F.Column:
    """The embedded set's value at a position (a column or a number)."""
    return F.substring("sketch", 1 + 4 * position, 4) if isinstance(position, int) else F.expr(f"substring(sketch, 1 + 4 * {position}, 4)")


def _forest(same: np.ndarray) -> np.ndarray:
    """Least member of each row's component in a symmetric boolean matrix."""
    label = np.arange(len(same))
    while True:
        new = np.minimum(label, np.where(same, label[None, :], len(same)).min(axis=1))
        new = new[new]
        if (new == label).all():
            return label
        label = new


def _least(src: np.ndarray, dst: np.ndarray, n: int) -> np.ndarray:
    """Least member of each node's component, of n nodes with these edges."""
    label = np.arange(n)
    while len(src):
        a, b = label[src], label[dst]
        apart = a != b
        src, dst, a, b = src[apart], dst[apart], a[apart], b[apart]
        np.minimum.at(label, np.maximum(a, b), np.minimum(a, b))
        while (label[label] != label).any():
            label = label[label]
    return label


def _tiles(mine: np.ndarray, cross: bool, most: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Rows of two blocks (`cross`) or of one in pieces of about `most`, each with what it is compared
    with; nothing: with itself."""
    cut_up = lambda x: np.array_split(x, max(1, round(len(x) / most)))
    if cross:
        low = mine == mine.min()
        others = cut_up(np.flatnonzero(~low))
        yield from ((x, y) for x in cut_up(np.flatnonzero(low)) for y in others if len(y))
        return
    pieces = cut_up(np.arange(len(mine)))
    for k, x in enumerate(pieces):
        yield x, x[:0]
        yield from ((x, y) for y in pieces[k + 1 :])


def _across(one: np.ndarray, other: np.ndarray) -> np.ndarray:
    """Which pairs of the rows of a tile, end to end, are to be compared."""
    second = np.arange(len(one) + len(other)) >= len(one)
    return second[:, None] != second[None, :] if len(other) else ~np.eye(len(one), dtype=bool)


def _likely(floor: int):
    """A spanning forest of the likely pairs of all blocks of a task, between the labels of the rows."""

    def run(t: pa.Table) -> pa.Table:
        src, dst = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        node = t.column("node").to_numpy()
        left, right = t.column("i").to_numpy(), t.column("j").to_numpy()
        mine, label = t.column("b").to_numpy(), t.column("label").to_numpy()
        sketch = np.frombuffer(b"".join(t.column("sketch").to_pylist()), "<u4").reshape(-1, POSITIONS).astype(np.uint16)
        order = np.lexsort((label, right, left, node))
        change = np.ones(len(order), bool)
        change[1:] = (node[order][1:] != node[order][:-1]) | (left[order][1:] != left[order][:-1]) | (right[order][1:] != right[order][:-1])
        edge = np.append(np.flatnonzero(change), len(order))
        for a, b in zip(edge[:-1], edge[1:], strict=True):
            own = order[a:b]
            if b - a < 2:
                continue
            for one, other in _tiles(mine[own], left[own[0]] != right[own[0]], BLOCK):
                rows = own[np.append(one, other)]
                s = np.ascontiguousarray(sketch[rows].T)
                agree = np.zeros((len(rows), len(rows)), np.uint8)
                for k in range(POSITIONS):
                    agree += s[k][:, None] == s[k][None, :]
                head = _forest((agree >= floor) & _across(one, other) | np.eye(len(rows), dtype=bool))
                src.append(label[rows])
                dst.append(label[rows[head]])
        ends, number = np.unique(np.concatenate(src + dst), return_inverse=True)
        least = _least(*np.split(number, 2), len(ends))
        far = np.flatnonzero(least != np.arange(len(ends)))
        return pa.table({"src": pa.array(ends[far], pa.int64()), "dst": pa.array(ends[least[far]], pa.int64())})

    return run


def _blocks(size: F.Column, block: int) -> F.Column:
    return F.least(F.ceil(size / F.lit(block)), F.lit(GRID)).cast("int")


def _paired(rows: DataFrame) -> DataFrame:
    """Each row once for every pair of blocks, i <= j, of its own block b and one of the first `upto`."""
    return rows.withColumn("o", F.explode(F.sequence(F.lit(0), F.col("upto") - 1))).withColumns({"i": F.least("b", "o"), "j": F.greatest("b", "o")}).drop("o", "upto")


def _blocked(rows: DataFrame, size: str, block: int) -> DataFrame:
    """Each row once for every pair of blocks that it takes part in: i <= j, its own block b."""
    rows = rows.withColumn("upto", _blocks(F.col(size), block))
    return _paired(rows.withColumn("b", F.pmod(F.xxhash64("cls", F.lit(7)), F.col("upto")).cast("int")))


def _forests(rows: DataFrame, classes: DataFrame, slot: F.Column, similarity: float) -> DataFrame:
    """(src, dst): spanning forests of the likely pairs in the blocks of `rows`, each slot one task's."""
    floor = math.ceil((similarity - SLACK) * POSITIONS)
    slots = max(1, int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))) * 4
    rows = rows.join(classes.select("cls", "sketch"), "cls").withColumn("slot", F.pmod(slot, F.lit(slots)))
    return rows.select("slot", "node", "i", "j", "b", "label", "sketch").groupBy("slot").applyInArrow(_likely(floor), "src long, dst long")


def _mixed(rows: DataFrame, labelled: bool) -> DataFrame:
    """Rows of the buckets that are not connected yet, with the bucket's size and how many `others` it has
    outside its largest part; where not `labelled`, each row is a part."""
    if labelled:
        parts = rows.groupBy("node", "label").agg(F.count(F.lit(1)).alias("n"))
        counts = parts.groupBy("node").agg(F.sum("n").alias("size"), (F.sum("n") - F.max("n")).alias("others"))
    else:
        counts = rows.groupBy("node").agg(F.count(F.lit(1)).alias("size"), (F.count(F.lit(1)) - 1).alias("others"))
    return cut(rows.join(counts.where("others > 0"), "node"))


def _within(buckets: DataFrame, classes: DataFrame, similarity: float) -> DataFrame:
    """Likely pairs inside the blocks of buckets, (src, dst) of labels; blocks are dealt by the node, another
    way in each run, so that runs connect what one block has not met."""
    n = F.ceil(F.col("size") / F.lit(BLOCK))
    whole = buckets.withColumn("b", F.pmod(F.xxhash64("cls", "node"), n).cast("int")).withColumns({"i": F.col("b"), "j": F.col("b")})
    return _forests(whole, classes, F.when(F.col("size") <= BLOCK, F.col("node")).otherwise(F.xxhash64("node", "b")), similarity)


def _rest(leaves: DataFrame, part: DataFrame, classes: DataFrame, similarity: float) -> DataFrame | None:
    """Likely pairs between parts of large buckets: (src, dst), labels of `part`; none where each bucket is one part."""
    label = F.coalesce("label", "cls").alias("label")
    large = cut(leaves.select("cls", "node").join(part.withColumnRenamed("id", "cls"), "cls", "left").select("cls", "node", label))
    parts = large.groupBy("node", "label").agg(F.count(F.lit(1)).alias("n"))
    parts = cut(parts.groupBy("node").agg(F.max(F.struct("n", "label")).alias("top"), (F.sum("n") - F.max("n")).alias("others")).where("others > 0"))
    if parts.isEmpty():
        return None
    rows = large.join(parts, "node").withColumns({"few": _blocks(F.col("others"), BLOCK), "many": _blocks(F.col("top.n"), BLOCK), "inner": F.col("label") == F.col("top.label")})
    own = F.xxhash64("cls", "node")
    rows = rows.withColumn("b", F.when(F.col("inner"), F.col("few") + F.pmod(own, F.col("many"))).otherwise(F.pmod(own, F.col("few"))).cast("int"))
    rows = _paired(rows.withColumn("upto", F.when(F.col("inner"), F.col("few")).otherwise(F.col("few") + F.col("many"))))
    return _forests(rows, classes, F.xxhash64("node", "i", "j"), similarity)


def clusters(classes: DataFrame, similarity: float) -> DataFrame:
    """(id, label) of classes (cls, sketch) connected by likely pairs."""
    runs = runs_for(similarity, RECALL, DEPTH)
    paths = F.explode(F.array(*[F.struct(F.lit(r).alias("run"), F.xxhash64(F.lit(r), _value(r % POSITIONS)).alias("node")) for r in range(runs)]))
    level = classes.select("cls", paths.alias("p")).select("cls", "p.run", "p.node", F.lit(None).cast("long").alias("above"), F.col("cls").alias("label"))
    leaves, large, near = None, None, None
    for depth in range(1, DEPTH + 1):
        sized = _mixed(cut(level), near is not None)
        heavy = (F.col("others") > SMALL) & (F.col("size") <= WHOLE * F.coalesce("above", F.lit(1 << 60)))
        more = depth < DEPTH and (sized.agg(F.max("others")).first()[0] or 0) > SMALL
        done = (sized.where(~heavy) if more else sized).select("cls", "node", "size", "label")
        leaves = done if leaves is None else leaves.unionByName(done)
        if not more:
            break
        split = sized.where(heavy).drop("others")
        if near is None:
            near = star_components(_within(split, classes, similarity))
            split = split.drop("size", "label").join(near.withColumnRenamed("id", "cls"), "cls", "left").withColumn("label", F.coalesce("label", "cls"))
            # one block has been compared whole; of larger buckets with few outside the largest part only these are left
            split = _mixed(split, True).where(F.col("size") > BLOCK)
            large = split.where(F.col("others") <= SMALL).select("cls", "node", "size")
            split = split.where(F.col("others") > SMALL)
        # two positions of least hash under the node's own path
        ranked = F.slice(F.array_sort(F.transform(F.sequence(F.lit(0), F.lit(POSITIONS - 1)), lambda k: F.struct(F.xxhash64(F.col("node"), k).alias("h"), k.alias("k")))), 1, 2)
        split = split.join(classes.select("cls", "sketch"), "cls").withColumn("two", ranked).withColumn("pos", F.explode("two.k"))
        level = split.select("cls", "run", F.xxhash64("node", "pos", _value("pos")).alias("node"), F.col("size").alias("above"), "label").distinct()
    met = _within(leaves, classes, similarity)
    part = star_components(met if near is None else met.unionByName(near.select(F.col("id").alias("src"), F.col("label").alias("dst"))))
    wide = leaves.where(F.col("size") > BLOCK).select("cls", "node", "size")
    rest = _rest(wide if large is None else wide.unionByName(large), part, classes, similarity)
    if rest is None:
        return part
    return star_components(part.select(F.col("id").alias("src"), F.col("label").alias("dst")).unionByName(rest))


def _compare(n: int, p: int, q: int):
    """Exact links among the documents of each block pair: (cls, links with copies, least class of
    those linked in this block, whether the block is the whole cluster)."""

    def overlaps(sets: list[np.ndarray]) -> np.ndarray:
        own = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
        token, inverse, count = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
        shared = count > 1
        column = np.cumsum(shared) - 1
        use = shared[inverse]
        col, row = column[inverse[use]], own[use]
        order = np.argsort(col, kind="stable")
        col, row = col[order], row[order]
        both = np.zeros((len(sets), len(sets)), np.float32)
        width = max(1024, (8 << 20) // len(sets))
        for a in range(0, int(shared.sum()), width):
            lo, hi = np.searchsorted(col, [a, a + width])
            x = np.zeros((len(sets), min(width, int(shared.sum()) - a)), np.float32)
            x[row[lo:hi], col[lo:hi] - a] = 1
            both += x @ x.T
        return both.astype(np.int64)

    def run(t: pa.Table) -> pa.Table:
        unpack = zstandard.ZstdDecompressor()
        cluster, left, right = (t.column(c).to_numpy() for c in ("cluster", "i", "j"))
        mine, cls, copies = (t.column(c).to_numpy() for c in ("b", "cls", "copies"))
        whole = t.column("size").to_numpy() <= EXACT_BLOCK
        bodies = t.column("body")
        order = np.lexsort((cls, right, left, cluster))
        change = np.ones(len(order), bool)
        change[1:] = (cluster[order][1:] != cluster[order][:-1]) | (left[order][1:] != left[order][:-1]) | (right[order][1:] != right[order][:-1])
        edge = np.append(np.flatnonzero(change), len(order))
        out: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        for a, b in zip(edge[:-1], edge[1:], strict=True):
            own = order[a:b]
            if b - a < 2:
                continue
            sets = []
            for k in own:
                raw = np.frombuffer(unpack.decompress(bodies[int(k)].as_py()), np.uint8)
                sets.append(gram_sets(raw, np.array([0, len(raw)]), n)[0])
            links, src, dst = np.zeros(b - a, np.int64), [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
            for one, other in _tiles(mine[own], left[own[0]] != right[own[0]], EXACT_BLOCK):
                rows = np.append(one, other)
                size = np.array([len(sets[k]) for k in rows])
                linked = (overlaps([sets[k] for k in rows]) * (p + q) >= p * (size[:, None] + size[None, :])) & _across(one, other)
                links[rows] += linked @ copies[own[rows]]
                src.append(rows)
                dst.append(rows[_forest(linked | np.eye(len(rows), dtype=bool))])
            peer = _least(np.concatenate(src), np.concatenate(dst), b - a)
            out.append((cls[own], links, cls[own[peer]], whole[own]))
        cols = [np.concatenate(x) for x in zip(*out, strict=True)] if out else [np.zeros(0, np.int64)] * 4
        return pa.table({"cls": pa.array(cols[0], pa.int64()), "links": pa.array(cols[1].astype(np.int64), pa.int64()), "peer": pa.array(cols[2], pa.int64()), "whole": pa.array(cols[3].astype(bool))})

    return run


def _own_bodies(n: int):
    """Compressed texts of classes: of rows that share an id only those whose n-grams are the class's."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pack = zstandard.ZstdCompressor(level=3)
        for batch in batches:
            raw_all, bounds_all = flat(batch.column("text"))
            for a, b in chunks(bounds_all):
                raw, bounds = raw_all[bounds_all[a] : bounds_all[b]], bounds_all[a : b + 1] - bounds_all[a]
                own = class_hashes(*gram_sets(raw, bounds, n))
                view = memoryview(raw)
                packed = pa.array([pack.compress(view[x:y]) for x, y in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True)], pa.binary())
                part = batch.slice(a, b - a)
                out = pa.RecordBatch.from_arrays([part.column("cls"), part.column("cluster"), part.column("copies"), packed], ["cls", "cluster", "copies", "body"])
                yield out.filter(pa.array(own == part.column("cls").to_numpy()))

    return run


def _grouped(docs: DataFrame, n: int, similarity: tuple[int, int], id_col: str, text_col: str) -> DataFrame:
    """One row for each document: doc_id, key (the id, or NO_ID), twin (hash of its text), cls (null
    without n-grams), group (class that stands for its component), class_key, n_links."""
    p, q = similarity
    d = documents(docs, id_col, text_col).withColumns({"key": F.coalesce("doc_id", F.lit(int(NO_ID))), "twin": F.xxhash64("text")})
    sketched = cut(d.mapInArrow(trimmed(_sketch(n)), SKETCHED))
    classes = cut(sketched.where("n > 0").groupBy("cls").agg(F.min("key").alias("rep"), F.count(F.lit(1)).alias("copies"), F.first("sketch").alias("sketch")))
    part = clusters(classes, p / q)
    member = part.unionByName(part.select(F.col("label").alias("id"), "label").distinct()).select(F.col("id").alias("cls"), F.col("label").alias("cluster"))
    member = member.join(classes.select("cls", "rep", "copies"), "cls")

    # one text for each class: of the rows with the least id, one whose n-grams are the class's
    reps = sketched.select("key", "cls").join(member, "cls").where("key = rep").select("key", "cls", "cluster", "copies").distinct()
    texts = d.select("key", "text").join(reps, "key").mapInArrow(trimmed(_own_bodies(n)), "cls long, cluster long, copies long, body binary")
    texts = texts.withColumn("nth", F.row_number().over(Window.partitionBy("cls").orderBy("body"))).where("nth = 1").drop("nth")
    sizes = member.groupBy("cluster").agg(F.count(F.lit(1)).alias("size"))
    rows = _blocked(cut(texts).join(sizes, "cluster"), "size", EXACT_BLOCK)
    total = member.count()
    slots = max(int(d.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-total // TASK_DOCS))
    rows = rows.withColumn("slot", F.pmod(F.xxhash64("cluster", "i", "j"), F.lit(slots)))
    links = cut(rows.select("slot", "cluster", "size", "i", "j", "b", "cls", "copies", "body").groupBy("slot").applyInArrow(_compare(n, p, q), "cls long, links long, peer long, whole boolean"))
    # a cluster that one block held has its components already; blocks of larger ones are put together
    parted = star_components(links.where("NOT whole").select(F.col("cls").alias("src"), F.col("peer").alias("dst")))
    joined = parted.unionByName(links.where("whole AND cls <> peer").select(F.col("cls").alias("id"), F.col("peer").alias("label")))
    counts = links.groupBy("cls").agg(F.sum("links").alias("links"))
    whole = classes.select("cls", "rep", "copies").join(joined.withColumnRenamed("id", "cls"), "cls", "left").join(counts, "cls", "left").withColumn("group", F.coalesce("label", "cls"))
    least = whole.groupBy("group").agg(F.min("rep").alias("class_key"))
    result = whole.join(least, "group").select("cls", "group", "class_key", (F.col("copies") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"))
    return sketched.select("doc_id", "key", "twin", F.when(F.col("n") > 0, F.col("cls")).alias("cls")).join(result, "cls", "left")


def jaccard_join(docs: DataFrame, n: int = N, similarity: tuple[int, int] = SIMILARITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each document: doc_id, class_id (least id that links connect it with), n_links
    (documents at or above the similarity, given as a fraction, copies included)."""
    back = lambda c: F.when(c != F.lit(int(NO_ID)), c)
    found = _grouped(docs, n, similarity, id_col, text_col)
    return found.select("doc_id", F.when(F.col("class_key").isNull(), F.col("doc_id")).otherwise(back(F.col("class_key"))).alias("class_id"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"))


def representatives(docs: DataFrame, n: int = N, similarity: tuple[int, int] = SIMILARITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_, same_): id and text hash of the row that stands for each group of linked documents, the
    least by id, then by hash; a document without n-grams stands for itself."""
    found = _grouped(docs, n, similarity, id_col, text_col)
    own = F.struct(F.lit(0).alias("kind"), F.col("group").alias("a"), F.lit(0).cast("long").alias("b"))
    alone = F.struct(F.lit(1).alias("kind"), F.col("key").alias("a"), F.col("twin").alias("b"))
    first = found.groupBy(F.when(F.col("group").isNotNull(), own).otherwise(alone).alias("g")).agg(F.min(F.struct("key", "twin")).alias("m"))
    return first.select(F.when(F.col("m.key") != F.lit(int(NO_ID)), F.col("m.key")).alias("id_"), F.col("m.twin").alias("same_"))


def op4(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents with their near-duplicate class and number of links."""
    return jaccard_join(table(spark, sf_dir, "documents"))
