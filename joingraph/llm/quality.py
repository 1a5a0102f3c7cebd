"""Quality rules: fixed rules on counts, then a logistic regression over hashed word and character
n-grams, trained on labelled rows, its margins turned into probabilities on a held-out part.

Training takes labelled rows in the order of their ids' hash, at most TRAIN_ROWS of them and at most
TRAIN_BYTES of text; one task of an executor makes their features and fits, and only the weights
come to the driver.  Scoring is vectorised over Arrow batches of whole texts.

Defined results: a null or empty text has no words and fails the base rules; without labelled rows
of both classes the base rules decide alone; repeated rows and null ids are scored like others.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from joingraph.llm.common import chunks, documents, flat, mix64, powers, table, trimmed, word_hashes, words

#: Bounds of the labelled sample: rows, and bytes of their texts together.
TRAIN_ROWS, TRAIN_BYTES = 3000, 16 << 20
#: A document stays if its probability of good quality reaches this.
KEEP_FROM = 0.35
#: Base rules: words that a document needs, and the share of words in repeated 3-word windows.
MIN_WORDS, MAX_REPEATED = 50, 50
BITS = 18
SYMBOLS = np.zeros(256, np.int64)
SYMBOLS[list(b"#*$%&|<>")] = 1
#: Scale of mean n-gram weights, so that steps of the fit are of a sensible size.
SCALE = 25.0
VERDICT = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, p_good double, kept boolean"


def _span_sum(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    total = np.concatenate([[0], np.cumsum(values)])
    return total[bounds[1:]] - total[bounds[:-1]]


def _twice(keys: np.ndarray) -> np.ndarray:
    """Which keys occur twice or more."""
    _, inverse, count = np.unique(keys, return_inverse=True, return_counts=True)
    return count[inverse] > 1


def base_counts(raw: np.ndarray, bounds: np.ndarray, found: tuple[np.ndarray, np.ndarray, np.ndarray], hashes: np.ndarray) -> dict[str, np.ndarray]:
    """The counts that the base rules read, of each of the flat texts."""
    starts, ends, upto = found
    n, rows = len(raw), len(bounds) - 1
    row_of = np.repeat(np.arange(rows, dtype=np.uint64), np.diff(upto))
    letters = np.concatenate([[0], np.cumsum((raw & 0xC0) != 0x80)])
    word_chars = _span_sum(letters[ends] - letters[starts], upto)

    # lines: from each text's start and after each newline; those with a word count
    newline = np.flatnonzero(raw == 10)
    line_row = np.concatenate([np.arange(rows), np.searchsorted(bounds, newline, side="right") - 1])
    line_start = np.concatenate([bounds[:-1], newline + 1])
    order = np.lexsort((line_start, line_row))
    line_row, line_start = line_row[order], line_start[order]
    line_end = np.append(line_start[1:] - 1, n)
    final = np.append(line_row[1:] != line_row[:-1], True) if len(line_row) else np.zeros(0, bool)
    line_end[final] = bounds[line_row[final] + 1]
    worded = np.searchsorted(starts, line_end) > np.searchsorted(starts, line_start)
    line_row, line_start, line_end = line_row[worded], line_start[worded], line_end[worded]
    base = 0x9E3779B97F4A7C15
    seeds = mix64(np.arange(256, dtype=np.uint64) + np.uint64(7))
    run = np.zeros(n + 1, np.uint64)
    np.cumsum(seeds[raw] * powers(base, n), out=run[1:], dtype=np.uint64)
    h = (run[line_end] - run[line_start]) * powers(pow(base, -1, 1 << 64), n + 1)[line_start]
    h = mix64(h ^ (line_end - line_start).astype(np.uint64)) ^ mix64(line_row.astype(np.uint64) + np.uint64(1 << 40))
    _, first = np.unique(h, return_index=True)
    n_dup_lines = np.bincount(line_row, minlength=rows) - np.bincount(line_row[first], minlength=rows)

    covered = np.zeros(len(hashes) + 1, np.int64)
    if len(hashes) >= 3:
        inside = row_of[2:] == row_of[:-2]
        at = np.flatnonzero(inside)
        window = mix64(mix64(mix64(hashes[at]) + hashes[at + 1]) + hashes[at + 2]) ^ mix64(row_of[at] + np.uint64(1 << 41))
        hit = at[_twice(window)]
        covered[hit] += 1  # starts are distinct, so are starts + 3
        covered[hit + 3] -= 1
    return {
        "n_words": np.diff(upto),
        "word_chars": word_chars,
        "n_symbols": _span_sum(SYMBOLS[raw], bounds),
        "n_dup_lines": n_dup_lines,
        "n_repeat_words": _span_sum(np.cumsum(covered[:-1]) > 0, upto) if len(hashes) else np.zeros(rows, np.int64),
    }


def _letters(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First byte of each character, and the character's bytes as one number."""
    at = np.flatnonzero((raw & 0xC0) != 0x80)
    wide = np.concatenate([raw, np.zeros(4, np.uint8)])
    value = np.ndarray((len(raw),), "<u4", wide.data, 0, (1,))[at] if len(raw) else np.zeros(0, np.uint32)
    size = np.minimum(np.diff(np.append(at, len(raw))), 4)
    return at, (value & (np.uint32(0xFFFFFFFF) >> (8 * (4 - size)).astype(np.uint32))).astype(np.uint64)


def _grams(raw: np.ndarray, bounds: np.ndarray, found: tuple[np.ndarray, np.ndarray, np.ndarray], hashes: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """For each family of n-grams: its hashed feature at each place, and each text's first place
    and end.  Families: words, word pairs, characters by three and by five."""
    upto, shift = found[2], np.uint64(64 - BITS)

    def family(keys: np.ndarray, ends: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Places of `size` units that stay within their text; none where a text is shorter."""
        low = np.minimum(ends[:-1], len(keys))
        return (keys >> shift).astype(np.int32), low, np.maximum(np.minimum(ends[1:] - size + 1, len(keys)), low)

    yield family(hashes * np.uint64(0x9E3779B97F4A7C15), upto, 1)
    yield family(mix64(hashes[:-1] * np.uint64(3) + hashes[1:]), upto, 2)
    at, letter = _letters(raw)
    ends = np.searchsorted(at, bounds)
    for size in (3, 5):
        key = np.zeros(max(len(letter) - size + 1, 0), np.uint64)
        for k in range(size):
            key = key * np.uint64(0xD6E8FEB86659FD93) + letter[k : k + len(key)] + np.uint64(1)
        key ^= key >> np.uint64(29)
        yield family(key * np.uint64(0xA24BAED4963EE407), ends, size)


@dataclass(frozen=True)
class QualityModel:
    """Weights of the four families, the bias, and the line from margins to log-odds."""

    weights: np.ndarray
    bias: float
    slope: float
    offset: float

    def probability(self, raw, bounds, found, hashes) -> np.ndarray:
        margin = np.full(len(bounds) - 1, self.bias)
        for w, (ids, lo, hi) in zip(self.weights, _grams(raw, bounds, found, hashes), strict=True):
            total = np.concatenate([[0.0], np.cumsum(w[ids], dtype=np.float64)])
            margin += SCALE * (total[hi] - total[lo]) / np.maximum(hi - lo, 1)
        return 1.0 / (1.0 + np.exp(-np.clip(self.slope * margin + self.offset, -60, 60)))


def _sparse(batch: pa.RecordBatch) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(doc_id, good, features, values) of each row of the batch."""
    ids, good = batch.column("doc_id").to_pylist(), batch.column("good").to_pylist()
    raw_all, bounds_all = flat(batch.column("text"))
    for a, b in chunks(bounds_all):
        raw, bounds = raw_all[bounds_all[a] : bounds_all[b]], bounds_all[a : b + 1] - bounds_all[a]
        found = words(raw, bounds)
        families = list(_grams(raw, bounds, found, word_hashes(raw, *found[:2])))
        for i in range(b - a):
            f, v = [], []
            for k, (keys, lo, hi) in enumerate(families):
                own, count = np.unique(keys[lo[i] : hi[i]], return_counts=True)
                f.append(own.astype(np.int32) + np.int32(k << BITS))
                v.append((SCALE * count / max(int(hi[i] - lo[i]), 1)).astype(np.float32))
            yield ids[a + i], good[a + i], np.concatenate(f), np.concatenate(v)


#: Rows whose features one step of the fit holds in wide numbers at once.
FIT_ROWS = 200


def _fit(rows: list[tuple[int, np.ndarray, np.ndarray]], steps: int = 60, rate: float = 0.1, decay: float = 1e-5) -> tuple[np.ndarray, float]:
    """Full-batch Adam on the logistic loss with classes weighted evenly."""
    y = np.array([r[0] for r in rows], np.float64)
    weight = np.where(y == 1, 0.5 / max(y.sum(), 1), 0.5 / max((1 - y).sum(), 1))
    parts = []
    for k in range(0, len(rows), FIT_ROWS):
        part = rows[k : k + FIT_ROWS]
        parts.append((k, len(part), np.concatenate([r[1] for r in part]), np.concatenate([r[2] for r in part]), np.repeat(np.arange(len(part), dtype=np.int16), [len(r[1]) for r in part])))
    n = 4 << BITS
    w, bias = np.zeros(n), 0.0
    m, s, mb, sb = np.zeros(n), np.zeros(n), 0.0, 0.0
    for t in range(1, steps + 1):
        g, gb = decay * w, 0.0
        for k, size, ids, value, row in parts:
            margin = bias + np.bincount(row, value * w[ids], size)
            gap = weight[k : k + size] * (1 / (1 + np.exp(-np.clip(margin, -60, 60))) - y[k : k + size])
            g += np.bincount(ids, gap[row] * value, n)
            gb += gap.sum()
        m, s, mb, sb = 0.9 * m + 0.1 * g, 0.999 * s + 0.001 * g * g, 0.9 * mb + 0.1 * gb, 0.999 * sb + 0.001 * gb * gb
        fix = (1 - 0.9**t, 1 - 0.999**t)
        w -= rate * (m / fix[0]) / (np.sqrt(s / fix[1]) + 1e-8)
        bias -= rate * (mb / fix[0]) / (np.sqrt(sb / fix[1]) + 1e-8)
    return w, bias


def _calibrate(margin: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and offset of log-odds in the margin: Newton steps on the logistic loss, halved until
    they lower it, with targets drawn in from 0 and 1 so that parted classes keep finite odds."""
    center, spread = float(margin.mean()), float(margin.std()) or 1.0
    x = (margin - center) / spread
    up, down = y.sum(), len(y) - y.sum()
    target = np.where(y == 1, (up + 1) / (up + 2), 1 / (down + 2))

    def loss(c: np.ndarray) -> float:
        z = c[0] * x + c[1]
        return float((np.logaddexp(0, z) - target * z).sum() + 1e-3 * (c @ c))

    c = np.array([1.0, 0.0])
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(c[0] * x + c[1], -60, 60)))
        v, gap = p * (1 - p), p - target
        grad = np.array([(gap * x).sum(), gap.sum()]) + 2e-3 * c
        hess = np.array([[(v * x * x).sum(), (v * x).sum()], [(v * x).sum(), v.sum()]]) + (2e-3 + 1e-9) * np.eye(2)
        step, rate = np.linalg.solve(hess, grad), 1.0
        while rate > 1e-6 and loss(c - rate * step) > loss(c):
            rate /= 2
        c = c - rate * step
        if np.abs(rate * step).max() < 1e-8:
            break
    slope = max(c[0], 1e-6) / spread
    return float(slope), float(c[1] - slope * center)


def _model(held: list[tuple[int, int, np.ndarray, np.ndarray]]) -> QualityModel | None:
    """The fit of some rows' features, its odds calibrated on the quarter that is held out."""
    if len({r[1] for r in held}) < 2:
        return None
    held.sort(key=lambda r: (r[0], len(r[2])))
    fold = mix64(np.array([r[0] for r in held], np.int64).astype(np.uint64)) % np.uint64(4) == 0
    fit = [r[1:] for r, out in zip(held, fold, strict=True) if not out]
    test = [r[1:] for r, out in zip(held, fold, strict=True) if out]
    if len({r[0] for r in fit}) < 2:
        fit = test = [r[1:] for r in held]
    w, bias = _fit(fit)
    margin = np.array([bias + float(w[f] @ v) for _, f, v in test])
    y = np.array([r[0] for r in test], np.float64)
    slope, offset = _calibrate(margin, y) if 0 < y.sum() < len(y) else (1.0, 0.0)
    return QualityModel(w.reshape(4, -1).astype(np.float32), bias, slope, offset)


FITTED = "weights binary, bias double, slope double, offset double"


def _fitted(most: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, taken = [], 0
        for batch in batches:  # in the order of the ids' hash
            size = np.cumsum(np.diff(flat(batch.column("text"))[1])) + taken
            fits = int(np.searchsorted(size, most, side="right"))
            held += _sparse(batch.slice(0, fits))
            taken = int(size[-1]) if len(size) else taken
        model = _model(held)
        rows = [] if model is None else [{"weights": model.weights.tobytes(), "bias": float(model.bias), "slope": model.slope, "offset": model.offset}]
        yield pa.RecordBatch.from_pylist(rows, pa.schema([("weights", pa.binary()), ("bias", pa.float64()), ("slope", pa.float64()), ("offset", pa.float64())]))

    return run


def train(docs: DataFrame, labels: DataFrame, rows: int = TRAIN_ROWS, most_bytes: int = TRAIN_BYTES) -> QualityModel | None:
    """A model from `labels` (doc_id, quality) on `docs`; None without rows of both classes."""
    order = [F.xxhash64("doc_id"), "doc_id"]
    marks = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("good")).where("doc_id IS NOT NULL AND good IN (0, 1)")
    marks = marks.groupBy("doc_id").agg(F.max("good").alias("good")).orderBy(*order).limit(rows)
    texts = documents(docs).join(F.broadcast(marks), "doc_id").select("doc_id", "good", "text")
    found = texts.repartition(1).sortWithinPartitions(*order, F.xxhash64("text")).mapInArrow(trimmed(_fitted(most_bytes)), FITTED).collect()
    if not found:
        return None
    (m,) = found
    return QualityModel(np.frombuffer(m.weights, np.float32).reshape(4, -1), m.bias, m.slope, m.offset)


def _verdict(model: QualityModel | None, keep_from: float, raw: np.ndarray, bounds: np.ndarray) -> tuple[dict[str, np.ndarray], np.ndarray, np.ndarray, np.ndarray]:
    """Of flat texts: base counts, base_failed, p_good, kept."""
    found = words(raw, bounds)
    hashes = word_hashes(raw, *found[:2])
    counts = base_counts(raw, bounds, found, hashes)
    failed = (counts["n_words"] < MIN_WORDS) | (100 * counts["n_repeat_words"] > MAX_REPEATED * counts["n_words"])
    p = model.probability(raw, bounds, found, hashes) if model is not None else np.ones(len(bounds) - 1)
    return counts, failed, p, ~failed & (p >= keep_from)


def judge(docs: DataFrame, model: QualityModel | None, keep_from: float = KEEP_FROM, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each document: the base counts, base_failed, p_good (1 without a model), kept."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, bounds = flat(batch.column("text"))
            for a, b in chunks(bounds):
                counts, failed, p, kept = _verdict(shared.value, keep_from, raw[bounds[a] : bounds[b]], bounds[a : b + 1] - bounds[a])
                columns = [batch.column("doc_id").slice(a, b - a), *(pa.array(c.astype(np.int64)) for c in counts.values()), pa.array(failed), pa.array(p), pa.array(kept)]
                yield pa.RecordBatch.from_arrays(columns, [c.split()[0] for c in VERDICT.split(", ")])

    return documents(docs, id_col, text_col).mapInArrow(trimmed(run), VERDICT)


def keep_good(docs: DataFrame, model: QualityModel | None, keep_from: float = KEEP_FROM, text_col: str = "text") -> DataFrame:
    """The rows of `docs`, with all their columns, whose text is kept; nothing is joined or moved."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def kept(text: pa.Array) -> pa.Array:
        raw, bounds = flat(text)
        parts = [_verdict(shared.value, keep_from, raw[bounds[a] : bounds[b]], bounds[a : b + 1] - bounds[a])[3] for a, b in chunks(bounds)]
        return pa.array(np.concatenate(parts) if parts else np.zeros(0, bool))

    kept.__annotations__ = {"text": pa.Array, "return": pa.Array}
    return docs.where(F.arrow_udf(kept, "boolean")(F.coalesce(F.col(text_col).cast("string"), F.lit(""))))


def op2(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents judged by a model of the labelled ones."""
    docs = table(spark, sf_dir, "documents")
    return judge(docs, train(docs, table(spark, sf_dir, "labels")))
