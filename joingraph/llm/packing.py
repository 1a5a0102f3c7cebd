"""Packing of tokenised documents into sequences by attention cost.

Each task works on groups of about GROUP_TOKENS ids, and no row moves between tasks.  Of each
document whole sequences are cut first; what remains is placed in descending length, each remainder
into the open sequence of least cost (COST_LINEAR * n + COST_SQUARE * n * n over its pieces) that has
room for it, and is cut over several only where none has.  A group opens as many full sequences as
its remainders fill, and the rest of fewer ids goes to sequences whose lengths are powers of two, so
that nothing is padded.

White space separates the tokenizer's words, so a text is encoded piece by piece, and pieces seen
before are looked up: texts are parted and their distinct pieces found column by column.

Defined results: a null or empty text is the closing id alone; repeated rows and null ids are packed
like others; an empty table gives no pieces.
"""

from __future__ import annotations

import os
from codecs import charmap_decode
from collections.abc import Iterator
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from joingraph.llm.common import chunks, documents, flat, gather, table, trimmed, words

GROUP_TOKENS = 1 << 20
COST_LINEAR, COST_SQUARE = 1.0, 1.0 / 1024
#: Distinct pieces that a worker keeps encoded before it starts afresh.
CACHED_PIECES = 1_000_000
#: Text that is encoded at once, unless a single text is longer.
STEP_BYTES = 2 << 20
PIECES = "doc_id long, start long, length long, ids binary, doc_tokens long, sequence_id long, offset long"


@lru_cache(2)
def _tokenizer(path: str):
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path)


_LETTER, _MARK = np.zeros(256, bool), np.zeros(256, bool)
_LETTER[[*range(ord("A"), ord("Z") + 1), *range(ord("a"), ord("z") + 1)]] = True
_MARK[list(b".,;:!?")] = True
#: First byte of the Latin-1 letters in UTF-8; of what it leads, two are signs.
_LATIN, _SIGNS = 0xC3, (0x97, 0xB7)
#: Characters that stand for bytes in byte-level vocabularies: others for 127 to 160 and 173, else the same.
_SHOWN = "".join(chr(162 + b if 127 <= b <= 160 else 323 if b == 173 else b) for b in range(256))


def pieces(raw: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the pieces of flat texts, which of them are plain, and the bounds of each text's.

    A run of ASCII or Latin-1 letters is plain, without the marks that end it and are the next piece;
    any other run between white space is one piece.  The tokenizer parts these letters from the
    marks too, and knows their lower case only.
    """
    s, e, upto = words(raw, bounds)
    if not len(s):
        return s, e, np.zeros(0, bool), upto
    letter = _LETTER[raw]
    lead = np.flatnonzero(raw[:-1] == _LATIN)
    lead = lead[(raw[lead + 1] != _SIGNS[0]) & (raw[lead + 1] != _SIGNS[1])]
    letter[lead] = letter[lead + 1] = True
    others = np.concatenate([[0], np.cumsum(~letter, dtype=np.int64)])
    unmarked = np.maximum.accumulate(np.where(_MARK[raw], 0, np.arange(1, len(raw) + 1)))
    stem = np.maximum(unmarked[e - 1], s)
    letters = (stem > s) & (others[stem] == others[s])
    parted = letters & (stem < e)
    more = np.concatenate([[0], np.cumsum(parted)])
    at, marks = np.arange(len(s)) + more[:-1], np.flatnonzero(parted)
    starts, ends, plain = np.empty(len(s) + len(marks), np.int64), np.empty(len(s) + len(marks), np.int64), np.zeros(len(s) + len(marks), bool)
    starts[at], ends[at], plain[at] = s, np.where(parted, stem, e), letters
    starts[at[marks] + 1], ends[at[marks] + 1] = stem[marks], e[marks]
    return starts, ends, plain, upto + more[upto]


def _lowered(body: np.ndarray, letters: np.ndarray) -> np.ndarray:
    """`body` with the ASCII and Latin-1 letters among the bytes `letters` in lower case."""
    body = body + np.where(letters & (body >= ord("A")) & (body <= ord("Z")), np.uint8(32), np.uint8(0))
    second = np.flatnonzero(letters & (body == _LATIN)) + 1
    body[second[body[second] <= 0x9E]] += np.uint8(32)
    return body


class _Slots(dict):
    """Numbers for keys in the order in which they are first asked for; `new` has the latest."""

    def __init__(self):
        super().__init__()
        self.new: list[bytes] = []

    def __missing__(self, key: bytes) -> int:
        slot = self[key] = len(self)
        self.new.append(key)
        return slot


class PieceEncoder:
    """Ids of texts by the tokenizer file, through the pieces between ASCII white space."""

    def __init__(self, path: str):
        tokenizer = _tokenizer(path)
        self.batch = getattr(tokenizer, "encode_batch_fast", tokenizer.encode_batch)
        self.merge = tokenizer.model.tokenize
        # plain words go to the model as they are, if all that the tokenizer does to them is to write bytes as characters
        probe = "plain words with ß à é ÿ í naïve straße øre"
        self.direct = list(chain.from_iterable(self._merged([w.encode() for w in probe.split()]))) == tokenizer.encode(probe, add_special_tokens=False).ids
        self._clear()

    def _clear(self) -> None:
        self.slots = _Slots()  # of pieces, plain ones in lower case
        self.slots[b""] = 0  # closes a text
        self.ids, self.start, self.length = np.zeros(1, np.uint32), np.zeros(1, np.int64), np.ones(1, np.int64)

    def _merged(self, plain: list[bytes]) -> list[list[int]]:
        texts = charmap_decode(b" ".join(plain), "strict", _SHOWN)[0].split(" ") if plain else []
        return [[token.id for token in self.merge(w)] for w in texts]

    def _encode_new(self, plain: np.ndarray) -> None:
        new, self.slots.new = self.slots.new, []
        plain = plain & self.direct
        rest = [new[k].decode() for k in np.flatnonzero(~plain).tolist()]
        coded = self._merged([new[k] for k in np.flatnonzero(plain).tolist()])
        coded += [e.ids for e in self.batch(rest, add_special_tokens=False)] if rest else []
        size = np.fromiter(map(len, coded), np.int64, len(coded))
        place = np.argsort(np.argsort(~plain, kind="stable"))  # the plain ones come first
        self.start = np.append(self.start, (len(self.ids) + np.cumsum(size) - size)[place])
        self.length = np.append(self.length, size[place])
        self.ids = np.append(self.ids, np.fromiter(chain.from_iterable(coded), np.uint32, int(size.sum())))

    def __call__(self, texts: list[str], closing: int) -> tuple[np.ndarray, np.ndarray]:
        """Flat ids with the closing id after each text, and the bounds of each."""
        return self.encode(*flat(pa.array(texts, pa.large_string())), closing)

    def encode(self, raw: np.ndarray, bounds: np.ndarray, closing: int) -> tuple[np.ndarray, np.ndarray]:
        """The same of flat texts."""
        if len(self.slots) > CACHED_PIECES:
            self._clear()
        self.ids[0] = closing
        starts, ends, plain, upto = pieces(raw, bounds)
        length = ends - starts
        body = _lowered(gather(raw, starts, length), np.repeat(plain, length))
        offsets = np.concatenate([[0], np.cumsum(length)]).astype(np.int32)
        column = pa.Array.from_buffers(pa.binary(), len(starts), [None, pa.py_buffer(offsets), pa.py_buffer(body)]).dictionary_encode()
        code, distinct, known = column.indices.to_numpy(), column.dictionary.to_numpy(zero_copy_only=False).tolist(), len(self.slots)
        slot = np.fromiter(map(self.slots.__getitem__, distinct), np.int64, len(distinct))
        if self.slots.new:
            letters = np.zeros(len(distinct), bool)
            letters[code] = plain
            self._encode_new(letters[slot >= known])
        # each text's pieces, then the closing one
        n = np.diff(upto)
        at = np.zeros(len(starts) + len(n), np.int64)
        at[np.arange(len(starts)) + np.repeat(np.arange(len(n)), n)] = slot[code]
        size = self.length[at]
        total = np.concatenate([[0], np.cumsum(size)])
        return gather(self.ids, self.start[at], size), total[upto + np.arange(len(upto))]


def capacities(tokens: int, capacity: int) -> list[int]:
    """Full sequences for `tokens` ids, then powers of two for what is left over."""
    rest = tokens % capacity
    return [capacity] * (tokens // capacity) + [1 << b for b in range(rest.bit_length() - 1, -1, -1) if rest >> b & 1]


def plan(lengths: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Pieces of documents of these lengths: document, start, length, sequence, offset."""
    full = lengths // capacity
    doc = np.repeat(np.arange(len(lengths)), full)
    nth = np.arange(len(doc)) - np.repeat(np.cumsum(full) - full, full)
    rest = lengths - full * capacity
    out = [(doc, nth * capacity, np.full(len(doc), capacity), np.arange(len(doc)), np.zeros(len(doc), np.int64))]
    room = np.array(capacities(int(rest.sum()), capacity), np.int64)
    used, cost = np.zeros(len(room), np.int64), np.zeros(len(room))
    placed: list[tuple[int, int, int, int, int]] = []
    for d in np.argsort(-rest, kind="stable").tolist():
        left, at = int(rest[d]), int(full[d]) * capacity
        while left:
            fits = room >= left
            k = int(np.where(fits if fits.any() else room > 0, cost, np.inf).argmin())
            n = min(left, int(room[k]))
            placed.append((d, at, n, len(doc) + k, int(used[k])))
            room[k] -= n
            used[k] += n
            cost[k] += COST_LINEAR * n + COST_SQUARE * n * n
            left, at = left - n, at + n
    out.append(tuple(np.array(placed, np.int64).reshape(-1, 5).T))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))  # type: ignore[return-value]


def pack(docs: DataFrame, path: str, capacity: int = 2048, closing: int = 1, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each piece: doc_id, start, length, ids (little-endian unsigned 32-bit),
    doc_tokens, sequence_id, offset.  Sequence ids hold the partition in their upper bits, so a task
    that is run again gives the same ones."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, first = PieceEncoder(path), TaskContext.get().partitionId() << 36
        held: list[tuple[pa.Array, np.ndarray, np.ndarray]] = []
        tokens = 0

        def flush() -> pa.RecordBatch:
            nonlocal first
            ids = np.concatenate([h[1] for h in held])
            lengths = np.concatenate([np.diff(h[2]) for h in held])
            begin = np.cumsum(lengths) - lengths
            doc, start, size, sequence, offset = plan(lengths, capacity)
            order = np.lexsort((offset, sequence))
            doc, start, size, sequence, offset = doc[order], start[order], size[order], sequence[order], offset[order]
            body = gather(ids, begin[doc] + start, size).astype("<u4")
            upto = np.concatenate([[0], np.cumsum(size * 4)]).astype(np.int32)
            names = pa.concat_arrays([h[0] for h in held]).take(pa.array(doc))
            blobs = pa.Array.from_buffers(pa.binary(), len(doc), [None, pa.py_buffer(upto), pa.py_buffer(body)])
            columns = [names, pa.array(start), pa.array(size), blobs, pa.array(lengths[doc]), pa.array(first + sequence), pa.array(offset)]
            first += int(sequence.max()) + 1
            return pa.RecordBatch.from_arrays(columns, [c.split()[0] for c in PIECES.split(", ")])

        for batch in batches:
            raw, bounds = flat(batch.column("text"))
            for a, b in chunks(bounds, STEP_BYTES):
                ids, upto = encoder.encode(raw[bounds[a] : bounds[b]], bounds[a : b + 1] - bounds[a], closing)
                held.append((batch.column("doc_id").slice(a, b - a), ids, upto))
                tokens += len(ids)
                if tokens >= GROUP_TOKENS:
                    yield flush()
                    held, tokens = [], 0
        if held:
            yield flush()

    return documents(docs, id_col, text_col).mapInArrow(trimmed(run), PIECES)


def op5(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents in sequences of 2048 ids."""
    from joingraph import _tokenizer_assets

    pieces = pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))
    return pieces.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")
