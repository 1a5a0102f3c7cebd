"""The packing's encoder: its pieces, and what its tasks leave in a worker."""

import random
import re
from pathlib import Path

import numpy as np
import pytest
from joingraph.llm import packing
from joingraph.llm.common import flat

P = pytest.importorskip("joingraph._tokenizer_assets")
PIECE = re.compile("[A-Za-zÀ-ÖØ-öø-ÿ]+(?=[.,;:!?]*(?:[ \t\n\r\x0b\x0c]|$))|[^ \t\n\r\x0b\x0c]+")
LETTERS = re.compile("[A-Za-zÀ-ÖØ-öø-ÿ]+")
PARTS = ["it's", "I'LL,", "word", "Word.", "É", "é", "é", "=", "̸", "<|endoftext|>", "12", "3.5", "!?", ".", ",", " ", "\n", "\xa0", "\x1c", "Σ", "İ", "ß", "ÿ", "Ÿ", "中文", "×", "÷", "a×b", "Ã", "ÞÐ", "😀", "ñ;", "\xad"]


def texts(seed, n=3000):
    rng = random.Random(seed)
    return ["".join(rng.choice(PARTS) for _ in range(rng.randint(0, 12))) for _ in range(n)]


def test_pieces_of_bytes_are_those_of_characters():
    import pyarrow as pa

    given = texts(1)
    raw, bounds = flat(pa.array(given))
    starts, ends, plain, upto = packing.pieces(raw, bounds)
    got = [bytes(raw[a:b]).decode() for a, b in zip(starts, ends, strict=True)]
    for k, text in enumerate(given):
        assert got[upto[k] : upto[k + 1]] == PIECE.findall(text), repr(text)
    assert plain.tolist() == [LETTERS.fullmatch(w) is not None for w in got]
    length = ends - starts
    low = packing._lowered(raw[np.concatenate([np.arange(a, b) for a, b in zip(starts, ends, strict=True)])], np.repeat(plain, length)).tobytes().decode()
    assert low == "".join(w.lower() if p else w for w, p in zip(got, plain, strict=True))


@pytest.mark.parametrize("direct", [True, False])
def test_ids_are_the_tokenizers(direct):
    from tokenizers import Tokenizer

    path = P.path("word_bpe_49k.json")
    tokenizer, encoder = Tokenizer.from_file(path), packing.PieceEncoder(path)
    assert encoder.direct
    encoder.direct = direct
    for given in (texts(2), [], [""], texts(3, 500)):
        ids, upto = encoder(given, 1)
        assert len(upto) == len(given) + 1
        for k, text in enumerate(given):
            assert ids[upto[k] : upto[k + 1]].tolist() == [*tokenizer.encode(text, add_special_tokens=False).ids, 1], repr(text)


def test_a_task_leaves_little_memory():
    """What a task has freed goes back when it ends, not with the worker's end."""
    from joingraph.llm.common import trimmed

    def own():
        return int(re.search(r"Pss_Anon:\s+(\d+)", Path("/proc/self/smaps_rollup").read_text())[1]) // 1024

    def run(batches):
        held = [bytes(50_000) for _ in range(6000)]  # too small for mappings of their own
        pins.extend(held[-1:])  # and the last one keeps the heap's end
        yield from batches

    pins, before = [], own()
    assert list(trimmed(run)(iter([1, 2]))) == [1, 2]
    assert own() - before < 100
