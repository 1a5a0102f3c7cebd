"""Calibration stays finite and ordered, also for parted classes."""

import numpy as np
from joingraph.llm.quality import _calibrate


def test_parted_and_mixed_classes():
    rng = np.random.default_rng(0)
    for good, bad in ((rng.normal(900, 5, 700), rng.normal(-80, 5, 60)), (rng.normal(1, 2, 500), rng.normal(-1, 2, 500)), (rng.normal(0, 1e-3, 30), rng.normal(-1, 1e-3, 300))):
        margin, y = np.concatenate([good, bad]), np.concatenate([np.ones(len(good)), np.zeros(len(bad))])
        a, b = _calibrate(margin, y)
        p = 1 / (1 + np.exp(-np.clip(a * margin + b, -60, 60)))
        assert a > 0 and np.isfinite(b)
        assert abs(p.mean() - y.mean()) < 0.03 and p[y == 1].mean() > p[y == 0].mean()


def test_texts_without_words_under_a_model():
    """Short and blank texts, last ones too, are scored like any other."""
    from joingraph.llm import quality
    from joingraph.llm.common import word_hashes, words

    rng = np.random.default_rng(1)
    model = quality.QualityModel(rng.normal(size=(4, 1 << quality.BITS)).astype(np.float32), 0.25, 1.0, 0.0)

    def odds(texts):
        raw = np.frombuffer("".join(texts).encode(), np.uint8)
        bounds = np.cumsum([0] + [len(t.encode()) for t in texts])
        found = words(raw, bounds)
        return model.probability(raw, bounds, found, word_hashes(raw, *found[:2]))

    texts = ["alpha beta", " \n ", "", "é", "añb", "x", "ünï cödé wörds äre fine", "", "\t"]
    assert np.allclose(odds(texts), [odds([t])[0] for t in texts])
    assert odds([" "])[0] == odds([""])[0] and odds([]).shape == (0,)


def test_characters_are_whole():
    from joingraph.llm import quality

    at, value = quality._letters(np.frombuffer("aé中😀z".encode(), np.uint8))
    assert at.tolist() == [0, 1, 3, 6, 10] and len(set(value.tolist())) == 5 and value[0] == ord("a")
