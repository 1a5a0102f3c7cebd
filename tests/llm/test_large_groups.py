"""Near copies in groups far above a block: the same links, and rows that grow with the group, not its square."""

import random
from collections import Counter

import numpy as np
import pyarrow as pa
from joingraph.llm import chosen_path

from tests.llm.cases import docs
from tests.llm.test_text_operators import near_brute


def test_rows_of_a_large_group_stay_linear(spark, monkeypatch):
    for name, value in (("SMALL", 4), ("BLOCK", 8), ("EXACT_BLOCK", 8), ("GRID", 4)):
        monkeypatch.setattr(chosen_path, name, value, raising=False)
    made, put_together = [], chosen_path.star_components

    def counted(edges):
        made.append(edges.count())
        return put_together(edges)

    monkeypatch.setattr(chosen_path, "star_components", counted)
    rng, rows = random.Random(5), []
    base = [f"w{rng.randint(0, 10**6)}" for _ in range(150)]
    for i in range(160):
        w = list(base)
        for k in rng.sample(range(150), rng.randint(1, 4) if i % 8 else 30):  # each eighth only shares buckets with them
            w[k] = f"x{i}_{k}"
        rows.append((i, " ".join(w)))
    got = Counter((r.doc_id, r.class_id, r.n_links) for r in chosen_path.jaccard_join(docs(spark, rows)).collect())
    assert got == Counter(near_brute(rows))
    runs = chosen_path.runs_for(0.8, chosen_path.RECALL, chosen_path.DEPTH)
    assert made[0] <= 2 * runs * len(rows), made  # a split doubles what a run holds; blocks of 8 against each other gave many times as many
    assert max(made[1:]) <= 4 * len(rows), made


def test_a_connected_group_is_not_split(spark, monkeypatch):
    """Of a group that its first blocks connect, only what lies outside goes on; one row in ten shares but buckets or has a family of its own."""
    for name, value in (("SMALL", 6), ("BLOCK", 12), ("EXACT_BLOCK", 12), ("GRID", 4)):
        monkeypatch.setattr(chosen_path, name, value)
    levels, held = [], chosen_path.cut

    def counted(df):
        out = held(df)
        if "above" in out.columns and "size" not in out.columns:
            levels.append(out.count())
        return out

    monkeypatch.setattr(chosen_path, "cut", counted)
    rng, rows = random.Random(9), []
    base = [f"w{rng.randint(0, 10**6)}" for _ in range(150)]
    half = base[:75] + [f"v{k}" for k in range(75)]
    for i in range(200):
        w = list(base if i % 20 else half)
        for k in rng.sample(range(150), rng.randint(1, 2) if i % 20 != 10 else 30):
            w[k] = f"x{i}_{k}"
        rows.append((i, " ".join(w)))
    got = Counter((r.doc_id, r.class_id, r.n_links) for r in chosen_path.jaccard_join(docs(spark, rows)).collect())
    assert got == Counter(near_brute(rows))
    runs = chosen_path.runs_for(0.8, chosen_path.RECALL, chosen_path.DEPTH)
    assert levels[0] == runs * len(rows) and sum(levels[1:]) <= 2 * levels[0], levels  # 10320 rows when every level split it again


def test_tiles_meet_each_pair_once():
    rng = np.random.default_rng(2)
    for cross in (False, True):
        mine = np.sort(rng.integers(0, 2, 41)) if cross else np.zeros(41, int)
        rng.shuffle(mine)
        met = np.zeros((41, 41), int)
        for one, other in chosen_path._tiles(mine, cross, 6):
            rows = np.append(one, other)
            met[np.ix_(rows, rows)] += chosen_path._across(one, other)
        want = mine[:, None] != mine[None, :] if cross else ~np.eye(41, dtype=bool)
        assert (met == want).all()


def test_a_task_emits_a_forest(monkeypatch):
    """Chains of near sets over several blocks and tiles: one row for each label that is not the least of its part."""
    monkeypatch.setattr(chosen_path, "BLOCK", 5)
    n, rng = 40, np.random.default_rng(3)
    sketch = np.repeat(rng.integers(0, 60000, (4, chosen_path.POSITIONS)), n // 4, axis=0).astype("<u4")
    label = rng.permutation(n).astype(np.int64)
    at = [(i, j, b, k) for k in range(n) for b in [k % 2] for i, j in {(min(b, o), max(b, o)) for o in range(2)}]
    i, j, b, k = np.array(at).T
    t = pa.table({"node": np.zeros(len(k), np.int64), "i": i, "j": j, "b": b, "label": label[k], "sketch": pa.array([sketch[x].tobytes() for x in k], pa.binary())})
    got = chosen_path._likely(36)(t).to_pydict()
    least = {int(label[x]): int(label[x // 10 * 10 : x // 10 * 10 + 10].min()) for x in range(n)}
    assert dict(zip(got["src"], got["dst"], strict=True)) == {x: y for x, y in least.items() if x != y}
