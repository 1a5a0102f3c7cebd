"""Exact single-machine solvers, for tests: they refuse tables above LIMIT edges."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame

LIMIT = 10_000_000


def _arrays(vertices: DataFrame, edges: DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    if edges.count() > LIMIT:
        raise ValueError(f"more than {LIMIT} edges")
    ids = np.sort(vertices.select("id").toPandas()["id"].to_numpy(np.int64))
    e = edges.select("src", "dst").toPandas()
    return ids, np.searchsorted(ids, e["src"].to_numpy(np.int64)), np.searchsorted(ids, e["dst"].to_numpy(np.int64))


def pagerank(vertices: DataFrame, edges: DataFrame, steps: int = 20, damping: float = 0.85) -> dict[int, float]:
    ids, s, t = _arrays(vertices, edges)
    w = 1.0 / np.bincount(s, minlength=len(ids))[s]
    rank = np.ones(len(ids))
    for _ in range(steps):
        rank = 1 - damping + damping * np.bincount(t, rank[s] * w, len(ids))
    return dict(zip(ids.tolist(), rank.tolist(), strict=True))


def union_find(vertices: DataFrame, edges: DataFrame) -> dict[int, int]:
    ids, s, t = _arrays(vertices, edges)
    parent = list(range(len(ids)))

    def root(x: int) -> int:
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for a, b in zip(s.tolist(), t.tolist(), strict=True):
        a, b = root(a), root(b)
        if a != b:
            parent[max(a, b)] = min(a, b)
    return {int(i): int(ids[root(k)]) for k, i in enumerate(ids)}
