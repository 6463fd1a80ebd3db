"""Nearest vectors against a plain double loop: ties, copies, odd vectors, several cells and products."""

import math
import random

import pytest

from partialgraph.operators import nearest
from partialgraph.sources.graphs import emb_knn


def plain(rows, k):
    scaled = [(i, None if e is None else [None if x is None else math.floor(64 * x) for x in e]) for i, e in rows]
    out = []
    for src in sorted({i for i, _ in scaled}):
        pairs = []
        for a in (e for i, e in scaled if i == src):
            for dst, b in scaled:
                if dst != src:
                    whole = a is not None and b is not None and None not in a and None not in b
                    pairs.append((sum(x * y for x, y in zip(a, b, strict=True)) if whole else None, dst))
        pairs.sort(key=lambda p: (p[0] is None, -(p[0] or 0), p[1]))
        out += [(src, dst, w) for w, dst in pairs[:k]]
    return sorted(out, key=str)


@pytest.mark.parametrize("odd", [False, True])
def test_nearest_equals_double_loop(spark, tmp_path, monkeypatch, odd):
    monkeypatch.setattr(nearest, "CELL_BLOCKS", 2)
    rng = random.Random(5)
    rows = [(i, [rng.uniform(-1, 1) for _ in range(64)]) for i in range(0, 120, 2)]
    rows += [(i, [0.5] * 64) for i in range(200, 240)] + [(8, rows[0][1]), (8, [0.25] * 64)]
    if odd:
        rows += [(301, None), (302, [None] + [0.5] * 63), (303, [2.0**30] + [0.0] * 63)]
    spark.createDataFrame(rows, "vec_id long, embedding array<double>").coalesce(3).write.parquet(f"{tmp_path}/embeddings.parquet")
    got = sorted(((r.src, r.dst, r.w) for r in emb_knn(spark, str(tmp_path), 5, 8).collect()), key=str)
    assert got == plain(rows, 5)


def test_fewer_vectors_than_wanted(spark, tmp_path):
    spark.createDataFrame([(1, [1.0] * 64), (2, [0.5] * 64)], "vec_id long, embedding array<double>").write.parquet(f"{tmp_path}/embeddings.parquet")
    assert sorted((r.src, r.dst, r.w) for r in emb_knn(spark, str(tmp_path)).collect()) == [(1, 2, 64 * 64 * 32), (2, 1, 64 * 64 * 32)]
    spark.createDataFrame([], "vec_id long, embedding array<double>").write.parquet(f"{tmp_path}/none/embeddings.parquet")
    assert emb_knn(spark, f"{tmp_path}/none").count() == 0


def test_later_products_keep_earlier_ties(monkeypatch):
    import numpy as np

    monkeypatch.setattr(nearest, "SHARD", 7)
    rng = np.random.default_rng(3)
    names, shard = np.arange(0, 100, 2), rng.integers(-2, 3, (50, nearest.DIM)).astype(np.float32)
    ids, rows = np.arange(30), rng.integers(-2, 3, (30, nearest.DIM)).astype(np.float32)
    rows[3], shard[::3] = 1, 1
    at, place, score = nearest.best(ids, rows, names, shard, 4)
    for i in range(30):
        want = sorted((-float(rows[i] @ s), n) for n, s in zip(names, shard, strict=True) if n != ids[i])[:4]
        assert [(-float(s), names[p]) for a, p, s in zip(at, place, score, strict=True) if a == i] == want


def test_pairs_are_not_spread_row_by_row(spark, tmp_path):
    """The plan multiplies blocks: no join of single vectors is left where all vectors are whole."""
    spark.createDataFrame([(i, [0.5] * 64) for i in range(9)], "vec_id long, embedding array<double>").write.parquet(f"{tmp_path}/embeddings.parquet")
    plan = emb_knn(spark, str(tmp_path))._jdf.queryExecution().optimizedPlan().toString()
    assert "FlatMapCoGroupsInArrow" in plan and "zip_with" not in plan
