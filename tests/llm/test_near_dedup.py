import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from partialgraph.llm import near_dedup
from partialgraph.llm.near_dedup import keep_one_each, near_duplicates
from tests.conftest import DATA


def shingles(text, width):
    words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]+", lambda m: m[0].lower(), text or ""))
    if not words:
        return frozenset()
    return frozenset(tuple(words[i : i + width]) for i in range(len(words) - width + 1)) if len(words) >= width else frozenset([tuple(words)])


def brute(docs, width, percent):
    """component of each row by comparing all pairs of distinct sets."""
    sets = [shingles(t, width) for _, t in docs]
    parent = list(range(len(docs)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    by_set = {}
    for i, s in enumerate(sets):
        if s:
            by_set.setdefault(s, []).append(i)
    reps = list(by_set)
    for own in by_set.values():
        for i in own[1:]:
            parent[find(i)] = find(own[0])
    for i, a in enumerate(reps):
        for b in reps[:i]:
            if 100 * min(len(a), len(b)) >= percent * max(len(a), len(b)) and 100 * len(a & b) >= percent * len(a | b):
                parent[find(by_set[a][0])] = find(by_set[b][0])
    least = {}
    for i, (d, _) in enumerate(docs):
        r = find(i)
        least[r] = min(least.get(r, d), d)
    return {d: (len(sets[i]), least[find(i)]) for i, (d, _) in enumerate(docs)}


def check(spark, docs, width=4, percent=80):
    frame = spark.createDataFrame(docs, "doc_id long, text string")
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_duplicates(frame, width, percent).collect()}
    assert got == brute(docs, width, percent)


def test_small_cases(spark):
    a = " ".join(f"w{i}" for i in range(60))
    docs = [(5, a), (3, a.upper()), (9, a + " tail"), (1, None), (2, ""), (4, " \n\t"), (6, "one two"), (7, "One\x0bTWO"), (8, "one"), (10, "Été a b c"), (11, "été a b c")]
    check(spark, docs)


@pytest.mark.parametrize("seed", [1, 2])
def test_edited_groups_against_all_pairs(spark, seed):
    rnd = random.Random(seed)
    docs, at = [], 0
    for _ in range(6):
        base = [f"t{rnd.randrange(400)}" for _ in range(rnd.randrange(20, 200))]
        for _ in range(rnd.randrange(5, 40)):
            words = list(base)
            for _ in range(rnd.randrange(0, max(2, len(words) // 25))):
                words[rnd.randrange(len(words))] = f"x{rnd.randrange(10**6)}"
            docs.append((at := at + 1, " ".join(words)))
    rnd.shuffle(docs)
    check(spark, docs)


def test_small_tiles_lose_nothing(spark, monkeypatch):
    monkeypatch.setattr(near_dedup, "TILE", 7)
    test_edited_groups_against_all_pairs(spark, 3)


def test_table_against_all_pairs(spark):
    table = spark.read.parquet(f"{DATA}/sf0.001/documents.parquet")
    check(spark, [(r.doc_id, r.text) for r in table.collect()])


def test_nulls_repeats_clashing_columns_and_empty(spark):
    text = " ".join(f"w{i}" for i in range(30))
    frame = spark.createDataFrame([(1, text, 7), (1, text, 7), (None, text, 8), (2, text, 9), (None, "alone in here", 1)], "doc_id long, text string, n int")
    got = sorted((r.doc_id or 0, r.component_id or 0, r.kept) for r in near_duplicates(frame).collect())
    assert got == [(0, 0, True), (0, 1, False), (1, 1, True), (1, 1, True), (2, 1, False)]
    kept = keep_one_each(frame)
    assert kept.columns == frame.columns
    assert sorted((r.doc_id or 0, r.n) for r in kept.collect()) == [(0, 1), (0, 8), (1, 7)]
    empty = frame.where("false")
    assert near_duplicates(empty).count() == 0 and keep_one_each(empty).count() == 0


def test_very_long_text(spark):
    words = np.arange(60_000).astype(str)
    frame = spark.createDataFrame([(1, " ".join(words)), (2, " ".join(words[:-5000]))], "doc_id long, text string")
    assert {r.component_id for r in near_duplicates(frame).collect()} == {1}


def test_index_guarantee():
    """Two signatures within the distance always share a key."""
    rng = np.random.default_rng(0)
    chunks = near_dedup.SYMBOLS // near_dedup.CHUNK
    for _ in range(200):
        a = rng.integers(0, 2**16, (1, near_dedup.SYMBOLS)).astype(np.uint16)
        b = a.copy()
        b[0, rng.permutation(near_dedup.SYMBOLS)[: 2 * chunks - 1]] += 1
        assert set(near_dedup.index_keys(a)[0]) & set(near_dedup.index_keys(b)[0])


def test_components_chain(spark):
    from partialgraph.operators.components import components

    edges = spark.range(1, 200).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b"))
    assert components(edges).where("root <> 1").count() == 0
