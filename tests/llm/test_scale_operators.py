import random
import zlib
from collections import defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from partialgraph.llm import decontamination, mixing, sharding, topk
from tests.conftest import DATA


def edits(a, b):
    """Least edits of a against any stretch of b."""
    row = list(range(len(a) + 1))
    best = row[-1]
    for x in b:
        new = [0]
        for i, y in enumerate(a, 1):
            new.append(min(row[i - 1] + (x != y), row[i] + 1, new[i - 1] + 1))
        row = new
        best = min(best, row[-1])
    return best


def test_decontamination_against_full_alignment(spark):
    rnd = random.Random(4)
    word = lambda: "".join(rnd.choice("abcdefghij") for _ in range(rnd.randrange(2, 8)))
    items = [(i, " ".join(word() for _ in range(rnd.randrange(12, 30)))) for i in range(12)]
    docs = []
    for d in range(60):
        text = [word() for _ in range(rnd.randrange(20, 60))]
        if d % 2:
            chars = list(items[rnd.randrange(12)][1])
            for _ in range(rnd.randrange(0, len(chars) // 6)):
                chars[rnd.randrange(len(chars))] = rnd.choice("xyz ")
            text[5:5] = ["".join(chars)]
        docs.append((d, " ".join(text)))
    got = {(r.doc_id, r.item_id) for r in decontamination.contaminated(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()}
    index = decontamination.Index(items)
    want = set()
    for d, text in docs:
        codes = list(decontamination.normal(text))
        for (item, _, window), budget in zip(index.windows, index.budget, strict=True):
            if edits(list(window), codes) <= budget:
                want.add((d, item))
    assert got == want and want


def test_decontamination_excerpts_at_every_offset(spark):
    rnd = random.Random(6)
    letters = lambda n: "".join(rnd.choice("abcdefghijklmnop") for _ in range(n))
    items = [(1, letters(326)), (2, letters(155))]
    cuts = [(i, t[at : at + n]) for i, t in items for n in (79, 125, 180) for at in range(0, len(t) - n + 1)]
    docs = [(d, f"{letters(90)} {cut} {letters(90)}") for d, (_, cut) in enumerate(cuts)]
    got = decontamination.contaminated(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()
    assert {(r.doc_id, r.item_id) for r in got} == {(d, i) for d, (i, _) in enumerate(cuts)}
    assert all(r.edits <= 16 and r.end - r.begin >= 60 for r in got)


def test_decontamination_short_items_within_their_budget(spark):
    rnd = random.Random(8)
    letters = lambda n, of="abcdefghijklmnop": "".join(rnd.choice(of) for _ in range(n))
    items = [(n, letters(n)) for n in range(8, 42)]
    docs = []
    for n, text in items:
        for changes in (0, n // 10, n // 10 + 1):
            chars, step = list(text), n / (changes + 1)
            for j in range(changes):
                chars[int((j + 1) * step)] = "z"
            docs.append((n * 10 + changes, letters(30, "qrst") + "".join(chars) + letters(30, "qrst")))
    got = {(r.doc_id, r.item_id, r.edits) for r in decontamination.contaminated(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()}
    texts = dict(items)
    assert got == {(d, n, e) for d, t in docs for n, item in texts.items() for e in [edits(item, t)] if e <= n // 10}


def test_decontamination_exact_passages(spark):
    docs, items = (spark.read.parquet(f"{DATA}/sf0.001/{t}.parquet") for t in ("documents", "benchmark"))
    got = {(r.doc_id, r.item_id) for r in decontamination.contaminated(docs, items).collect()}
    texts = dict(items.select("item_id", "text").collect())
    assert {(d.doc_id, i) for d in docs.collect() for i, t in texts.items() if t in d.text} <= got


def test_decontamination_odd_rows(spark, monkeypatch):
    item = "The quick brown fox jumps over the lazy dog and then it sleeps in the warm afternoon sun"
    docs = spark.createDataFrame([(1, None, 1), (2, "", 1), (None, item, 1), (3, item.upper() + "!", 1), (3, item, 1), (4, "z" * 300_000, 1)], "doc_id long, text string, item_id int")
    items = spark.createDataFrame([(1, item), (1, item), (2, None), (None, item), (3, "tiny"), (4, "")], "item_id long, text string")
    assert [(r.doc_id, r.item_id) for r in decontamination.contaminated(docs, items).collect()] == [(3, 1)]
    left = decontamination.remove_contaminated(docs, items)
    assert left.columns == docs.columns and sorted(r.doc_id or 0 for r in left.collect()) == [0, 1, 2, 4]
    assert decontamination.contaminated(docs.where("false"), items).count() == 0
    assert decontamination.contaminated(docs, items.where("false")).count() == 0
    monkeypatch.setattr(decontamination, "MAX_ITEM_CHARS", 60)
    assert [(r.doc_id, r.item_id) for r in decontamination.contaminated(docs, items).collect()] == [(3, 1)]


def test_top_k_ties_and_odd_vectors(spark, monkeypatch):
    monkeypatch.setattr(topk, "BLOCK_ROWS", 8)
    rng = np.random.default_rng(3)
    rows = [(i, [float(x) for x in rng.integers(-2, 3, 4) / 8]) for i in range(100)]
    rows += [(200, None), (220, [1.0, None, 0.0, 0.0]), (240, [float("nan")] * 4), (260, [float("inf"), 0.0, 0.0, 0.0]), (280, [1.0, 2.0]), (None, [1.0] * 4), (300, [1e30] * 4)]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = defaultdict(list)
    for r in topk.top_k(frame, 20).orderBy("query_id", "rank").collect():
        got[r.query_id].append((r.vec_id, r.score))
    whole = {i: np.floor(64 * np.array(v)).astype(int) for i, v in rows[:100]}
    want = {q: sorted(((i, int(whole[q] @ v)) for i, v in whole.items() if i != q), key=lambda x: (-x[1], x[0]))[:20] for q in range(0, 100, 20)}
    assert got == want
    assert topk.top_k(frame.where("false")).count() == 0


def test_top_k_few_candidates_and_large_values(spark):
    frame = spark.createDataFrame([(20, [2.0**20] * 8), (1, [-(2.0**20)] * 8), (2, [3.0] * 8)], "vec_id long, embedding array<double>")
    got = [(r.rank, r.vec_id, r.score) for r in topk.top_k(frame).orderBy("rank").collect()]
    assert got == [(1, 2, 8 * 2**26 * 192), (2, 1, -8 * 2**52)]


def test_top_k_keeps_every_finite_vector(spark):
    rnd = random.Random(5)
    large = lambda: [float(rnd.randrange(-(2**k), 2**k)) for k in (26, 40, 3, 55)]
    rows = [(i, large() if i % 3 else [rnd.randrange(-9, 9) / 8 for _ in range(4)]) for i in range(60)] + [(60, [2.0**26, 0.0, 0.0, 0.0]), (61, [2.0**26, 0.0, 0.0, 0.0])]
    whole = {i: [int(np.floor(64 * x)) for x in v] for i, v in rows}
    hold = lambda x: max(1 - 2**63, min(2**63 - 1, x))
    want = {q: sorted(((i, hold(sum(a * b for a, b in zip(whole[q], v)))) for i, v in whole.items() if i != q), key=lambda x: (-x[1], x[0]))[:20] for q in range(0, 61, 20)}
    got = defaultdict(list)
    frame = spark.createDataFrame([(*r, 1, 2, 3) for r in rows], "vec_id long, embedding array<double>, rank int, block long, score long")
    for r in topk.top_k(frame).orderBy("query_id", "rank").collect():
        got[r.query_id].append((r.vec_id, r.score))
    assert got == want and 61 in [i for i, _ in got[60]]


def test_top_k_repeated_ids(spark):
    frame = spark.createDataFrame([(20, [1.0]), (20, [2.0]), (3, [1.0]), (3, [1.0])], "vec_id long, embedding array<double>")
    got = sorted((r.rank, r.vec_id, r.score) for r in topk.top_k(frame).collect())
    assert got == [(1, 3, 4096), (1, 3, 8192), (2, 3, 4096), (2, 3, 8192)]


def test_allocate():
    room = {("a", "x", "1"): 10, ("a", "x", "2"): 100, ("a", "y", "1"): 50, ("b", "x", "1"): 1000}
    got = mixing.allocate(room, 200, {})
    assert got == {("a", "x", "1"): 10, ("a", "x", "2"): 40, ("a", "y", "1"): 50, ("b", "x", "1"): 100}
    assert mixing.allocate(room, 10**9, {}) == room
    assert sum(mixing.allocate(room, 777, {("b",): 3.5}).values()) == 777
    assert mixing.allocate(room, 50, {("b",): 0.0})[("b", "x", "1")] == 0
    assert mixing.allocate({}, 5, {}) == {}


@pytest.mark.parametrize("epochs,share", [(1, 0.6), (2, 1.3), (3, 0.2)])
def test_mix_against_brute_force(spark, epochs, share):
    docs = spark.read.parquet(f"{DATA}/sf0.001/documents.parquet")
    config = mixing.MixConfig(weights={("web",): 4.0}, share=share, epochs=epochs)
    got = sorted((r.doc_id, r.epoch) for r in mixing.mix(docs, config).collect())
    leaf = mixing._leaf(docs, None)
    tie = mixing._order(docs, F.lit(0), config.seed)[1]
    table = docs.select("doc_id", F.array(*leaf).alias("leaf"), mixing.token_count(docs["text"]).alias("n"), tie.alias("tie"), F.array(*[mixing._order(docs, F.lit(e), config.seed)[0] for e in range(epochs)]).alias("h")).collect()
    have = defaultdict(int)
    for r in table:
        have[tuple(r.leaf)] += r.n
    budget = mixing.allocate({p: n * epochs for p, n in have.items()}, int(share * sum(have.values())), config.weights)
    want = []
    for p, own in budget.items():
        members = [r for r in table if tuple(r.leaf) == p]
        for e in range(epochs):
            for r in sorted(members, key=lambda r: (r.h[e] % 2**64 >> 52, r.h[e], r.tie)):
                if r.n > own:
                    own = -1  # the prefix ends here
                    break
                own -= r.n
                want.append((r.doc_id, e))
            if own < 0:
                break
    assert got == sorted(want)


def fair(room, weight, budget):
    """Shares of siblings one unit at a time: always to the one with least given by weight among those with room left."""
    given = [0] * len(room)
    for _ in range(min(budget, sum(r for r, w in zip(room, weight) if w > 0))):
        given[min((i for i in range(len(room)) if given[i] < room[i] and weight[i] > 0), key=lambda i: (given[i] + 1) / weight[i])] += 1
    return given


def test_share_out_is_fair():
    rnd = random.Random(1)
    for _ in range(200):
        n = rnd.randrange(1, 7)
        room, weight = [rnd.randrange(0, 60) for _ in range(n)], [rnd.choice([0, 1, 1, 2, 3.5]) for _ in range(n)]
        budget = rnd.randrange(0, 200)
        got = mixing.share_out(np.array(room), np.array(weight, float), budget).tolist()
        want = fair(room, weight, budget)
        assert sum(got) == sum(want) and all(abs(a - b) <= 1 + n for a, b in zip(got, want)) and all(g <= r for g, r in zip(got, room))


def test_mix_of_many_sources(spark, monkeypatch):
    docs = spark.range(3000).select("id", F.col("id").alias("doc_id"), F.lit("a b c").alias("text"), F.lit("en").alias("lang"), F.concat(F.lit("host"), F.col("id").cast("string"), F.lit(".org")).alias("source"), F.lit(1).alias("budget"))
    want = sorted(tuple(r) for r in mixing.mix(docs, mixing.MixConfig(share=0.5, epochs=1)).collect())
    monkeypatch.setattr(mixing, "MAX_BROADCAST", 10)
    assert sorted(tuple(r) for r in mixing.mix(docs, mixing.MixConfig(share=0.5, epochs=1)).collect()) == want
    plan = mixing.plan(docs, mixing.MixConfig(share=0.5, epochs=1)).agg(F.sum("budget"), F.count("*"), F.max("budget")).first()
    assert tuple(plan) == (4500, 3000, 2)


def test_mix_long_texts(spark):
    docs = spark.createDataFrame([(1, "w " * 300_000, "en", "s1"), (2, "a b", "en", "s1"), (3, "x" * 500_000, "en", "s2")], "doc_id long, text string, lang string, source string")
    assert {r.doc_id for r in mixing.mix(docs, mixing.MixConfig(tokens=4, epochs=1)).collect()} <= {2, 3}


def test_mix_odd_rows(spark):
    docs = spark.createDataFrame([(1, None, None, None, 1), (2, "", "en", "s1", 1), (3, "a b", "en", "s1", 1), (3, "a b", "en", "s1", 1), (None, "c", "de", "src", 1)], "doc_id long, text string, lang string, source string, epoch int")
    out = mixing.mix(docs, mixing.MixConfig(epochs=1), epoch=None)
    assert out.columns == docs.columns and out.count() == 5
    assert mixing.mix(docs.where("false"), mixing.MixConfig()).count() == 0


def check_shards(frame, docs, shards=16, slack=None):
    got = sharding.shard(frame, shards).toPandas()
    assert len(got) == len(docs)
    assert sorted(got["size"]) == sorted(len((t or "").encode()) + 1 for _, t in docs)
    assert sorted(got.text_crc32) == sorted(zlib.crc32((t or "").encode()) for _, t in docs)
    for s, own in got.groupby("shard"):
        assert 0 <= s < shards and sorted(own.slot) == list(range(len(own)))
    sums = got.groupby("shard")["size"].sum().reindex(range(shards), fill_value=0)
    if slack:
        assert sums.max() - sums.mean() <= slack and sums.mean() - sums.min() <= slack
    return got


def test_shards_are_even_and_keep_equal_texts(spark):
    rnd = random.Random(2)
    docs = [(i, "x" * rnd.randrange(0, 300) + str(i)) for i in range(4000)] + [(10_000 + i, "same " * 10) for i in range(12)]
    got = check_shards(spark.createDataFrame(docs, "doc_id long, text string"), docs, slack=1500)
    assert got[got.doc_id >= 10_000].shard.nunique() == 1


def test_hot_group_is_split(spark):
    docs = [(i, "hot text " * 20) for i in range(3000)] + [(5000 + i, f"doc {i} " * 20) for i in range(3000)]
    check_shards(spark.createDataFrame(docs, "doc_id long, text string"), docs, slack=8000)


@pytest.mark.parametrize("id_of", [lambda i: None, lambda i: 7, lambda i: i % 3])
def test_repeated_rows_are_split(spark, id_of):
    docs = [(id_of(i), "hot text " * 20) for i in range(3000)] + [(5000 + i, f"doc {i} " * 20) for i in range(3000)]
    check_shards(spark.createDataFrame(docs, "doc_id long, text string"), docs, slack=200)


def test_shards_do_not_depend_on_file_splits(spark):
    docs = [(i % 700, f"text {i % 300} " * (i % 40)) for i in range(3000)] + [(9, "same")] * 900
    frame = spark.createDataFrame(docs, "doc_id long, text string")
    found = [sorted(map(tuple, sharding.digest(f).fillna(0).collect())) for f in (frame.repartition(7), frame.coalesce(1).orderBy("text"))]
    assert found[0] == found[1]


def test_shards_odd_rows(spark):
    docs = [(None, None), (None, "a"), (1, ""), (1, ""), (2, "long " * 40_000)]
    check_shards(spark.createDataFrame([(*d, 3) for d in docs], "doc_id long, text string, piece int"), docs)
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert sharding.digest(empty).count() == 0
