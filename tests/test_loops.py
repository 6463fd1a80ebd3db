"""The loop against a plain one, grids against single runs, incremental passes, budgets and measures."""

import random

import pytest
from pyspark.sql import functions as F

from partialgraph.functions import metrics
from partialgraph.operators import baselines, structure
from partialgraph.operators.path import RouteQuery
from partialgraph.operators.queries import CliqueQuery, ComponentQuery, PageRankQuery, TriangleQuery
from partialgraph.plans import storage
from partialgraph.plans.engine import Config, Outcome, admits, submit
from partialgraph.plans.grid import cells, grid
from tests.test_fixture import BOTH, ONE, brute_cliques, graph_of, members


def communities(seed, n, size, inside, across):
    """Directed edges of a graph whose neighbouring labels are joined more often."""
    rnd = random.Random(seed)
    return sorted({(a, b) for a in range(1, n + 1) for b in range(1, n + 1) if a != b and rnd.random() < (inside if a // size == b // size else across)})


class Plain:
    """The check-refine loop for triangles on lists and sets."""

    def __init__(self, edges, n, parts, interval):
        self.edges, self.parts, self.n = edges, parts, n
        low = lambda p: (p * n + parts - 1) // parts + 1
        self.part = {x: (x - 1) * parts // n for x in range(1, n + 1)}
        most = max(-(-((low(p + 1) if p + 1 < parts else n + 1) - low(p)) // interval) for p in range(parts))
        self.av = {x: p * most + (x - low(p)) // interval for x, p in self.part.items()}
        self.ag = {(self.av[a], self.av[b]) for a, b in edges}

    def results(self, groups):
        near = {}
        for a, b in self.edges:
            if groups[self.part[a]] == groups[self.part[b]]:
                near.setdefault(a, set()).add(b)
                near.setdefault(b, set()).add(a)
        out = []
        for x, own in near.items():
            count = sum(len(own & near[y]) for y in own) // 2
            if count:
                out.append((count, x, groups[self.part[x]], {self.av[x]} | {self.av[y] for y in own}))
        return sorted(out, key=lambda r: (-r[0], str(r[1])))

    def guided(self, k):
        ranked = []
        for p in range(self.parts):
            out = {}
            for a, b in self.edges:
                if self.part[a] == p:
                    out.setdefault(self.av[a], {}).setdefault(self.part[b], 0)
                    out[self.av[a]][self.part[b]] += 1
            if out:
                to = min(out.items(), key=lambda kv: (-sum(kv[1].values()), kv[0]))[1]
                others = sorted((q for q in to if q != p), key=lambda q: (-to[q], q))[: k - 1]
                kept = to.get(p, 0) + sum(to[q] for q in others)
                ranked.append((-round(kept / sum(to.values()), 6), p, sorted({p, *others})))
        order = [q for _, _, own in sorted(ranked) for q in own] + list(range(self.parts))
        return list(dict.fromkeys(order))

    def run(self, goal, delta, cfg):
        groups, k, passes = {p: p for p in range(self.parts)}, cfg.k0, 0
        while True:
            rows = self.results(groups)
            found = sum(r[0] >= goal for r in rows)
            members_of = lambda g: {p for p, x in groups.items() if x == g}
            merged = {p for p, g in groups.items() if len(members_of(g)) > 1}
            if found >= delta:
                return "ANSWERED", found, groups, passes
            if len(set(groups.values())) == 1:
                return "IMPOSSIBLE", found, groups, passes
            best, wanted = rows[: cfg.best], []
            for i, a in enumerate(best):
                for b in best[i + 1 :]:
                    if a[2] != b[2] and any((x, y) in self.ag or (y, x) in self.ag for x in a[3] for y in b[3]):
                        wanted.append(members_of(a[2]) | members_of(b[2]))
            changed = False
            while not changed:
                if k > cfg.most and self.parts > cfg.most:
                    return "BUDGET", found, groups, passes
                if k > cfg.most:
                    groups, changed = dict.fromkeys(range(self.parts), 0), True
                    break
                union, unions = set(), []
                for own in wanted:
                    if len(own) <= k and len(union | own) <= k:
                        union |= own
                        touched = [u for u in unions if u & own]
                        unions = [u for u in unions if u not in touched] + [set(own).union(*touched)]
                if not unions:
                    order = self.guided(k)
                    target = set(([p for p in order if p in merged] + [p for p in order if p not in merged])[:k])
                    unions = [target] if target - merged or not merged else []
                for own in unions:
                    own = {p for p, g in groups.items() if g in {groups[x] for x in own}}
                    if len(own) <= cfg.most and len({groups[p] for p in own}) > 1:
                        groups = groups | dict.fromkeys(own, min(own))
                        changed = True
                if not changed:
                    k += cfg.step
            passes += 1
            k = min(k + cfg.step, cfg.most) if k < cfg.most else k + cfg.step


@pytest.mark.parametrize("seed", [1])
def test_guided_loop_against_a_plain_one(spark, seed):
    n, parts, interval = 48, 8, 2
    edges = communities(seed, n, 9, 0.45, 0.03)
    g, plain = graph_of(spark, edges, n, parts, interval), Plain(edges, n, parts, interval)
    for goal, delta, cfg in ((15, 4, Config(2, 2, 6)), (10**6, 1, Config(3, 3, 8, best=10))):
        got = submit(g, TriangleQuery(goal=goal, delta=delta), cfg)
        outcome, found, groups, passes = plain.run(goal, delta, cfg)
        assert (got.outcome.value, got.found, got.groups, got.trace[-1]["pass"]) == (outcome, found, groups, passes)
        assert got.trace[-1]["edges_enabled"] == sum(groups[plain.part[a]] == groups[plain.part[b]] for a, b in edges)
        assert sum(t["edges_new"] for t in got.trace) == got.trace[-1]["edges_enabled"]
        sizes = {int(r.entity_id): r.size for r in got.results.collect()}
        assert sizes == {x: c for c, x, _, _ in plain.results(groups)}


def test_incremental_passes_change_nothing(spark):
    g = graph_of(spark, communities(7, 40, 8, 0.4, 0.05), 40, 8, 2)
    for query in (TriangleQuery(goal=10**6), ComponentQuery(goal=10**6)):
        rows = []
        for cfg in (Config(2, 2, 6), Config(2, 2, 6, incremental=False), Config(2, 2, 6, enable="selected")):
            a = submit(g, query, cfg)
            rows.append((sorted((r.entity_id, r.size, r.grp, tuple(sorted(r.avs))) for r in a.results.collect()), a.groups))
        assert rows[0] == rows[1]


def test_grid_equals_single_runs(spark):
    g = graph_of(spark, communities(4, 40, 8, 0.4, 0.04), 40, 8, 2)
    goals = spark.createDataFrame([("a", 1, 6), ("a", 2, 12), ("b", 1, 500)], "tier string, i int, goal long")
    cfg = Config(2, 2, 6)
    rows = grid(g, TriangleQuery(goal=1), cfg, goals, (1, 10))
    for r in rows.collect():
        one = submit(g, TriangleQuery(goal=r.goal, delta=r.delta), cfg)
        assert (r.outcome, r.found, r.par, r.passes, r.edges_loaded) == (one.outcome.value, one.found, one.par, one.trace[-1]["pass"], sum(t["edges_loaded"] for t in one.trace))
    table = {(r.tier, r.delta): (r.goals, r.answered) for r in cells(rows).collect()}
    assert len(table) == 4 and table["a", 1][0] == 2


@pytest.mark.parametrize("seed", [1])
def test_divided_roots(spark, seed):
    n = 22
    pairs = sorted({(min(p), max(p)) for p in communities(seed, n, 7, 0.5, 0.1)})
    frame = spark.createDataFrame([(0, *p) for p in pairs], "grp int, u long, v long")
    want = brute_cliques(n, pairs)
    for hub in (0, 3, 10**6):
        assert members(structure.maximal_cliques(frame, hub=hub)) == want
    assert max(len(r.members) for r in structure.maximal_cliques(frame, max_size=2).collect()) == 2


def test_routes(spark):
    g = graph_of(spark, BOTH + [(b, a) for a, b in BOTH] + ONE, 9, 3, 2)
    cfg = Config(k0=1, step=1, most=3)
    dist = {r.entity_id: r.size for r in submit(g, RouteQuery(goal=9, delta=9), cfg).results.collect()}
    assert dist == {"1": 0, "2": 4, "3": 2, "4": 5, "5": 3, "6": 1, "7": 5, "8": 9, "9": 6}
    near = submit(g, RouteQuery(goal=4, delta=1, targets=(2,)), cfg)
    assert near.outcome is Outcome.ANSWERED and near.results.count() == 1
    ruled_out = submit(g, RouteQuery(goal=4, delta=1, targets=(8, 9)), cfg)
    assert ruled_out.outcome is Outcome.IMPOSSIBLE and ruled_out.trace[-1]["edges_loaded"] == 0
    assert submit(g, RouteQuery(goal=9, delta=10), cfg).outcome is Outcome.IMPOSSIBLE
    with pytest.raises(ValueError):
        RouteQuery(goal=3, op=">=").validate()


def test_byte_budget_and_files(spark):
    g = graph_of(spark, communities(2, 40, 8, 0.4, 0.04), 40, 8, 2)
    assert sum(r["bytes"] for r in g.partitions) == metrics.merge_bytes(g, range(8)) > 0
    assert all(0 <= r["inter_bytes"] <= r["bytes"] for r in g.partitions)
    two = g.partitions[0]["bytes"] + g.partitions[1]["bytes"]
    assert admits(g, [0, 1], Config(most_bytes=two)) and not admits(g, [0, 1], Config(most_bytes=two - 1))
    poor = submit(g, TriangleQuery(goal=10**6), Config(2, 2, 6, most_bytes=0))
    assert poor.outcome is Outcome.BUDGET and poor.par == 0
    assert metrics.out_of_core_ratio(g, 1000) == metrics.merge_bytes(g, range(8)) / 1000
    assert sum(n for n in g.matrix.values()) == g.n_edges
    storage.remove(g)
    with pytest.raises(Exception):
        g.edges.count()


def test_partitions_in_several_files(spark, monkeypatch):
    monkeypatch.setattr(storage, "EDGES_PER_FILE", 10)
    edges = communities(3, 40, 8, 0.4, 0.04)
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")  # so few rows would be put together again
    try:
        g = graph_of(spark, edges, 40, 4, 2)
    finally:
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    assert sorted((r.src, r.dst) for r in g.edges.collect()) == edges
    assert g.edges.select("_metadata.file_path").distinct().count() > 8


def test_clique_early_stop_stops(spark):
    g = graph_of(spark, communities(9, 40, 8, 0.6, 0.02), 40, 4, 2)
    rounds, found, edges = baselines.early_stop_edges(g, CliqueQuery(goal=3, direction="either"))
    assert found >= 1 and rounds < baselines.CLIQUE_ROUNDS and edges < g.n_edges
    rounds, found, _ = baselines.early_stop_edges(g, CliqueQuery(goal=10**6))
    assert (rounds, found) == (baselines.CLIQUE_ROUNDS, 0)
    assert baselines.early_stop_edges(g, PageRankQuery(goal=1))[2] == g.n_edges


def test_measures(spark):
    runs = spark.createDataFrame([("a", 1.0, 4), ("a", 3.0, 8), ("b", 5.0, 0)], "tier string, seconds double, par int")
    assert {r.tier: r.mean_seconds for r in metrics.mean_seconds(runs, ["tier"]).collect()} == {"a": 2.0, "b": 5.0}
    assert {r.tier: r.par for r in metrics.partitions_merged(runs, ["tier"]).collect()} == {"a": 8, "b": 0}
    told = metrics.speedup([8.0, 2.0], [2.0, 2.0])
    assert (told["most"], told["least"], round(told["geomean"], 9)) == (4.0, 1.0, 2.0)


def test_grids_equal_a_grid_for_each_way(spark, monkeypatch):
    """Several ways of merging in one iteration: the rows of a run for each way, from one look at all sets."""
    from partialgraph.operators import vertex
    from partialgraph.plans import refine
    from partialgraph.plans.grid import grids

    g = graph_of(spark, communities(4, 40, 8, 0.4, 0.04), 40, 8, 2)
    goals = spark.createDataFrame([("a", 1, 160_000_000), ("a", 2, 400_000_000), ("b", 1, 10**12)], "tier string, i int, goal long")
    ways = {"guided": Config(2, 2, 6), "sequential": Config(2, 2, 6, selector=refine.SequentialMerge()), "random": Config(3, 3, 8, selector=refine.RandomMerge(7))}
    runs, calls = vertex.pagerank, []
    monkeypatch.setattr(vertex, "pagerank", lambda *a, **b: calls.append(1) or runs(*a, **b))
    for query in (PageRankQuery(goal=1), PageRankQuery(goal=1, degree_mode="enabled")):
        calls.clear()
        got = sorted(map(tuple, grids(g, query, ways, goals, (1, 4)).collect()))
        assert len(calls) == 1
        assert got == sorted((name, *row) for name, cfg in ways.items() for row in grid(g, query, cfg, goals, (1, 4)).collect())
    with pytest.raises(ValueError):
        grids(g, TriangleQuery(goal=1), ways, goals, (1,))


@pytest.mark.parametrize("small,hub", [(0, 10**6), (8, 10**6), (8, 12), (10**6, 10**6)])
def test_roots_in_batches(spark, small, hub):
    """Cliques of roots in batches, alone or divided are those of a plain search; small roots need no call of their own."""
    pairs = {(min(a, b), max(a, b)) for a, b in communities(3, 18, 6, 0.7, 0.1) if a != b} | {(1, x) for x in range(30, 45)} | {(50, 51)}
    frame = spark.createDataFrame([(0, a, b) for a, b in pairs], "grp int, u long, v long")
    names = {x: n for n, x in enumerate(sorted({x for p in pairs for x in p}), 1)}
    back = {n: x for x, n in names.items()}
    want = sorted(tuple(back[x] for x in m) for m in brute_cliques(len(names), {(names[a], names[b]) for a, b in pairs}) if len(m) > 1)
    found = structure.maximal_cliques(frame, hub=hub, small=small)
    assert members(found) == want
    if small == hub:
        plan = found._jdf.queryExecution().optimizedPlan().toString()
        assert "MapInArrow" in plan and "FlatMapGroupsInArrow" not in plan


@pytest.mark.parametrize("cell,chunk", [(3, 5), (40, 64), (10**6, 1 << 20)])
def test_triangles_of_tiles(spark, monkeypatch, cell, chunk):
    """Triangles listed tile by tile are those of the wedge join, for one or many blocks and however the work is cut."""
    for name, value in (("CELL_PAIRS", cell), ("WEDGES", chunk), ("MARKS", chunk), ("MOST_TILES", 10**6)):
        monkeypatch.setattr(structure, name, value)
    pairs = {(g, min(a, b), max(a, b)) for g in (1, 2) for a, b in communities(g, 60, 10, 0.6, 0.1) if a != b} | {(3, 1, 2)}
    frame = spark.createDataFrame(sorted(pairs), "grp int, u long, v long")
    rows = lambda found: sorted(map(tuple, found.collect()))
    assert rows(structure.tiled_triangles(frame)) == rows(structure.triangles(frame))
    assert rows(structure.tiled_triangles(frame.where("u < 0"))) == []


def test_roots_over_many_batches():
    """Roots whose rows several Arrow batches share are searched whole; sets of vertices too many for bits give the same."""
    import pyarrow as pa

    pairs = sorted({(min(p), max(p)) for p in communities(5, 26, 9, 0.6, 0.1)})
    near = {}
    for a, b in pairs:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    tri = [(x, y, z) for x, y in pairs for z in near[x] & near[y] if z > y]
    rows = sorted([(0, x, y, z) for x, y, z in tri] + [(0, y, x, z) for x, y, z in tri] + [(0, u, v, -1) for u, v in pairs])
    want = sorted(m for m in brute_cliques(26, pairs) if len(m) > 1)
    for step, bits in ((1, 2048), (7, 2048), (10**6, 2048), (50, 3)):
        structure.MASK_VERTICES, kept = bits, structure.MASK_VERTICES
        try:
            batches = [pa.RecordBatch.from_arrays([pa.array([r[c] for r in rows[at : at + step]], pa.int64()) for c in range(4)], ["grp", "root", "x", "y"]) for at in range(0, len(rows), step)]
            assert sorted(tuple(m) for b in structure._batched(None)(batches) for m in b.column(1).to_pylist()) == want
        finally:
            structure.MASK_VERTICES = kept
