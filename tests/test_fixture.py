"""The nine-vertex graph: three partitions, intervals of two labels shortened at borders."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from partialgraph.operators import baselines, path, structure, vertex
from partialgraph.operators.components import components
from partialgraph.operators.queries import CliqueQuery, CommunityQuery, ComponentQuery, GraphQuery, PageRankQuery, TriangleQuery
from partialgraph.plans import abstraction, labels, partitions, refine, storage
from partialgraph.plans.engine import Config, Outcome, answers_at, qualifying, submit
from partialgraph.plans.partitions import Cut
from partialgraph.plans.session import QuerySession, aggregate, top_n, verify_cliques

BOTH = [(1, 2), (2, 3), (1, 3), (4, 6), (7, 8), (8, 9), (7, 9), (1, 4), (1, 6), (2, 4), (2, 6), (3, 4), (3, 6)]
ONE = [(1, 5), (6, 7), (5, 9)]
NAMES = dict(zip("ABCDEF", (0, 1, 2, 3, 4, 5)))
TINY = Config(k0=2, step=1, most=3, policy="first")


def weight(a, b):
    return 1 + (7 * a + 13 * b) % 5


def graph_of(spark, pairs, n, parts, interval=None, per_partition=None):
    edges = spark.createDataFrame([(a, b, weight(a, b)) for a, b in pairs] or [(0, 0, 0)], "src long, dst long, w long")
    edges = edges if pairs else edges.where("false")
    named = spark.range(1, n + 1).select(F.col("id").alias("ext_id"), F.col("id").alias("label"))
    return storage.write(edges, named, Cut.even(n, parts, per_partition, interval))


@pytest.fixture(scope="module")
def f1(spark):
    return graph_of(spark, BOTH + [(b, a) for a, b in BOTH] + ONE, 9, 3, 2)


def members(found):
    return sorted(tuple(r.members) for r in found.collect())


def test_intervals_and_partitions(f1):
    assert [(f1.cut.low(p), f1.cut.high(p)) for p in range(3)] == [(1, 3), (4, 6), (7, 9)]
    av = f1.spark.range(1, 10).select(f1.cut.alpha(F.col("id")).alias("a")).collect()
    assert [r.a for r in av] == [0, 0, 1, 2, 2, 3, 4, 4, 5]
    assert f1.n_edges == 29 and sum(r["n_edges"] - r["n_inter"] for r in f1.partitions) == 14


def test_abstraction_graph(f1):
    text = "AA 2 3 4 AB 2 2 4 AC 3 2 5 AD 2 1 3 BA 2 3 5 BC 1 4 4 BD 1 5 5 CA 2 2 5 CB 1 3 3 CD 1 2 2 CF 1 3 3 DA 2 1 4 DB 1 2 2 DC 1 5 5 DE 1 4 4 EE 2 3 4 EF 2 2 4 FE 2 3 5".split()
    want = {(NAMES[k[0]], NAMES[k[1]], int(n), int(lo), int(hi)) for k, n, lo, hi in zip(*[iter(text)] * 4)}
    assert {(r.src_av, r.dst_av, r.n_edges, r.w_min, r.w_max) for r in f1.ag.collect()} == want
    assert abstraction.unsound(f1.ag, f1.edges).count() == 0
    pairs = f1.spark.createDataFrame([(5, 9), (4, 9), (1, 7)], "u long, v long")
    assert {(r.u, r.v) for r in abstraction.feasible(pairs, f1.ag, f1.cut).collect()} == {(5, 9), (4, 9)}
    assert abstraction.concretize(f1.edges, f1.ag.where("src_av = 0 and dst_av = 2")).count() == 3


def test_roll_up_equals_direct(f1):
    coarse = Cut.even(9, 3, None, 4)
    direct = abstraction.build(partitions.tag(f1.edges.select("src", "dst", "w"), coarse))
    rolled = abstraction.roll_up(f1.ag, f1.cut, 2)
    key = lambda df, step: sorted((r.src_part, r.dst_part, r.n_edges, r.w_min, r.w_max) for r in df.collect())
    assert key(direct, 1) == key(rolled, 1)


def test_local_cliques_and_pairs(f1):
    local = answers_at(f1, CliqueQuery(goal=1), [])
    assert members(local) == [(1, 2, 3), (4, 6), (7, 8, 9)]
    ranked = local.orderBy(F.desc("size"), "entity_id").select(F.monotonically_increasing_id().alias("rank"), "grp", "avs", "entity_id")
    hits = refine.abstract_edges(ranked.coalesce(1), f1.ag)
    own = {r["rank"]: r.entity_id for r in ranked.collect()}
    seen = {}
    for r in hits.collect():
        seen.setdefault((own[r.i], own[r.j]), set()).add((r.src_av, r.dst_av))
    edges = lambda s: {(NAMES[a], NAMES[b]) for a, b in s.split()}
    assert seen == {("1-2-3", "4-6"): edges("AC AD BC BD CA CB DA DB"), ("7-8-9", "4-6"): edges("CF DE")} or seen == {("1-2-3", "4-6"): edges("AC AD BC BD CA CB DA DB"), ("4-6", "7-8-9"): edges("CF DE")}


def test_clique_answered_with_two_partitions(f1):
    answer = submit(f1, CliqueQuery(goal=5), TINY)
    assert answer.outcome is Outcome.ANSWERED and answer.par == 2 and answer.trace[-1]["pass"] == 1
    found = verify_cliques(f1, qualifying(answer.results, CliqueQuery(goal=5)))
    assert [(tuple(r.members), r.verified) for r in found.collect()] == [((1, 2, 3, 4, 6), True)]


@pytest.mark.parametrize("enable", ["all_between", "selected"])
def test_clique_enabling(f1, enable):
    answer = submit(f1, CliqueQuery(goal=5), Config(k0=2, step=1, most=3, policy="fill", enable=enable))
    assert answer.outcome is Outcome.ANSWERED


def test_clique_refine_all(f1):
    """Only pairs of which every two intervals are joined are merged."""
    answer = submit(f1, CliqueQuery(goal=5, refine_mode="all"), Config(k0=2, step=1, most=3, policy="fill", fallback=False))
    assert answer.outcome is Outcome.ANSWERED and answer.merged == {0, 1}
    assert submit(f1, CliqueQuery(goal=6, refine_mode="all"), Config(k0=2, step=1, most=3, fallback=False)).outcome is Outcome.STALLED


def test_outcomes(f1):
    assert submit(f1, CliqueQuery(goal=6), TINY).outcome is Outcome.IMPOSSIBLE
    poor = submit(f1, CliqueQuery(goal=6), Config(k0=2, step=1, most=2, policy="first"))
    assert poor.outcome is Outcome.BUDGET and poor.results.agg(F.max("size")).first()[0] == 5
    assert submit(f1, CliqueQuery(goal=6, delta=0), TINY).outcome is Outcome.ANSWERED


def test_directions(f1, spark):
    assert members(structure.maximal_cliques(structure.undirected(f1.edges, "both"))) == [(1, 2, 3, 4, 6), (7, 8, 9)]
    assert members(structure.maximal_cliques(structure.undirected(f1.edges, "either"))) == [(1, 2, 3, 4, 6), (1, 5), (5, 9), (6, 7), (7, 8, 9)]
    f1b = f1.edges.where("not (src = 6 and dst = 3)")
    assert members(structure.maximal_cliques(structure.undirected(f1b, "both"))) == [(1, 2, 3, 4), (1, 2, 4, 6), (7, 8, 9)]


def test_triangles(f1):
    counts = {r.label: r.triangles for r in structure.triangle_counts(structure.undirected(f1.edges)).collect()}
    assert counts == {1: 6, 2: 6, 3: 6, 4: 6, 6: 6, 7: 1, 8: 1, 9: 1}
    merged = {r.members[0]: r.size for r in answers_at(f1, TriangleQuery(goal=1), [{0, 1}]).collect()}
    assert merged == counts


def test_paths(f1):
    dist = {r.label: r.dist for r in vertex.distances(f1.edges.select("src", "dst", "w"), 1).collect()}
    assert dist == {1: 0, 2: 4, 3: 2, 4: 5, 5: 3, 6: 1, 7: 5, 8: 9, 9: 6}
    bounds = {r.av: r.bound for r in path.bounds(f1, 1).collect()}
    assert bounds == {0: 0, 1: 2, 2: 2, 3: 1, 4: 5, 5: 5}
    got = path.find_paths(f1, path.PathQuery(1, (7,), 5), TINY)
    assert got["outcome"] == "ANSWERED" and got["answers"] == [(7, 5, [1, 6, 7])]
    assert path.find_paths(f1, path.PathQuery(1, (8,), 4), TINY)["outcome"] == "IMPOSSIBLE"
    first = path.alternatives(f1.edges.select("src", "dst", "w"), 1, 9, 12, 3).collect()
    assert first[0].length == 6 and len({tuple(r.members) for r in first}) == len(first)
    assert [list(r.members) for r in path.alternatives(f1.edges.select("src", "dst", "w"), 4, 4, 5, 2).collect()] == [[4]]


def test_x_percentage(f1):
    got = {r.part: (r.hub, r.degree, r.kept) for r in refine.x_percentage(f1.ag, 2).collect()}
    assert got == {0: (0, 9, 9), 1: (2, 5, 4), 2: (4, 4, 4)}


def test_select_policies():
    c = lambda rank, *p: refine.Candidate((rank,), frozenset(p), 1)
    some = [c(0, 0, 1, 2), c(1, 0, 1), c(2, 1, 2), c(3, 3, 4)]
    assert [x.rank for x in refine.select(some, 2, "first")] == [(1,)]  # three partitions at K = 2 are discarded
    assert [x.rank for x in refine.select(some, 3, "fill")] == [(0,), (1,), (2,)]
    assert [x.rank for x in refine.select(some, 2, "components")] == [(1,), (3,)]


def test_monotone_queries_only():
    with pytest.raises(ValueError):
        CliqueQuery(goal=3, op="<=").validate()
    CliqueQuery(goal=3, op="<=", allow_unsound=True).validate()
    with pytest.raises(NotImplementedError):
        GraphQuery(1).local(None, None, {})


def test_component_groups_and_session(spark):
    four = lambda base: [(base + a, base + b) for a, b in itertools.permutations(range(4), 2)]
    g = graph_of(spark, four(1) + four(5), 8, 4, 1)
    answer = submit(g, CliqueQuery(goal=4, delta=2), Config(k0=2, step=1, most=4, policy="components"))
    assert answer.outcome is Outcome.ANSWERED and answer.found == 2 and answer.trace[-1]["pass"] == 1
    session = QuerySession(g, Config(k0=2, step=1, most=4))
    assert not session.run(CliqueQuery(goal=2))[1]
    assert session.run(CliqueQuery(goal=2, delta=2))[1]
    assert aggregate(g, CliqueQuery(goal=1), "max", Config(k0=2, step=2, most=4)).first()["max"] == 4
    assert top_n(g, CliqueQuery(goal=1), 1, Config(k0=2, step=2, most=4)).first().size == 4


def test_path_graph_needs_every_partition(spark):
    g = graph_of(spark, [(i, i + 1) for i in range(1, 12)], 12, 4, 1)
    long = path.find_paths(g, path.PathQuery(1, (12,), 60), Config(k0=1, step=1, most=4))
    assert long["outcome"] == "ANSWERED" and long["parts"] == [0, 1, 2, 3]
    assert path.find_paths(g, path.PathQuery(12, (1,), 60), Config(k0=1, step=1, most=4))["outcome"] == "IMPOSSIBLE"


def test_degenerate_graphs(spark):
    for pairs, n, parts in (([], 5, 2), ([(1, 1)], 1, 1), ([(1, 2), (2, 1)], 2, 1), ([(1, 2)], 2, 5)):
        g = graph_of(spark, pairs, n, parts, 1)
        for q in (TriangleQuery(goal=1), CliqueQuery(goal=9), ComponentQuery(goal=9)):
            assert submit(g, q, Config(k0=1, step=1, most=9)).outcome is Outcome.IMPOSSIBLE


def test_star_has_no_triangles(spark):
    g = graph_of(spark, [(1, i) for i in range(2, 52)] + [(i, 1) for i in range(2, 52)], 51, 5, 2)
    assert structure.triangles(structure.undirected(g.edges)).count() == 0
    assert refine.x_percentage(g.ag, 2).orderBy(F.desc("degree")).first().part == 0


def test_label_propagation_ties(spark):
    square = spark.createDataFrame([(0, 1, 2), (0, 2, 3), (0, 3, 4), (0, 1, 4)], "grp int, u long, v long")
    one = {r.label: r.comm for r in vertex.label_propagation(square, 1)[0].collect()}
    assert one == {1: 2, 2: 1, 3: 2, 4: 1}


def brute_cliques(n, pairs):
    near = {v: {b for a, b in pairs if a == v} | {a for a, b in pairs if b == v} for v in range(1, n + 1)}
    out = []

    def grow(r, p, x):
        if not p and not x:
            out.append(tuple(sorted(r)))
        for v in list(p):
            grow(r | {v}, p & near[v], x & near[v])
            p = p - {v}
            x = x | {v}

    grow(set(), set(near), set())
    return sorted(c for c in out if len(c) > 1)


@pytest.mark.parametrize("seed", [1, 2])
def test_random_graphs(spark, seed):
    rnd = random.Random(seed)
    n = 24
    pairs = sorted({(a, b) for a in range(1, n + 1) for b in range(1, n + 1) if a != b and rnd.random() < 0.2})
    g = graph_of(spark, pairs, n, 4, 2)
    lean = sorted({(min(p), max(p)) for p in pairs})
    assert members(structure.maximal_cliques(structure.undirected(g.edges))) == brute_cliques(n, lean)
    assert abstraction.unsound(g.ag, g.edges).count() == 0
    whole = {r.members[0]: r.size for r in baselines.whole_graph(g, PageRankQuery(goal=0)).collect()}
    for k in (1, 2, 3, 4):
        part = {r.members[0]: r.size for r in answers_at(g, PageRankQuery(goal=0), [set(range(k))]).collect()}
        assert all(v <= whole[x] for x, v in part.items())
    assert part == whole
    for query in (TriangleQuery(goal=1), ComponentQuery(goal=1), CliqueQuery(goal=2, direction="either")):
        full = qualifying(answers_at(g, query, [set(range(4))]), query)
        assert sorted(r.entity_id for r in full.collect()) == sorted(r.entity_id for r in baselines.whole_graph(g, query).collect())
    dist = {r.label: r.dist for r in vertex.distances(g.edges.select("src", "dst", "w"), 1).collect()}
    want = {1: 0}
    for _ in range(n):
        for a, b in pairs:
            if a in want:
                want[b] = min(want.get(b, 10**9), want[a] + weight(a, b))
    assert dist == want


def test_refinement_preserves_entities(f1):
    """What qualifies on part of the graph still does, inside a larger entity, on more of it."""
    small = answers_at(f1, TriangleQuery(goal=1), [])
    large = {r.entity_id: r.size for r in answers_at(f1, TriangleQuery(goal=1), [{0, 1, 2}]).collect()}
    assert all(large[r.entity_id] >= r.size for r in small.collect())


def test_labelings(spark):
    edges = spark.createDataFrame([(50, 10, 1), (10, 30, 1), (7, 8, 1)], "src long, dst long, w long")
    assert {r.ext_id: r.label for r in labels.natural(edges).collect()} == {7: 1, 8: 2, 10: 3, 30: 4, 50: 5}
    assert {r.ext_id: r.label for r in labels.breadth_first(edges).collect()} == {7: 1, 8: 2, 10: 3, 30: 4, 50: 5}
    tall = spark.createDataFrame([(1, 9, 1), (9, 2, 1), (1, 3, 1)], "src long, dst long, w long")
    assert {r.ext_id: r.label for r in labels.breadth_first(tall).collect()} == {1: 1, 3: 2, 9: 3, 2: 4}
    kinds = spark.createDataFrame([(1, "b"), (2, "a"), (3, "b")], "ext_id long, kind string")
    assert {r.ext_id: r.label for r in labels.by_attribute(kinds, ["kind"]).collect()} == {2: 1, 1: 2, 3: 3}


def test_edge_balanced_cut(spark):
    edges = spark.createDataFrame([(9, 1, 1)] * 6 + [(1, i, 1) for i in range(2, 10)], "src long, dst long, w long")
    cut = partitions.edge_balanced(edges, 9, 2, 2)
    assert cut.bounds == (1, 3) and partitions.summary(partitions.tag(edges, cut), cut).count() == 2
    assert components(edges.select(F.col("src").alias("a"), F.col("dst").alias("b"))).where("root <> 1").count() == 0


def test_early_stop_and_enabled_ranks(f1):
    assert baselines.early_stop(f1, PageRankQuery(goal=150_000_000, delta=9))[0] == 1
    assert baselines.early_stop(f1, CommunityQuery(goal=1, delta=1))[1] >= 1
    full = {r.members[0]: r.size for r in answers_at(f1, PageRankQuery(goal=0), [{0, 1}]).collect()}
    enabled = {r.members[0]: r.size for r in answers_at(f1, PageRankQuery(goal=0, degree_mode="enabled"), [{0, 1}]).collect()}
    assert all(enabled[x] >= full[x] for x in full)


def test_plans_prune_and_do_not_cross(f1):
    plan = f1.load([0, 1])._jdf.queryExecution().toString()
    assert "PartitionFilters" in plan and "dst_part" in plan.split("PartitionFilters")[1][:200]
    kept = abstraction.concretize(f1.edges, f1.ag.where("n_edges > 2"))._jdf.queryExecution().toString()
    assert "LeftSemi" in kept and "CartesianProduct" not in kept
    tri = structure.triangle_counts(structure.undirected(f1.edges))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in tri and "Cartesian" not in tri and "NestedLoop" not in tri


def test_unfinished_rounds_raise(spark):
    from partialgraph.operators.vertex import distances
    from partialgraph.plans.labels import breadth_first

    path = spark.createDataFrame([(i, i + 1, 1) for i in range(1, 7)], "src long, dst long, w long")
    with pytest.raises(RuntimeError):
        breadth_first(path, rounds=4)
    with pytest.raises(RuntimeError):
        distances(path, 1, rounds=3)
    assert breadth_first(path).count() == 7 and distances(path, 1).count() == 7


def test_no_edges_enabled_without_a_candidate(spark):
    """Two triangles in partitions that no edge joins: there is nothing to merge, and no edge to return."""
    from partialgraph.catalog import engine

    apart = graph_of(spark, [(1, 2), (2, 3), (1, 3), (4, 5), (5, 6), (4, 6)], 6, 2, 1)
    assert engine.refine_candidates(apart).count() == 0 and engine.refine_select_first(apart).count() == 0
    found = engine.refine_enabled_edges(apart)
    assert found.columns == ["src", "dst", "w"] and found.count() == 0


def test_enabled_edges_of_the_first_candidate(spark):
    from partialgraph.catalog import engine

    joined = graph_of(spark, [(1, 2), (2, 3), (1, 3), (4, 5), (5, 6), (4, 6), (3, 4)], 6, 2, 1)
    assert [(r.src, r.dst) for r in engine.refine_enabled_edges(joined).collect()] == [(3, 4)]


@pytest.mark.parametrize("chunks", [2, 3, 8, 4096])
def test_edge_balanced_bounds_are_exact(spark, chunks):
    """Bounds between the ends of label ranges, and a label with the edges of several partitions."""
    rng = random.Random(chunks)
    for n, parts in ((40, 5), (41, 7), (1, 3), (30, 1)):
        into = [rng.randrange(1, n + 1) for _ in range(100)] + [max(1, n // 2)] * rng.choice((0, 80))
        edges = spark.createDataFrame([(1, d, 1) for d in into], "src long, dst long, w long")
        ends = [next(x for x in range(1, n + 1) if sum(d <= x for d in into) * parts >= len(into) * j) for j in range(1, parts)]
        assert partitions.edge_balanced(edges, n, parts, 2, chunks).bounds == tuple(sorted({1, *[min(n, x + 1) for x in ends]}))
    assert partitions.edge_balanced(edges.where("false"), 9, 3, 2, chunks).bounds == (1,)
