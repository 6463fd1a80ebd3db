"""What the engine is compared with: whole-graph solutions, early stopping, scan costs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.frames import cut
from ..plans.engine import qualifying
from . import vertex
from .queries import CliqueQuery, CommunityQuery, PageRankQuery
from .structure import maximal_cliques, undirected

CLIQUE_ROUNDS = 20


def whole_graph(graph, query) -> DataFrame:
    """All entities of the complete graph that meet the goal."""
    from ..plans.engine import answers_at

    return qualifying(answers_at(graph, query, [set(range(graph.cut.parts))]), query)


def early_stop(graph, query) -> tuple[int, int]:
    """(rounds run, entities found): whole-graph rounds that stop once ``delta`` entities qualify."""
    enough = lambda found: found.limit(query.delta).count() >= query.delta
    if isinstance(query, PageRankQuery):
        labels = graph.spark.range(1, graph.cut.n + 1).select(F.col("id").alias("label"))
        state, done = vertex.pagerank(graph.edges.select("src", "dst"), labels, graph.out_degree, query.rounds, probe=lambda s: enough(s.where(F.col("value") >= query.goal)))
        return done, state.where(F.col("value") >= query.goal).count()
    if isinstance(query, CommunityQuery):
        sizes = lambda s: s.groupBy("comm").count().where(F.col("count") >= query.goal)
        state, done = vertex.label_propagation(undirected(graph.edges), query.rounds, probe=lambda s: enough(sizes(s)))
        return done, sizes(state).count()
    if isinstance(query, CliqueQuery):
        pairs = cut(undirected(graph.edges, query.direction))
        found, step = 0, -(-graph.cut.n // CLIQUE_ROUNDS)
        for done in range(1, CLIQUE_ROUNDS + 1):  # cliques by their least label, a range of labels at a time
            roots = (F.col("root") > (done - 1) * step) & (F.col("root") <= done * step)
            some = maximal_cliques(pairs, query.max_size, roots)
            found += qualifying(some.select(F.col("members").cast("string").alias("entity_id"), F.size("members").alias("size")), query).count()
            if found >= query.delta:
                break
        return done, found
    found = whole_graph(graph, query).limit(query.delta).count()
    return 1, found


def early_stop_edges(graph, query) -> tuple[int, int, int]:
    """(rounds, entities, edges processed) of early_stop: every round of a vertex-centric query reads all edges, a round of cliques its share of roots."""
    rounds, found = early_stop(graph, query)
    each = graph.n_edges / CLIQUE_ROUNDS if isinstance(query, CliqueQuery) else graph.n_edges
    return rounds, found, round(rounds * each)


def sliding_scan_cost(graph) -> DataFrame:
    """(part, own, slices): edges read when each partition is processed with its slices of all others."""
    edges = graph.edges
    own = edges.groupBy(F.col("dst_part").alias("part")).agg(F.count("*").alias("own"))
    out = edges.where("is_inter").groupBy(F.col("src_part").alias("part")).agg(F.count("*").alias("slices"))
    return own.join(out, "part", "full").na.fill(0)


def filter_only(graph, predicate: str) -> DataFrame:
    """Edges that meet a predicate on stored columns: querying without in-graph computation."""
    return graph.edges.where(predicate).select("src", "dst", "w")
