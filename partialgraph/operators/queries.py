"""The queries: find ``delta`` entities whose size compares with ``goal``.

End users write ``submit(graph, CliqueQuery(goal=5))``.  Library authors subclass GraphQuery and
define ``local``: entities of the enabled edges of each group, as (entity_id, members, grp, size,
avs), where ``avs`` are the intervals whose abstract edges could enlarge the entity.  They may
steer refinement by ``refine`` (which abstract edges between results count) and ``order`` (which
partitions come next where results do not guide), and save work by ``values``, ``grown`` and
``entities``: a query that sets ``incremental`` keeps (grp, ...) values between passes and adds
to them what new edges bring.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans import incremental, refine
from . import structure, vertex
from .components import components

COLUMNS = ["entity_id", "members", "grp", "size", "avs"]


@dataclass(frozen=True)
class GraphQuery:
    goal: int
    delta: int = 1
    op: str = ">="
    allow_unsound: bool = False

    init = "all"
    guided = True
    smaller_first = False
    monotone = True  # sizes only grow as edges are enabled
    incremental = False

    def validate(self) -> None:
        grows = {">=", ">"} if not self.smaller_first else {"<=", "<"}
        if (not self.monotone or self.op not in grows) and not self.allow_unsound:
            raise ValueError(f"{type(self).__name__} with {self.op} may return entities that the whole graph does not have; pass allow_unsound=True")

    def local(self, graph, edges: DataFrame, groups: dict[int, int]) -> DataFrame:
        if not self.incremental:
            raise NotImplementedError
        return self.entities(graph, self.values(graph, edges, groups), edges, groups)

    def values(self, graph, edges: DataFrame, groups: dict[int, int]) -> DataFrame | None:
        return None

    def grown(self, graph, known: DataFrame, edges: DataFrame, groups: dict[int, int]) -> DataFrame:
        """Values after new edges: ``edges`` are all, those that ``known`` rests on marked by a column of that name."""
        raise NotImplementedError

    def entities(self, graph, values: DataFrame | None, edges: DataFrame, groups: dict[int, int]) -> DataFrame:
        return self.local(graph, edges, groups)

    def refine(self, graph, hits: DataFrame) -> DataFrame:
        """Of the abstract edges (i, j, gi, gj, src_av, dst_av) between results those worth enabling."""
        return hits

    def order(self, graph, k: int, merged: frozenset[int]) -> list[int]:
        """All partitions, those to merge first in front."""
        return refine.Guided().order(graph, k, merged)

    def hopeless(self, graph) -> bool:
        """True where the abstraction graph alone rules the query out."""
        return False


def _group_of(groups: dict[int, int], part):
    return F.create_map(*[F.lit(x) for kv in groups.items() for x in kv])[part]


@dataclass(frozen=True)
class TriangleQuery(GraphQuery):
    """Vertices by their number of triangles; triangles of new edges are added to those known."""

    incremental = True

    def values(self, graph, edges, groups):
        return structure.triangle_counts(structure.undirected(edges)).select("grp", "label", "triangles")

    def grown(self, graph, known, edges, groups):
        pairs = lambda which: structure.undirected(edges.where(which)).select("u", "v")
        counts = incremental.triangle_counts(known, pairs("known"), pairs("not known"))
        return counts.select(_group_of(groups, graph.cut.part(F.col("label"))).alias("grp"), "label", "triangles")

    def entities(self, graph, values, edges, groups):
        pairs, counts = structure.undirected(edges), values
        near = pairs.select("grp", F.col("u").alias("label"), F.col("v").alias("x")).union(pairs.select("grp", F.col("v").alias("label"), F.col("u").alias("x")))
        near = near.groupBy("grp", "label").agg(F.collect_set(graph.cut.alpha(F.col("x"))).alias("near"))
        own = F.array(graph.cut.alpha(F.col("label")))
        out = counts.join(near, ["grp", "label"]).withColumn("avs", F.array_union(own, F.col("near")))
        return out.select(F.col("label").cast("string").alias("entity_id"), F.array("label").alias("members"), "grp", F.col("triangles").alias("size"), "avs")


@dataclass(frozen=True)
class CliqueQuery(GraphQuery):
    """Maximal cliques by size; ``direction`` says whether both edges of a pair are needed.

    ``refine_mode`` "any" pairs cliques that some abstract edge joins, "all" only those of which
    every two intervals are joined.
    """

    direction: str = "both"
    max_size: int | None = None
    refine_mode: str = "any"

    def local(self, graph, edges, groups):
        found = structure.maximal_cliques(structure.undirected(edges, self.direction), self.max_size)
        avs = F.array_distinct(F.transform("members", lambda m: graph.cut.alpha(m)))
        return found.select(F.array_join(F.transform("members", lambda m: m.cast("string")), "-").alias("entity_id"), "members", "grp", F.size("members").cast("long").alias("size"), avs.alias("avs"))


def _by_class(graph, labelled: DataFrame) -> DataFrame:
    sizes = labelled.groupBy("grp", "root").agg(F.count("*").alias("size"), F.collect_set(graph.cut.alpha(F.col("label"))).alias("avs"))
    return sizes.select(F.col("root").cast("string").alias("entity_id"), F.array("root").alias("members"), "grp", "size", "avs")


@dataclass(frozen=True)
class CommunityQuery(GraphQuery):
    """Label-propagation communities by size; not monotone in general, so check them on the whole graph."""

    rounds: int = 5

    def local(self, graph, edges, groups):
        found, _ = vertex.label_propagation(structure.undirected(edges), self.rounds)
        return _by_class(graph, found.withColumnRenamed("comm", "root"))


@dataclass(frozen=True)
class ComponentQuery(GraphQuery):
    """Connected components by size; after new edges only the graph of known components is searched."""

    incremental = True

    def values(self, graph, edges, groups):
        roots = components(structure.undirected(edges).select(F.col("u").alias("a"), F.col("v").alias("b")))
        return self._placed(graph, roots, groups)

    def grown(self, graph, known, edges, groups):
        new = structure.undirected(edges.where("not known")).select("u", "v")
        return self._placed(graph, incremental.merged_components(known.select(F.col("label").alias("node"), "root"), new), groups)

    def _placed(self, graph, roots, groups):
        return roots.select(_group_of(groups, graph.cut.part(F.col("node"))).alias("grp"), F.col("node").alias("label"), "root")

    def entities(self, graph, values, edges, groups):
        return _by_class(graph, values)


@dataclass(frozen=True)
class PageRankQuery(GraphQuery):
    """Vertices by whole-number rank.

    ``full`` divides by degrees of the whole graph: ranks stay below the true ones, answers are
    sound.  ``enabled`` divides by degrees among enabled edges and may overestimate.
    """

    rounds: int = vertex.ROUNDS
    degree_mode: str = "full"

    init = "none"
    guided = False

    def validate(self):
        if self.degree_mode == "full":
            super().validate()

    def local(self, graph, edges, groups):
        labels = graph.spark.range(1, graph.cut.n + 1).select(F.col("id").alias("label"))
        labels = labels.withColumn("grp", _group_of(groups, graph.cut.part(F.col("label")))).where("grp is not null")
        return self._ranked(graph, edges, labels)

    def at_sets(self, graph, sets):
        """Entities on each of the sets of partitions, which may overlap, in one iteration; ``grp`` is a set's number."""
        parts = graph.spark.createDataFrame([(n, p) for n, own in enumerate(sets) for p in sorted(own)], "grp int, part int")
        held = graph.load(set().union(*sets)).select("src", "dst", "src_part", "dst_part")
        edges = held.join(F.broadcast(parts.withColumnRenamed("part", "dst_part")), "dst_part").join(F.broadcast(parts.withColumnRenamed("part", "src_part")), ["grp", "src_part"])
        labels = graph.spark.range(1, graph.cut.n + 1).select(F.col("id").alias("label")).withColumn("part", graph.cut.part(F.col("label")))
        return self._ranked(graph, edges, labels.join(F.broadcast(parts), "part"))

    def _ranked(self, graph, edges, labels):
        degree = graph.out_degree if self.degree_mode == "full" else vertex.degrees(edges, ["grp"])
        ranks, _ = vertex.pagerank(edges.select("grp", "src", "dst"), labels.select("grp", "label"), degree, self.rounds, key=["grp"])
        av = F.array(graph.cut.alpha(F.col("label")))
        return ranks.select(F.col("label").cast("string").alias("entity_id"), F.array("label").alias("members"), "grp", F.col("value").alias("size"), av.alias("avs"))
