"""Path queries: bounds and a corridor from the abstraction graph, then a frontier search inside it."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.frames import cut
from .queries import GraphQuery, _group_of
from .vertex import backtrack, distances


@dataclass(frozen=True)
class PathQuery:
    source: int
    targets: tuple[int, ...]
    goal: int
    delta: int = 1


def bounds(graph, source: int) -> DataFrame:
    """(av, bound): no vertex of an interval is nearer to the source than its bound.

    Steps between intervals cost their least edge weight, steps inside an interval nothing.
    """
    spark = graph.spark
    start = spark.range(1).select(graph.cut.alpha(F.lit(source).cast("long")).alias("av")).first().av
    steps = graph.ag.where("src_av <> dst_av").select(F.col("src_av").alias("src"), F.col("dst_av").alias("dst"), F.col("w_min").alias("w"))
    return distances(cut(steps), int(start)).select(F.col("label").alias("av"), F.col("dist").alias("bound"), F.col("parent").alias("via"))


def corridor(graph, source: int, targets: list[int], goal: int) -> list[dict]:
    """For each target: its bound and the partitions on its cheapest abstract route; a null bound is unreachable."""
    known = cut(bounds(graph, source))
    spark = graph.spark
    wanted = spark.createDataFrame([(t,) for t in targets], "target long").withColumn("av", graph.cut.alpha(F.col("target")))
    reach = {r.target: (r.av, r.bound) for r in wanted.join(known, "av", "left").collect()}
    ends = [int(av) for av, bound in reach.values() if bound is not None and bound <= goal]
    routes = backtrack(known.select(F.col("av").alias("label"), F.col("bound").alias("dist"), F.col("via").alias("parent")), sorted(set(ends))).collect() if ends else []
    parts = {r.target: sorted({int(m) // graph.cut.intervals for m in r.members}) for r in routes}
    out = [{"target": t, "bound": b, "parts": parts.get(av, []) if b is not None and b <= goal else []} for t, (av, b) in reach.items()]
    return sorted(out, key=lambda r: (r["bound"] is None, r["bound"] or 0, r["target"]))


def find_paths(graph, query: PathQuery, cfg) -> dict:
    """Shortest paths within the goal: {outcome, answers [(target, length, members)], parts, passes}.

    Targets whose bound exceeds the goal are impossible without reading an edge.  The merge set
    starts from the corridors and widens by ``step`` partitions, cheapest abstract bound first.
    """
    routes = corridor(graph, query.source, list(query.targets), query.goal)
    open_ = [r for r in routes if r["parts"]]
    if len(open_) < query.delta:
        return {"outcome": "IMPOSSIBLE", "answers": [], "parts": [], "passes": 0}
    near = cut(bounds(graph, query.source)).where(F.col("bound") <= query.goal)
    order = [int(r.part) for r in near.groupBy(F.expr(f"cast(av div {graph.cut.intervals} as int)").alias("part")).agg(F.min("bound").alias("b")).orderBy("b", "part").collect()]
    k, passes, answers, merged = cfg.k0, 0, [], []
    while True:
        merged = []
        for part in [p for r in open_ for p in r["parts"]] + order:
            if part not in merged and len(merged) < min(k, cfg.most):
                merged.append(part)
        passes += 1
        best = cut(distances(graph.load(merged).select("src", "dst", "w"), query.source, query.goal))
        hit = {r.label: r.dist for r in best.where(F.col("label").isin([r["target"] for r in open_])).collect()}
        if len(hit) >= query.delta or k >= cfg.most or set(order) <= set(merged):
            paths = {r.target: r.members for r in backtrack(best, sorted(hit)).collect()} if hit else {}
            answers = sorted((t, d, list(paths[t])) for t, d in hit.items())
            complete = set(order) <= set(merged)
            outcome = "ANSWERED" if len(hit) >= query.delta else "IMPOSSIBLE" if complete else "BUDGET"
            return {"outcome": outcome, "answers": answers, "parts": sorted(merged), "passes": passes}
        k += cfg.step


_KNOWN_BOUNDS: dict[tuple[str, int], dict[int, int]] = {}


def known_bounds(graph, source: int) -> dict[int, int]:
    """bounds() of a graph and source, searched once; the driver holds a number for each interval reached."""
    key = (graph.path, source)
    if key not in _KNOWN_BOUNDS:
        _KNOWN_BOUNDS[key] = {r.av: r.bound for r in bounds(graph, source).select("av", "bound").collect()}
    return _KNOWN_BOUNDS[key]


@dataclass(frozen=True)
class RouteQuery(GraphQuery):
    """Targets by the length of their shortest path from the source, within a goal; all vertices if none are named.

    Lengths only fall as edges are enabled.  The abstraction graph gives the order of merging (the
    corridors of the targets, then partitions by their least bound), and rules out targets whose
    bound exceeds the goal without reading an edge.
    """

    op: str = "<="
    source: int = 1
    targets: tuple[int, ...] = ()

    init = "none"
    guided = False
    smaller_first = True

    def _intervals(self, graph) -> dict[int, int]:
        named = graph.spark.createDataFrame([(t,) for t in (*self.targets, self.source)], "t long")
        return {r.t: r.av for r in named.select("t", graph.cut.alpha(F.col("t")).alias("av")).collect()}

    def hopeless(self, graph):
        if not self.targets:
            return False
        known, at = known_bounds(graph, self.source), self._intervals(graph)
        return sum(known.get(at[t], self.goal + 1) <= self.goal for t in self.targets) < self.delta

    def order(self, graph, k, merged):
        least: dict[int, int] = {}
        for av, bound in known_bounds(graph, self.source).items():
            part = av // graph.cut.intervals
            least[part] = min(bound, least.get(part, bound))
        first = [p for r in corridor(graph, self.source, list(self.targets), self.goal) for p in r["parts"]] if self.targets else []
        rest = sorted(range(graph.cut.parts), key=lambda p: (p not in least, least.get(p, 0), p))
        return list(dict.fromkeys([*(p for p in rest if least.get(p) == 0), *first, *rest]))

    def local(self, graph, edges, groups):
        found = distances(edges.select("src", "dst", "w"), self.source)
        if self.targets:
            found = found.join(F.broadcast(graph.spark.createDataFrame([(t,) for t in self.targets], "label long")), "label")
        grp = _group_of(groups, graph.cut.part(F.col("label"))).alias("grp")
        return found.select(F.col("label").cast("string").alias("entity_id"), F.array("label").alias("members"), grp, F.col("dist").alias("size"), F.array(graph.cut.alpha(F.col("label"))).alias("avs")).where("grp is not null")


def alternatives(edges: DataFrame, source: int, target: int, goal: int, delta: int, rounds: int = 1_000_000) -> DataFrame:
    """(members, length) of up to ``delta`` different simple paths within the goal, shortest first."""
    spark = edges.sparkSession
    front = spark.createDataFrame([([source], 0)], "members array<long>, length long")
    done = front.where(F.lit(source == target))
    back = distances(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"), target, goal)
    ahead = back.select(F.col("label").alias("dst"), F.col("dist").alias("ahead"))
    for _ in range(rounds):
        grown = front.join(edges, F.element_at("members", -1) == F.col("src")).where(~F.array_contains("members", F.col("dst"))).join(ahead, "dst")
        grown = grown.where(F.col("length") + F.col("w") + F.col("ahead") <= goal)
        front = cut(grown.select(F.concat("members", F.array("dst")).alias("members"), (F.col("length") + F.col("w")).alias("length")))
        if front.isEmpty():
            return done.orderBy("length", F.size("members"), "members").limit(delta)
        done = cut(done.union(front.where(F.element_at("members", -1) == target)))
        front = front.where(F.element_at("members", -1) != target)
    raise RuntimeError(f"paths did not end in {rounds} rounds")
