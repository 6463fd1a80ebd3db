"""The check-refine loop: local results, candidates from the abstraction graph, merging under a budget.

Each pass is one job over the groups that changed, keyed by ``grp``; queries that can, add what the
new edges bring to what they knew.  The driver holds partition ids, candidate pairs and the trace,
never edges.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field
from enum import Enum

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.frames import cut
from . import abstraction, refine
from .storage import PartitionedGraph


class Outcome(str, Enum):
    ANSWERED = "ANSWERED"
    IMPOSSIBLE = "IMPOSSIBLE"
    BUDGET = "BUDGET"
    STALLED = "STALLED"


@dataclass(frozen=True)
class Config:
    k0: int = 4
    step: int = 4
    most: int = 12
    best: int = 50
    policy: str = "fill"
    enable: str = "all_between"
    selector: object = None  # a structural order; None lets results guide
    fallback: bool = True
    most_edges: int | None = None
    most_bytes: int | None = None
    incremental: bool = True


@dataclass
class Answer:
    outcome: Outcome
    found: int
    results: DataFrame
    groups: dict[int, int]
    par: int
    trace: list[dict] = field(default_factory=list)
    k: int = 0
    enabled: DataFrame | None = None
    values: DataFrame | None = None  # of an incremental query

    def trace_frame(self) -> DataFrame:
        kinds = "pass int, k int, groups int, rho int, eta_edges long, parts_loaded int, edges_loaded long, bytes_loaded long, edges_enabled long, edges_new long, found long, outcome string, seconds double"
        rows = [tuple(t[c.split()[0]] for c in kinds.split(", ")) for t in self.trace]
        return self.results.sparkSession.createDataFrame(rows, kinds)

    @property
    def merged(self) -> frozenset[int]:
        sizes: dict[int, set[int]] = {}
        for p, g in self.groups.items():
            sizes.setdefault(g, set()).add(p)
        return frozenset(p for own in sizes.values() if len(own) > 1 for p in own)


OPS = {">=": lambda a, b: a >= b, "<=": lambda a, b: a <= b, ">": lambda a, b: a > b, "<": lambda a, b: a < b, "=": lambda a, b: a == b}


def qualifying(results: DataFrame, query) -> DataFrame:
    """Distinct entities whose size meets the goal."""
    return results.where(OPS[query.op](F.col("size"), F.lit(query.goal))).dropDuplicates(["entity_id"])


def _grouped(edges: DataFrame, groups: dict[int, int], enabled: DataFrame | None) -> DataFrame:
    """Edges inside one group; cross edges only where their abstract edge is enabled, if that is asked."""
    table = F.create_map(*[F.lit(x) for kv in groups.items() for x in kv])
    out = edges.withColumn("grp", table[F.col("dst_part")]).where(table[F.col("src_part")] == F.col("grp"))
    if enabled is not None:
        cross = out.where("is_inter").join(enabled, ["src_av", "dst_av"], "left_semi").select(out.columns)
        out = out.where("not is_inter").unionByName(cross)
    return out


def admits(graph: PartitionedGraph, parts, cfg: Config) -> bool:
    """Budget test before anything is loaded: partitions, and edges or stored bytes if they are bounded."""
    total = lambda what: sum(graph.partitions[p][what] for p in parts)
    within = lambda most, what: most is None or total(what) <= most
    return len(parts) <= cfg.most and within(cfg.most_edges, "n_edges") and within(cfg.most_bytes, "bytes")


def answers_at(graph: PartitionedGraph, query, merge_sets: list[set[int]], init: str | None = None) -> DataFrame:
    """Results when exactly these sets of partitions are merged (others stay alone, or out)."""
    groups = {p: min(s) for s in merge_sets for p in s}
    if (init or query.init) == "all":
        groups = {p: groups.get(p, p) for p in range(graph.cut.parts)}
    edges = _grouped(graph.load(groups), groups, None)
    return query.local(graph, edges, groups)


EMPTY = "entity_id string, members array<long>, grp int, size long, avs array<long>"


class Run:
    """The state of an answering loop: which partitions are merged, and what is known on their edges."""

    def __init__(self, graph: PartitionedGraph, query, cfg: Config, resume: Answer | None = None):
        query.validate()
        self.graph, self.query, self.cfg = graph, query, cfg
        self.pass_, self.trace, self.begun, self.loaded, self.new_edges = 0, [], time.time(), (), 0
        if resume:
            self.groups, self.enabled, self.results, self.values, self.k = dict(resume.groups), resume.enabled, resume.results, resume.values, resume.k
            return
        first = {"all": range(graph.cut.parts), "none": ()}.get(query.init, query.init)  # or a set of partitions of the query's choice
        self.groups, self.enabled, self.k = {p: p for p in first}, None, cfg.k0
        self.results = self.values = None
        self.loaded, self.new_edges = tuple(first), self.edges_enabled()
        if self.groups:
            edges = _grouped(graph.load(first, cross=False), self.groups, None)
            self.values = self._kept(query.values(graph, edges, self.groups))
            self.results = cut(query.entities(graph, self.values, edges, self.groups))

    def _kept(self, values):
        return cut(values) if values is not None and self.query.incremental else values

    @property
    def merged(self) -> frozenset[int]:
        count: dict[int, int] = {}
        for g in self.groups.values():
            count[g] = count.get(g, 0) + 1
        return frozenset(p for p, g in self.groups.items() if count[g] > 1)

    def edges_enabled(self, groups: dict[int, int] | None = None) -> int:
        """Edges among partitions of one group, from the counts between partitions."""
        groups = self.groups if groups is None else groups
        return sum(n for (s, d), n in self.graph.matrix.items() if s in groups and groups[s] == groups.get(d))

    def found(self) -> int:
        return qualifying(self.results, self.query).count() if self.results is not None else 0

    def note(self, found: int, outcome: Outcome | None) -> None:
        joined, parts = self.merged, self.graph.partitions
        own = lambda what, cross: sum(parts[p][what] - (0 if p in joined else parts[p][cross]) for p in self.loaded)
        sizes: dict[int, int] = {}
        for g in self.groups.values():
            sizes[g] = sizes.get(g, 0) + 1
        self.trace.append({
            "pass": self.pass_, "k": self.k, "groups": len(sizes), "rho": max(sizes.values(), default=0), "eta_edges": max(r["n_edges"] for r in parts),
            "parts_loaded": len(self.loaded), "edges_loaded": own("n_edges", "n_inter"), "bytes_loaded": own("bytes", "inter_bytes"), "edges_enabled": self.edges_enabled(), "edges_new": self.new_edges,
            "found": found, "outcome": outcome.value if outcome else "", "seconds": time.time() - self.begun,
        })

    def advance(self) -> Outcome | None:
        """Merge more and look again; or tell why nothing more can be done."""
        graph, query, cfg = self.graph, self.query, self.cfg
        if query.hopeless(graph) or len(self.groups) == graph.cut.parts and len(set(self.groups.values())) == 1 and self.enabled is None:
            return Outcome.IMPOSSIBLE
        before, before_keys = dict(self.groups), self.enabled
        candidates = _candidates(graph, query, cfg, self.groups, self.results, self.enabled)
        changed: set[int] = set()
        while not changed:
            if self.k > cfg.most:
                every = set(range(graph.cut.parts))
                if not cfg.fallback or not admits(graph, every, cfg):
                    return Outcome.BUDGET if graph.cut.parts > cfg.most else Outcome.STALLED
                # Nothing is left that the results ask for, and the budget has room: look at the whole graph.
                self.groups, self.enabled, changed = dict.fromkeys(every, 0), None, every
                break
            picked, keys = _choose(graph, query, cfg, self.groups, candidates, self.k, self.merged)
            for own in picked:
                own = {p for p, g in self.groups.items() if g in {self.groups.get(x, x) for x in own}} | set(own)
                if admits(graph, own, cfg) and (len({self.groups.get(p, -1 - p) for p in own}) > 1 or keys is not None):
                    for p in own:
                        self.groups[p] = min(own)
                    changed |= own
            if keys is not None and changed:
                self.enabled = keys if self.enabled is None else cut(self.enabled.union(keys).distinct())
            if not changed:
                self.k += cfg.step
        self.pass_ += 1
        again = {p: g for p, g in self.groups.items() if g in {self.groups[c] for c in changed}}
        self._look_again(again, before, before_keys)
        self.loaded, self.new_edges = tuple(again), self.edges_enabled() - self.edges_enabled(before)
        self.k = min(self.k + cfg.step, cfg.most) if self.k < cfg.most else self.k + cfg.step
        return None

    def _look_again(self, again: dict[int, int], before: dict[int, int], before_keys) -> None:
        graph, query = self.graph, self.query
        edges = _grouped(graph.load(again), again, self.enabled)
        rest = lambda frame: frame.where(~F.col("grp").isin(sorted({*again, *again.values()})))
        if query.incremental and self.cfg.incremental and self.values is not None and self.enabled is None and before_keys is None:
            was = F.create_map(*[F.lit(x) for kv in before.items() for x in kv])
            marked = edges.withColumn("known", F.coalesce(was[F.col("src_part")] == was[F.col("dst_part")], F.lit(False)))
            own = self.values.where(F.col("grp").isin(sorted({*again, *again.values()})))
            fresh = query.grown(graph, own, marked, again)
        else:
            fresh = query.values(graph, edges, again)
        if query.incremental:
            fresh = cut(fresh)
            self.values = cut(fresh if self.values is None else rest(self.values).unionByName(fresh))
        found = query.entities(graph, fresh, edges, again)
        self.results = cut(found if self.results is None else rest(self.results).unionByName(found))

    def answer(self, outcome: Outcome, found: int) -> Answer:
        self.note(found, outcome)
        done = self.results if self.results is not None else self.graph.spark.createDataFrame([], EMPTY)
        return Answer(outcome, found, done, dict(self.groups), len(self.merged), self.trace, self.k, self.enabled, self.values)


def submit(graph: PartitionedGraph, query, cfg: Config = Config(), resume: Answer | None = None) -> Answer:
    """Answer the query, or tell why not: impossible, over budget, or stalled.

    What is merged depends on the results, not on goal or delta, so a query that differs in these
    alone may resume from an earlier answer.
    """
    run = Run(graph, query, cfg, resume)
    while True:
        found = run.found()
        if found >= query.delta:
            return run.answer(Outcome.ANSWERED, found)
        reached = len(run.trace)
        run.note(found, None)
        outcome = run.advance()
        if outcome:
            del run.trace[reached:]
            return run.answer(outcome, found)


def _adjacent_throughout(hits: DataFrame, best: DataFrame, ways: int) -> DataFrame:
    """Abstract edges of those pairs of which every two intervals are joined (in both ways if ``ways`` is 2)."""
    sizes = best.select("rank", F.size(F.array_distinct("avs")).alias("n"))
    seen = hits.groupBy("i", "j", F.least("src_av", "dst_av").alias("a"), F.greatest("src_av", "dst_av").alias("b")).agg(F.count("*").alias("ways"))
    seen = seen.where(F.col("ways") >= ways).groupBy("i", "j").agg(F.count("*").alias("cells"))
    full = seen.join(sizes.toDF("i", "ni"), "i").join(sizes.toDF("j", "nj"), "j").where(F.col("cells") == F.col("ni") * F.col("nj"))
    return hits.join(full.select("i", "j"), ["i", "j"], "left_semi")


def _candidates(graph, query, cfg, groups, results, enabled):
    """Candidate pairs of the best results and their abstract edges; computed once a pass, whatever K is tried."""
    if cfg.selector is not None or results is None or not query.guided:
        return None
    order = F.asc("size") if query.smaller_first else F.desc("size")
    top = results.orderBy(order, "entity_id").limit(cfg.best)
    best = cut(top.select(F.monotonically_increasing_id().alias("rank"), "grp", "avs", "size"))
    hits = refine.abstract_edges(best, abstraction.small(graph.ag, graph.ag_rows))
    if enabled is not None:
        hits = hits.join(enabled, ["src_av", "dst_av"], "left_anti")
    if getattr(query, "refine_mode", "any") == "all":
        hits = _adjacent_throughout(hits, best, 2 if query.direction == "both" else 1)
    hits = cut(query.refine(graph, hits))
    rows = hits.groupBy("i", "j", "gi", "gj").agg(F.count("*").alias("n")).collect()  # M * M at most
    members: dict[int, set[int]] = {}
    for p, g in groups.items():
        members.setdefault(g, set()).add(p)
    return [refine.Candidate((r.i, r.j), frozenset(members[r.gi] | members[r.gj]), r.n) for r in rows], hits


def _choose(graph, query, cfg, groups, candidates, k, merged):
    """Sets of partitions to merge, and the abstract edges to enable if only those are wanted."""
    if candidates is not None:
        found, hits = candidates
        chosen = refine.select(found, k, cfg.policy)
        if chosen:
            unions: list[set[int]] = []
            for c in chosen:
                touched = [u for u in unions if u & c.parts]
                unions = [u for u in unions if u not in touched] + [set(c.parts).union(*touched)]
            keys = None
            if cfg.enable == "selected":
                ranks = graph.spark.createDataFrame([tuple(map(int, c.rank)) for c in chosen], "i long, j long")
                keys = cut(hits.join(F.broadcast(ranks), ["i", "j"]).select("src_av", "dst_av").distinct())
            return unions, keys
        if not cfg.fallback:
            return [], None
    order = cfg.selector.order(graph, k, merged) if cfg.selector else query.order(graph, k, merged)
    inside = [p for p in order if p in merged]
    target = (inside + [p for p in order if p not in merged])[:k]
    return ([set(target)] if set(target) - merged or not merged else []), None
