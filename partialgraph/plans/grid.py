"""Whole grids of goals and deltas from one run: what is merged does not depend on either."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .engine import OPS, Config, Outcome, Run

ROW = "tier string, i int, goal long, delta int, outcome string, found long, par int, passes int, edges_loaded long"


def grid(graph, query, cfg: Config, goals: DataFrame, deltas: tuple[int, ...]) -> DataFrame:
    """One row for each goal (tier, i, goal) and delta: what submit() of that query alone would answer.

    The loop runs once to the end of its budget; after each pass the entities that meet each goal
    are counted.  A cell is answered by the first pass with enough of them.  The driver holds the
    goals (a few hundred) and their counts.
    """
    asked, table = _goal_table(graph, goals)
    run = Run(graph, replace(query, delta=1), cfg)  # delta only tells whether the abstraction graph rules a query out
    seen: list[tuple[dict[int, int], int, int]] = []
    outcome, loaded = None, 0
    while outcome is None:
        counts: dict[int, int] = {}
        if run.results is not None:
            met = _met(run.results.withColumn("grp", F.lit(0)), table, query.op)
            counts = {r.n: r.many for r in met.collect()}
        run.note(0, None)
        loaded += run.trace[-1]["edges_loaded"]
        seen.append((counts, len(run.merged), loaded))
        outcome = run.advance()
    return graph.spark.createDataFrame(_cells_of(asked, deltas, seen, outcome), ROW)


def _goal_table(graph, goals: DataFrame) -> tuple[list, DataFrame]:
    asked = [(r.tier, int(r.i), int(r.goal)) for r in goals.select("tier", "i", "goal").collect()]
    return asked, F.broadcast(graph.spark.createDataFrame([(n, g) for n, (_, _, g) in enumerate(asked)], "n int, goal long"))


def _met(results: DataFrame, table: DataFrame, op: str) -> DataFrame:
    """(grp, n, many): entities of a group that meet goal n."""
    sizes = results.dropDuplicates(["grp", "entity_id"]).groupBy("grp", "size").agg(F.count("*").alias("many"))
    return sizes.join(table, OPS[op](F.col("size"), F.col("goal"))).groupBy("grp", "n").agg(F.sum("many").alias("many"))


def _cells_of(asked, deltas, seen, outcome) -> list[tuple]:
    rows = []
    for n, (tier, i, goal) in enumerate(asked):
        for delta in deltas:
            at = next((p for p, (counts, _, _) in enumerate(seen) if counts.get(n, 0) >= delta), None)
            counts, par, edges = seen[len(seen) - 1 if at is None else at]
            end = outcome if at is None else Outcome.ANSWERED
            rows.append((tier, i, goal, delta, end.value, counts.get(n, 0), par, len(seen) - 1 if at is None else at, edges))
    return rows


class _Planned(Run):
    """A run that merges and notes, but computes nothing: for queries whose merging no result guides."""

    def _look_again(self, again, before, before_keys):
        pass


def grids(graph, query, ways: dict[str, Config], goals: DataFrame, deltas: tuple[int, ...]) -> DataFrame:
    """The rows of grid() for each way of merging, with its name in ``way``, from one iteration.

    The passes of all ways are planned first; the query then looks at all their sets of merged partitions at
    once (``at_sets``), each set once.  Only for queries that begin with no partition and merge one set by a
    structural order.
    """
    asked, table = _goal_table(graph, goals)
    if query.init != "none" or query.guided and any(cfg.selector is None for cfg in ways.values()):
        raise ValueError(f"the results of {type(query).__name__} guide its merging")
    plans, sets = {}, {}
    for name, cfg in ways.items():
        run, passes, outcome, loaded = _Planned(graph, replace(query, delta=1), cfg), [], None, 0
        while outcome is None:
            if len(set(run.groups.values())) > 1:
                raise ValueError("more than one set of partitions is merged")
            own = frozenset(run.groups)
            if own:
                sets.setdefault(own, len(sets))
            run.note(0, None)
            loaded += run.trace[-1]["edges_loaded"]
            passes.append((own, len(run.merged), loaded))
            outcome = run.advance()
        plans[name] = passes, outcome
    counts: dict[int, dict[int, int]] = {}
    if sets:
        for r in _met(query.at_sets(graph, list(sets)), table, query.op).collect():  # goals x sets at most
            counts.setdefault(r.grp, {})[r.n] = r.many
    rows = []
    for name, (passes, outcome) in plans.items():
        seen = [(counts.get(sets.get(own), {}), par, loaded) for own, par, loaded in passes]
        rows += [(name, *row) for row in _cells_of(asked, deltas, seen, outcome)]
    return graph.spark.createDataFrame(rows, "way string, " + ROW)


def cells(rows: DataFrame, by: tuple[str, ...] = ("tier", "delta")) -> DataFrame:
    """(tier, delta, goals, answered, mean_par, most_par, mean_edges): a table as the experiments print it."""
    hit = F.col("outcome") == Outcome.ANSWERED.value
    out = rows.groupBy(*by).agg(
        F.count("*").alias("goals"), F.count_if(hit).alias("answered"), F.round(F.avg(F.when(hit, F.col("par"))), 3).alias("mean_par"),
        F.max(F.when(hit, F.col("par"))).alias("most_par"), F.round(F.avg("edges_loaded"), 1).alias("mean_edges"),
    )
    return out
