"""Runs of the whole loop: decided outcomes, sequential and random merging, grids, sessions and measures.

With the whole graph as budget the outcome of a query follows from the whole graph, whatever is
merged on the way; with sequential or random merging each pass is known beforehand.  Both have
SQL.  Guided runs under a smaller budget are compared with a plain loop in the tests.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import functions as F

from ..functions import metrics
from ..operators import baselines, path, structure, vertex
from ..operators.queries import CliqueQuery, CommunityQuery, ComponentQuery, GraphQuery, PageRankQuery, TriangleQuery
from ..plans import abstraction, refine, sql_api
from ..plans.engine import Config, admits, answers_at, qualifying, submit
from ..plans.grid import cells, grid, grids
from ..plans.session import QuerySession, aggregate, top_n, verify_cliques
from .base import DOCS, RELAY, SOCIAL, SPARSE, WEB, Setting, prepare, sql
from .engine import _BEST_SQL, _PR_TIERS, _RANKS_SQL, WEB_BUDGET, SOCIAL_BUDGET, _goals, _goals_sql, _ranks, _selected, _tiers, _tiers_sql, _with, merged_sql, w_comm_sizes, w_comm_social, w_comm_tiers, w_path_targets, w_tri_tiers
from .graphs import components_sql, local, pagerank_sql, sssp_sql, triangle_counts_sql

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name, setting=None, oracle=None):
    def add(f):
        QUERIES[name] = (lambda spark, sf_dir: f(prepare(spark, sf_dir, setting))) if setting else f
        if oracle:
            ORACLES[name] = f"{sql(setting)}\n{oracle}" if setting else oracle
        return f

    return add


SEQUENTIAL = _with(WEB_BUDGET, selector=refine.SequentialMerge())
RANDOM = _with(WEB_BUDGET, selector=refine.RandomMerge(7))
STEPS = (0, 4, 8, 12)  # partitions merged after each pass of WEB_BUDGET


def cliques_sql(pairs: str) -> str:
    """CTE mc (grp, members): maximal cliques of pairs (grp, u, v) by pivoting on the first open vertex."""
    return f""", ab AS MATERIALIZED (SELECT grp, u AS x, v AS y FROM {pairs} UNION SELECT grp, v, u FROM {pairs}), aj AS MATERIALIZED (SELECT grp, x, list_sort(list(y)) AS ns FROM ab GROUP BY ALL),
mc AS (WITH RECURSIVE r(grp, members, p, q) AS (SELECT grp, [x], list_filter(ns, lambda y: y > x), list_filter(ns, lambda y: y < x) FROM aj
  UNION ALL SELECT s.grp, list_append(s.members, s.v), list_filter(s.p, lambda y: y <> s.v AND NOT list_contains(s.c[1:s.at - 1], y) AND list_contains(b.ns, y)), list_filter(list_concat(s.q, s.c[1:s.at - 1]), lambda y: list_contains(b.ns, y))
  FROM (SELECT grp, members, p, q, c, unnest(c) AS v, unnest(range(1, len(c) + 1)) AS at FROM (SELECT r.grp, members, p, q, list_filter(p, lambda y: y = p[1] OR NOT list_contains(a.ns, y)) AS c FROM r JOIN aj a ON a.grp = r.grp AND a.x = r.p[1])) s JOIN aj b ON b.grp = s.grp AND b.x = s.v)
SELECT grp, list_sort(members) AS members FROM r WHERE len(p) = 0 AND len(q) = 0)"""


_UG = ", ug AS (SELECT 0 AS grp, u, v FROM u)"


@query("wg_maximal_cliques", DOCS, _UG + cliques_sql("ug") + " SELECT array_to_string(members, '-') AS members, len(members)::INT AS size FROM mc WHERE len(members) >= 8")
def wg_maximal_cliques(g):
    found = structure.maximal_cliques(structure.undirected(g.edges)).where(F.size("members") >= 8)
    return found.select(F.array_join(F.transform("members", lambda m: m.cast("string")), "-").alias("members"), F.size("members").alias("size"))


@query("wg_maximal_cliques_divided", DOCS, _UG + cliques_sql("ug") + " SELECT array_to_string(members, '-') AS members FROM mc")
def wg_maximal_cliques_divided(g):
    """Every root divided by its second member, as hubs are."""
    found = structure.maximal_cliques(structure.undirected(g.edges), hub=0)
    return found.select(F.array_join(F.transform("members", lambda m: m.cast("string")), "-").alias("members"))


@query("q_clique", DOCS, merged_sql(4) + cliques_sql("mu") + " SELECT array_to_string(members, '-') AS entity_id, grp::INT AS grp, len(members)::BIGINT AS size, true AS verified FROM mc WHERE len(members) >= 5")
def q_clique(g):
    found = answers_at(g, CliqueQuery(goal=5), [{0, 1, 2, 3}]).where("size >= 5")
    return verify_cliques(g, found).select("entity_id", "grp", "size", "verified")


@query("q_clique_full", DOCS, _UG + cliques_sql("ug") + " SELECT array_to_string(members, '-') AS entity_id, len(members)::BIGINT AS size FROM mc WHERE len(members) >= 8")
def q_clique_full(g):
    return baselines.whole_graph(g, CliqueQuery(goal=8)).select("entity_id", "size")


@query("q_clique_buffers", DOCS, _UG + cliques_sql("ug") + " SELECT DISTINCT array_to_string(members[1:10], '-') AS members FROM mc WHERE len(members) >= 8")
def q_clique_buffers(g):
    """Members in buffers of ten vertices."""
    found = baselines.whole_graph(g, CliqueQuery(goal=8, max_size=10))
    return found.select(F.array_join(F.transform("members", lambda m: m.cast("string")), "-").alias("members")).distinct()


# Selection under K, by folding the candidates in order

_CANDIDATES = _BEST_SQL + ", cc AS (SELECT i, j, least(gi, gj) AS p, greatest(gi, gj) AS q, row_number() OVER (ORDER BY i, j) AS nth FROM (SELECT DISTINCT i, j, gi, gj FROM cd))"


@query("refine_select_fill", DOCS, _CANDIDATES + """, fl AS (WITH RECURSIVE r(nth, held, took, i, j, p, q) AS (SELECT 0::BIGINT, []::INT[], false, 0::BIGINT, 0::BIGINT, 0, 0
  UNION ALL SELECT c.nth, CASE WHEN len(list_distinct(list_concat(held, [c.p, c.q]))) <= 4 THEN list_distinct(list_concat(held, [c.p, c.q])) ELSE held END, len(list_distinct(list_concat(held, [c.p, c.q]))) <= 4, c.i, c.j, c.p, c.q FROM r JOIN cc c ON c.nth = r.nth + 1) SELECT * FROM r)
SELECT i, j, p, q FROM fl WHERE took""")
def refine_select_fill(g):
    return g.spark.createDataFrame([(*map(int, c.rank), *sorted(c.parts)) for c in _selected(g, "fill")], "i long, j long, p int, q int")


@query("refine_select_components", DOCS, _CANDIDATES + """, fl AS (WITH RECURSIVE r(nth, held, took, i, j, p, q) AS (SELECT 0::BIGINT, []::INT[][], false, 0::BIGINT, 0::BIGINT, 0, 0
  UNION ALL SELECT n.nth, CASE WHEN fits THEN list_append(list_filter(held, lambda g: NOT list_has_any(g, [n.p, n.q])), n.own) ELSE held END, fits, n.i, n.j, n.p, n.q
  FROM (SELECT *, len(own) <= 4 AS fits FROM (SELECT r.held, c.*, list_distinct(list_concat([c.p, c.q], flatten(list_filter(r.held, lambda g: list_has_any(g, [c.p, c.q]))))) AS own FROM r JOIN cc c ON c.nth = r.nth + 1)) n) SELECT * FROM r)
SELECT i, j, p, q FROM fl WHERE took""")
def refine_select_components(g):
    return g.spark.createDataFrame([(*map(int, c.rank), *sorted(c.parts)) for c in _selected(g, "components")], "i long, j long, p int, q int")


# Outcomes that the whole graph decides: guided runs with every partition as budget


def _decided(g, make, goals, deltas, parts):
    return grid(g, make, Config(k0=4, step=4, most=parts), goals, deltas).select("tier", "i", "goal", "delta", "outcome")


def _decided_sql(found: str, size: str, goals: str, deltas, op: str = ">=") -> str:
    """From CTE ``found`` with one entity a row: answered where enough of them meet the goal, else impossible."""
    return f", gl AS ({goals}) SELECT tier, i, goal, delta::INT AS delta, CASE WHEN (SELECT count(*) FROM {found} WHERE {size} {op} goal) >= delta THEN 'ANSWERED' ELSE 'IMPOSSIBLE' END AS outcome FROM gl, (SELECT unnest({list(deltas)}) AS delta)"


def _stated(g, goals):
    return g.spark.createDataFrame([("stated", n, goal) for n, goal in enumerate(goals, 1)], "tier string, i int, goal long")


def _stated_sql(goals) -> str:
    return "SELECT 'stated' AS tier, row_number() OVER (ORDER BY nth)::INT AS i, goal FROM (SELECT unnest(" + str(list(goals)) + ")::BIGINT AS goal, unnest(range(" + str(len(goals)) + ")) AS nth)"


_TRI = f", tc AS ({triangle_counts_sql()})"


@query("w_tri_decided", DOCS, _TRI + _decided_sql("tc", "triangles", _goals_sql(_tiers_sql("tc", "triangles", "label")), (1, 2, 4, 8, 16)))
def w_tri_decided(g):
    return _decided(g, TriangleQuery(goal=1), _goals(w_tri_tiers(g)), (1, 2, 4, 8, 16), 20)


_CLIQUE_GOALS = (5, 8, 16, 24, 38, 39, 60)


@query("w_clique_decided", DOCS, _UG + cliques_sql("ug") + _decided_sql("mc", "len(members)", _stated_sql(_CLIQUE_GOALS), (1, 2, 4, 8)))
def w_clique_decided(g):
    return _decided(g, CliqueQuery(goal=1), _stated(g, _CLIQUE_GOALS), (1, 2, 4, 8), 20)


_PARTS_GOALS = (2, 3, 10, 50, 10**6)


@query("w_component_decided", DOCS, components_sql("u") + ", cs AS (SELECT root, count(*) AS size FROM cr GROUP BY 1)" + _decided_sql("cs", "size", _stated_sql(_PARTS_GOALS), (1,)))
def w_component_decided(g):
    """One component only: two that qualify on part of the graph may turn out to be one."""
    return _decided(g, ComponentQuery(goal=1), _stated(g, _PARTS_GOALS), (1,), 20)


@query("w_pagerank_decided", WEB, pagerank_sql(10, last=_decided_sql("pr10", "value", _goals_sql(_PR_TIERS), (1, 2, 4, 8))))
def w_pagerank_decided(g):
    return _decided(g, PageRankQuery(goal=1), _goals(_tiers(_ranks(g), "value", "label")), (1, 2, 4, 8), 20)


_LENGTHS = (1, 3, 6, 10, 15, 20, 25)
@query("w_path_decided", WEB, sssp_sql() + _decided_sql("ss", "dist", _stated_sql(_LENGTHS), (1, 2, 4, 1000), "<="))
def w_path_decided(g):
    return _decided(g, path.RouteQuery(goal=1, source=1), _stated(g, _LENGTHS), (1, 2, 4, 1000), 20)


@query("loop_stalled", Setting("geo", "natural", 10, 2), f", tc AS ({triangle_counts_sql()}) SELECT CASE WHEN count(*) = 0 THEN 'STALLED' ELSE 'ANSWERED' END AS outcome, count(*) AS found FROM tc")
def loop_stalled(g):
    """No triangle anywhere gives results to refine from; without the structural fallback nothing can be merged."""
    a = submit(g, TriangleQuery(goal=1), Config(k0=2, step=2, most=10, fallback=False))
    return g.spark.createDataFrame([(a.outcome.value, a.found)], "outcome string, found long")


@query("q_sql_views", DOCS, f", tc AS ({triangle_counts_sql()}) SELECT label, ext_id, triangles AS size FROM tc JOIN v USING (label) WHERE triangles >= 10")
def q_sql_views(g):
    sql_api.register(g, "docs")
    # More than there can be: all partitions are merged and every entity is found.
    sql_api.refine_query(g, "triangle", 10, 2**31, Config(k0=4, step=4, most=20), prefix="docs")
    return g.spark.sql("SELECT label, ext_id, size FROM docs_answers JOIN docs_labels ON label = members[0]")


# Passes that are known beforehand: sequential and random merging


def passes_sql(order: str, value: str, entity: str = "label") -> str:
    """CTEs c0, c4, ...: entities after each pass when partitions are merged in an order; ``value`` makes them from pairs mu."""
    out = f", po AS (SELECT p, row_number() OVER (ORDER BY {order}) - 1 AS at FROM (SELECT unnest(range(20))::INT AS p))"
    for k in STEPS:
        out += f""", mt{k} AS MATERIALIZED (SELECT t.*, CASE WHEN b.at < {k} THEN -1 ELSE b.p END AS grp FROM t JOIN po a ON a.p = src_part JOIN po b ON b.p = dst_part WHERE a.p = b.p OR a.at < {k} AND b.at < {k}),
mu{k} AS MATERIALIZED (SELECT DISTINCT grp, least(src, dst) AS u, greatest(src, dst) AS v FROM mt{k} WHERE src <> dst), c{k} AS MATERIALIZED ({value.replace('@mu', f'mu{k}')})"""
    return out


_BY_ID, _BY_HASH = "p", "md5('7:' || p)"
_TRI_VALUE = triangle_counts_sql("@mu", "grp")
_ASKED = ((50, 1), (100, 4), (100, 64), (200, 8), (200, 100), (400, 8), (100000, 1))


def _loop_sql(order: str, asked=_ASKED, size: str = "triangles") -> str:
    rows = ", ".join(map(str, asked))
    n = lambda k: f"(SELECT count(*) FROM c{k} WHERE {size} >= goal)"
    counts = ", ".join(f"{n(k)} AS n{k}" for k in STEPS)
    first = " ".join(f"WHEN n{k} >= delta THEN {k}" for k in STEPS)
    last = STEPS[-1]
    return passes_sql(order, _TRI_VALUE) + f""", ask(goal, delta) AS (VALUES {rows}), lc AS (SELECT *, {counts} FROM ask), le AS (SELECT *, CASE {first} ELSE -1 END AS k FROM lc),
lo AS (SELECT goal::BIGINT AS goal, delta::INT AS delta, CASE WHEN k < 0 THEN 'BUDGET' ELSE 'ANSWERED' END AS outcome, (CASE k {' '.join(f'WHEN {k} THEN n{k}' for k in STEPS)} ELSE n{last} END)::BIGINT AS found,
  (CASE WHEN k < 0 THEN {last} ELSE k END)::INT AS par, (CASE WHEN k < 0 THEN {last} ELSE k END // 4)::INT AS passes FROM le)"""


_LOOP = " SELECT goal, delta, outcome, found, par, passes FROM lo"


def _gridded(g, cfg):
    """The rows of _asked from one run of the loop."""
    goals, deltas = tuple(dict.fromkeys(x for x, _ in _ASKED)), tuple(dict.fromkeys(d for _, d in _ASKED))
    wanted = F.array(*[F.struct(F.lit(x).cast("long").alias("goal"), F.lit(d).alias("delta")) for x, d in _ASKED])
    rows = grid(g, TriangleQuery(goal=1), cfg, _stated(g, goals), deltas).where(F.array_contains(wanted, F.struct("goal", "delta")))
    return rows.select("goal", "delta", "outcome", "found", "par", "passes")


def _asked(g, cfg, asked=_ASKED):
    rows = []
    for goal, delta in asked:
        a = submit(g, TriangleQuery(goal=goal, delta=delta), cfg)
        rows.append((goal, delta, a.outcome.value, a.found, a.par, a.trace[-1]["pass"]))
    return g.spark.createDataFrame(rows, "goal long, delta int, outcome string, found long, par int, passes int")


@query("base_sequential", DOCS, _loop_sql(_BY_ID) + _LOOP)
def base_sequential(g):
    return _asked(g, SEQUENTIAL)


@query("base_random", DOCS, _loop_sql(_BY_HASH) + _LOOP)
def base_random(g):
    return _gridded(g, RANDOM)


@query("loop_recomputed", DOCS, _loop_sql(_BY_ID, _ASKED[2:5]) + _LOOP)
def loop_recomputed(g):
    """The same answers when every pass computes its groups anew."""
    return _asked(g, _with(SEQUENTIAL, incremental=False), _ASKED[2:5])


@query("loop_trace", DOCS, passes_sql(_BY_ID, _TRI_VALUE) + ", en AS (" + " UNION ALL ".join(f"SELECT {n} AS pass, {k} AS k, (SELECT count(*) FROM mt{k}) AS enabled, (SELECT count(*) FROM c{k} WHERE triangles >= 100000) AS found" for n, k in enumerate(STEPS)) + """)
SELECT pass::INT AS pass, (20 - greatest(0, k - 1))::INT AS groups, greatest(1, k)::INT AS rho, (SELECT max(n) FROM (SELECT count(*) AS n FROM t GROUP BY dst_part)) AS eta_edges, enabled AS edges_enabled, enabled - coalesce(lag(enabled) OVER (ORDER BY pass), 0) AS edges_new, found,
  CASE WHEN pass = 3 THEN 'BUDGET' ELSE '' END AS outcome FROM en""")
def loop_trace(g):
    trace = submit(g, TriangleQuery(goal=100_000), SEQUENTIAL).trace_frame()
    return trace.select("pass", "groups", "rho", "eta_edges", "edges_enabled", "edges_new", "found", "outcome")


@query("loop_components", DOCS, passes_sql(_BY_ID, "SELECT 1 AS one") + components_sql("mu12", True) + " SELECT root AS label, count(*) AS size FROM cr GROUP BY grp, root")
def loop_components(g):
    """Components carried from pass to pass equal those of the last merge set."""
    a = submit(g, ComponentQuery(goal=10**9), SEQUENTIAL)
    return a.results.select(F.col("members")[0].alias("label"), "size")


@query("loop_initial_set", DOCS, f", tc AS ({triangle_counts_sql('lu', 'grp')}) SELECT label, triangles AS size FROM tc WHERE grp IN (2, 5, 11)")
def loop_initial_set(g):
    @dataclass(frozen=True)
    class Some(TriangleQuery):
        init = (2, 5, 11)

    a = submit(g, Some(goal=1), Config(k0=4, step=4, most=4))
    return a.results.select(F.col("members")[0].alias("label"), "size")


@query("loop_edge_budget", DOCS, "SELECT k::INT AS k, bound, k <= 12 AND (SELECT count(*) FROM t WHERE dst_part < k) <= bound AS admitted FROM (SELECT unnest([1, 4, 8, 12, 16]) AS k), (SELECT unnest([100, 1000, 3000, 100000])::BIGINT AS bound)")
def loop_edge_budget(g):
    rows = [(k, bound, admits(g, range(k), _with(WEB_BUDGET, most_edges=bound))) for k in (1, 4, 8, 12, 16) for bound in (100, 1000, 3000, 100_000)]
    return g.spark.createDataFrame(rows, "k int, bound long, admitted boolean")


def _at_end(fold: str) -> str:
    return passes_sql(_BY_ID, _TRI_VALUE) + f" SELECT {fold}, 12 AS par FROM c12"


@query("agg_max", DOCS, _at_end('max(triangles) AS "max"'))
def agg_max(g):
    return aggregate(g, TriangleQuery(goal=1), "max", SEQUENTIAL)


@query("agg_min", DOCS, _at_end('min(triangles) AS "min"'))
def agg_min(g):
    return aggregate(g, TriangleQuery(goal=1), "min", SEQUENTIAL)


@query("agg_avg", DOCS, _at_end("round(avg(triangles), 6) AS avg"))
def agg_avg(g):
    return aggregate(g, TriangleQuery(goal=1), "avg", SEQUENTIAL).select(F.round("avg", 6).alias("avg"), "par")


@query("agg_top30", DOCS, passes_sql(_BY_ID, _TRI_VALUE) + " SELECT label::VARCHAR AS entity_id, triangles AS size FROM c12 ORDER BY triangles DESC, entity_id LIMIT 30")
def agg_top30(g):
    return top_n(g, TriangleQuery(goal=1), 30, SEQUENTIAL).select("entity_id", "size")


@query("agg_guided", DOCS)
def agg_guided(g):
    """The same aggregates under guided merging."""
    folds = [aggregate(g, TriangleQuery(goal=1), how, WEB_BUDGET).select(F.lit(how).alias("fold"), F.col(how).cast("double").alias("value"), "par") for how in ("max", "min", "avg")]
    return reduce(lambda a, b: a.union(b), folds)


_EASY_TO_HARD = ((50, 1), (100, 4), (150, 8), (200, 16), (200, 100), (400, 8), (100, 4))


@query("session_reuse", DOCS, _loop_sql(_BY_ID, _EASY_TO_HARD) + f""", sn AS (SELECT lc.*, le.k, row_number() OVER () AS nth FROM lc JOIN le USING (goal, delta)),
sq AS (SELECT goal, delta, nth, CASE WHEN k < 0 THEN 12 ELSE k END AS need FROM (SELECT *, row_number() OVER (ORDER BY turn) AS nth FROM (SELECT a.goal, a.delta, a.turn, le.k FROM (SELECT unnest({[g for g, _ in _EASY_TO_HARD]}) AS goal, unnest({[d for _, d in _EASY_TO_HARD]}) AS delta, unnest(range({len(_EASY_TO_HARD)})) AS turn) a JOIN (SELECT DISTINCT goal, delta, k FROM le) le USING (goal, delta)))),
sr AS (SELECT *, max(need) OVER (ORDER BY nth) AS held, coalesce(max(need) OVER (ORDER BY nth ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), -1) AS before FROM sq),
sf AS (SELECT sr.*, CASE held {' '.join(f'WHEN {k} THEN (SELECT count(*) FROM c{k} WHERE triangles >= goal)' for k in STEPS)} END AS found FROM sr)
SELECT nth::INT AS turn, goal::INT AS goal, delta::INT AS delta, CASE WHEN found >= delta THEN 'ANSWERED' ELSE 'BUDGET' END AS outcome, found::BIGINT AS found, held::INT AS par, held = before AS reused FROM sf""")
def session_reuse(g):
    session, rows = QuerySession(g, SEQUENTIAL), []
    for turn, (goal, delta) in enumerate(_EASY_TO_HARD, 1):
        answer, reused = session.run(TriangleQuery(goal=goal, delta=delta))
        rows.append((turn, goal, delta, answer.outcome.value, answer.found, answer.par, reused))
    return g.spark.createDataFrame(rows, "turn int, goal int, delta int, outcome string, found long, par int, reused boolean")


# Queries of a library author, comparisons, advice


@dataclass(frozen=True)
class WeightQuery(GraphQuery):
    """Vertices by the weight of their enabled in-edges: a query in a few lines, with a refine hook of its own."""

    least_edges: int = 1

    def local(self, graph, edges, groups):
        sums = edges.groupBy("grp", F.col("dst").alias("label")).agg(F.sum("w").alias("size"))
        return sums.select(F.col("label").cast("string").alias("entity_id"), F.array("label").alias("members"), "grp", "size", F.array(graph.cut.alpha(F.col("label"))).alias("avs"))

    def refine(self, graph, hits):
        heavy = graph.ag.where(F.col("n_edges") >= self.least_edges).select("src_av", "dst_av")
        return hits.join(heavy, ["src_av", "dst_av"], "left_semi")


@query("q_user_defined", DOCS, merged_sql(4) + " SELECT dst AS label, sum(w)::BIGINT AS size FROM mt GROUP BY 1 HAVING sum(w) >= 20")
def q_user_defined(g):
    found = answers_at(g, WeightQuery(goal=20), [{0, 1, 2, 3}])
    return qualifying(found, WeightQuery(goal=20)).select(F.col("members")[0].alias("label"), "size")


@query("q_user_defined_decided", DOCS, ", wd AS (SELECT dst, sum(w) AS size FROM e GROUP BY 1)" + _decided_sql("wd", "size", _stated_sql((20, 100, 400, 10**6)), (1, 8)))
def q_user_defined_decided(g):
    return _decided(g, WeightQuery(goal=1, least_edges=2), _stated(g, (20, 100, 400, 10**6)), (1, 8), 20)


@query("q_comparisons", DOCS, f", tc AS ({triangle_counts_sql()}) " + " UNION ALL ".join(f"SELECT '{op}' AS op, count(*) AS found FROM tc WHERE triangles {op} 10" for op in (">=", "<=", ">", "<", "=")))
def q_comparisons(g):
    found = [baselines.whole_graph(g, TriangleQuery(goal=10, op=op, allow_unsound=True)).agg(F.count("*").alias("found")).select(F.lit(op).alias("op"), "found") for op in (">=", "<=", ">", "<", "=")]
    return reduce(lambda a, b: a.union(b), found)


@query("ag_advise", DOCS, "SELECT (SELECT 20 * a FROM k) AS intervals, (SELECT count(*) FROM ag) AS seen, round((SELECT count(*) FROM ag) / (SELECT 400 * a * a FROM k), 6) AS density_at_least")
def ag_advise(g):
    told = abstraction.advise(g.edges, g.cut, 1.0)
    return g.spark.createDataFrame([(told["intervals"], told["seen"], told["density_at_least"])], "intervals long, seen long, density double").select("intervals", "seen", F.round("density", 6).alias("density_at_least"))


_EARLY_GOALS = (200_000_000, 600_000_000, 1_000_000_000, 1_300_000_000)


@query("base_early_stop", WEB, pagerank_sql(10, last=", ask AS (SELECT unnest(" + str(list(_EARLY_GOALS)) + ")::BIGINT AS goal) SELECT goal, rounds::INT AS rounds, CASE rounds " + " ".join(f"WHEN {r} THEN (SELECT count(*) FROM pr{r} WHERE value >= goal)" for r in range(1, 11)) + " END AS found, rounds * (SELECT count(*) FROM t) AS edges FROM (SELECT goal, CASE " + " ".join(f"WHEN (SELECT count(*) FROM pr{r} WHERE value >= goal) >= 2 THEN {r}" for r in range(1, 10)) + " ELSE 10 END AS rounds FROM ask)"))
def base_early_stop(g):
    rows = [(goal, *baselines.early_stop_edges(g, PageRankQuery(goal=goal, delta=2))) for goal in _EARLY_GOALS]
    return g.spark.createDataFrame(rows, "goal long, rounds int, found long, edges long")


# Grids of the experiments: 20 goals a tier, every delta, one guided run each


@query("w_pagerank_answers", WEB)
def w_pagerank_answers(g):
    return cells(grid(g, PageRankQuery(goal=1), WEB_BUDGET, _goals(_tiers(_ranks(g), "value", "label")), (1, 2, 4, 8)))


@query("w_pagerank_social_answers", RELAY)
def w_pagerank_social_answers(g):
    return cells(grid(g, PageRankQuery(goal=1), Config(k0=2, step=2, most=6), _goals(_tiers(_ranks(g), "value", "label")), (1, 2, 4, 8)))


@query("w_clique_answers", SOCIAL)
def w_clique_answers(g):
    return cells(grid(g, CliqueQuery(goal=1), SOCIAL_BUDGET, _stated(g, (8, 7, 6, 5)).withColumn("tier", F.concat(F.lit("size"), F.col("goal"))), (1, 2, 4, 8, 16, 32, 64)))


@query("w_clique_docs", DOCS)
def w_clique_docs(g):
    return cells(grid(g, CliqueQuery(goal=1), WEB_BUDGET, _stated(g, (5, 8, 16, 24, 38)).withColumn("tier", F.concat(F.lit("size"), F.col("goal"))), (1, 2, 4, 8)))


@query("w_comm_answers", SPARSE)
def w_comm_answers(g):
    return cells(grid(g, CommunityQuery(goal=1, allow_unsound=True), WEB_BUDGET, _goals(w_comm_tiers(g)), (1, 2, 4, 8, 16, 32)))


@query("w_comm_social_answers", DOCS)
def w_comm_social_answers(g):
    return cells(grid(g, CommunityQuery(goal=1, allow_unsound=True), WEB_BUDGET, _goals(w_comm_social(g)), (1, 16, 64)))


@query("w_path_answers", WEB)
def w_path_answers(g):
    targets = tuple(r.label for r in w_path_targets(g).collect())
    goals = _stated(g, (10, 15, 20, 25)).withColumn("tier", F.concat(F.lit("length"), F.col("goal")))
    return cells(grid(g, path.RouteQuery(goal=25, source=1, targets=targets), WEB_BUDGET, goals, (1, 2, 4)))


@query("w_tri_answers", DOCS)
def w_tri_answers(g):
    return cells(grid(g, TriangleQuery(goal=1), WEB_BUDGET, _goals(w_tri_tiers(g)), (1, 2, 4, 8, 16)))


@query("w_tri_web_answers", WEB)
def w_tri_web_answers(g):
    tiers = _tiers(structure.triangle_counts(structure.undirected(g.edges)).drop("grp"), "triangles", "label")
    return cells(grid(g, TriangleQuery(goal=1), WEB_BUDGET, _goals(tiers), (1, 2, 4, 8, 16)))


def _tri_cells_sql() -> str:
    n = lambda k: f"(SELECT count(*) FROM c{k} WHERE triangles >= goal)"
    first = " ".join(f"WHEN {n(k)} >= delta THEN {k}" for k in STEPS)
    return passes_sql(_BY_ID, _TRI_VALUE) + f", tw AS ({triangle_counts_sql()}), gl AS ({_goals_sql(_tiers_sql('tw', 'triangles', 'label'))}), gd AS (SELECT *, CASE {first} END AS par FROM gl, (SELECT unnest([1, 2, 4, 8, 16])::INT AS delta)) SELECT tier, delta, count(*) AS goals, count(par) AS answered, round(avg(par), 3) AS mean_par, max(par)::INT AS most_par FROM gd GROUP BY 1, 2"


@query("w_tri_sequential", DOCS, _tri_cells_sql())
def w_tri_sequential(g):
    return cells(grid(g, TriangleQuery(goal=1), SEQUENTIAL, _goals(w_tri_tiers(g)), (1, 2, 4, 8, 16))).drop("mean_edges")


# Granularity on ranks, and merging without the abstraction graph


@dataclass(frozen=True)
class Coarser:
    """Merging by X-percentage of an abstraction graph with intervals ``factor`` times as long."""

    factor: int

    def order(self, graph, k, inside):
        coarse = replace(graph.cut, interval=graph.cut.interval * self.factor)
        ranked = refine.x_percentage(abstraction.roll_up(graph.ag, graph.cut, self.factor), k).orderBy(F.desc("x"), "part").select("parts").collect()
        seen = list(dict.fromkeys(p for r in ranked for p in r.parts))
        return seen + [p for p in range(coarse.parts) if p not in seen]


FINE = Setting("part_next", "natural", 20, 50)


@query("w_granularity", FINE)
def w_granularity(g):
    goals = _goals(_tiers(_ranks(g), "value", "label"))
    ways = {f"a={a}": Coarser(50 // a) for a in (50, 25, 10, 5)} | {"random": refine.RandomMerge(7), "sequential": refine.SequentialMerge()}
    rows = grids(g, PageRankQuery(goal=1), {name: _with(WEB_BUDGET, selector=way) for name, way in ways.items()}, goals, (1, 4, 8))
    found = cells(rows, ("way", "tier", "delta"))
    return found.select(*[c for c in found.columns if c != "way"], "way")


@query("w_granularity_order", FINE, """, co AS (SELECT src_part AS part, src_part * a + (src_av - src_part * a) // 5 AS hub, dst_part AS d, sum(n_edges)::BIGINT AS n FROM ag CROSS JOIN k GROUP BY ALL), tot AS (SELECT part, hub, sum(n)::BIGINT AS degree FROM co GROUP BY ALL)
SELECT part, hub, degree FROM tot QUALIFY row_number() OVER (PARTITION BY part ORDER BY degree DESC, hub) = 1""")
def w_granularity_order(g):
    """The hubs that guide merging at ten intervals a partition, rolled up from fifty."""
    return refine.x_percentage(abstraction.roll_up(g.ag, g.cut, 5), 4).select("part", "hub", "degree")


@query("w_no_ag", DOCS)
def w_no_ag(g):
    blind, rows = _with(WEB_BUDGET, selector=refine.RandomMerge(11)), []
    plans = [(f"clique {s}", CliqueQuery(goal=s)) for s in (4, 24)] + [("triangle", TriangleQuery(goal=200, delta=8)), ("route", path.RouteQuery(goal=25, delta=40, source=1))]
    for name, q in plans:
        a = submit(g, q, blind)
        rows.append((name, q.goal, q.delta, a.outcome.value, a.found, a.par, a.trace[-1]["pass"]))
    return g.spark.createDataFrame(rows, "name string, goal long, delta int, outcome string, found long, par int, passes int")


# Measures


@query("m_mean_par", DOCS, _loop_sql(_BY_ID) + " SELECT goal, round(avg(par), 6) AS mean_par, max(par) AS par FROM lo GROUP BY 1")
def m_mean_par(g):
    rows = _gridded(g, SEQUENTIAL)
    return rows.groupBy("goal").agg(F.round(F.avg("par"), 6).alias("mean_par")).join(metrics.partitions_merged(rows, ["goal"]), "goal")


@query("m_answer_rate", DOCS, _loop_sql(_BY_HASH) + " SELECT goal, avg((outcome = 'ANSWERED')::INT) AS rate FROM lo GROUP BY 1")
def m_answer_rate(g):
    return metrics.answer_rate(_gridded(g, RANDOM), ["goal"])


@query("m_found_at_end", DOCS, _loop_sql(_BY_ID) + " SELECT goal, delta, found FROM lo WHERE outcome = 'BUDGET'")
def m_found_at_end(g):
    """Entities found when the budget is spent."""
    return _gridded(g, SEQUENTIAL).where("outcome = 'BUDGET'").select("goal", "delta", "found")


_RATIO_GOALS = (200_000_000, 300_000_000, 400_000_000)
_WEB_STEPS = (4, 8, 12)


def _ratio_sql() -> str:
    whole = pagerank_sql(10)[: -len(" SELECT label, value FROM pr10")]
    out = whole
    for k in _WEB_STEPS:
        own = pagerank_sql(10, f"me{k}", _RANKS_SQL.format(k=k))[: -len(" SELECT label, value FROM pr10")]
        out += f", me{k} AS MATERIALIZED (SELECT src, dst FROM t WHERE src_part < {k} AND dst_part < {k})" + own.replace("pr", f"s{k}r").replace("dg", f"dg{k}")
    touched = lambda upto: "(" + " + ".join(f"(SELECT count(*) FROM t WHERE dst_part < {k})" for k in _WEB_STEPS if k <= upto) + ")"
    engine = " ".join(f"WHEN (SELECT count(*) FROM s{k}r10 WHERE value >= goal) >= 2 THEN {touched(k)}" for k in _WEB_STEPS)
    early = " ".join(f"WHEN (SELECT count(*) FROM pr{r} WHERE value >= goal) >= 2 THEN {r}" for r in range(1, 10))
    return out + f", ra AS (SELECT goal, CASE {early} ELSE 10 END * (SELECT count(*) FROM t) AS baseline, CASE {engine} ELSE {touched(12)} END AS engine FROM (SELECT unnest({list(_RATIO_GOALS)})::BIGINT AS goal))"


def _ratios(g):
    rows = []
    for goal in _RATIO_GOALS:
        q = PageRankQuery(goal=goal, delta=2)
        a = submit(g, q, SEQUENTIAL)
        rows.append((goal, baselines.early_stop_edges(g, q)[2], sum(t["edges_loaded"] for t in a.trace)))
    return g.spark.createDataFrame(rows, "goal long, baseline long, engine long")


@query("m_ratio", WEB, _ratio_sql() + " SELECT goal, baseline, engine, round(baseline / engine, 6) AS ratio FROM ra")
def m_ratio(g):
    """Edges processed by early stopping over edges loaded by the engine, query by query."""
    return _ratios(g).withColumn("ratio", F.round(F.col("baseline") / F.col("engine"), 6))


@query("m_geomean_ratio", WEB, _ratio_sql() + " SELECT max(baseline / engine) AS most, min(baseline / engine) AS least, round(exp(avg(ln(baseline / engine))), 6) AS geomean FROM ra")
def m_geomean_ratio(g):
    return metrics.geometric_mean(_ratios(g).withColumn("x", F.col("baseline") / F.col("engine")), "x")


@query("w_vs_early_stop", DOCS)
def w_vs_early_stop(g):
    """Seconds and edges of the guided engine and of early stopping, for each kind of query."""
    rows = []
    for name, q in (("pagerank", PageRankQuery(goal=600_000_000, delta=1)), ("community", CommunityQuery(goal=20, delta=1, allow_unsound=True)), ("clique", CliqueQuery(goal=8, delta=1)), ("clique", CliqueQuery(goal=16, delta=2))):
        begun = time.time()
        a = submit(g, q, WEB_BUDGET)
        middle = time.time()
        rounds, found, edges = baselines.early_stop_edges(g, q)
        rows.append((name, q.goal, a.outcome.value, a.par, sum(t["edges_loaded"] for t in a.trace), middle - begun, rounds, found, edges, time.time() - middle))
    out = g.spark.createDataFrame(rows, "name string, goal long, outcome string, par int, edges long, seconds double, rounds int, found_whole long, edges_whole long, seconds_whole double")
    return out.withColumns({"edge_ratio": F.round(F.col("edges_whole") / F.col("edges"), 4), "second_ratio": F.round(F.col("seconds_whole") / F.col("seconds"), 4)})


@query("m_seconds", DOCS)
def m_seconds(g):
    """Mean answer seconds a goal, and whole-graph seconds beside them."""
    rows = []
    for goal in (50, 100):
        for delta in (1, 4):
            begun = time.time()
            submit(g, TriangleQuery(goal=goal, delta=delta), WEB_BUDGET)
            rows.append((goal, time.time() - begun))
    begun = time.time()
    baselines.whole_graph(g, TriangleQuery(goal=50)).count()
    runs = g.spark.createDataFrame(rows, "goal long, seconds double")
    return metrics.mean_seconds(runs, ["goal"]).withColumn("whole_graph_seconds", F.lit(time.time() - begun))


@query("m_preprocess")
def m_preprocess(spark, sf_dir):
    """Seconds of pre-processing: labels, partitions and abstraction graph (a), initial local results (b)."""
    from . import base

    base.forget(spark, sf_dir, DOCS)
    begun = time.time()
    g = prepare(spark, sf_dir, DOCS)
    middle = time.time()
    for q in (TriangleQuery(goal=1), CliqueQuery(goal=1)):
        q.local(g, local(g), {p: p for p in range(g.cut.parts)}).count()
    return spark.createDataFrame([(middle - begun, time.time() - middle)], "a double, b double")


@query("m_scan_and_join", DOCS, ", dd AS (SELECT x, count(*) AS d FROM (SELECT u AS x FROM u UNION ALL SELECT v FROM u) GROUP BY 1), oo AS (SELECT CASE WHEN (a.d, u) < (b.d, v) THEN u ELSE v END AS a FROM u JOIN dd a ON a.x = u JOIN dd b ON b.x = v) SELECT (SELECT count(*) FROM t) AS scanned, (SELECT sum(n * (n - 1) // 2)::BIGINT FROM (SELECT count(*) AS n FROM oo GROUP BY a)) AS joined")
def m_scan_and_join(g):
    """Input against computation of the triangle query: edges scanned, wedges joined."""
    ahead = structure.oriented(structure.undirected(g.edges)).groupBy("a").agg(F.count("*").alias("n"))
    return g.edges.agg(F.count("*").alias("scanned")).join(ahead.agg(F.sum(F.expr("n * (n - 1) div 2")).alias("joined")))


@query("m_merge_bytes", DOCS)
def m_merge_bytes(g):
    """Stored bytes of the first k partitions, from the files."""
    return g.spark.createDataFrame([(k, sum(g.partitions[p]["bytes"] for p in range(k))) for k in (4, 8, 12, 20)], "k int, bytes long")


@query("m_seeks", DOCS, "SELECT k::INT AS k, count(DISTINCT dst_part)::INT AS seeks FROM t, (SELECT unnest([4, 8, 12, 20]) AS k) WHERE dst_part < k GROUP BY 1")
def m_seeks(g):
    return g.spark.createDataFrame([(k, metrics.seeks([set(range(k))])) for k in (4, 8, 12, 20)], "k int, seeks int")


_EDGE_BYTES, _AG_BYTES, _SHARE = 24, 48, 0.25


@query("m_ag_overshoot", WEB, f"SELECT of_memory::INT AS of_memory, round((SELECT count(*) FROM ag) * {_AG_BYTES}.0 * of_memory / ((SELECT count(*) FROM t) * {_EDGE_BYTES} * {_SHARE}), 6) AS overshoot FROM (SELECT unnest([4, 5, 6]) AS of_memory)")
def m_ag_overshoot(g):
    """Bytes of the abstraction graph over its share of a memory that the graph exceeds four to six times."""
    rows = [(m, g.ag_rows * _AG_BYTES * m / (g.n_edges * _EDGE_BYTES * _SHARE)) for m in (4, 5, 6)]
    return g.spark.createDataFrame(rows, "of_memory int, overshoot double").select("of_memory", F.round("overshoot", 6).alias("overshoot"))


@query("m_out_of_core", WEB, f"SELECT memory, round((SELECT count(*) FROM t) * {_EDGE_BYTES} / memory, 6) AS ratio FROM (SELECT unnest([100000, 1000000])::BIGINT AS memory)")
def m_out_of_core(g):
    rows = [(m, g.n_edges * _EDGE_BYTES / m) for m in (100_000, 1_000_000)]
    return g.spark.createDataFrame(rows, "memory long, ratio double").select("memory", F.round("ratio", 6).alias("ratio"))


@query("m_share_spread", DOCS, ", r AS (SELECT count(*) * 1.0 / (SELECT count(*) FROM t) AS x FROM t GROUP BY dst_part) SELECT max(x) AS most, min(x) AS least, round(exp(avg(ln(x))), 6) AS geomean FROM r")
def m_share_spread(g):
    """How unevenly edges fall to partitions."""
    return metrics.geometric_mean(g.edges.groupBy("dst_part").agg((F.count("*") / g.n_edges).alias("x")), "x")
