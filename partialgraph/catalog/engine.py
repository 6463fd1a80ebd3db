"""Refinement steps, answers at stated merge sets, baselines, workloads and measures."""

from __future__ import annotations

from dataclasses import replace
from functools import reduce

from pyspark.sql import functions as F

from ..functions import metrics
from ..functions.frames import cut
from ..operators import baselines, path, structure, vertex
from ..operators.queries import CliqueQuery, CommunityQuery, ComponentQuery, PageRankQuery, TriangleQuery
from ..plans import incremental, refine, sql_api
from ..plans.engine import Config, answers_at, submit
from ..plans.session import QuerySession, aggregate, top_n, verify_cliques
from ..sources.graphs import GRAPH_SQL, cust_supp
from ..sources.tables import table
from .base import DOCS, RELAY, SOCIAL, SPARSE, WEB, Setting, prepare, sql
from .graphs import _density_sql, components_sql, density, labelprop_sql, local, pagerank_sql, sssp_sql, triangle_counts_sql, triangles_sql

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
WEB_BUDGET = Config(k0=4, step=4, most=12)
SOCIAL_BUDGET = Config(k0=4, step=4, most=20)


def query(name, setting=None, oracle=None):
    def add(f):
        QUERIES[name] = (lambda spark, sf_dir: f(prepare(spark, sf_dir, setting))) if setting else f
        if oracle:
            ORACLES[name] = f"{sql(setting)}\n{oracle}" if setting else oracle
        return f

    return add


def merged_sql(k: int, keep_rest: bool = True) -> str:
    """CTE mt: enabled edges with grp when partitions 0..k-1 are merged and the others stay alone."""
    grp = lambda p: f"CASE WHEN {p} < {k} THEN 0 ELSE {p} END"
    rest = "" if keep_rest else f" AND dst_part < {k}"
    return f", mt AS MATERIALIZED (SELECT *, {grp('dst_part')} AS grp FROM t WHERE {grp('src_part')} = {grp('dst_part')}{rest}), mu AS MATERIALIZED (SELECT DISTINCT grp, least(src, dst) AS u, greatest(src, dst) AS v FROM mt WHERE src <> dst)"


# Refinement, one pass on local triangle results


def _best_triangles(g, m=20):
    top = TriangleQuery(goal=1).local(g, local(g), {p: p for p in range(g.cut.parts)})
    top = top.withColumn("label", F.col("members")[0]).orderBy(F.desc("size"), "label").limit(m)
    ranks = [(r.label, i) for i, r in enumerate(top.select("label").collect())]  # m rows
    ranked = g.spark.createDataFrame(ranks, "label long, rank long")
    return cut(top.join(F.broadcast(ranked), "label").select("rank", "grp", "label", "size", "avs"))


_BEST_SQL = f""", lt AS ({triangle_counts_sql('lu', 'grp')}), lb AS (SELECT *, row_number() OVER (ORDER BY triangles DESC, label) - 1 AS rank FROM lt QUALIFY rank < 20),
pr AS (SELECT a.rank AS i, b.rank AS j, a.grp AS gi, b.grp AS gj FROM lb a JOIN lb b ON a.rank < b.rank AND a.grp <> b.grp),
vav AS (SELECT dst AS label, dst_av AS av FROM t UNION SELECT src, src_av FROM t),
nb AS (SELECT label, label AS x FROM lb UNION SELECT lb.label, v FROM lb JOIN lu ON lu.u = lb.label UNION SELECT lb.label, u FROM lb JOIN lu ON lu.v = lb.label),
la AS MATERIALIZED (SELECT DISTINCT rank, av FROM lb JOIN nb USING (label) JOIN vav ON vav.label = nb.x),
cd AS MATERIALIZED (SELECT DISTINCT i, j, gi, gj, src_av, dst_av FROM pr JOIN la x ON x.rank = i JOIN la y ON y.rank = j JOIN ag ON (src_av = x.av AND dst_av = y.av) OR (src_av = y.av AND dst_av = x.av))"""


@query("refine_pairs", DOCS, _BEST_SQL + " SELECT i, j, gi, gj FROM pr")
def refine_pairs(g):
    return refine.pairs(_best_triangles(g))


@query("refine_candidates", DOCS, _BEST_SQL + " SELECT i, j, count(*) AS n FROM cd GROUP BY 1, 2")
def refine_candidates(g):
    return refine.abstract_edges(_best_triangles(g), g.ag).groupBy("i", "j").agg(F.count("*").alias("n"))


def _selected(g, policy, k=4):
    rows = refine.abstract_edges(_best_triangles(g), g.ag).groupBy("i", "j", "gi", "gj").agg(F.count("*").alias("n")).collect()
    return refine.select([refine.Candidate((r.i, r.j), frozenset({r.gi, r.gj}), r.n) for r in rows], k, policy)


@query("refine_select_first", DOCS, _BEST_SQL + " SELECT i, j, least(gi, gj) AS p, greatest(gi, gj) AS q FROM cd ORDER BY i, j LIMIT 1")
def refine_select_first(g):
    return g.spark.createDataFrame([(*map(int, c.rank), *sorted(c.parts)) for c in _selected(g, "first")], "i long, j long, p int, q int")


@query("refine_enabled_edges", DOCS, _BEST_SQL + ", f AS (SELECT gi, gj FROM cd ORDER BY i, j LIMIT 1) SELECT src, dst, w FROM t, f WHERE is_inter AND src_part IN (gi, gj) AND dst_part IN (gi, gj)")
def refine_enabled_edges(g):
    picked = _selected(g, "first")  # none where no abstract edge joins two of the best results
    return g.load(picked[0].parts if picked else ()).where("is_inter").select("src", "dst", "w")


# Answers at a stated merge set


def _entity(found):
    return found.select(F.col("members")[0].alias("label"), F.col("grp").cast("int").alias("grp"), "size")


@query("q_triangle", DOCS, merged_sql(4) + triangle_counts_sql("mu", "grp").replace("SELECT grp, label, count(*) AS triangles", " SELECT label, grp::INT AS grp, count(*) AS size", 1))
def q_triangle(g):
    return _entity(answers_at(g, TriangleQuery(goal=1), [{0, 1, 2, 3}]))


@query("q_community", DOCS, merged_sql(4) + labelprop_sql(5, "mu", True) + " SELECT comm AS label, grp::INT AS grp, count(*) AS size FROM lp5 GROUP BY ALL")
def q_community(g):
    return _entity(answers_at(g, CommunityQuery(goal=1, allow_unsound=True), [{0, 1, 2, 3}]))


@query("q_component", DOCS, merged_sql(4) + components_sql("mu", True) + " SELECT root AS label, grp::INT AS grp, count(*) AS size FROM cr GROUP BY ALL")
def q_component(g):
    return _entity(answers_at(g, ComponentQuery(goal=1), [{0, 1, 2, 3}]))


_RANKS_SQL = "(SELECT label FROM v CROSS JOIN k WHERE (label - 1) * 20 // n < {k})"


@query("q_pagerank", WEB, merged_sql(10, False) + pagerank_sql(10, "mt", _RANKS_SQL.format(k=10), last=" SELECT label, 0 AS grp, value AS size FROM pr10"))
def q_pagerank(g):
    return _entity(answers_at(g, PageRankQuery(goal=1), [set(range(10))]))


@query("q_pagerank_enabled", WEB, merged_sql(10, False) + pagerank_sql(10, "mt", _RANKS_SQL.format(k=10), "(SELECT src AS s, count(*) AS d FROM mt GROUP BY 1)", " SELECT label, 0 AS grp, value AS size FROM pr10"))
def q_pagerank_enabled(g):
    return _entity(answers_at(g, PageRankQuery(goal=1, degree_mode="enabled"), [set(range(10))]))


@query("q_path", WEB, merged_sql(8, False) + sssp_sql("mt") + " SELECT label, dist FROM ss")
def q_path(g):
    found = answers_at(g, path.RouteQuery(goal=0, source=1), [set(range(8))])
    return found.select(F.col("members")[0].alias("label"), F.col("size").alias("dist"))


@query("q_triangle_full", DOCS, triangle_counts_sql().replace("count(*) AS triangles", "count(*) AS size", 1))
def q_triangle_full(g):
    return baselines.whole_graph(g, TriangleQuery(goal=1)).select(F.col("members")[0].alias("label"), "size")


@query("q_community_full", DOCS, labelprop_sql(5) + " SELECT comm AS label, count(*) AS size FROM lp5 GROUP BY 1")
def q_community_full(g):
    return baselines.whole_graph(g, CommunityQuery(goal=1, allow_unsound=True)).select(F.col("members")[0].alias("label"), "size")


@query("q_component_full", DOCS, components_sql("u") + " SELECT root AS label, count(*) AS size FROM cr GROUP BY 1")
def q_component_full(g):
    return baselines.whole_graph(g, ComponentQuery(goal=1)).select(F.col("members")[0].alias("label"), "size")


@query("q_pagerank_full", WEB, pagerank_sql(10, last=" SELECT label, value AS size FROM pr10 WHERE value >= 1500000000"))
def q_pagerank_full(g):
    return baselines.whole_graph(g, PageRankQuery(goal=1_500_000_000)).select(F.col("members")[0].alias("label"), "size")


_BOUND_SQL = """, st AS (SELECT src_av AS src, dst_av AS dst, w_min AS w FROM ag WHERE src_av <> dst_av),
bd AS (WITH RECURSIVE r(av, bound) USING KEY (av) AS (SELECT 0::BIGINT, 0::BIGINT UNION SELECT st.dst, min(r.bound + st.w) FROM r JOIN st ON st.src = r.av LEFT JOIN recurring.r o ON o.av = st.dst WHERE o.bound IS NULL OR r.bound + st.w < o.bound GROUP BY 1) SELECT av, bound FROM r)"""


@query("q_path_corridor", DOCS, _BOUND_SQL + " SELECT av, bound FROM bd")
def q_path_corridor(g):
    return path.bounds(g, 1).select("av", "bound")


@query("q_path_bound", WEB, _BOUND_SQL + sssp_sql() + ", va AS (SELECT DISTINCT dst AS label, dst_av AS av FROM t) SELECT label, bound, dist, bound <= dist AS holds FROM ss JOIN va USING (label) JOIN bd USING (av)")
def q_path_bound(g):
    dist = vertex.distances(g.edges.select("src", "dst", "w"), 1).withColumn("av", g.cut.alpha(F.col("label")))
    dist = dist.join(g.edges.select(F.col("dst").alias("label")).distinct(), "label", "left_semi")
    return dist.join(path.bounds(g, 1), "av").select("label", "bound", "dist", (F.col("bound") <= F.col("dist")).alias("holds"))


_ALT_SQL = """, pt AS (WITH RECURSIVE r(members, here, length) AS (SELECT [1::BIGINT], 1::BIGINT, 0::BIGINT UNION ALL SELECT list_append(r.members, e.dst), e.dst, r.length + e.w FROM r JOIN e ON e.src = r.here
  WHERE r.here <> 100 AND r.length + e.w <= 6 AND NOT list_contains(r.members, e.dst)) SELECT * FROM r WHERE here = 100)
SELECT array_to_string(members, '-') AS path, length FROM pt ORDER BY length, len(members), members LIMIT 5"""


@query("q_path_alternatives", WEB, _ALT_SQL)
def q_path_alternatives(g):
    found = path.alternatives(cut(g.edges.select("src", "dst", "w")), 1, 100, 6, 5)
    return found.select(F.array_join(F.transform("members", lambda m: m.cast("string")), "-").alias("path"), "length")


# Incremental: from the first four partitions merged to the first eight


def _old_and_new(g):
    pairs = lambda k: structure.undirected(g.load(range(k))).select("u", "v")
    old = cut(pairs(4))
    return old, cut(pairs(8).join(old, ["u", "v"], "left_anti"))


@query("delta_triangles", DOCS, merged_sql(8, False) + triangle_counts_sql("mu").replace("SELECT label", " SELECT label", 1))
def delta_triangles(g):
    old, new = _old_and_new(g)
    known = structure.triangle_counts(old.withColumn("grp", F.lit(0)))
    return incremental.triangle_counts(known, old, new)


@query("delta_components", DOCS, merged_sql(8, False) + components_sql("mu") + " SELECT node, root FROM cr")
def delta_components(g):
    from ..operators.components import components

    old, new = _old_and_new(g)
    return incremental.merged_components(cut(components(old.toDF("a", "b"))), new)


@query("delta_pagerank", WEB, "SELECT label, true AS not_above FROM v CROSS JOIN k WHERE (label - 1) * 20 // n < 8")
def delta_pagerank(g):
    """Ranks resumed on more edges stay at or below those of the whole graph."""
    labels = g.spark.range(1, g.cut.n + 1).select(F.col("id").alias("label")).where(g.cut.part(F.col("id")) < 8)
    known = vertex.pagerank(g.load(range(4)).select("src", "dst"), labels, g.out_degree, 5)[0]
    resumed = incremental.resumed_ranks(known, g.load(range(8)).select("src", "dst"), g.out_degree, 5)
    return resumed.join(_ranks(g).withColumnRenamed("value", "whole"), "label").select("label", (F.col("value") <= F.col("whole")).alias("not_above"))


# Aggregation under a budget, sessions


# Baselines


def _runs(g, plans):
    """Answers of (name, query, config) in order; queries that differ only in goal or delta share a session."""
    rows, sessions = [], {}
    for name, q, cfg in plans:
        session = sessions.setdefault((cfg, replace(q, goal=0, delta=1)), QuerySession(g, cfg))
        a, reused = session.run(q)
        loaded = max(t["edges_loaded"] for t in a.trace) / max(1, g.n_edges)
        rows.append((name, q.goal, q.delta, a.outcome.value, a.found, a.par, len(a.trace), loaded, reused))
    return g.spark.createDataFrame(rows, "name string, goal long, delta int, outcome string, found long, par int, passes int, most_loaded_share double, reused boolean")


def _with(cfg, **more):
    return Config(**{**cfg.__dict__, **more})


@query("base_sliding_cost", WEB, "SELECT p::INT AS part, (SELECT count(*) FROM t WHERE dst_part = p) AS own, (SELECT count(*) FROM t WHERE src_part = p AND is_inter) AS slices FROM (SELECT unnest(range(20)) AS p)")
def base_sliding_cost(g):
    return baselines.sliding_scan_cost(g)


@query("base_filter_only", DOCS, "SELECT src, dst, w FROM t WHERE w >= 2 AND is_inter")
def base_filter_only(g):
    return baselines.filter_only(g, "w >= 2 and is_inter")


# Workloads

_TIER = "CASE WHEN r <= 10 THEN 'top10' WHEN r <= 20 THEN '10-20' WHEN r <= 40 THEN '20-40' WHEN r <= 60 THEN '40-60' ELSE '60-100' END"


def _tiers(frame, size, key):
    """The 100 largest with their tier; top-k first, then ranks over 100 rows."""
    from pyspark.sql import Window

    top = frame.orderBy(F.desc(size), key).limit(100)
    ranked = top.withColumn("r", F.row_number().over(Window.partitionBy(F.lit(0)).orderBy(F.desc(size), key)))
    return ranked.select(F.col(key).alias("label"), F.col(size).alias("size"), "r", F.expr(_TIER).alias("tier"))


def _tiers_sql(source: str, size: str, key: str) -> str:
    return f" SELECT {key} AS label, {size} AS size, r::INT AS r, {_TIER} AS tier FROM (SELECT *, row_number() OVER (ORDER BY {size} DESC, {key}) AS r FROM {source}) WHERE r <= 100"


def _goals(tiers):
    """20 goals a tier, drawn by an arithmetic hash between the tier's least and greatest size."""
    ends = tiers.groupBy("tier").agg(F.min("size").alias("lo"), F.max("size").alias("hi"), F.min("r").alias("r"))
    i = F.explode(F.sequence(F.lit(1), F.lit(20))).alias("i")
    drawn = ends.select("tier", "lo", "hi", "r", i)
    return drawn.select("tier", "i", (F.col("lo") + (F.col("i") * 7919 + F.col("r") * 104729 + 42) % (F.col("hi") - F.col("lo") + 1)).alias("goal"))


def _goals_sql(tiers: str) -> str:
    return f" SELECT tier, i::INT AS i, lo + (i * 7919 + r * 104729 + 42) % (hi - lo + 1) AS goal FROM (SELECT tier, min(size) AS lo, max(size) AS hi, min(r) AS r FROM ({tiers}) GROUP BY 1), (SELECT unnest(range(1, 21)) AS i)"


def _ranks(g):
    labels = g.spark.range(1, g.cut.n + 1).select(F.col("id").alias("label"))
    return vertex.pagerank(g.edges.select("src", "dst"), labels, g.out_degree)[0]


_PR_TIERS = _tiers_sql("pr10", "value", "label")


@query("w_pagerank_tiers", WEB, pagerank_sql(10, last=_PR_TIERS))
def w_pagerank_tiers(g):
    return _tiers(_ranks(g), "value", "label")


@query("w_pagerank_goals", WEB, pagerank_sql(10, last=_goals_sql(_PR_TIERS)))
def w_pagerank_goals(g):
    return _goals(_tiers(_ranks(g), "value", "label"))


def _ladder(g, make, tiers, deltas, cfg, names):
    """One run for each tier and delta, with the tier's least size as goal."""
    ends = {r.tier: r.lo for r in tiers.groupBy("tier").agg(F.min("size").alias("lo")).collect()}
    return _runs(g, [(t, make(int(ends[t]), d), cfg) for t in names if t in ends for d in deltas])


@query("w_pagerank_social", RELAY, merged_sql(5, False) + pagerank_sql(10, "mt", "(SELECT label FROM v CROSS JOIN k WHERE (label - 1) * 10 // n < 5)", last=" SELECT label, value AS size FROM pr10"))
def w_pagerank_social(g):
    return answers_at(g, PageRankQuery(goal=1), [set(range(5))]).select(F.col("members")[0].alias("label"), "size")


@query("w_clique_k3", SPARSE, triangles_sql())
def w_clique_k3(g):
    return structure.triangles(structure.undirected(g.edges)).drop("grp")


@query("w_clique_k4", SPARSE, ", tr AS (" + triangles_sql() + ") SELECT count(*) AS n FROM tr a JOIN u p ON p.u = a.z JOIN u q ON q.u = a.x AND q.v = p.v JOIN u r ON r.u = a.y AND r.v = p.v")
def w_clique_k4(g):
    return structure.cliques(structure.undirected(g.edges), 4).agg(F.count("*").alias("n"))


@query("w_clique_local", SOCIAL, " UNION ALL ".join(["SELECT 1 AS k, count(*) AS triangles FROM (" + triangles_sql("lu", "grp") + ")"]))
def w_clique_local(g):
    return structure.triangles(structure.undirected(local(g))).agg(F.count("*").alias("triangles")).select(F.lit(1).alias("k"), "triangles")


@query("w_clique_modes", DOCS)
def w_clique_modes(g):
    return _runs(g, [(m, CliqueQuery(goal=24, refine_mode=m), WEB_BUDGET) for m in ("any", "all")])


@query("w_comm_sizes", SPARSE, labelprop_sql(5) + " SELECT comm, count(*) AS size FROM lp5 GROUP BY 1")
def w_comm_sizes(g):
    return vertex.label_propagation(structure.undirected(g.edges), 5)[0].groupBy("comm").agg(F.count("*").alias("size"))


@query("w_comm_tiers", SPARSE, labelprop_sql(5) + ", cs AS (SELECT comm, count(*) AS size FROM lp5 GROUP BY 1)" + _tiers_sql("cs", "size", "comm"))
def w_comm_tiers(g):
    return _tiers(w_comm_sizes(g), "size", "comm")


@query("w_comm_social", DOCS, labelprop_sql(5) + ", cs AS (SELECT comm, count(*) AS size FROM lp5 GROUP BY 1)" + _tiers_sql("cs", "size", "comm"))
def w_comm_social(g):
    sizes = vertex.label_propagation(structure.undirected(g.edges), 5)[0].groupBy("comm").agg(F.count("*").alias("size"))
    return _tiers(sizes, "size", "comm")


_SAMPLE = "(31 * src + 17 * dst) % 5 = 0"


@query("w_path_sample", WEB, f", sm AS (SELECT * FROM e WHERE {_SAMPLE})" + sssp_sql("sm") + " SELECT label, dist FROM ss")
def w_path_sample(g):
    return vertex.distances(g.edges.where(_SAMPLE).select("src", "dst", "w"), 1).select("label", "dist")


@query("w_path_targets", WEB, f", sm AS (SELECT * FROM e WHERE {_SAMPLE})" + sssp_sql("sm") + " SELECT label, dist FROM ss WHERE dist BETWEEN 10 AND 25 ORDER BY (label * 7919) % 10007, label LIMIT 20")
def w_path_targets(g):
    return w_path_sample(g).where("dist between 10 and 25").orderBy(F.expr("(label * 7919) % 10007"), "label").limit(20)


@query("w_tri_counts", WEB, triangle_counts_sql())
def w_tri_counts(g):
    return structure.triangle_counts(structure.undirected(g.edges)).drop("grp")


@query("w_tri_tiers", DOCS, f", tc AS ({triangle_counts_sql()})" + _tiers_sql("tc", "triangles", "label"))
def w_tri_tiers(g):
    return _tiers(structure.triangle_counts(structure.undirected(g.edges)).drop("grp"), "triangles", "label")


@query("w_ag_density", WEB, _density_sql(20, (5, 10, 25, 50)))
def w_ag_density(g):
    return density(g, (5, 10, 25, 50))


@query("w_preprocess_counts", DOCS, "SELECT (SELECT count(*) FROM v) AS vertices, (SELECT count(*) FROM e) AS edges, (SELECT count(*) FROM ag) AS abstract_edges, (SELECT count(*) FROM t WHERE is_inter) AS crossing")
def w_preprocess_counts(g):
    edges = g.edges.agg(F.count("*").alias("edges"), F.count_if("is_inter").alias("crossing"))
    return g.labels.agg(F.count("*").alias("vertices")).join(edges).join(g.ag.agg(F.count("*").alias("abstract_edges")))


@query("w_budget_bytes", WEB, "SELECT k::INT AS k, (SELECT count(*) FROM t WHERE dst_part < k) AS edges FROM (SELECT unnest([4, 8, 12, 16, 20]) AS k)")
def w_budget_bytes(g):
    return g.spark.createDataFrame([(k, sum(g.partitions[p]["n_edges"] for p in range(k))) for k in (4, 8, 12, 16, 20)], "k int, edges long")


@query("w_session", DOCS)
def w_session(g):
    session, rows = QuerySession(g, WEB_BUDGET), []
    for goal in (50, 100, 200):
        for delta in (1, 4):
            answer, reused = session.run(TriangleQuery(goal=goal, delta=delta))
            rows.append((goal, delta, answer.outcome.value, answer.found, answer.par, reused))
    return g.spark.createDataFrame(rows, "goal int, delta int, outcome string, found long, par int, reused boolean")


_AREA_SQL = f"""WITH g AS ({GRAPH_SQL['cust_supp']}), a AS (SELECT src, dst FROM g JOIN customer ON c_custkey = src JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey WHERE r_name = 'EUROPE' AND c_mktsegment = 'BUILDING'),
both_ways AS (SELECT src AS x, dst AS y FROM a UNION SELECT dst, src FROM a), r AS (WITH RECURSIVE q(node, root) AS (SELECT x, x FROM both_ways UNION SELECT b.y, q.root FROM q JOIN both_ways b ON b.x = q.node) SELECT node, min(root) AS root FROM q GROUP BY 1)
SELECT root, count(*) AS size FROM r GROUP BY 1"""


@query("w_motivating_area", None, _AREA_SQL)
def w_motivating_area(spark, sf_dir):
    from ..operators.components import components

    read = lambda n: table(spark, sf_dir, n)
    area = read("customer").where("c_mktsegment = 'BUILDING'").join(read("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(read("region").where("r_name = 'EUROPE'"), F.col("n_regionkey") == F.col("r_regionkey"))
    edges = cust_supp(spark, sf_dir).join(area.select(F.col("c_custkey").alias("src")), "src", "left_semi")
    return components(edges.select(F.col("src").alias("a"), F.col("dst").alias("b"))).groupBy("root").agg(F.count("*").alias("size"))


@query("w_budget_max", DOCS, merged_sql(12) + f", mx AS ({triangle_counts_sql('mu', 'grp')}) SELECT max(triangles) AS most FROM mx")
def w_budget_max(g):
    return answers_at(g, TriangleQuery(goal=1), [set(range(12))]).agg(F.max("size").alias("most"))


@query("w_top30", DOCS, merged_sql(12) + f", mx AS ({triangle_counts_sql('mu', 'grp')}) SELECT label, triangles AS size FROM mx ORDER BY triangles DESC, label LIMIT 30")
def w_top30(g):
    found = answers_at(g, TriangleQuery(goal=1), [set(range(12))]).select(F.col("members")[0].alias("label"), "size")
    return found.orderBy(F.desc("size"), "label").limit(30)


# Measures


def _trial(g):
    return _runs(g, [(n, TriangleQuery(goal=goal, delta=d), cfg) for n, cfg in (("guided", WEB_BUDGET), ("sequential", _with(WEB_BUDGET, selector=refine.SequentialMerge()))) for goal, d in ((100, 4), (400, 8))])


_CURVE = (1, 4, 8, 12, 20)


@query("m_budget_curve", DOCS, "".join(merged_sql(k).replace("mt AS", f"mt{k} AS").replace("mu AS", f"mu{k} AS").replace("FROM mt", f"FROM mt{k}") + f", c{k} AS ({triangle_counts_sql(f'mu{k}', 'grp')})" for k in _CURVE) + " " + " UNION ALL ".join(f"SELECT {k} AS k, count(*) FILTER (triangles >= 200) AS found FROM c{k}" for k in _CURVE))
def m_budget_curve(g):
    rows = [answers_at(g, TriangleQuery(goal=200), [set(range(k))]).agg(F.count_if(F.col("size") >= 200).alias("found")).select(F.lit(k).alias("k"), "found") for k in _CURVE]
    return reduce(lambda a, b: a.union(b), rows)


@query("m_touched", DOCS, "SELECT k::INT AS k, round((SELECT count(*) FROM t WHERE dst_part < k) / (SELECT count(*) FROM t), 6) AS share FROM (SELECT unnest([4, 8, 12, 20]) AS k)")
def m_touched(g):
    return g.spark.createDataFrame([(k, metrics.touched_fraction(g, range(k))) for k in (4, 8, 12, 20)], "k int, share double").select("k", F.round("share", 6).alias("share"))


@query("m_precision_recall", WEB, merged_sql(12, False) + pagerank_sql(10) [: -len(" SELECT label, value FROM pr10")] + ", tr AS (SELECT label FROM pr10 ORDER BY value DESC, label LIMIT 100), gl AS (SELECT min(value) AS goal FROM pr10 JOIN tr USING (label))"
       + pagerank_sql(10, "mt", _RANKS_SQL.format(k=12), "(SELECT src AS s, count(*) AS d FROM mt GROUP BY 1)", last="@").replace("pr", "ep").replace("dg", "eg").replace("@", "")
       + ", an AS (SELECT label FROM ep10, gl WHERE value >= goal) SELECT (SELECT count(*) FROM an) AS answered, (SELECT count(*) FROM an JOIN tr USING (label)) AS \"right\", (SELECT count(*) FROM tr) AS wanted, round((SELECT count(*) FROM an JOIN tr USING (label)) / (SELECT count(*) FROM an), 6) AS precision, round((SELECT count(*) FROM an JOIN tr USING (label)) / (SELECT count(*) FROM tr), 6) AS recall")
def m_precision_recall(g):
    whole = _ranks(g).orderBy(F.desc("value"), "label").limit(100)
    whole = cut(whole)
    goal = whole.agg(F.min("value")).first()[0]
    found = answers_at(g, PageRankQuery(goal=goal, degree_mode="enabled"), [set(range(12))]).where(F.col("size") >= goal)
    return metrics.precision_recall(found.select(F.col("members")[0].alias("label")), whole, "label")


@query("m_ag_ratio", WEB, "SELECT (SELECT count(*) FROM ag) AS abstract_edges, round((SELECT count(*) FROM ag) / (SELECT count(*) FROM t), 6) AS of_edges")
def m_ag_ratio(g):
    size = metrics.ag_size(g)
    return g.spark.createDataFrame([(size["rows"], size["of_edges"])], "abstract_edges long, of_edges double").select("abstract_edges", F.round("of_edges", 6).alias("of_edges"))
