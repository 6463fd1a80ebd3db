"""Graph builders, preparation, abstraction graph, whole-graph algorithms and the local phase."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import structure, vertex
from ..operators.components import components
from ..plans import abstraction, partitions, refine
from ..sources.graphs import GRAPH_SQL, GRAPHS
from .base import DOCS, SOCIAL, SPARSE, WEB, prepare, sql

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, setting=None, oracle: str | None = None):
    """Register f(graph) on a prepared graph, or f(spark, sf_dir) without a setting."""

    def add(f):
        QUERIES[name] = (lambda spark, sf_dir: f(prepare(spark, sf_dir, setting))) if setting else f
        if oracle:
            ORACLES[name] = f"{sql(setting)}\n{oracle}" if setting else oracle
        return f

    return add


for _name, _build in GRAPHS.items():
    QUERIES[f"g_{_name}"] = _build
    ORACLES[f"g_{_name}"] = GRAPH_SQL[_name]

# Preparation


@query("prep_labels", DOCS, "SELECT ext_id, label FROM v")
def prep_labels(g):
    return g.labels


def _summary_sql(parts: int) -> str:
    low = f"((p * n + {parts - 1}) // {parts} + 1)"
    high = f"(((p + 1) * n + {parts - 1}) // {parts})"
    return f"""SELECT p::INT AS part, {low}::BIGINT AS lo, least(n, {high})::BIGINT AS hi, least(n, {high}) - {low} + 1 AS n_vertices, coalesce(m, 0) AS n_edges, coalesce(x, 0) AS n_inter
FROM (SELECT unnest(range({parts})) AS p) CROSS JOIN k LEFT JOIN (SELECT dst_part, count(*) AS m, count(*) FILTER (is_inter) AS x FROM t GROUP BY 1) ON dst_part = p"""


@query("prep_partitions", WEB, _summary_sql(20))
def prep_partitions(g):
    return partitions.summary(g.edges, g.cut)


@query("prep_edge_balanced", WEB, """, d AS (SELECT dst, count(*) AS m FROM e GROUP BY 1), c AS (SELECT dst, sum(m) OVER (ORDER BY dst) AS upto, (SELECT sum(m) FROM d) AS total FROM d),
b AS (SELECT 1 AS lo UNION SELECT least((SELECT n FROM k), min(dst) + 1) FROM c, (SELECT unnest(range(1, 20)) AS j) WHERE upto * 20 >= total * j GROUP BY j)
SELECT (row_number() OVER (ORDER BY lo) - 1)::INT AS part, lo::BIGINT AS lo, (SELECT count(*) FROM e WHERE dst >= lo AND dst < coalesce(nxt, 1000000000)) AS n_edges FROM (SELECT lo, lead(lo) OVER (ORDER BY lo) AS nxt FROM b)""")
def prep_edge_balanced(g):
    even = partitions.edge_balanced(g.edges, g.cut.n, 20, g.cut.interval)
    return partitions.summary(partitions.tag(g.edges.select("src", "dst", "w"), even), even).select("part", "lo", "n_edges")


@query("prep_intra_inter", DOCS, "SELECT dst_part, is_inter, count(*) AS n FROM t GROUP BY 1, 2")
def prep_intra_inter(g):
    return g.edges.groupBy("dst_part", "is_inter").agg(F.count("*").alias("n"))


@query("prep_matrix", WEB, "SELECT src_part, " + ", ".join(f"count(*) FILTER (dst_part = {p}) AS p{p}" for p in range(20)) + " FROM t GROUP BY 1")
def prep_matrix(g):
    table = g.edges.groupBy("src_part").pivot("dst_part", list(range(20))).count().na.fill(0)
    return table.select("src_part", *[F.col(str(p)).alias(f"p{p}") for p in range(20)])


@query("prep_degrees", WEB, "SELECT label, (SELECT count(*) FROM e WHERE dst = label) AS n_in, (SELECT count(*) FROM e WHERE src = label) AS n_out FROM v")
def prep_degrees(g):
    n_in = g.edges.groupBy(F.col("dst").alias("label")).agg(F.count("*").alias("n_in"))
    return n_in.join(g.out_degree.select(F.col("src").alias("label"), F.col("degree").alias("n_out")), "label", "full").na.fill(0)


# Abstraction graph


@query("ag_build", DOCS, "SELECT * FROM ag")
def ag_build(g):
    return abstraction.build(g.edges)


@query("ag_build_coarse", DOCS, "SELECT src_part * (SELECT a FROM k) + (src_av - src_part * (SELECT a FROM k)) // 2 AS src_av, dst_part * (SELECT a FROM k) + (dst_av - dst_part * (SELECT a FROM k)) // 2 AS dst_av, src_part, dst_part, sum(n_edges)::BIGINT AS n_edges, min(w_min) AS w_min, max(w_max) AS w_max FROM ag GROUP BY ALL")
def ag_build_coarse(g):
    return abstraction.roll_up(g.ag, g.cut, 2)


def _density_sql(parts: int, grains) -> str:
    one = """SELECT {a} AS per_partition, count(*) AS seen, ({P} * x.a) * ({P} * x.a) AS cells, round(count(*) / (({P} * x.a) * ({P} * x.a)), 6) AS density FROM (SELECT DISTINCT sp * x.a + (src - lo_s) // x.i, dp * x.a + (dst - lo_d) // x.i FROM
  (SELECT src, dst, src_part AS sp, dst_part AS dp, (src_part * n + {P} - 1) // {P} + 1 AS lo_s, (dst_part * n + {P} - 1) // {P} + 1 AS lo_d FROM t CROSS JOIN k) CROSS JOIN x{a} x) CROSS JOIN x{a} x GROUP BY x.a"""
    sizes = "".join(f", y{a} AS (SELECT n, greatest(1, ((n + {parts - 1}) // {parts} + {a - 1}) // {a}) AS i FROM k), x{a} AS (SELECT i, ((n + {parts - 1}) // {parts} + i - 1) // i AS a FROM y{a})" for a in grains)
    return sizes + " " + " UNION ALL ".join(one.format(a=a, P=parts) for a in grains)


def density(g, grains):
    out = None
    for a in grains:
        own = partitions.Cut.even(g.cut.n, g.cut.parts, a)
        cells = (own.parts * own.intervals) ** 2
        seen = partitions.tag(g.edges.select("src", "dst", "w"), own).select("src_av", "dst_av").distinct().agg(F.count("*").alias("seen"))
        row = seen.select(F.lit(a).alias("per_partition"), "seen", F.lit(cells).cast("long").alias("cells"), F.round(F.col("seen") / cells, 6).alias("density"))
        out = row if out is None else out.union(row)
    return out


@query("ag_density", DOCS, _density_sql(20, (5, 10, 20)))
def ag_density(g):
    return density(g, (5, 10, 20))


@query("ag_degree", DOCS, "SELECT src_av, count(*) AS neighbours, sum(n_edges)::BIGINT AS edges FROM ag GROUP BY 1")
def ag_degree(g):
    return g.ag.groupBy("src_av").agg(F.count("*").alias("neighbours"), F.sum("n_edges").alias("edges"))


@query("ag_interval_length", None, "SELECT l_linenumber AS scale, greatest(1, ceil(count(*) * 24 / (4096 * l_linenumber * 0.25)))::BIGINT AS i FROM lineitem GROUP BY 1")
def ag_interval_length(spark, sf_dir):
    rows = spark.read.parquet(f"{sf_dir}/lineitem.parquet").groupBy(F.col("l_linenumber").alias("scale")).count().collect()  # a handful of line numbers
    return spark.createDataFrame([(r.scale, partitions.interval_length(r["count"] * 24, 4096 * r.scale)) for r in rows], "scale int, i long")


_PAIRS_SQL = ", pr AS (SELECT label AS u, label + 37 AS v FROM v WHERE label + 37 <= (SELECT n FROM k)), pa AS (SELECT u, pr.v, {a} AS a, {b} AS b FROM pr CROSS JOIN k)"


def _pairs_sql(parts: int) -> str:
    av = lambda x: f"((({x} - 1) * {parts} // n) * a + ({x} - ((((({x} - 1) * {parts}) // n) * n + {parts - 1}) // {parts} + 1)) // i)"
    return _PAIRS_SQL.format(a=av("u"), b=av("pr.v"))


def _pairs(g):
    labels = g.spark.range(1, g.cut.n + 1 - 37)
    return labels.select(F.col("id").alias("u"), (F.col("id") + 37).alias("v"))


@query("ag_feasible_pairs", DOCS, _pairs_sql(20) + " SELECT u, v FROM pa WHERE EXISTS (FROM ag WHERE src_av = pa.a AND dst_av = pa.b)")
def ag_feasible_pairs(g):
    return abstraction.feasible(_pairs(g), g.ag, g.cut)


@query("ag_infeasible_pairs", DOCS, _pairs_sql(20) + " SELECT u, v FROM pa WHERE NOT EXISTS (FROM ag WHERE src_av = pa.a AND dst_av = pa.b)")
def ag_infeasible_pairs(g):
    return abstraction.feasible(_pairs(g), g.ag, g.cut, possible=False)


@query("ag_false_positives", DOCS, _pairs_sql(20) + " SELECT u, v FROM pa WHERE EXISTS (FROM ag WHERE src_av = pa.a AND dst_av = pa.b) AND NOT EXISTS (FROM e WHERE src = u AND dst = pa.v)")
def ag_false_positives(g):
    kept = abstraction.feasible(_pairs(g), g.ag, g.cut)
    return kept.join(g.edges.select(F.col("src").alias("u"), F.col("dst").alias("v")), ["u", "v"], "left_anti")


@query("ag_concretize", DOCS, "SELECT src, dst, w FROM t JOIN ag USING (src_av, dst_av) WHERE n_edges >= 6")
def ag_concretize(g):
    return abstraction.concretize(g.edges, g.ag.where("n_edges >= 6")).select("src", "dst", "w")


@query("ag_soundness", WEB, "SELECT count(*) AS violations FROM t WHERE NOT EXISTS (FROM ag WHERE ag.src_av = t.src_av AND ag.dst_av = t.dst_av)")
def ag_soundness(g):
    return abstraction.unsound(g.ag, g.edges).agg(F.count("*").alias("violations"))


@query("pg_components", DOCS, """, pe AS (SELECT src_part AS a, dst_part AS b FROM ag GROUP BY 1, 2 HAVING src_part <> dst_part AND sum(n_edges) >= 40), pb AS (SELECT a, b FROM pe UNION SELECT b, a FROM pe),
pr AS (WITH RECURSIVE r(node, root) AS (SELECT a, a FROM pb UNION SELECT pb.b, r.root FROM r JOIN pb ON pb.a = r.node) SELECT * FROM r) SELECT node::BIGINT AS node, min(root)::BIGINT AS root FROM pr GROUP BY 1""")
def pg_components(g):
    pg = g.ag.groupBy("src_part", "dst_part").agg(F.sum("n_edges").alias("n")).where("src_part <> dst_part and n >= 40")
    return components(pg.select(F.col("src_part").cast("long").alias("a"), F.col("dst_part").cast("long").alias("b")))


def _xpct_sql(hub: str, source: str, n: str) -> str:
    return f""", o AS (SELECT src_part AS part, {hub} AS hub, dst_part AS d, {n} AS n FROM {source} GROUP BY ALL), tot AS (SELECT part, hub, sum(n)::BIGINT AS degree FROM o GROUP BY ALL),
hubs AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY part ORDER BY degree DESC, hub) AS r FROM tot) WHERE r = 1),
ranked AS (SELECT o.part, o.hub, degree, d, n, row_number() OVER (PARTITION BY o.part ORDER BY (o.part = d) DESC, n DESC, d) AS r, max((o.part = d)::INT) OVER (PARTITION BY o.part) AS own FROM o JOIN hubs USING (part, hub)),
x AS (SELECT part, hub, degree, sum(n)::BIGINT AS kept, round(sum(n) / degree, 6) AS x FROM ranked WHERE r <= 3 + own GROUP BY part, hub, degree)"""


@query("xpct_ag", DOCS, _xpct_sql("src_av", "ag", "sum(n_edges)::BIGINT") + " SELECT part, hub, degree, kept, x FROM x")
def xpct_ag(g):
    return refine.x_percentage(g.ag, 4).drop("parts")


@query("xpct_exact", DOCS, _xpct_sql("src", "t", "count(*)") + " SELECT part, hub, degree, kept, x FROM x")
def xpct_exact(g):
    return refine.x_percentage_exact(g.edges, 4).drop("parts")


@query("xpct_best_groups", WEB, _xpct_sql("src_av", "ag", "sum(n_edges)::BIGINT") + " SELECT part, x FROM x ORDER BY x DESC, part LIMIT 5")
def xpct_best_groups(g):
    return refine.x_percentage(g.ag, 4).orderBy(F.desc("x"), "part").limit(5).select("part", "x")


# Whole-graph algorithms


def pagerank_sql(rounds: int, edges: str = "e", vertices: str = "v", degree: str = "(SELECT src AS s, count(*) AS d FROM e GROUP BY 1)", last: str = "") -> str:
    """Unrolled rounds pr0, pr1, ... after CTEs with edges (src, dst) and vertices (label)."""
    steps = [f", dg AS MATERIALIZED (SELECT * FROM {degree}), pr0 AS (SELECT label, 150000000::BIGINT AS value FROM {vertices})"]
    for r in range(1, rounds + 1):
        steps.append(f"pr{r} AS MATERIALIZED (SELECT p.label, (150000000 + coalesce(got, 0))::BIGINT AS value FROM pr{r - 1} p LEFT JOIN (SELECT dst, sum(850 * value // (1000 * d)) AS got FROM {edges} x JOIN pr{r - 1} q ON q.label = x.src JOIN dg ON s = x.src GROUP BY 1) ON dst = p.label)")
    return ", ".join(steps) + " " + (last or f"SELECT label, value FROM pr{rounds}")


@query("wg_pagerank_fixed10", WEB, pagerank_sql(10))
def wg_pagerank_fixed10(g):
    labels = g.spark.range(1, g.cut.n + 1).select(F.col("id").alias("label"))
    return vertex.pagerank(g.edges.select("src", "dst"), labels, g.out_degree)[0]


def triangles_sql(pairs: str = "u", grp: str = "") -> str:
    by = "x.grp, " if grp else ""
    on = (lambda a, b: f" AND {a}.grp = {b}.grp") if grp else (lambda a, b: "")
    return f"SELECT {by}x.u AS x, x.v AS y, y.v AS z FROM {pairs} x JOIN {pairs} y ON x.v = y.u{on('x', 'y')} JOIN {pairs} z ON z.u = x.u AND z.v = y.v{on('x', 'z')}"


def triangle_counts_sql(pairs: str = "u", grp: str = "") -> str:
    by = "grp, " if grp else ""
    return f"SELECT {by}label, count(*) AS triangles FROM (SELECT {by}unnest([x, y, z]) AS label FROM ({triangles_sql(pairs, grp)})) GROUP BY ALL"


@query("wg_triangles", DOCS, triangle_counts_sql())
def wg_triangles(g):
    return structure.triangle_counts(structure.undirected(g.edges)).drop("grp")


@query("wg_triangle_total", WEB, f"SELECT count(*) AS triangles FROM ({triangles_sql()})")
def wg_triangle_total(g):
    return structure.triangles(structure.undirected(g.edges)).agg(F.count("*").alias("triangles"))


def cliques_sql(k: int, pairs: str = "u") -> str:
    tables, conditions = f"{pairs} p12", []
    for j in range(3, k + 1):
        for i in range(1, j):
            base = f"p{1}{i}.v" if i > 1 else "p12.u"
            new = f"p1{j}.v"
            if i == 1:
                tables += f" JOIN {pairs} p1{j} ON p1{j}.u = p12.u AND p1{j}.v > p1{j - 1}.v"
            else:
                tables += f" JOIN {pairs} p{i}{j} ON p{i}{j}.u = {base} AND p{i}{j}.v = {new}"
    members = ", ".join(["p12.u AS m1"] + [f"p1{j}.v AS m{j}" for j in range(2, k + 1)])
    return f"SELECT {members} FROM {tables}"


def _members(found, k):
    return found.select(*[F.col("members")[i].alias(f"m{i + 1}") for i in range(k)])


for _k, _at in ((3, WEB), (4, WEB), (5, DOCS)):
    if _k < 5:
        QUERIES[f"wg_cliques{_k}"] = lambda s, d, k=_k: _members(structure.cliques(structure.undirected(prepare(s, d, WEB).edges), k), k)
        ORACLES[f"wg_cliques{_k}"] = f"{sql(WEB)}\n{cliques_sql(_k)}"
    else:
        QUERIES["wg_cliques5"] = lambda s, d: structure.cliques(structure.undirected(prepare(s, d, SPARSE).edges), 5).agg(F.count("*").alias("n"))
        ORACLES["wg_cliques5"] = f"{sql(SPARSE)}\nSELECT count(*) AS n FROM ({cliques_sql(5)})"

_BOTH = ", bo AS (SELECT a.src AS u, a.dst AS v FROM e a JOIN e b ON a.src = b.dst AND a.dst = b.src WHERE a.src < a.dst) "


@query("wg_clique_either", WEB, f"SELECT count(*) AS pairs, (SELECT count(*) FROM ({triangles_sql()})) AS triangles FROM u")
def wg_clique_either(g):
    return _clique_sizes(g, "either")


@query("wg_clique_both", WEB, _BOTH + f"SELECT count(*) AS pairs, (SELECT count(*) FROM ({triangles_sql('bo')})) AS triangles FROM bo")
def wg_clique_both(g):
    return _clique_sizes(g, "both")


def _clique_sizes(g, direction):
    pairs = structure.undirected(g.edges, direction)
    three = structure.triangles(pairs).agg(F.count("*").alias("triangles"))
    return pairs.agg(F.count("*").alias("pairs")).join(F.broadcast(three))


def labelprop_sql(rounds: int, pairs: str = "u", grp: bool = False) -> str:
    """Unrolled label propagation lp0.. over undirected pairs."""
    by = "grp, " if grp else ""
    both = f", bw AS MATERIALIZED (SELECT {by}u AS x, v AS label FROM {pairs} UNION ALL SELECT {by}v, u FROM {pairs}), lp0 AS (SELECT DISTINCT {by}label, label AS comm FROM bw)"
    join = "bw.x = s.label" + (" AND bw.grp = s.grp" if grp else "")
    steps = [
        f"lp{r} AS MATERIALIZED (SELECT {by}label, comm FROM (SELECT {by}label, comm, row_number() OVER (PARTITION BY {by}label ORDER BY n DESC, comm) AS r FROM (SELECT {'bw.grp, ' if grp else ''}bw.label, s.comm, count(*) AS n FROM bw JOIN lp{r - 1} s ON {join} GROUP BY ALL)) WHERE r = 1)"
        for r in range(1, rounds + 1)
    ]
    return ", ".join([both, *steps])


@query("wg_labelprop5", SPARSE, labelprop_sql(5) + " SELECT label, comm FROM lp5")
def wg_labelprop5(g):
    return vertex.label_propagation(structure.undirected(g.edges), 5)[0].drop("grp")


@query("wg_comm_sizes", DOCS, labelprop_sql(5) + " SELECT comm, count(*) AS size FROM lp5 GROUP BY 1")
def wg_comm_sizes(g):
    return vertex.label_propagation(structure.undirected(g.edges), 5)[0].groupBy("comm").agg(F.count("*").alias("size"))


def components_sql(pairs: str, grp: bool = False) -> str:
    by = "grp, " if grp else ""
    on = "b.x = r.node" + (" AND b.grp = r.grp" if grp else "")
    return f""", cb AS MATERIALIZED (SELECT {by}u AS x, v AS y FROM {pairs} UNION SELECT {by}v, u FROM {pairs}),
cr AS (WITH RECURSIVE r({by}node, root) AS (SELECT DISTINCT {by}x, x FROM cb UNION SELECT {'b.grp, ' if grp else ''}b.y, r.root FROM r JOIN cb b ON {on}) SELECT {by}node, min(root) AS root FROM r GROUP BY ALL)"""


@query("wg_components", DOCS, components_sql("u") + " SELECT node AS label, root FROM cr")
def wg_components(g):
    pairs = structure.undirected(g.edges)
    return components(pairs.select(F.col("u").alias("a"), F.col("v").alias("b"))).select(F.col("node").alias("label"), "root")


def sssp_sql(edges: str = "e", weight: str = "w") -> str:
    """CTE ss (label, dist): distances from vertex 1, each label kept once and lowered until nothing falls."""
    return f", ss AS (WITH RECURSIVE r(label, dist) USING KEY (label) AS (SELECT 1::BIGINT, 0::BIGINT UNION SELECT x.dst, min(r.dist + {weight}) FROM r JOIN {edges} x ON x.src = r.label LEFT JOIN recurring.r o ON o.label = x.dst WHERE o.dist IS NULL OR r.dist + {weight} < o.dist GROUP BY 1) SELECT label, dist FROM r)"


@query("wg_sssp", WEB, sssp_sql() + " SELECT label, dist FROM ss")
def wg_sssp(g):
    return vertex.distances(g.edges, 1).select("label", "dist")


@query("wg_hops", WEB, sssp_sql(weight="1") + " SELECT label, dist FROM ss")
def wg_hops(g):
    return vertex.distances(g.edges.withColumn("w", F.lit(1).cast("long")), 1).select("label", "dist")


# Local phase: every partition alone


def local(g):
    return g.load(range(g.cut.parts), cross=False).withColumn("grp", F.col("dst_part"))


@query("local_triangles", DOCS, triangle_counts_sql("lu", "grp"))
def local_triangles(g):
    return structure.triangle_counts(structure.undirected(local(g)))


@query("local_cliques3", SOCIAL, triangles_sql("lu", "grp"))
def local_cliques3(g):
    return structure.triangles(structure.undirected(local(g)))


@query("local_components", DOCS, components_sql("lu") + " SELECT node AS label, root FROM cr")
def local_components(g):
    pairs = structure.undirected(local(g))
    return components(pairs.select(F.col("u").alias("a"), F.col("v").alias("b"))).select(F.col("node").alias("label"), "root")


@query("local_labelprop", DOCS, labelprop_sql(5, "lu", True) + " SELECT grp, label, comm FROM lp5")
def local_labelprop(g):
    return vertex.label_propagation(structure.undirected(local(g)), 5)[0]


__all__ = ["QUERIES", "ORACLES", "query"]
