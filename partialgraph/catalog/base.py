"""Prepared graphs of the tables, shared by queries of a session, and the SQL that mirrors them."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from ..plans import labels, storage
from ..plans.partitions import Cut
from ..sources.graphs import GRAPH_SQL, GRAPHS

_PREPARED: dict[tuple, storage.PartitionedGraph] = {}


@dataclass(frozen=True)
class Setting:
    graph: str
    labeling: str
    parts: int
    per_partition: int = 10


WEB = Setting("part_next", "natural", 20)
SPARSE = Setting("copurchase_w2", "natural", 20)
SOCIAL = Setting("copurchase", "natural", 40)
DOCS = Setting("doc_line", "bfs", 20)
RELAY = Setting("user_relay", "natural", 10, 5)


def prepare(spark: SparkSession, sf_dir: str, at: Setting) -> storage.PartitionedGraph:
    """Label, cut, store and abstract a graph once for each session, table folder and setting."""
    key = (spark.sparkContext.applicationId, sf_dir, at)
    if key not in _PREPARED:
        edges = GRAPHS[at.graph](spark, sf_dir)
        named = labels.natural(edges) if at.labeling == "natural" else labels.breadth_first(edges)
        named = storage_ready(named)
        n = named.count()
        cut = Cut.even(n, at.parts, at.per_partition)
        _PREPARED[key] = storage.write(labels.relabel(edges, named), named, cut)
    return _PREPARED[key]


def forget(spark: SparkSession, sf_dir: str, at: Setting) -> None:
    """Drop a prepared graph and its files."""
    graph = _PREPARED.pop((spark.sparkContext.applicationId, sf_dir, at), None)
    if graph:
        storage.remove(graph)


def storage_ready(named: DataFrame) -> DataFrame:
    from ..functions.frames import cut

    return cut(named)


def sql(at: Setting) -> str:
    """CTEs g (external edges), v (labels), e (labelled edges), k (sizes), t (tagged), ag."""
    both = "SELECT src, dst FROM g UNION SELECT dst, src FROM g"
    if at.labeling == "natural":
        named = "v AS (SELECT ext_id, row_number() OVER (ORDER BY ext_id) AS label FROM (SELECT src AS ext_id FROM g UNION SELECT dst FROM g))"
    else:
        named = f"""both_ways AS ({both}),
roots AS (SELECT node, min(root) AS root FROM (WITH RECURSIVE r(node, root) AS (SELECT src, src FROM both_ways UNION SELECT b.dst, r.root FROM r JOIN both_ways b ON b.src = r.node) SELECT * FROM r) GROUP BY node),
depths AS (SELECT node, min(depth) AS depth FROM (WITH RECURSIVE d(node, depth) AS (SELECT DISTINCT root, 0 FROM roots UNION SELECT b.dst, d.depth + 1 FROM d JOIN both_ways b ON b.src = d.node WHERE d.depth < 60) SELECT * FROM d) GROUP BY node),
v AS (SELECT node AS ext_id, row_number() OVER (ORDER BY root, depth, node) AS label FROM roots JOIN depths USING (node))"""
    p, a = at.parts, at.per_partition
    return f"""WITH RECURSIVE g AS MATERIALIZED ({GRAPH_SQL[at.graph]}), {named.replace("v AS (", "v AS MATERIALIZED (", 1) if at.labeling == "natural" else named},
e AS MATERIALIZED (SELECT a.label AS src, b.label AS dst, g.w FROM g JOIN v a ON a.ext_id = g.src JOIN v b ON b.ext_id = g.dst),
k0 AS (SELECT n, greatest(1, ((n + {p - 1}) // {p} + {a - 1}) // {a}) AS i FROM (SELECT count(*) AS n FROM v)),
k AS (SELECT n, i, ((n + {p - 1}) // {p} + i - 1) // i AS a FROM k0),
t AS MATERIALIZED (SELECT src, dst, w, sp::INT AS src_part, dp::INT AS dst_part, sp * a + (src - ((sp * n + {p - 1}) // {p} + 1)) // i AS src_av, dp * a + (dst - ((dp * n + {p - 1}) // {p} + 1)) // i AS dst_av, sp <> dp AS is_inter
  FROM (SELECT e.*, k.*, (e.src - 1) * {p} // n AS sp, (e.dst - 1) * {p} // n AS dp FROM e CROSS JOIN k)),
ag AS MATERIALIZED (SELECT src_av, dst_av, src_part, dst_part, count(*) AS n_edges, min(w) AS w_min, max(w) AS w_max FROM t GROUP BY ALL),
u AS MATERIALIZED (SELECT DISTINCT least(src, dst) AS u, greatest(src, dst) AS v FROM e WHERE src <> dst),
lu AS MATERIALIZED (SELECT DISTINCT dst_part AS grp, least(src, dst) AS u, greatest(src, dst) AS v FROM t WHERE NOT is_inter AND src <> dst)"""
