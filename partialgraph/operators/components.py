"""Connected components by alternating star contractions over an edge frame (a, b)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.frames import cut

LINKS_PER_TASK = 100_000


def _star(links: DataFrame, both: bool) -> DataFrame:
    seen = links.union(links.select(F.col("v").alias("u"), F.col("u").alias("v"))) if both else links
    low = seen.groupBy(F.col("u").alias("hub")).agg(F.min("v").alias("low")).select("hub", F.least("hub", "low").alias("low"))
    joined = seen.join(low, seen.u == low.hub)
    if both:
        return joined.where("v > u").select(F.col("v").alias("u"), F.col("low").alias("v")).distinct()
    return joined.select(F.explode(F.array("u", "v")).alias("u"), F.col("low").alias("v")).where("u > v").distinct()


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, root) for every node of the edges (a, b), root being the least node reachable.

    Self loops count as nodes of their own, rows with a null end are ignored; rounds grow with the
    logarithm of the diameter.
    """
    edges = edges.where("a is not null and b is not null")
    nodes = edges.select(F.explode(F.array("a", "b")).alias("node")).distinct()
    now, last = cut(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()), None
    for _ in range(rounds):
        state = tuple(now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if state == last:
            break
        last = state
        if state[0]:
            # As many tasks as the links that are left ask for: few links in many tasks write many small files.
            now = now.coalesce(-(-state[0] // LINKS_PER_TASK))
            now = cut(_star(_star(now, True), False))
    else:
        raise RuntimeError(f"components did not settle in {rounds} rounds")
    return nodes.join(now, nodes.node == now.u, "left").select("node", F.coalesce("v", "node").alias("root"))
