"""A session asks easy queries before hard ones and keeps what it has merged."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .engine import Answer, Config, submit


class QuerySession:
    """Queries that differ in goal and delta alone: each goes on from what the last one merged."""

    def __init__(self, graph, cfg: Config = Config()):
        self.graph, self.cfg = graph, cfg
        self.last: dict = {}

    def run(self, query) -> tuple[Answer, bool]:
        """The answer, and whether earlier results sufficed or nothing more may be merged."""
        kind = replace(query, goal=0, delta=1)
        answer = submit(self.graph, query, self.cfg, self.last.get(kind))
        reused = kind in self.last and self.last[kind].groups == answer.groups
        self.last[kind] = answer
        return answer, reused


def aggregate(graph, query, how: str, cfg: Config = Config()) -> DataFrame:
    """max, min or avg of sizes under the full budget: the check never succeeds, the best is kept."""
    never = replace(query, delta=2**62)
    answer = submit(graph, never, cfg)
    fold = {"max": F.max, "min": F.min, "avg": F.avg}[how]
    return answer.results.agg(fold("size").alias(how), F.lit(answer.par).alias("par"))


def top_n(graph, query, n: int, cfg: Config = Config()) -> DataFrame:
    """The n best entities found under the full budget."""
    answer = submit(graph, replace(query, delta=2**62), cfg)
    order = F.asc("size") if query.smaller_first else F.desc("size")
    return answer.results.orderBy(order, "entity_id").limit(n)


def verify_cliques(graph, results: DataFrame, direction: str = "both") -> DataFrame:
    """results with ``verified``: every pair of members is joined in the stored whole graph."""
    rows = results.select("entity_id", F.explode("members").alias("a"), "members")
    pairs = rows.select("entity_id", "a", F.explode("members").alias("b")).where("a < b")
    edges = graph.edges.where("src <> dst").select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b"), (F.col("src") < F.col("dst")).alias("up"))
    ways = edges.join(pairs.select("a", "b").distinct(), ["a", "b"], "left_semi").groupBy("a", "b").agg(F.count_distinct("up").alias("ways"))
    need = 2 if direction == "both" else 1
    bad = pairs.join(ways.where(F.col("ways") >= need), ["a", "b"], "left_anti").select("entity_id").distinct().withColumn("bad", F.lit(True))
    return results.join(bad, "entity_id", "left").withColumn("verified", F.col("bad").isNull()).drop("bad")
