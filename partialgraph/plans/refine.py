"""Choosing what to merge: result pairs, abstract edges between them, selection under K.

Result-guided refinement joins the intervals of the best results with the abstraction graph;
structural refinement (X-percentage) ranks merge sets from the abstraction graph alone.  The
driver sees at most M * M candidate pairs and one row for each partition.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def pairs(best: DataFrame) -> DataFrame:
    """(i, j): ranks of results (rank, grp, ...) from different groups, i < j."""
    left = best.select(F.col("rank").alias("i"), F.col("grp").alias("gi"))
    right = best.select(F.col("rank").alias("j"), F.col("grp").alias("gj"))
    return left.join(F.broadcast(right), F.col("i") < F.col("j")).where("gi <> gj")  # M rows at most


def abstract_edges(best: DataFrame, ag: DataFrame) -> DataFrame:
    """(i, j, gi, gj, src_av, dst_av): abstract edges, either way, between the intervals of each pair."""
    own = best.select("rank", F.explode(F.array_distinct("avs")).alias("av"))
    left, right = own.select(F.col("rank").alias("i"), F.col("av").alias("a")), own.select(F.col("rank").alias("j"), F.col("av").alias("b"))
    crossed = pairs(best).join(left, "i").join(right, "j")
    ways = crossed.select("i", "j", "gi", "gj", F.explode(F.array(F.struct(F.col("a").alias("src_av"), F.col("b").alias("dst_av")), F.struct(F.col("b").alias("src_av"), F.col("a").alias("dst_av")))).alias("k"))
    ways = ways.select("i", "j", "gi", "gj", "k.src_av", "k.dst_av").distinct()
    return ways.join(ag.select("src_av", "dst_av"), ["src_av", "dst_av"])


@dataclass(frozen=True)
class Candidate:
    rank: tuple
    parts: frozenset[int]
    edges: int


def select(candidates: list[Candidate], k: int, policy: str = "fill", merged: frozenset[int] = frozenset()) -> list[Candidate]:
    """Candidates to merge when at most k partitions may end up in one group.

    ``first`` takes the first that fits, ``fill`` keeps adding those with which the union still
    fits, ``components`` takes all whose own connected union fits.
    """
    ranked = sorted((c for c in candidates if len(c.parts) <= k), key=lambda c: c.rank)
    if policy == "first":
        return ranked[:1]
    if policy == "fill":
        out, union = [], set(merged)
        for c in ranked:
            if len(union | c.parts) <= k:
                out.append(c)
                union |= c.parts
        return out
    if policy == "components":
        out, groups = [], []
        for c in ranked:
            touched = [g for g in groups if g & c.parts]
            union = set(c.parts).union(*touched)
            if len(union) <= k:
                groups = [g for g in groups if g not in touched] + [union]
                out.append(c)
        return out
    raise ValueError(f"no policy {policy}")


def x_percentage(ag: DataFrame, k: int) -> DataFrame:
    """(part, hub, degree, parts, kept, x): what share of a partition's busiest interval k partitions keep.

    The hub is the partition's interval with most out-edges; its k - 1 best other partitions, by
    edges and then number, join its own.
    """
    out = ag.groupBy(F.col("src_part").alias("part"), F.col("src_av").alias("hub"), F.col("dst_part").alias("to")).agg(F.sum("n_edges").alias("n"))
    total = out.groupBy("part", "hub").agg(F.sum("n").alias("degree"))
    top = F.row_number().over(Window.partitionBy("part").orderBy(F.desc("degree"), "hub"))
    hubs = total.withColumn("r", top).where("r = 1").drop("r")
    return _kept(out.join(hubs, ["part", "hub"]), k)


def x_percentage_exact(tagged: DataFrame, k: int) -> DataFrame:
    """The same from single vertices instead of intervals."""
    out = tagged.groupBy(F.col("src_part").alias("part"), F.col("src").alias("hub"), F.col("dst_part").alias("to")).agg(F.count("*").alias("n"))
    total = out.groupBy("part", "hub").agg(F.sum("n").alias("degree"))
    top = F.row_number().over(Window.partitionBy("part").orderBy(F.desc("degree"), "hub"))
    hubs = total.withColumn("r", top).where("r = 1").drop("r")
    return _kept(out.join(hubs, ["part", "hub"]), k)


def _kept(rows: DataFrame, k: int) -> DataFrame:
    own = F.col("part") == F.col("to")
    at = F.row_number().over(Window.partitionBy("part").orderBy(own.desc(), F.desc("n"), "to"))
    # A hub without edges inside its partition still brings its own partition along.
    has_own = F.max(own.cast("int")).over(Window.partitionBy("part"))
    kept = rows.withColumn("at", at).withColumn("has_own", has_own).where(F.col("at") <= F.lit(k - 1) + F.col("has_own"))
    out = kept.groupBy("part", "hub", "degree").agg(F.sum("n").alias("kept"), F.array_sort(F.array_union(F.collect_set("to"), F.array("part"))).alias("parts"))
    return out.withColumn("x", F.round(F.col("kept") / F.col("degree"), 6))


class Guided:
    """Next partitions by X-percentage, best group first."""

    def order(self, graph, k: int, inside: frozenset[int]) -> list[int]:
        ranked = x_percentage(graph.ag, k).orderBy(F.desc("x"), "part").select("parts").collect()
        seen = list(dict.fromkeys(p for r in ranked for p in r.parts))
        return seen + [p for p in range(graph.cut.parts) if p not in seen]


class SequentialMerge:
    def order(self, graph, k: int, inside: frozenset[int]) -> list[int]:
        return list(range(graph.cut.parts))


@dataclass(frozen=True)
class RandomMerge:
    seed: int = 42

    def order(self, graph, k: int, inside: frozenset[int]) -> list[int]:
        """By a hash of seed and partition, which SQL can repeat."""
        return sorted(range(graph.cut.parts), key=lambda p: hashlib.md5(f"{self.seed}:{p}".encode()).hexdigest())
