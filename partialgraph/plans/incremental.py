"""Recomputation from new edges only: what refinement adds, joined with what was known."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.frames import div
from ..operators import vertex
from ..operators.components import components


def new_triangles(old: DataFrame, new: DataFrame) -> DataFrame:
    """(x, y, z) triangles with at least one new pair; old and new are disjoint frames (u, v), u < v.

    A triangle is found at its first new pair in the order (xy, xz, yz), so it comes once; each
    term joins new pairs with the rest and never lists triangles of old pairs alone.
    """
    every = old.select("u", "v").union(new.select("u", "v"))

    def sides(frame, a, b):
        return frame.select(F.col("u").alias(a), F.col("v").alias(b))

    one = sides(new, "x", "y").join(sides(every, "x", "z"), "x").where("y < z").join(sides(every, "y", "z"), ["y", "z"])
    two = sides(new, "x", "z").join(sides(old, "x", "y"), "x").where("y < z").join(sides(every, "y", "z"), ["y", "z"])
    three = sides(new, "y", "z").join(sides(old, "x", "y"), "y").join(sides(old, "x", "z"), ["x", "z"])
    return one.select("x", "y", "z").union(two.select("x", "y", "z")).union(three.select("x", "y", "z"))


def triangle_counts(known: DataFrame, old: DataFrame, new: DataFrame) -> DataFrame:
    """(label, triangles) after the new pairs, from the counts before."""
    more = new_triangles(old, new).select(F.explode(F.array("x", "y", "z")).alias("label")).groupBy("label").agg(F.count("*").alias("triangles"))
    return known.select("label", "triangles").union(more).groupBy("label").agg(F.sum("triangles").alias("triangles"))


def merged_components(known: DataFrame, new: DataFrame) -> DataFrame:
    """(node, root) after new pairs (u, v): only the graph of roots is searched again."""
    ends = known.select(F.col("node").alias("u"), F.col("root").alias("a"))
    other = known.select(F.col("node").alias("v"), F.col("root").alias("b"))
    links = new.select("u", "v").join(ends, "u", "left").join(other, "v", "left").select(F.coalesce("a", "u").alias("a"), F.coalesce("b", "v").alias("b"))
    fresh = new.select(F.explode(F.array("u", "v")).alias("node")).distinct().join(known, "node", "left_anti").withColumn("root", F.col("node"))
    every = known.select("node", "root").union(fresh.select("node", "root"))
    moved = components(links).select(F.col("node").alias("root"), F.col("root").alias("to"))
    return every.join(moved, "root", "left").select("node", F.coalesce("to", "root").alias("root"))


def resumed_ranks(known: DataFrame, edges: DataFrame, out_degree: DataFrame, rounds: int) -> DataFrame:
    """(label, value): more rounds on more edges from earlier ranks, which bound the new ones from below."""
    message = div(F.col("value") * 850, F.col("degree") * 1000)
    apply = F.greatest(F.col("value"), F.lit(vertex.BASE).cast("long") + F.coalesce("got", F.lit(0).cast("long")))
    return vertex.fixpoint(edges.join(out_degree, "src"), known, message, F.sum, apply, rounds, until_stable=False)[0]
