"""Vertex-centric iteration and the algorithms built on it: PageRank, label propagation, paths.

A round sends messages along edges, combines them by receiver and applies the result.  State is
checkpointed now and then, so plans stay small; early stopping probes the state after a round.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.frames import cut, div

#: Increments of distances that are written together.
INCREMENTS = 8
UNIT = 1_000_000_000
BASE = 150_000_000
ROUNDS = 10


def fixpoint(
    edges: DataFrame, init: DataFrame, message: Column, combine: Callable[[Column], Column], apply: Column, rounds: int,
    key: list[str] | None = None, until_stable: bool = True, probe: Callable[[DataFrame], bool] | None = None, every: int = 3,
) -> tuple[DataFrame, int]:
    """State (key..., label, value) after at most ``rounds`` rounds, and the rounds run.

    ``message`` sees an edge's columns and the sender's ``value``; ``apply`` sees ``value`` and the
    combined messages ``got`` (null for none).  ``probe`` stops the loop when it holds, which
    makes this the early-stopping baseline.
    """
    key = key or []
    # Kept by sender: in each round only the state moves.  Lost blocks are computed again.
    edges = edges.repartition(*key, "src").persist()
    state = cut(init)
    try:
        return _rounds(edges, state, message, combine, apply, rounds, key, until_stable, probe, every)
    finally:
        edges.unpersist()


def _rounds(edges, state, message, combine, apply, rounds, key, until_stable, probe, every):
    for done in range(1, rounds + 1):
        sender = state.withColumnsRenamed({"label": "src"})
        sent = edges.join(sender, [*key, "src"]).select(*key, F.col("dst").alias("label"), message.alias("m"))
        got = sent.groupBy(*key, "label").agg(combine(F.col("m")).alias("got"))
        new = state.join(got, [*key, "label"], "left").select(*key, "label", apply.alias("new"), "value")
        last = done == rounds
        if until_stable or probe or last or done % every == 0:
            new = cut(new)
        if until_stable and new.where("not (new <=> value)").isEmpty():
            return state, done
        state = new.select(*key, "label", F.col("new").alias("value"))
        if probe and probe(state):
            return state, done
    return state, rounds


def pagerank(edges: DataFrame, vertices: DataFrame, out_degree: DataFrame, rounds: int = ROUNDS, damping: int = 850, key: list[str] | None = None, start: int = BASE, probe=None) -> tuple[DataFrame, int]:
    """Whole-number PageRank in billionths: base + sum of (damping * rank) div (1000 * degree).

    With degrees of the whole graph and the base as start, ranks on part of the edges only rise
    with edges and rounds and never exceed the whole-graph value.
    """
    key = key or []
    weighted = edges.join(out_degree, [*[k for k in key if k in out_degree.columns], "src"])
    init = vertices.select(*key, "label", F.lit(start).cast("long").alias("value"))
    message = div(F.col("value") * damping, F.col("degree") * 1000)
    apply = F.lit(BASE).cast("long") + F.coalesce("got", F.lit(0).cast("long"))
    return fixpoint(weighted, init, message, F.sum, apply, rounds, key, until_stable=False, probe=probe)


def degrees(edges: DataFrame, key: list[str] | None = None) -> DataFrame:
    return edges.groupBy(*(key or []), "src").agg(F.count("*").alias("degree"))


def label_propagation(pairs: DataFrame, rounds: int = 5, probe=None) -> tuple[DataFrame, int]:
    """(grp, label, comm) after synchronous rounds of (grp, u, v): most frequent neighbour label, ties to the least."""
    both = cut(pairs.select("grp", F.col("u").alias("x"), F.col("v").alias("label")).union(pairs.select("grp", F.col("v").alias("x"), F.col("u").alias("label"))))
    state = both.select("grp", "label").distinct().withColumn("comm", F.col("label"))
    for done in range(1, rounds + 1):
        votes = both.join(state.select("grp", F.col("label").alias("x"), "comm"), ["grp", "x"]).groupBy("grp", "label", "comm").agg(F.count("*").alias("n"))
        state = votes.groupBy("grp", "label").agg(F.max_by("comm", F.struct("n", -F.col("comm"))).alias("comm"))
        if probe or done == rounds or done % 3 == 0:
            state = cut(state)
        if probe and probe(state):
            return state, done
    return state, rounds


def distances(edges: DataFrame, source: int, limit: int | None = None, rounds: int = 1_000_000) -> DataFrame:
    """(label, dist, parent) of vertices reachable from the source, within ``limit`` if given.

    Only vertices whose distance fell in the last round send again.  What fell is written as an
    increment; increments are written together now and then, not anew in every round.
    """
    spark = edges.sparkSession
    front = cut(spark.createDataFrame([(source, 0, None)], "label long, dist long, parent long"))
    held, least = [front], F.min(F.struct("dist", "parent")).alias("s")
    together = lambda: reduce(DataFrame.union, held).groupBy("label").agg(least).select("label", "s.dist", "s.parent")
    for _ in range(rounds):
        step = front.join(edges, front.label == edges.src).select(F.col("dst").alias("label"), (F.col("dist") + F.col("w")).alias("dist"), F.col("label").alias("parent"))
        if limit is not None:
            step = step.where(F.col("dist") <= limit)
        near = step.groupBy("label").agg(least).select("label", "s.dist", "s.parent")
        old = reduce(DataFrame.union, held).groupBy("label").agg(F.min("dist").alias("was"))
        front = cut(near.join(old, "label", "left").where("was is null or dist < was").select("label", "dist", "parent"))
        if front.isEmpty():
            return cut(together())
        held.append(front)
        if len(held) > INCREMENTS:
            held = [cut(together())]
    raise RuntimeError(f"distances did not settle in {rounds} rounds")


def backtrack(best: DataFrame, targets: list[int], rounds: int = 1_000_000) -> DataFrame:
    """(target, members) paths from the source to the targets that were reached."""
    spark = best.sparkSession
    paths = spark.createDataFrame([(t,) for t in targets], "target long").join(best, F.col("target") == F.col("label")).select("target", F.array("label").alias("members"), F.col("parent").alias("at"))
    for _ in range(rounds):
        paths = cut(paths)
        if paths.where("at is not null").isEmpty():
            return paths.select("target", "members")
        up = best.select(F.col("label").alias("at"), F.col("parent").alias("above"))
        paths = paths.join(up, "at", "left").select("target", F.when(F.col("at").isNull(), F.col("members")).otherwise(F.concat(F.array("at"), "members")).alias("members"), F.col("above").alias("at"))
    raise RuntimeError(f"paths did not end in {rounds} rounds")
