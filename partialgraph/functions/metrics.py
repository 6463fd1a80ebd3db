"""Measures of the experiments, over answers and traces as frames."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def mean_seconds(runs: DataFrame, by: list[str]) -> DataFrame:
    return runs.groupBy(by).agg(F.avg("seconds").alias("mean_seconds"))


def partitions_merged(runs: DataFrame, by: list[str]) -> DataFrame:
    return runs.groupBy(by).agg(F.max("par").alias("par"))


def answer_rate(runs: DataFrame, by: list[str]) -> DataFrame:
    return runs.groupBy(by).agg(F.avg((F.col("outcome") == "ANSWERED").cast("double")).alias("rate"))


def geometric_mean(ratios: DataFrame, column: str) -> DataFrame:
    """(max, min, geomean) of positive ratios."""
    return ratios.where(F.col(column) > 0).agg(F.max(column).alias("most"), F.min(column).alias("least"), F.round(F.exp(F.avg(F.log(column))), 6).alias("geomean"))


def precision_recall(answers: DataFrame, truth: DataFrame, key: str) -> DataFrame:
    """(answered, right, wanted, precision, recall) of two sets of entities."""
    a, t = answers.select(key).distinct(), truth.select(key).distinct()
    both = a.withColumn("__a", F.lit(1)).join(t.withColumn("__t", F.lit(1)), key, "full")
    out = both.agg(F.count("__a").alias("answered"), F.count_if(F.col("__a").isNotNull() & F.col("__t").isNotNull()).alias("right"), F.count("__t").alias("wanted"))
    part = lambda n, d: F.round(F.when(F.col(d) > 0, F.col(n) / F.col(d)), 6)
    return out.withColumns({"precision": part("right", "answered"), "recall": part("right", "wanted")})


def ag_size(graph) -> dict[str, float]:
    """Rows of the abstraction graph, its share of the edges, and its density over pairs of intervals."""
    cells = (graph.cut.parts * graph.cut.intervals) ** 2
    return {"rows": graph.ag_rows, "of_edges": graph.ag_rows / max(1, graph.n_edges), "density": graph.ag_rows / cells}


def seeks(merge_sets: list[set[int]]) -> int:
    """Random accesses of a step: one for each initial partition in the merged sets."""
    return sum(map(len, merge_sets))


def merge_bytes(graph, parts) -> int:
    """Stored bytes of the in-edge files of partitions, by their share of the edges."""
    sizes = graph.edges.inputFiles()
    hadoop = graph.spark._jvm.org.apache.hadoop.fs.Path
    conf = graph.spark._jsc.hadoopConfiguration()
    wanted = {f"dst_part={p}/" for p in parts}
    return sum(hadoop(f).getFileSystem(conf).getFileStatus(hadoop(f)).getLen() for f in sizes if any(w in f for w in wanted))


def out_of_core_ratio(graph, memory_bytes: int) -> float:
    return merge_bytes(graph, range(graph.cut.parts)) / memory_bytes


def touched_fraction(graph, parts) -> float:
    return sum(graph.partitions[p]["n_edges"] for p in parts) / max(1, graph.n_edges)


def speedup(baseline: list[float], engine: list[float]) -> dict[str, float]:
    ratios = [b / e for b, e in zip(baseline, engine, strict=True)]
    return {"most": max(ratios), "least": min(ratios), "geomean": math.exp(sum(map(math.log, ratios)) / len(ratios))}
