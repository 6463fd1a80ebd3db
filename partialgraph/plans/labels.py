"""Dense labels 1..n in a chosen order, without a global window."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.frames import cut
from ..operators.components import components

#: Levels kept apart before they are written together.
LEVELS_HELD = 64


def vertices_of(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("ext_id")).distinct()


def assign(vertices: DataFrame, order: list[str]) -> DataFrame:
    """(ext_id, label): labels follow the order, ties by ext_id.

    One range sort; the driver sees one count for each partition.
    """
    keys = [*order, "ext_id"] if "ext_id" not in order else order
    ranged = cut(vertices.select("ext_id", *[k for k in keys if k != "ext_id"]).repartitionByRange(*keys).withColumn("pid", F.spark_partition_id()))
    counts = sorted((r.pid, r["count"]) for r in ranged.groupBy("pid").count().collect())
    begins, at = {}, 0
    for pid, n in counts:
        begins[pid], at = at, at + n
    if not begins:
        return ranged.select("ext_id", F.lit(0).cast("long").alias("label"))
    shift = F.element_at(F.create_map(*[F.lit(x) for kv in begins.items() for x in kv]), F.col("pid"))
    row = F.row_number().over(Window.partitionBy("pid").orderBy(*keys))
    return ranged.select("ext_id", (row + shift).cast("long").alias("label"))


def natural(edges: DataFrame) -> DataFrame:
    return assign(vertices_of(edges), ["ext_id"])


def by_attribute(vertices: DataFrame, attributes: list[str]) -> DataFrame:
    return assign(vertices, attributes)


def breadth_first(edges: DataFrame, rounds: int = 1_000_000) -> DataFrame:
    """Component by component from each one's least id, level by level (edges taken both ways)."""
    both = cut(edges.select("src", "dst").union(edges.select("dst", "src")).distinct())
    roots = cut(components(both.toDF("a", "b")))
    front = cut(roots.where("node = root").select(F.col("node").alias("ext_id"), F.lit(0).alias("depth")))
    before, levels = front, [front]
    for depth in range(1, rounds):
        step = front.join(both, front.ext_id == both.src).select(F.col("dst").alias("ext_id")).distinct()
        # Edges go both ways, so a neighbour is of this level, the one before or the next.
        step = step.join(front.select("ext_id").union(before.select("ext_id")), "ext_id", "left_anti")
        before, front = front, cut(step.withColumn("depth", F.lit(depth)))
        if front.isEmpty():
            break
        levels.append(front)
        if len(levels) > LEVELS_HELD:
            levels = [cut(reduce(DataFrame.union, levels))]
    else:
        raise RuntimeError(f"breadth-first levels did not end in {rounds} rounds")
    seen = reduce(DataFrame.union, levels)
    placed = roots.join(seen, roots.node == seen.ext_id).select("ext_id", "root", "depth")
    return assign(placed, ["root", "depth", "ext_id"])


def relabel(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """Edges on labels; both ends must be labelled."""
    src = labels.select(F.col("ext_id").alias("src"), F.col("label").alias("__s"))
    dst = labels.select(F.col("ext_id").alias("dst"), F.col("label").alias("__d"))
    return edges.join(src, "src").join(dst, "dst").select(F.col("__s").alias("src"), F.col("__d").alias("dst"), "w")
