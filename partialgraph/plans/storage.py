"""A partitioned graph on shared storage: in-edges of each partition, cross edges apart.

Directories are keyed by (dst_part, is_inter), so a load names the files it reads, and the local
phase reads no cross edge.  Rows are sorted by (src_av, dst_av, src, dst): row-group statistics
then skip the blocks of other abstract edges.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.frames import scratch
from . import abstraction
from .partitions import Cut, summary, tag

#: Edges that one task sorts and writes; a partition with more is dealt out to several.
EDGES_PER_FILE = 8_000_000
SCHEMA = "src long, dst long, w long, src_part int, src_av long, dst_av long, dst_part int, is_inter boolean"


@dataclass(frozen=True)
class PartitionedGraph:
    spark: SparkSession
    path: str
    cut: Cut
    partitions: tuple  # (part, lo, hi, n_vertices, n_edges, n_inter, bytes, inter_bytes) rows, one a partition
    ag_rows: int
    between: tuple = ()  # (src_part, dst_part, edges)

    @property
    def edges(self) -> DataFrame:
        return self.spark.read.schema(SCHEMA).parquet(f"{self.path}/edges")

    @property
    def ag(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/ag")

    @property
    def labels(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/labels")

    @property
    def out_degree(self) -> DataFrame:
        """(src, degree) over the whole graph, from pre-processing."""
        return self.spark.read.parquet(f"{self.path}/degree")

    @property
    def matrix(self) -> dict[tuple[int, int], int]:
        """Edges from one partition to another, from the abstraction graph."""
        return {(s, d): n for s, d, n in self.between}

    @property
    def n_edges(self) -> int:
        return sum(r["n_edges"] for r in self.partitions)

    def load(self, parts, cross: bool = True) -> DataFrame:
        """Edges into the partitions, from within them; cross edges between them if asked for."""
        parts = sorted(parts)
        out = self.edges.where(F.col("dst_part").isin(parts))
        return out.where(F.col("src_part").isin(parts)) if cross else out.where("not is_inter")


def stored_bytes(edges: DataFrame) -> dict[int, tuple[int, int]]:
    """Bytes of the files of each partition: all, and those of cross edges."""
    files = edges.select("dst_part", "is_inter", F.col("_metadata.file_path").alias("path"), F.col("_metadata.file_size").alias("size")).distinct()
    sums = files.groupBy("dst_part").agg(F.sum("size").alias("all"), F.sum(F.when(F.col("is_inter"), F.col("size")).otherwise(0)).alias("inter"))
    return {r.dst_part: (r["all"], r.inter) for r in sums.collect()}


def write(edges: DataFrame, labels: DataFrame, cut: Cut, path: str | None = None) -> PartitionedGraph:
    """Partition labelled edges, build the abstraction graph, store both; one shuffle of the edges."""
    spark = edges.sparkSession
    path = path or scratch(spark, "graph")
    tagged = tag(edges, cut)
    rows = [r.asDict() for r in summary(tagged, cut).orderBy("part").collect()]
    salts = F.get(F.array(*[F.lit(-(-r["n_edges"] // EDGES_PER_FILE) or 1) for r in rows]), F.col("dst_part"))
    placed = tagged.withColumn("__salt", F.pmod(F.xxhash64("src"), salts)).repartition("dst_part", "__salt").sortWithinPartitions("src_av", "dst_av", "src", "dst")
    placed.drop("__salt").write.partitionBy("dst_part", "is_inter").parquet(f"{path}/edges")
    stored = spark.read.schema(SCHEMA).parquet(f"{path}/edges")
    abstraction.build(stored).write.parquet(f"{path}/ag")
    stored.groupBy("src").agg(F.count("*").alias("degree")).write.parquet(f"{path}/degree")
    labels.write.parquet(f"{path}/labels")
    sizes = stored_bytes(stored)
    for r in rows:
        r["bytes"], r["inter_bytes"] = sizes.get(r["part"], (0, 0))
    ag = spark.read.parquet(f"{path}/ag")
    between = tuple(sorted((r.src_part, r.dst_part, r.n) for r in ag.groupBy("src_part", "dst_part").agg(F.sum("n_edges").alias("n")).collect()))
    return PartitionedGraph(spark, path, cut, tuple(rows), ag.count(), between)


def remove(graph: PartitionedGraph) -> None:
    """Delete a graph's files."""
    spark = graph.spark
    path = spark._jvm.org.apache.hadoop.fs.Path(graph.path)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
