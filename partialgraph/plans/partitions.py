"""Contiguous label partitions and the intervals (abstract vertices) within them.

Both are arithmetic on labels, so tagging an edge needs no join.
"""

from __future__ import annotations

from dataclasses import dataclass
from math import ceil

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.frames import div


def interval_length(graph_bytes: int, memory_bytes: int, ratio: float = 0.25) -> int:
    """Labels in an interval such that the abstraction graph takes about ``ratio`` of the memory."""
    return max(1, ceil(graph_bytes / (memory_bytes * ratio)))


@dataclass(frozen=True)
class Cut:
    """n labels in ``parts`` ranges: equal in vertices, or at given bounds (first labels of each)."""

    n: int
    parts: int
    interval: int
    bounds: tuple[int, ...] | None = None

    @staticmethod
    def even(n: int, parts: int, per_partition: int | None = None, interval: int | None = None) -> Cut:
        size = ceil(n / parts) if n else 1
        return Cut(n, parts, interval or max(1, ceil(size / (per_partition or 10))))

    def low(self, part: int) -> int:
        """First label of a partition."""
        return self.bounds[part] if self.bounds else (part * self.n + self.parts - 1) // self.parts + 1

    def high(self, part: int) -> int:
        return (self.low(part + 1) - 1) if part + 1 < self.parts else self.n

    @property
    def intervals(self) -> int:
        """Most intervals in a partition; interval numbers of partition p begin at p times this."""
        return max(1, max((ceil((self.high(p) - self.low(p) + 1) / self.interval) for p in range(self.parts)), default=1))

    def part(self, label: Column) -> Column:
        if self.bounds:
            marks = F.array(*[F.lit(b).cast("long") for b in self.bounds])
            return (F.size(F.filter(marks, lambda b: b <= label)) - 1).cast("int")
        return div((label - 1) * self.parts, max(1, self.n)).cast("int")

    def alpha(self, label: Column) -> Column:
        """Interval of a label; the last one of a partition may be shorter."""
        part = self.part(label)
        if self.bounds:
            low = F.get(F.array(*[F.lit(b).cast("long") for b in self.bounds]), part)
        else:
            low = div(part.cast("long") * self.n + (self.parts - 1), self.parts) + 1
        return part.cast("long") * self.intervals + div(label - low, self.interval)

    def part_sql(self, label: str) -> str:
        return f"(({label} - 1) * {self.parts} // {max(1, self.n)})::INT"

    def alpha_sql(self, label: str) -> str:
        p = f"(({label} - 1) * {self.parts} // {max(1, self.n)})"
        return f"({p} * {self.intervals} + ({label} - (({p} * {self.n} + {self.parts - 1}) // {self.parts} + 1)) // {self.interval})"


def edge_balanced(edges: DataFrame, n: int, parts: int, interval: int, chunks: int = 4096) -> Cut:
    """Bounds with near equal numbers of in-edges: partition j of m ends at the first label up to which j / m of them lead.

    Sums over at most ``chunks`` ranges of labels tell in which range each bound lies; these ranges, fewer than
    ``parts``, are divided by ``chunks`` again until single labels are left.  A label that fills several
    partitions ends them all, so there may be fewer.
    """
    width = 1
    while n > width * chunks:
        width *= chunks
    total, ends = None, dict.fromkeys(range(1, parts), (0, 0))  # range that holds the end of a partition, edges before that range
    while width:
        at = lambda w: div(F.col("dst") - 1, w)
        held = edges.where(at(width * chunks).isin(sorted({c for c, _ in ends.values()})))
        inner: dict[int, list] = {}
        for r in held.groupBy(at(width).alias("range")).agg(F.count("*").alias("m")).orderBy("range").collect():
            inner.setdefault(r["range"] // chunks, []).append(r)
        total = sum(r.m for r in inner.get(0, [])) if total is None else total
        for j, (outer, before) in ends.items():
            for r in inner.get(outer, []):
                ends[j] = (r["range"], before)
                before += r.m
                if before * parts >= total * j:
                    break
        width //= chunks
    bounds = sorted({1} | {min(n, c + 2) for c, _ in ends.values() if total})
    return Cut(n, len(bounds), interval, tuple(bounds))


def tag(edges: DataFrame, cut: Cut) -> DataFrame:
    """edges with partitions, intervals and whether they cross partitions."""
    out = edges.select("src", "dst", "w", cut.part(F.col("src")).alias("src_part"), cut.part(F.col("dst")).alias("dst_part"), cut.alpha(F.col("src")).alias("src_av"), cut.alpha(F.col("dst")).alias("dst_av"))
    return out.withColumn("is_inter", F.col("src_part") != F.col("dst_part"))


def summary(tagged: DataFrame, cut: Cut) -> DataFrame:
    """(part, lo, hi, n_vertices, n_edges, n_inter) of each partition, by its in-edges."""
    spark = tagged.sparkSession
    rows = [(p, cut.low(p), cut.high(p), cut.high(p) - cut.low(p) + 1) for p in range(cut.parts)]
    ranges = spark.createDataFrame(rows, "part int, lo long, hi long, n_vertices long")
    sums = tagged.groupBy(F.col("dst_part").alias("part")).agg(F.count("*").alias("n_edges"), F.count_if("is_inter").alias("n_inter"))
    return ranges.join(sums, "part", "left").na.fill(0)
