"""The abstraction graph: which intervals are joined by edges, with counts and weights.

Only ``build`` makes one, from the edges themselves, so an absent abstract edge proves that no
edge exists.  It rolls up exactly to coarser intervals: counts add, extremes combine.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.frames import div
from .partitions import Cut

KEY = ["src_av", "dst_av", "src_part", "dst_part"]
BROADCAST_ROWS = 2_000_000


def build(tagged: DataFrame) -> DataFrame:
    return tagged.groupBy(KEY).agg(F.count("*").alias("n_edges"), F.min("w").alias("w_min"), F.max("w").alias("w_max"))


def roll_up(ag: DataFrame, cut: Cut, factor: int) -> DataFrame:
    """The abstraction graph of intervals ``factor`` times as long, without reading an edge."""
    own = lambda av, part: F.col(part).cast("long") * cut.intervals + div(F.col(av) - F.col(part) * cut.intervals, factor)
    coarse = ag.withColumns({"src_av": own("src_av", "src_part"), "dst_av": own("dst_av", "dst_part")})
    return coarse.groupBy(KEY).agg(F.sum("n_edges").alias("n_edges"), F.min("w_min").alias("w_min"), F.max("w_max").alias("w_max"))


def small(ag: DataFrame, rows: int) -> DataFrame:
    """Marked for broadcast only where its counted rows are within the bound."""
    return F.broadcast(ag) if rows <= BROADCAST_ROWS else ag


def feasible(pairs: DataFrame, ag: DataFrame, cut: Cut, possible: bool = True) -> DataFrame:
    """Pairs (u, v) that may (or, by the abstraction, cannot) be joined by an edge u -> v."""
    marked = pairs.withColumns({"__a": cut.alpha(F.col("u")), "__b": cut.alpha(F.col("v"))})
    keys = ag.select(F.col("src_av").alias("__a"), F.col("dst_av").alias("__b"))
    return marked.join(keys, ["__a", "__b"], "left_semi" if possible else "left_anti").drop("__a", "__b")


def concretize(edges: DataFrame, selected: DataFrame) -> DataFrame:
    """The edges that the selected abstract edges (src_av, dst_av) stand for."""
    return edges.join(selected.select("src_av", "dst_av").distinct(), ["src_av", "dst_av"], "left_semi")


def unsound(ag: DataFrame, tagged: DataFrame) -> DataFrame:
    """Edges without an abstract edge; a graph built by ``build`` has none."""
    return tagged.join(ag.select("src_av", "dst_av"), ["src_av", "dst_av"], "left_anti")


def advise(edges_sample: DataFrame, cut: Cut, fraction: float) -> dict[str, float]:
    """Expected abstract edges and density at a granularity, from a sample of the edges."""
    seen = build(edges_sample).count()
    cells = (cut.parts * cut.intervals) ** 2
    return {"intervals": cut.parts * cut.intervals, "seen": seen, "density_at_least": seen / cells, "edges_about": min(cells, seen / fraction)}
