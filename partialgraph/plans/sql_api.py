"""The SQL face: answers and summaries of a graph as temporary views."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..operators.path import RouteQuery
from ..operators.queries import CliqueQuery, CommunityQuery, ComponentQuery, PageRankQuery, TriangleQuery
from .engine import Config, qualifying, submit

KINDS = {"clique": CliqueQuery, "community": CommunityQuery, "component": ComponentQuery, "pagerank": PageRankQuery, "route": RouteQuery, "triangle": TriangleQuery}


def register(graph, prefix: str) -> None:
    """Views <prefix>_edges, <prefix>_ag and <prefix>_labels."""
    for name in ("edges", "ag", "labels"):
        getattr(graph, name).createOrReplaceTempView(f"{prefix}_{name}")


def refine_query(graph, kind: str, goal: int, delta: int = 1, cfg: Config = Config(), prefix: str = "last", **options) -> DataFrame:
    """Answer a query and leave views <prefix>_answers and <prefix>_trace for further SQL."""
    query = KINDS[kind](goal=goal, delta=delta, **options)
    answer = submit(graph, query, cfg)
    found = qualifying(answer.results, query)
    found.createOrReplaceTempView(f"{prefix}_answers")
    answer.trace_frame().createOrReplaceTempView(f"{prefix}_trace")
    return found
