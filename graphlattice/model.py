"""Graph databases and result schemas."""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

VERTICES = "graph_id long, vid int, label int"
EDGES = "graph_id long, src int, dst int, elabel int"
PATTERNS = (
    "pattern_id string, class_id long, n_nodes int, n_edges int, edges array<struct<i:int,j:int,elabel:int,dir:int>>, "
    "labels array<string>, code string, support_cnt long, support double"
)


@dataclass
class GraphDb:
    """A set of labelled graphs.

    vertices: graph_id, vid, label; edges: graph_id, src, dst, elabel.  An undirected edge is stored once.
    n_graphs counts every graph, those without an edge too.  Edges may have ``lvl``, the least of several nested databases that
    has them.  paths (graph_id, labels): given where a graph is its labels in order (null: none), edges of label 0 join
    vertices up to ``window`` places apart, and their ``lvl`` is that distance.
    """

    vertices: DataFrame
    edges: DataFrame
    directed: bool
    n_graphs: int
    name: str = "db"
    stats: dict = field(default_factory=dict)
    paths: DataFrame | None = None
    window: int = 1

    def min_count(self, eps: float) -> int:
        if not 0 < eps <= 1:
            raise ValueError("the support threshold must lie in (0, 1]")
        return max(1, math.ceil(eps * self.n_graphs - 1e-9))


def clean_edges(edges: DataFrame, directed: bool) -> DataFrame:
    """Drop self-loops and collapse parallel edges of equal label."""
    edges = edges.where("src <> dst")
    if not directed:
        edges = edges.select("graph_id", F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "elabel")
    return edges.distinct()


def edge_faults(edges: DataFrame, directed: bool) -> DataFrame:
    """One row: self-loops, and parallel edges of equal label beyond the first of each, that ``clean_edges`` drops."""
    ends = ("src", "dst") if directed else (F.least("src", "dst"), F.greatest("src", "dst"))
    plain = edges.where("src <> dst").groupBy("graph_id", ends[0], ends[1], "elabel").agg(F.count(F.lit(1)).alias("n"))
    loops = edges.agg(F.count_if(F.col("src") == F.col("dst")).alias("self_loops"))
    return plain.agg(F.coalesce(F.sum(F.col("n") - 1), F.lit(0)).cast("long").alias("parallel_edges")).crossJoin(F.broadcast(loops))  # one row by one row


def profile(db: GraphDb) -> DataFrame:
    """One row: graphs, average vertices and edges, distinct labels, density as the mean of 2E/V^2 per graph."""
    v = db.vertices.groupBy("graph_id").agg(F.count(F.lit(1)).alias("v"))
    e = db.edges.groupBy("graph_id").agg(F.count(F.lit(1)).alias("e"))
    per = v.join(e, "graph_id", "left").select("v", F.coalesce("e", F.lit(0)).alias("e"))
    labels = db.vertices.agg(F.count_distinct("label").alias("distinct_labels"))
    return per.agg(
        F.count(F.lit(1)).alias("n_graphs"),
        F.round(F.avg("v"), 6).alias("avg_nodes"),
        F.round(F.avg("e"), 6).alias("avg_edges"),
        F.round(F.avg(2 * F.col("e") / (F.col("v") * F.col("v"))), 6).alias("avg_density"),
    ).crossJoin(F.broadcast(labels))  # one row by one row
