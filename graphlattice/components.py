"""Connected components of an edge table, by contraction, without gathering edges anywhere."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .storage import cut


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, root) for every node of edges (a, b); nodes of one component, and no others, share a root.

    Each round every node adopts the neighbour (or itself) that comes first in a hash order drawn anew for
    the round, and the edges are renamed to the adopted nodes.  An edge from a node to the one it adopts
    survives as an edge between their adopted nodes, so components never fall apart; the random order makes
    a constant share of the nodes disappear each round, whatever the shape.  Aggregates are combined before
    the shuffle, and the joins are plain equi-joins, so a node with very many neighbours is no bottleneck.
    """
    edges = cut(edges.where("a <> b").select("a", "b").distinct(), "cc-edges")
    roots = cut(edges.select(F.col("a").alias("node")).union(edges.select("b")).distinct().select("node", F.col("node").alias("root")), "cc-roots")
    for round_no in range(max_rounds):
        if edges.isEmpty():
            return roots
        both = edges.union(edges.select("b", "a"))
        order = F.xxhash64(F.lit(round_no), F.col("b"))
        own = F.xxhash64(F.lit(round_no), F.col("a"))
        best = both.groupBy("a").agg(F.min(F.struct(order.alias("h"), F.col("b").alias("n"))).alias("m"))
        adopted = cut(best.select(F.col("a").alias("old"), F.least(F.col("m"), F.struct(own.alias("h"), F.col("a").alias("n")))["n"].alias("new")), "cc-adopted")
        left = adopted.select(F.col("old").alias("a"), F.col("new").alias("na"))
        right = adopted.select(F.col("old").alias("b"), F.col("new").alias("nb"))
        edges = cut(
            edges.join(left, "a").join(right, "b").where("na <> nb").select(F.least("na", "nb").alias("a"), F.greatest("na", "nb").alias("b")).distinct(),
            "cc-edges",
        )
        roots = cut(
            roots.join(adopted, roots["root"] == adopted["old"], "left").select("node", F.coalesce("new", "root").alias("root")),
            "cc-roots",
        )
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")
