from pyspark.sql import functions as F

from graphlattice.model import GraphDb
from graphlattice.operators import baselines, growth
from graphlattice.storage import cut
from graphlattice.taxonomy import Taxonomy


def _plan(frame) -> str:
    return frame._jdf.queryExecution().executedPlan().toString()


def test_vertices_and_half_edges_are_not_sent_through_the_driver(spark):
    """However small the files look: their rows are joined where they lie; what is sent holds codes or labels."""
    vertices = cut(spark.range(40).select((F.col("id") % 10).alias("graph_id"), F.floor(F.col("id") / 10).cast("int").alias("vid"), F.lit(1).alias("mine"), F.lit(1).alias("orig")))
    edges = vertices.where("vid > 0").select("graph_id", (F.col("vid") - 1).alias("src"), F.col("vid").alias("dst"), F.lit(0).alias("elabel"))
    half = growth.half_edges(vertices, edges, True)
    assert "SortMergeJoin" in _plan(half) and "BroadcastExchange" not in _plan(half)
    written, triples = growth.pruned(half, 1)
    level = growth.seeds(written, triples, growth.GrowthStats())
    assert _plan(growth.extensions(level, written)).count("SortMergeJoin") == 1


def test_level_join_is_whole(spark):
    tax = Taxonomy.of(spark, {"x": ["r"], "y": ["r"]})
    number = {n: k for k, n in tax.local().names.items()}
    vertices = spark.createDataFrame([(g, v, number["xy"[v % 2]]) for g in range(3) for v in range(4)], "graph_id long, vid int, label int")
    edges = spark.createDataFrame([(g, v, v + 1, 0) for g in range(3) for v in range(3)], "graph_id long, src int, dst int, elabel int")
    graphs = GraphDb(vertices, edges, True, 3)
    found = lambda f: {(r["code"], r["support_cnt"]) for r in f(graphs, tax, 1.0, 3)[0].collect()}
    assert found(baselines.level_join) == found(baselines.naive) != set()
