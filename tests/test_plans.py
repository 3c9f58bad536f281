"""What the physical plans of the hot paths must and must not hold."""

import __spark_entry__

from graphlattice.operators import growth, occindex
from graphlattice.plans import databases as db
from graphlattice.plans.sql import TRADE  # noqa: F401

SF = "/root/testdata/sf0.001"


def plan_of(frame) -> str:
    return frame._jdf.queryExecution().executedPlan().toString()


def _half(spark):
    graphs, tax = db.trade_star(spark, SF)
    vertices = graphs.vertices.selectExpr("graph_id", "vid", "label AS mine", "label AS orig")
    return growth.half_edges(vertices, graphs.edges, True), tax


def test_growth_stays_in_the_jvm_and_has_no_cross_join(spark):
    half, triples = growth.pruned(_half(spark)[0], 1)
    level = growth.seeds(half, triples, growth.GrowthStats())
    plan = plan_of(growth.extensions(level, half))
    assert "Cartesian" not in plan and "NestedLoop" not in plan and "Python" not in plan and "Pandas" not in plan
    assert "Generate" in plan


def test_index_counts_with_partial_aggregates(spark):
    half, tax = _half(spark)
    half, triples = growth.pruned(half, 1)
    level = growth.seeds(half, triples, growth.GrowthStats())
    plan = plan_of(occindex.entries(level.embeddings.select("cid", "graph_id", "vmap", "orig"), tax, 1))
    assert "partial_count" in plan and "Python" not in plan and "Cartesian" not in plan


def test_columns_are_pruned_at_the_scan(spark):
    graphs, _ = db.trade_star(spark, SF)
    plan = plan_of(graphs.vertices)
    assert "l_extendedprice" not in plan and "l_shipdate" not in plan


def test_entry_module(spark):
    names = __spark_entry__.queries()
    assert set(__spark_entry__.oracle_sql()) <= set(names)
    frame = __spark_entry__.entry(spark)
    assert frame.count() > 0 and "support_cnt" in frame.columns
