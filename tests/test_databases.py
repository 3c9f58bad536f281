"""Profiles and counts of the graph databases at scale 0.01, as recorded in FIXTURES.md."""

import pytest

from graphlattice.model import profile
from graphlattice.operators.class_first import Enhancements, mine
from graphlattice.plans import databases as db

SF = "/root/testdata/sf0.01"
EVERY = Enhancements(contract=False, start_lower=False)


@pytest.mark.parametrize(
    ("build", "eps", "frequent", "kept"),
    [
        (db.trade_star, 0.05, 67, 67),
        (db.customer_history, 0.5, 26, 26),
        (db.page_dom, 0.5, 95, 18),
        (db.dialogue_path, 0.2, 54, 21),
        (db.session_path, 0.1, 46, 40),
        (db.page_tag_chain, 0.5, 119, 22),
        (lambda s, f: db.nation_cohort(s, f, 2), 0.2, 166, 165),
    ],
)
def test_one_edge_counts(spark, build, eps, frequent, kept):
    graphs, tax = build(spark, SF)
    _, run = mine(graphs, tax, eps, EVERY, max_edges=1)
    assert (run.values["vectors"] - run.values["copies"], run.values["pattern_count"]) == (frequent, kept)
    assert mine(graphs, tax, eps, max_edges=1)[0].count() == kept


def test_two_edge_chains_of_dialogues(spark):
    graphs, tax = db.dialogue_path(spark, SF)
    assert mine(graphs, tax, 0.2, max_edges=2)[0].where("n_edges = 2").count() == 41


def test_page_profile(spark):
    row = profile(db.page_dom(spark, SF)[0]).first()
    assert (row["n_graphs"], round(row["avg_nodes"], 3), round(row["avg_edges"], 3)) == (250, 37.328, 36.328)


def test_generators(spark):
    tax = db.synthetic_taxonomy(spark, 60, 120, 5)
    tax.validate()
    assert tax.isa.count() == 120
    assert tax.levels().agg({"level": "max"}).first()[0] == 5
    graphs = db.synthetic_graphs(spark, 50, tax, 0.3, max_edges=20)
    assert graphs.edges.where("src >= dst").count() == 0
    assert graphs.edges.groupBy("graph_id").count().agg({"count": "max"}).first()[0] <= 20
    again = db.synthetic_graphs(spark, 50, tax, 0.3, max_edges=20)
    assert graphs.edges.exceptAll(again.edges).count() == 0
    assert db.level_sizes(1000, 5)[0] == 1 and sum(db.level_sizes(1000, 15)) == 1000 and len(db.level_sizes(25, 5)) == 5
    by_nodes = db.synthetic_graphs(spark, 50, tax, 0.1, max_nodes=12)
    assert by_nodes.vertices.groupBy("graph_id").count().agg({"count": "max"}).first()[0] <= 12
