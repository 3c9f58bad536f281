"""Queries over whole tables: every order and every customer counts, checked against their SQL."""

import duckdb
import pytest

from graphlattice.operators.class_first import mine
from graphlattice.plans import catalogue, sql
from graphlattice.plans import databases as db
from graphlattice.plans.catalogue import QUERIES, SQL

SF = "/root/testdata/sf0.001"


def by_sql(name):
    con = duckdb.connect()
    for t in ("nation", "customer", "supplier", "part", "orders", "lineitem"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    got = con.execute(SQL[name])
    columns = [d[0] for d in got.description]
    return columns, sorted(got.fetchall(), key=repr)


@pytest.mark.parametrize("name", ["mined_1edge_basket", "density_sweep_basket", "customer_basket", "cohort_conservation", "mined_2edge_cohorts", "hidden_overgeneral_cohorts"])
def test_equals_sql(spark, name):
    columns, want = by_sql(name)
    assert sorted((tuple(r[c] for c in columns) for r in QUERIES[name](spark, SF).collect()), key=repr) == want


def test_every_order_counts(spark):
    support = {r["pattern"]: r["support_cnt"] for r in QUERIES["mined_1edge_basket"](spark, SF).collect()}
    orders = spark.read.parquet(f"{SF}/lineitem.parquet").groupBy("l_orderkey").count()
    assert max(support.values()) == orders.where("count > 1").count()  # all items lie under one root


@pytest.mark.parametrize("name", ["TS25", "ED06", "D1000"])
def test_generated_sets_equal_sql(spark, name):
    """The generators, and every pattern of every size, against SQL that shares only the arithmetic."""
    con = duckdb.connect()
    want = con.execute(sql.undirected_counts(catalogue._set_sql(name), 0.2)).fetchall()
    graphs, tax = db.published_set(spark, name)
    tax.validate()
    found = mine(graphs, tax, 0.2)[0].groupBy("n_edges").count().collect()
    assert sorted(map(tuple, found)) == sorted(want)
    v = con.execute(f"WITH RECURSIVE {catalogue._set_sql(name)} SELECT g, vid, l FROM vert").fetchall()
    named = graphs.vertices.join(tax.labels, graphs.vertices["label"] == tax.labels["label_id"])
    assert sorted(v) == sorted((r["graph_id"], r["vid"], r["name"]) for r in named.select("graph_id", "vid", "name").collect())
