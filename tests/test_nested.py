"""Nested databases: read once, mined once, and equal to mining each by itself."""

import duckdb
import pytest
from test_folded import PARENTS, some
from test_whole_tables import SF, by_sql

from graphlattice.model import GraphDb
from graphlattice.operators import fold
from graphlattice.operators.class_first import mine, mine_nested
from graphlattice.plans import databases as db
from graphlattice.plans import sql
from graphlattice.plans.catalogue import QUERIES
from graphlattice.taxonomy import Taxonomy


def shapes(patterns):
    return sorted((tuple(sorted(r["labels"])), r["n_edges"], r["support_cnt"]) for r in patterns.collect())


def test_windows_share_one_fold_and_one_growth(spark, monkeypatch):
    """The sweep reads its orders once; each window had read, folded and grown them by itself."""
    folds = []
    plain = fold.fold
    monkeypatch.setattr(fold, "fold", lambda *a: folds.append(a) or plain(*a))
    got = sorted(tuple(r) for r in QUERIES["density_sweep_basket"](spark, SF).collect())
    assert got == by_sql("density_sweep_basket")[1]
    assert len(folds) == 1


def test_each_window_equals_its_own_run(spark):
    """Patterns with their supports, not only their number, also of the paths' tables of vertices and edges."""
    wide, tax = db.basket_windows(spark, SF, 3)
    nested = [shapes(p) for p, _ in mine_nested(wide, tax, 0.1, [1, 2, 3], 1, small_class=0)]
    for w, got in zip((1, 2, 3), nested, strict=True):
        own, names = db.basket_chain(spark, SF, window=w)
        assert own.n_graphs == wide.n_graphs
        assert got == shapes(mine(own, names, 0.1, max_edges=1)[0])
    tables = GraphDb(wide.vertices, wide.edges, False, wide.n_graphs, stats=wide.stats)
    assert [shapes(p) for p, _ in mine_nested(tables, tax, 0.1, [1, 2, 3], 1)] == nested


@pytest.mark.parametrize(("directed", "folded"), [(True, False), (False, True)])
def test_levels_of_larger_patterns(spark, monkeypatch, directed, folded):
    """An occurrence is there from its highest edge on; with and without folding."""
    if not folded:
        monkeypatch.setattr(fold, "fold", lambda *a: None)
    tax = Taxonomy.of(spark, PARENTS)
    graphs = some(11, {n: x for x, n in tax.local().names.items()}, 10)
    v = spark.createDataFrame([(g, k, x) for g, (labels, _) in enumerate(graphs) for k, x in enumerate(labels)], "graph_id long, vid int, label int")
    e = spark.createDataFrame([(g, *x, 1 + (g + x[0] + x[1]) % 3) for g, (_, edges) in enumerate(graphs) for x in edges], "graph_id long, src int, dst int, elabel int, lvl int").distinct()
    nested = mine_nested(GraphDb(v, e, directed, len(graphs)), tax, 0.2, [1, 2, 3], 2)
    for k, (patterns, run) in zip((1, 2, 3), nested, strict=True):
        want = shapes(mine(GraphDb(v, e.where(f"lvl <= {k}").drop("lvl"), directed, len(graphs)), tax, 0.2, max_edges=2)[0])
        assert shapes(patterns) == want
        assert run.values["pattern_count"] == len(want)
    assert any(r[1] == 2 for r in want)


def test_odd_lines(spark, tmp_path):
    """Lines without an order, a part or a date, of unknown parts, and orders read from either end."""
    con = duckdb.connect()
    for t in ("part", "lineitem"):
        con.execute(f"CREATE TABLE {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    con.execute("UPDATE lineitem SET l_partkey = 1000000007 WHERE l_orderkey % 7 = 0 AND l_linenumber = 2")
    con.execute("UPDATE lineitem SET l_partkey = NULL WHERE l_orderkey % 5 = 0 AND l_linenumber = 1")
    con.execute("UPDATE lineitem SET l_orderkey = NULL WHERE l_orderkey % 11 = 0")
    con.execute("INSERT INTO lineitem SELECT l.* REPLACE (l_orderkey + 10000000 AS l_orderkey, DATE '2000-01-01' - CAST(epoch(l_shipdate) / 86400 AS INTEGER) AS l_shipdate, -l_linenumber AS l_linenumber) FROM lineitem l WHERE l_orderkey % 3 = 0")
    for t in ("part", "lineitem"):
        con.execute(f"COPY {t} TO '{tmp_path}/{t}.parquet' (FORMAT parquet)")
    wide, tax = db.basket_windows(spark, str(tmp_path), 3)
    names = {}
    for w, (patterns, _) in zip((1, 2, 3), mine_nested(wide, tax, 0.1, [1, 2, 3], 1), strict=True):
        names[w] = sorted((r["support_cnt"], *sorted(r["labels"])) for r in patterns.collect())
        rows = con.execute(sql.mined_1edge(sql.basket(window=w), 0.1, False)).fetchall()
        assert names[w] == sorted((n, *sorted(p.split(" - "))) for p, n in rows)
    assert names[1] != names[3]
