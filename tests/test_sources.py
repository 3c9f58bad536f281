from graphlattice.model import GraphDb
from graphlattice.sources import formats
from graphlattice.sources.tables import tables
from graphlattice.taxonomy import Taxonomy


def test_given_tables_have_the_needed_columns(spark):
    assert len(tables(spark, "/root/testdata/sf0.001")) == 14


def _db(spark):
    v = spark.createDataFrame([(1, 0, 5), (1, 1, 6), (2, 0, 5)], "graph_id long, vid int, label int")
    e = spark.createDataFrame([(1, 0, 1, 3)], "graph_id long, src int, dst int, elabel int")
    return GraphDb(v, e, True, 2)


def test_transactions_round_trip(spark, tmp_path):
    formats.write_transactions(_db(spark), str(tmp_path / "t"))
    back = formats.read_transactions(spark, str(tmp_path / "t"))
    assert back.n_graphs == 2
    assert sorted(map(tuple, back.vertices.collect())) == [(1, 0, 5), (1, 1, 6), (2, 0, 5)]
    assert list(map(tuple, back.edges.collect())) == [(1, 0, 1, 3)]


def test_edge_list_and_taxonomy(spark, tmp_path):
    db = _db(spark)
    for fmt in ("csv", "json", "parquet", "orc"):
        w = lambda df: df.write.option("header", True).format(fmt)  # noqa: B023, E731
        w(db.vertices).save(str(tmp_path / f"v{fmt}"))
        w(db.edges).save(str(tmp_path / f"e{fmt}"))
        back = formats.read_edge_list(spark, str(tmp_path / f"v{fmt}"), str(tmp_path / f"e{fmt}"), fmt)
        assert (back.n_graphs, back.edges.count()) == (2, 1)
    spark.createDataFrame([("b", "a", "is_a"), ("c", "a", "part_of"), ("d", "a", "sees")], "child string, parent string, rel string").write.option("header", True).csv(str(tmp_path / "tax"))
    assert sorted(r["name"] for r in formats.read_taxonomy(spark, str(tmp_path / "tax")).labels.collect()) == ["a", "b", "c"]


def test_bucketed_graphs_and_views(spark, tmp_path):
    spark.sql("DROP TABLE IF EXISTS lattice_graphs")
    formats.write_graphs(_db(spark), "lattice_graphs", 2)
    back = formats.read_graphs(spark, "lattice_graphs", True)
    assert sorted(map(tuple, back.vertices.collect())) == [(1, 0, 5), (1, 1, 6), (2, 0, 5)]
    assert list(map(tuple, back.edges.collect())) == [(1, 0, 1, 3)]
    spark.sql("DROP TABLE lattice_graphs")
    formats.register(spark, Taxonomy.of(spark, {"b": ["a"]}), _db(spark), spark.createDataFrame([(1,)], "n_edges int"))
    assert spark.sql("SELECT count(*) FROM tax_closure").first()[0] == 3


def test_blocks_without_ids_on_each_line(spark, tmp_path):
    (tmp_path / "b.txt").write_text("t # 7\nv 0 5\nv 1 6\ne 0 1 3\ne 1 0 3\nt # 8\nv 0 5\n")
    back = formats.read_blocks(spark, str(tmp_path / "b.txt"))
    assert back.n_graphs == 2
    assert sorted(map(tuple, back.vertices.collect())) == [(7, 0, 5), (7, 1, 6), (8, 0, 5)]
    assert list(map(tuple, back.edges.collect())) == [(7, 0, 1, 3)]


def test_large_taxonomies_are_numbered_without_the_driver(spark, tmp_path, monkeypatch):
    rows = [(f"c{i:03d}", f"c{i // 3:03d}", "is_a") for i in range(1, 200)]
    spark.createDataFrame(rows, "child string, parent string, rel string").write.option("header", True).csv(str(tmp_path / "tax"))
    small = formats.read_taxonomy(spark, str(tmp_path / "tax"))
    monkeypatch.setattr(formats, "SMALL_LINKS", 10)
    large = formats.read_taxonomy(spark, str(tmp_path / "tax"))
    by_name = lambda t: sorted((r["a"], r["b"]) for r in t.isa.join(t.labels.selectExpr("label_id AS child", "name AS a"), "child").join(t.labels.selectExpr("label_id AS parent", "name AS b"), "parent").collect())
    assert by_name(small) == by_name(large)
    assert sorted(r["label_id"] for r in large.labels.collect()) == list(range(1, 201))


def test_support_of_in_sql(spark):
    patterns = spark.createDataFrame([("[a | b] 0>1:0", 4), ("[a | a] 0>1:0", 9)], "code string, support_cnt long")
    formats.register(spark, Taxonomy.of(spark, {"b": ["a"]}), _db(spark), patterns)
    assert spark.sql("SELECT support_of('[a | a] 0>1:0') AS a, support_of('none') AS b").first() == (9, None)


def test_faulty_edges_and_unknown_labels(spark):
    from graphlattice.api import mine
    from graphlattice.model import edge_faults

    e = spark.createDataFrame([(1, 0, 1, 3), (1, 1, 0, 3), (1, 0, 1, 3), (1, 1, 1, 0)], "graph_id long, src int, dst int, elabel int")
    assert edge_faults(e, True).first().asDict() == {"parallel_edges": 1, "self_loops": 1}
    assert edge_faults(e, False).first().asDict() == {"parallel_edges": 2, "self_loops": 1}
    tax = Taxonomy.of(spark, {"b": ["a"]})
    v = spark.createDataFrame([(1, 0, 2), (1, 1, 77), (2, 0, 1), (2, 1, None)], "graph_id long, vid int, label int")
    e = spark.createDataFrame([(1, 0, 1, 0), (2, 0, 1, 0)], "graph_id long, src int, dst int, elabel int")
    patterns, _ = mine(GraphDb(v, e, True, 2), tax, 1.0, check="unknown_root")
    assert [(r["labels"], r["support_cnt"]) for r in patterns.collect()] == [(["a", "?"], 2)] or [sorted(r["labels"]) for r in patterns.collect()] == [["?", "a"]]
