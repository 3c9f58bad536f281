import pytest
from pyspark.sql import functions as F

from graphlattice import taxonomy as module
from graphlattice.taxonomy import Taxonomy, most_general


def named(tax, frame):
    name = {r["label_id"]: r["name"] for r in tax.labels.collect()}
    return {(name[r["label"]], name[r["anc"]], r["dist"]) for r in frame.collect()}


@pytest.mark.parametrize("small", [True, False])
def test_closure_is_reflexive_and_takes_the_longest_path(spark, monkeypatch, small):
    if not small:
        monkeypatch.setattr(module, "SMALL_LINKS", 0)
    tax = Taxonomy.of(spark, {"d": ["b", "a"], "b": ["a"]})
    assert named(tax, tax.closure()) == {("d", "d", 0), ("b", "b", 0), ("a", "a", 0), ("d", "b", 1), ("b", "a", 1), ("d", "a", 2)}
    level = {r["label"]: r["level"] for r in tax.levels().collect()}
    short = {r["label"]: r["level"] for r in tax.levels("shortest").collect()}
    ids = {r["name"]: r["label_id"] for r in tax.labels.collect()}
    assert (level[ids["d"]], short[ids["d"]]) == (3, 2)


def test_validation(spark):
    Taxonomy.of(spark, {"b": ["a"]}).validate()
    with pytest.raises(ValueError, match="cycle"):
        Taxonomy.of(spark, {"a": ["b"], "b": ["a"]}).validate()
    twice = Taxonomy(spark.createDataFrame([(1, "a"), (1, "b")], "label_id int, name string"), spark.createDataFrame([], "child int, parent int"))
    with pytest.raises(ValueError, match="unique"):
        twice.validate()
    dangling = Taxonomy(spark.createDataFrame([(1, "a")], "label_id int, name string"), spark.createDataFrame([(1, 2)], "child int, parent int"))
    with pytest.raises(ValueError, match="unknown"):
        dangling.validate()


def test_chained_roots_get_one_artificial_parent(spark):
    tax = Taxonomy.of(spark, {"x": ["r1", "r2"], "y": ["r2", "r3"], "w": []})
    one = tax.unify_roots()
    assert one.labels.where("is_artificial").count() == 1
    assert one.roots_of().groupBy("label").count().where("count <> 1").count() == 0
    vertices = tax.labels.select(F.lit(1).alias("graph_id"), F.col("label_id").alias("vid"), F.col("label_id").alias("label"))
    assert most_general(vertices, one).select("root").distinct().count() == 2


def test_unknown_labels(spark):
    tax = Taxonomy.of(spark, {"b": ["a"]})
    vertices = spark.createDataFrame([(1, 0, 1), (1, 1, 99), (1, 2, None)], "graph_id long, vid int, label int")
    with pytest.raises(ValueError):
        tax.validate_over(vertices)
    assert tax.validate_over(vertices, "drop_vertex").count() == 1
