from pyspark.sql import functions as F

from graphlattice import taxonomy
from graphlattice.taxonomy import Taxonomy


def test_groups_of_roots_are_whole_beyond_the_local_limit(spark, monkeypatch):
    parents = {f"c{k:02d}": [f"r{k:02d}", f"r{k + 1:02d}"] for k in range(6)} | {"x": ["s0", "s1"], "y": ["t"]}
    base = Taxonomy.of(spark, parents)
    monkeypatch.setattr(taxonomy, "SMALL_LINKS", 2)
    monkeypatch.setattr(taxonomy, "LOCAL_LINKS", 2)
    tax = Taxonomy(base.labels, base.isa).unify_roots()
    assert tax.labels.where("is_artificial").count() == 2
    per = tax.roots_of().groupBy("label").agg(F.count_distinct("root").alias("n"))
    assert per.where("n <> 1").count() == 0
