"""User-facing functions: isomorphism tests, canonical codes, automorphisms, ancestor predicates and table functions."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import walkcode
from ..shipping import ship
from ..taxonomy import Taxonomy
from .html import elements_of

GRAPH = "struct<labels:array<int>,edges:array<struct<i:int,j:int,elabel:int,dir:int>>>"


def _graph(value) -> tuple:
    return tuple(value["labels"]), tuple((e["i"], e["j"], e["elabel"], e["dir"]) for e in value["edges"])


def _ancestors(tax: Taxonomy) -> dict[int, set[int]]:
    tax.local_parents()  # bounds the size
    return {r["label"]: set(r["a"]) for r in tax.closure().groupBy("label").agg(F.collect_list("anc").alias("a")).toLocalIterator()}


def gen_iso(tax: Taxonomy, edge_rule: str = "both"):
    """Column function (a, b) -> boolean: graph a generalises graph b.  For pattern-size graphs (type GRAPH)."""
    ship(tax.spark)
    held = tax.spark.sparkContext.broadcast(_ancestors(tax))

    @F.pandas_udf("boolean")
    def test(a: pd.DataFrame, b: pd.DataFrame) -> pd.Series:
        return pd.Series([walkcode.generalised_isomorphic(_graph(x), _graph(y), held.value, edge_rule) for x, y in zip(a.to_dict("records"), b.to_dict("records"), strict=True)])

    return test


def gen_sub_iso(tax: Taxonomy):
    """Column function (pattern, graph) -> boolean: some sub-graph of graph is generalised by pattern."""
    ship(tax.spark)
    held = tax.spark.sparkContext.broadcast(_ancestors(tax))

    @F.pandas_udf("boolean")
    def test(a: pd.DataFrame, b: pd.DataFrame) -> pd.Series:
        return pd.Series([walkcode.generalised_in(_graph(x), _graph(y), held.value) for x, y in zip(a.to_dict("records"), b.to_dict("records"), strict=True)])

    return test


def walk_code(spark: SparkSession):
    """Column function graph -> string: the canonical code of a pattern-size graph."""
    ship(spark)

    @F.pandas_udf("string")
    def code(g: pd.DataFrame) -> pd.Series:
        return pd.Series([repr(walkcode.smallest_code(*_graph(x))) for x in g.to_dict("records")])

    return code


def automorphisms(spark: SparkSession):
    """Column function graph -> array of permutations that keep it."""
    ship(spark)

    @F.pandas_udf("array<array<int>>")
    def perms(g: pd.DataFrame) -> pd.Series:
        return pd.Series([[list(p) for p in walkcode.automorphisms(walkcode.smallest_code(*_graph(x)))] for x in g.to_dict("records")])

    return perms


def is_a(column: Column, ancestor: str, tax: Taxonomy) -> Column:
    """Whether a label id is the named label or lies below it: an IN list that the optimiser can push down."""
    ids = tax.descendants().join(F.broadcast(tax.labels.where(F.col("name") == ancestor)), F.col("label") == F.col("label_id")).select("desc").limit(100_000).collect()
    return column.isin(sorted(r["desc"] for r in ids))


def names_under(tax: Taxonomy, ancestor: str) -> list[str]:
    below = tax.descendants().join(F.broadcast(tax.labels.where(F.col("name") == ancestor)), F.col("label") == F.col("label_id")).select("desc")
    return sorted(r["name"] for r in below.join(tax.labels, below["desc"] == tax.labels["label_id"]).select("name").limit(100_000).collect())


# -- predicates on PatternSet rows --------------------------------------------------------------------------


def contains_label(name: str) -> Column:
    return F.array_contains("labels", name)


def touches_subtree(tax: Taxonomy, ancestor: str) -> Column:
    return F.arrays_overlap("labels", F.array(*[F.lit(n) for n in names_under(tax, ancestor)]))


def max_edges(n: int) -> Column:
    return F.col("n_edges") <= n


def min_support(support: float) -> Column:
    return F.col("support") >= support


# -- table functions ------------------------------------------------------------------------------------------


def register_table_functions(spark: SparkSession, tax: Taxonomy) -> None:
    """SQL table functions ``generalisations(label)`` and ``html_elements(html)``."""
    ship(spark)
    rows = tax.closure().groupBy("label").agg(F.collect_list(F.struct("anc", "dist")).alias("a")).toLocalIterator()
    reach = {r["label"]: [(x["anc"], x["dist"]) for x in r["a"]] for r in rows}

    @F.udtf(returnType="ancestor int, distance int")
    class Generalisations:
        def eval(self, label: int) -> Iterator[tuple[int, int]]:
            yield from sorted(reach.get(label, ()))

    @F.udtf(returnType="vid int, parent int, tag string")
    class HtmlElements:
        def eval(self, html: str) -> Iterator[tuple[int, int, str]]:
            yield from elements_of(html)

    spark.udtf.register("generalisations", Generalisations)
    spark.udtf.register("html_elements", HtmlElements)


def generalised_patterns(labels: list[int], tax: Taxonomy) -> DataFrame:
    """Every generalisation of a label vector: the product of the positions' ancestors."""
    spark = tax.spark
    rows = spark.createDataFrame([(labels,)], "vec array<int>")
    for k in range(len(labels)):
        up = tax.closure().select(F.col("label").alias("o"), "anc")
        rows = rows.withColumn("o", F.element_at("vec", k + 1)).join(F.broadcast(up), "o").select(
            F.concat(F.slice("vec", 1, k), F.array("anc"), F.slice("vec", k + 2, len(labels))).alias("vec")
        )
    return rows
