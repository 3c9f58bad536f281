"""Cost and accuracy measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .model import GraphDb
from .operators import baselines, class_first
from .taxonomy import Taxonomy

METHODS: dict[str, Callable] = {
    "class_first": class_first.mine,
    "plain_class_first": baselines.plain,
    "uncut_class_first": baselines.uncut,
    "naive": baselines.naive,
    "level_join": baselines.level_join,
    "exact": baselines.exact,
}


def timed(method: str, db: GraphDb, tax: Taxonomy, eps: float, **options) -> tuple[DataFrame, dict]:
    """(patterns, measures) of one run: time, pattern count, isomorphism tests, index size and the rest of its statistics."""
    at = time.perf_counter()
    patterns, run = METHODS[method](db, tax, eps, **options)
    count = patterns.count()
    return patterns, run.values | {"method": method, "time_ms": round(1000 * (time.perf_counter() - at), 1), "pattern_count": count}


def average_ancestors(tax: Taxonomy) -> DataFrame:
    """(avg_ancestors): mean number of ancestors of a label, itself included."""
    return tax.closure().groupBy("label").count().agg(F.round(F.avg("count"), 6).alias("avg_ancestors"))


def generalisation_counts(labels: DataFrame, tax: Taxonomy) -> DataFrame:
    """labels (key, pos, label) -> (key, n_generalised): the product of the positions' numbers of ancestors."""
    n = tax.closure().groupBy("label").agg(F.count(F.lit(1)).alias("n"))
    return labels.join(F.broadcast(n), "label").groupBy("key").agg(F.aggregate(F.collect_list("n"), F.lit(1).cast("long"), lambda a, x: a * x).alias("n_generalised"))


def index_updates(occ: DataFrame, tax: Taxonomy) -> DataFrame:
    """(cid, updates): ancestors to be updated over all occurrences and positions of a class."""
    n = tax.closure().groupBy("label").agg(F.count(F.lit(1)).alias("n"))
    return occ.select("cid", F.explode("orig").alias("label")).join(F.broadcast(n), "label").groupBy("cid").agg(F.sum("n").alias("updates"))


def index_space(entry: DataFrame) -> DataFrame:
    """(cid, labels, occurrence_bits): labels over all positions, and the bits that their occurrence sets hold."""
    return entry.groupBy("cid").agg(F.count(F.lit(1)).alias("labels"), F.sum("n_occ").alias("occurrence_bits"))


def growth_shape(points: DataFrame) -> DataFrame:
    """points (series, x, t) -> slope and fit of a linear and of an exponential trend, and the better one."""
    fitted = points.where("t > 0").groupBy("series").agg(
        F.regr_slope("t", "x").alias("linear_slope"), F.regr_r2("t", "x").alias("linear_r2"),
        F.regr_slope(F.log("t"), F.col("x").cast("double")).alias("exponential_slope"), F.regr_r2(F.log("t"), F.col("x").cast("double")).alias("exponential_r2"),
    )
    return fitted.withColumn("shape", F.when(F.col("exponential_r2") > F.col("linear_r2"), "exponential").otherwise("linear"))


def conservation_rank(counts: DataFrame) -> DataFrame:
    """counts (cohort, pattern_count, ...) with rank: the cohort with most patterns is the most conserved."""
    return counts.withColumn("rank", F.rank().over(Window.orderBy(F.desc("pattern_count"))))  # a row per cohort


def exactness(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: precision and recall of a pattern set against another, by pattern and support."""
    a = found.select("pattern_id", "support_cnt").withColumn("f", F.lit(1))
    b = truth.select("pattern_id", "support_cnt").withColumn("t", F.lit(1))
    both = a.join(b, ["pattern_id", "support_cnt"], "full").agg(F.count("f").alias("found"), F.count("t").alias("true"), F.sum(F.coalesce(F.col("f") * F.col("t"), F.lit(0))).alias("common"))
    share = lambda n: F.when(F.col(n) > 0, F.col("common") / F.col(n)).otherwise(1.0)
    return both.select("found", "true", share("found").alias("precision"), share("true").alias("recall"))


def speed_up(rows: DataFrame, base: str) -> DataFrame:
    """rows (workload, param, method, time_ms) -> the base method's advantage over each other one."""
    mine = rows.where(F.col("method") == base).select("workload", "param", F.col("time_ms").alias("own"))
    return rows.where(F.col("method") != base).join(mine, ["workload", "param"]).select("workload", "param", "method", (F.col("time_ms") / F.col("own")).alias("speed_up"))
