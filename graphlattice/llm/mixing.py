"""Mixing sources to target weights, with DataFrame functions only.

A source's target is the share of a word budget that its weight gives it, never more than
``max_repeat`` times what it has; what a capped source leaves is shared anew by weight.  The
repetition rate of a source is target / size.  Every document is taken floor(rate) times, plus one
copy with probability equal to the fraction.

The extra copy is a draw of its own for every document: a 52-bit number hashed from the seed and the id (or the text,
where the id is null) lies below the fraction or not.  Draws do not depend on each other or on how the table is cut, and
repeat on every rerun; a source's taken words differ from its target as a sum of independent draws does.

Defined results: a null text has size 0 and is taken at the source's rate like any other; null
sources form one source, ordered last; repeated rows are mixed as separate rows; an empty table
gives an empty table; columns of the input other than the four named ones pass through untouched.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .shared import cut, free_name, word_count

#: Weights dealt to the sources in code-point order, repeating.
WEIGHTS = (3, 1, 2)
BUDGET = 1.5
MAX_REPEAT = 2
#: Sources whose targets are sent to all tasks; with more, targets are joined by a shuffle.
BROADCAST_SOURCES = 100_000


def source_targets(sizes: DataFrame, weights=WEIGHTS, budget: float = BUDGET, max_repeat: int = MAX_REPEAT) -> DataFrame:
    """(source, source_size, target) from (source, source_size).

    Sharing a budget by weight under caps has the closed form target = min(cap, level * weight); the
    level follows from running sums over the sources ordered by cap / weight.  One row per source
    enters the windows, whatever the number of documents.
    """
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.pmod(F.row_number().over(by_name) - 1, F.lit(len(weights))) + 1).cast("int"))
    ranked = sizes.withColumn("w", weight).withColumn("cap", F.col("source_size") * F.lit(float(max_repeat)))
    everything = Window.partitionBy()
    before = Window.orderBy(F.col("cap") / F.col("w"), F.col("source").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, -1)
    ranked = (
        ranked.withColumn("total", F.sum("source_size").over(everything) * F.lit(budget))
        .withColumn("all_w", F.sum("w").over(everything))
        .withColumn("cap_before", F.coalesce(F.sum("cap").over(before), F.lit(0.0)))
        .withColumn("w_before", F.coalesce(F.sum("w").over(before), F.lit(0.0)))
        .withColumn("level", (F.col("total") - F.col("cap_before")) / (F.col("all_w") - F.col("w_before")))
        # levels rise while sources before them are capped and fall afterwards: the highest is the common one
        .withColumn("water", F.max("level").over(everything))
    )
    target = F.least(F.col("cap"), F.col("water") * F.col("w"))
    return ranked.select("source", F.col("source_size").cast("long"), target.alias("target"))


def plan_mix(docs: DataFrame, weights=WEIGHTS, budget: float = BUDGET, max_repeat: int = MAX_REPEAT, seed: str = "mix") -> DataFrame:
    """Per row of docs: doc_id, source, size, source_size, target, rate, copies, taken.

    Only the id, the source and the size of a document are shuffled, never its text.
    """
    known = F.coalesce(F.col("doc_id").cast("string"), F.concat(F.lit("text:"), F.md5(F.coalesce(F.col("text"), F.lit("")).cast("binary"))))
    # an evenly spread 52-bit number of the id
    draw = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), known)), 1, 13), 16, 10).cast("long") / F.lit(float(2**52))
    slim = cut(docs.select("doc_id", "source", word_count(F.col("text")).alias("size"), draw.alias("draw")), "mix-sizes")
    targets = cut(source_targets(slim.groupBy("source").agg(F.sum("size").alias("source_size")), weights, budget, max_repeat).withColumnRenamed("source", "t_source"), "mix-targets")
    few = targets.limit(BROADCAST_SOURCES + 1).count() <= BROADCAST_SOURCES
    rated = slim.join(F.broadcast(targets) if few else targets, F.col("source").eqNullSafe(F.col("t_source"))).withColumn(
        "rate", F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    )
    extra = F.when(F.col("draw") < F.col("rate") - F.floor("rate"), 1).otherwise(0)
    return (
        rated.withColumn("copies", (F.floor("rate") + extra).cast("long"))
        .withColumn("taken", F.col("size") * F.col("copies"))
        .select("doc_id", "source", "size", "source_size", "target", "rate", "copies", "taken")
    )


def mix(docs: DataFrame, **options) -> DataFrame:
    """docs with every row repeated as often as the mix takes it; same columns.

    Rows are matched to the plan by id.  Rows that share an id, or have none, take the number of copies
    of the first of them in the plan.
    """
    copies, key = free_name(docs, "mix_copies"), free_name(docs, "mix_key")
    plan = plan_mix(docs, **options).groupBy("doc_id").agg(F.max("copies").alias(copies)).withColumnRenamed("doc_id", key)
    joined = docs.join(plan, docs["doc_id"].eqNullSafe(plan[key])).where(F.col(copies) > 0)
    again = free_name(docs, "mix_again")
    return joined.withColumn(again, F.explode(F.sequence(F.lit(1), F.col(copies).cast("int")))).select(*[joined[c] for c in docs.columns])
