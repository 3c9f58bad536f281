"""Occurrence index: per class and position, the taxonomy labels met there and how often.

``entries`` counts, for every position of every class, the occurrences and graphs under each label (a label
stands for itself and all its descendants).  ``links`` gives the sub-taxonomy of each position, optionally
contracted: a label whose occurrence set equals a child's is left out and all its children hang on its parents.
Since a child's set is part of the label's, equal counts mean equal sets.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..shipping import ship
from ..taxonomy import Taxonomy, sendable

ENTRY = "cid int, pos int, label int, n_occ long, n_graphs long"


def weighted(occ: DataFrame) -> DataFrame:
    """occ with w, the number of graphs that a graph stands for; 1 where it is not given."""
    return occ if "w" in occ.columns else occ.withColumn("w", F.lit(1).cast("long"))


def entries(occ: DataFrame, tax: Taxonomy, m: int, cut_infrequent: bool = True) -> DataFrame:
    """(cid, pos, label, n_occ, n_graphs) for the labels covered at a position.

    With ``cut_infrequent`` labels met there in fewer than m graphs are left out; the occurrences stay, as the
    labels above still need them.
    """
    closure = tax.closure().select(F.col("label").alias("o"), "anc")
    placed = weighted(occ).select("cid", "graph_id", "w", F.posexplode("orig").alias("pos", "o"))
    # one row per graph first: graphs and occurrences are then counted without a second pass over occurrences
    per_graph = placed.groupBy("cid", "pos", "graph_id", "w", "o").agg(F.count(F.lit(1)).alias("k"))
    up = per_graph.join(sendable(tax, closure), "o")
    counted = up.groupBy("cid", "pos", F.col("anc").alias("label"), "graph_id", "w").agg(F.sum("k").alias("k"))
    counted = counted.groupBy("cid", "pos", "label").agg(F.sum("k").alias("n_occ"), F.sum("w").alias("n_graphs"))
    return counted.where(F.col("n_graphs") >= m) if cut_infrequent else counted


def position_links(n_occ: dict[int, int], parents: dict[int, list[int]], top: bool = True, rest: bool = True) -> tuple[list[tuple[int, int, bool]], set[int]]:
    """((label, child, first) links, left-out labels) of one position's sub-taxonomy.

    Labels with the occurrences of a child are left out: with ``top`` those without a parent here (the class label, whose
    start is so lowered), with ``rest`` all others.
    """
    children: dict[int, set[int]] = {x: set() for x in n_occ}
    for x in n_occ:
        for p in parents.get(x, ()):
            if p in n_occ:
                children[p].add(x)
    roots = {x for x in n_occ if not any(p in n_occ for p in parents.get(x, ()))}
    gone = {x for x, cs in children.items() if (top if x in roots else rest) and any(n_occ[c] == n_occ[x] for c in cs)}
    seen: dict[int, set[int]] = {}

    def standing(x: int) -> set[int]:
        """The nearest labels below x that stay."""
        if x not in seen:
            out: set[int] = set()
            for c in children[x]:
                out |= standing(c) if c in gone else {c}
            seen[x] = out
        return seen[x]

    pairs = [(x, c) for x in n_occ if x not in gone or x in roots for c in standing(x)]
    first: dict[int, int] = {}
    for x, c in pairs:
        first[c] = min(first.get(c, x), x)
    return [(x, c, first[c] == x) for x, c in pairs], gone


def covered(occ: DataFrame, tax: Taxonomy) -> DataFrame:
    """(cid, pos, label): the labels that a position covers, that is those met there in some occurrence or standing above one."""
    placed = occ.select("cid", F.posexplode("orig").alias("pos", "o")).distinct()
    closure = tax.closure().select(F.col("label").alias("o"), F.col("anc").alias("label"))
    return placed.join(sendable(tax, closure), "o").select("cid", "pos", "label").distinct()


def links(entry: DataFrame, tax: Taxonomy, top: bool = True, rest: bool = True) -> DataFrame:
    """(cid, pos, label, child, first, suppressed): the links of each position's sub-taxonomy.

    ``first`` marks the child's smallest parent, the only one that may create it; ``suppressed`` marks labels that
    contraction has left out (only a root can still stand as ``label``).
    """
    ship(entry.sparkSession)
    held = entry.sparkSession.sparkContext.broadcast(tax.local_parents())

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        cid, pos = int(frame["cid"].iloc[0]), int(frame["pos"].iloc[0])
        pairs, gone = position_links(dict(zip(frame["label"].tolist(), frame["n_occ"].tolist(), strict=True)), held.value, top, rest)
        out = [(cid, pos, x, c, f, x in gone) for x, c, f in pairs]
        out += [(cid, pos, x, -1, False, True) for x in gone]  # facts only: no child
        return pd.DataFrame(out, columns=["cid", "pos", "label", "child", "first", "suppressed"])

    # a group is one position's labels, at most the taxonomy
    return entry.groupBy("cid", "pos").applyInPandas(run, "cid int, pos int, label int, child int, first boolean, suppressed boolean")


def bitmaps(occ: DataFrame, tax: Taxonomy) -> DataFrame:
    """(cid, pos, label, bucket, bitmap): occurrence sets as Spark bitmaps, for exchange with other engines.

    Occurrences of a class are numbered from 1 in (graph, placement) order inside shards of the graph id.
    """
    from pyspark.sql import Window

    shard = F.pmod(F.xxhash64("graph_id"), F.lit(64)).cast("int")
    order = Window.partitionBy("cid", "shard").orderBy("graph_id", "vmap")
    numbered = occ.withColumn("shard", shard).withColumn("occ_id", F.row_number().over(order).cast("long"))
    closure = tax.closure().select(F.col("label").alias("o"), "anc")
    up = numbered.select("cid", "shard", "occ_id", F.posexplode("orig").alias("pos", "o")).join(closure, "o")
    return up.groupBy("cid", "pos", F.col("anc").alias("label"), "shard", F.bitmap_bucket_number("occ_id").alias("bucket")).agg(
        F.bitmap_construct_agg(F.bitmap_bit_position("occ_id")).alias("bitmap")
    )
