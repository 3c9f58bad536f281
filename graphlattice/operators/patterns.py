"""Operators on given patterns: support, classes, the pattern predicate, over-generality."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import GraphDb
from ..storage import cut
from ..taxonomy import Taxonomy, sendable
from . import growth
from .walkcode import edges_of, labels_of, smallest_code


def code_of(labels: list[int], edges: list[tuple[int, int, int, int]]) -> tuple:
    """Canonical code of a pattern given by labels and edges (i, j, elabel, dir); dir 1 points i -> j, 0 has no direction."""
    return smallest_code(tuple(labels), tuple(edges))


def is_connected(labels: list[int], edges: list[tuple]) -> bool:
    reach, todo = {0}, [0]
    while todo:
        x = todo.pop()
        for i, j, *_ in edges:
            for a, b in ((i, j), (j, i)):
                if a == x and b not in reach:
                    reach.add(b)
                    todo.append(b)
    return len(reach) == len(labels)


def embeddings(db: GraphDb, tax: Taxonomy, codes: dict[int, tuple]) -> DataFrame:
    """(cid, graph_id, vmap): every placement of the given patterns, labels standing for all that lies below them.

    All patterns are matched together, one join with the half-edges per step of the longest code.
    """
    spark = db.vertices.sparkSession
    vertices = db.vertices.select("graph_id", "vid", F.col("label").alias("mine"), F.col("label").alias("orig"))
    half = cut(growth.half_edges(vertices, db.edges, db.directed), "half-edges")
    below = sendable(tax, tax.closure().select(F.col("label").alias("o"), F.col("anc").alias("want")))
    steps = [(cid, k, len(c), i, j, j > i and j == max(max(s[:2]) for s in c[:k]) + 1 if k else True, e[0], e[1], li, lj) for cid, c in codes.items() for k, (i, j, li, e, lj) in enumerate(c)]
    table = spark.createDataFrame(steps, "cid int, k int, size int, i int, j int, fresh boolean, dir int, elabel int, li int, lj int")
    first = F.broadcast(table.where("k = 0").select("cid", "size", "dir", "elabel", "li", "lj"))
    level = half.join(first, ["dir", "elabel"])
    level = level.join(below.withColumnRenamed("o", "vlabel").withColumnRenamed("want", "li"), ["vlabel", "li"]).join(below.withColumnRenamed("o", "dlabel").withColumnRenamed("want", "lj"), ["dlabel", "lj"])
    level = cut(level.select("cid", "size", "graph_id", F.array("vid", "dst").alias("vmap"), F.array("eid").alias("eids")), "matches")
    done = level.where("size = 1")
    for k in range(1, max(map(len, codes.values()), default=1)):
        now = F.broadcast(table.where(F.col("k") == k).select("cid", "i", "j", "fresh", "dir", "elabel", "lj"))
        at = level.join(now, "cid").withColumn("vid", F.element_at("vmap", F.col("i") + 1))
        met = at.join(half.select("graph_id", "vid", "dir", "elabel", "eid", "dst", "dlabel"), ["graph_id", "vid", "dir", "elabel"]).where(~F.array_contains("eids", F.col("eid")))
        met = met.where(F.when(F.col("fresh"), ~F.array_contains("vmap", F.col("dst"))).otherwise(F.try_element_at("vmap", F.col("j") + 1) == F.col("dst")))
        met = met.join(below.withColumnRenamed("o", "dlabel").withColumnRenamed("want", "lj"), ["dlabel", "lj"])
        vmap = F.when(F.col("fresh"), F.array_append("vmap", F.col("dst"))).otherwise(F.col("vmap"))
        level = cut(met.select("cid", "size", "graph_id", vmap.alias("vmap"), F.array_append("eids", F.col("eid")).alias("eids")), "matches")
        done = done.unionByName(level.where(F.col("size") == k + 1))
    return done.select("cid", "graph_id", "vmap")


def support(db: GraphDb, tax: Taxonomy, codes: dict[int, tuple]) -> DataFrame:
    """(cid, support_cnt, support): graphs, not placements, over all graphs of the database; 0 where none matches."""
    asked = db.vertices.sparkSession.createDataFrame([(c,) for c in codes], "cid int")
    counted = embeddings(db, tax, codes).select("cid", "graph_id").distinct().groupBy("cid").agg(F.count(F.lit(1)).alias("support_cnt"))
    out = asked.join(counted, "cid", "left").withColumn("support_cnt", F.coalesce("support_cnt", F.lit(0)))
    return out.withColumn("support", F.round(F.col("support_cnt") / F.lit(float(max(1, db.n_graphs))), 6))


def is_pattern(db: GraphDb, tax: Taxonomy, eps: float, labels: list[int], edges: list[tuple]) -> bool:
    """Connected, with an edge, and frequent."""
    if not edges or not is_connected(labels, edges):
        return False
    return support(db, tax, {0: code_of(labels, edges)}).first()["support_cnt"] >= db.min_count(eps)


def class_of(code: tuple, tax: Taxonomy) -> tuple:
    """Canonical code on most general labels: equal for exactly the patterns of one class."""
    local = tax.unify_roots().local()
    if local is None:
        raise ValueError("classes of single patterns are told over taxonomies with a local copy")
    tops = {x: next(a for a in above if not local.parents.get(a)) for x, above in local.reach().items()}
    return smallest_code(tuple(tops[x] for x in labels_of(code)), tuple(edges_of(code)))


def same_class(a: tuple, b: tuple, tax: Taxonomy) -> bool:
    return class_of(a, tax) == class_of(b, tax)


def overgeneral(patterns: DataFrame, tax: Taxonomy, edge_rule: str = "both") -> DataFrame:
    """Rows of a PatternSet that another row, more special and of equal support, makes redundant.

    'both' compares patterns of one skeleton; 'one_way' is the literal definition, under which a more special pattern of
    as many nodes may have further edges.  Candidates meet on support and number of nodes only.
    """
    from ..functions.udfs import gen_iso

    ids = sendable(tax, tax.labels.select("name", "label_id"))
    flat = patterns.select("pattern_id", "support_cnt", "n_nodes", "n_edges", "edges", F.posexplode("labels").alias("pos", "name")).join(ids, "name")
    graphs = flat.groupBy("pattern_id", "support_cnt", "n_nodes", "n_edges", "edges").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "label_id"))), lambda x: x["label_id"]).alias("labels"))
    shown = graphs.select("pattern_id", "support_cnt", "n_nodes", "n_edges", F.struct("labels", "edges").alias("g"))
    a, b = shown.alias("a"), shown.alias("b")
    size = F.col("a.n_edges") == F.col("b.n_edges") if edge_rule == "both" else F.col("a.n_edges") <= F.col("b.n_edges")
    met = a.join(b, (F.col("a.support_cnt") == F.col("b.support_cnt")) & (F.col("a.n_nodes") == F.col("b.n_nodes"))).where(size & (F.col("a.pattern_id") != F.col("b.pattern_id")))
    hit = met.where(gen_iso(tax, edge_rule)(F.col("a.g"), F.col("b.g"))).select(F.col("a.pattern_id").alias("pattern_id")).distinct()
    return patterns.join(hit, "pattern_id", "left_semi")
