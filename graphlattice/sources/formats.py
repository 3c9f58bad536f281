"""Readers and writers for graphs, taxonomies, patterns and run statistics."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import EDGES, VERTICES, GraphDb, clean_edges
from ..storage import cut
from ..taxonomy import SMALL_LINKS, Taxonomy


def _load(spark: SparkSession, path: str, fmt: str, schema: str) -> DataFrame:
    reader = spark.read.schema(schema)
    return reader.option("header", True).csv(path) if fmt == "csv" else reader.format(fmt).load(path)


def read_edge_list(spark: SparkSession, vertices_path: str, edges_path: str, fmt: str = "csv", directed: bool = True) -> GraphDb:
    """Vertex file (graph_id, vid, label) and edge file (graph_id, src, dst, elabel) in csv, json, parquet or orc."""
    vertices = _load(spark, vertices_path, fmt, VERTICES)
    edges = clean_edges(_load(spark, edges_path, fmt, EDGES).fillna(0, ["elabel"]), directed)
    return GraphDb(vertices, edges, directed, vertices.select("graph_id").distinct().count(), "edge_list")


def read_transactions(spark: SparkSession, path: str, directed: bool = True) -> GraphDb:
    """Lines ``v <graph> <vid> <label>`` and ``e <graph> <src> <dst> <elabel>``.

    The graph id stands on every line, so that lines can be read by any task in any order; ``t`` lines and comments
    are ignored.
    """
    parts = spark.read.text(path).select(F.split(F.trim("value"), r"\s+").alias("p"))
    at = lambda k, kind: F.element_at("p", k).cast(kind)
    vertices = parts.where((F.element_at("p", 1) == "v") & (F.size("p") >= 4)).select(at(2, "long").alias("graph_id"), at(3, "int").alias("vid"), at(4, "int").alias("label"))
    edges = parts.where((F.element_at("p", 1) == "e") & (F.size("p") >= 4)).select(
        at(2, "long").alias("graph_id"), at(3, "int").alias("src"), at(4, "int").alias("dst"), F.coalesce(F.try_element_at("p", F.lit(5)).cast("int"), F.lit(0)).alias("elabel")
    )
    return GraphDb(vertices, clean_edges(edges, directed), directed, vertices.select("graph_id").distinct().count(), "transactions")


def read_blocks(spark: SparkSession, path: str, directed: bool = False) -> GraphDb:
    """Files in which a line ``t # <graph>`` begins each graph, followed by ``v <vid> <label>`` and ``e <src> <dst> <elabel>``.

    The reader cuts the files at the marks, so that graphs are read by any task, each as one record.
    """
    blocks = spark.read.option("lineSep", "t #").text(path).select(F.split("value", "\n").alias("lines"))
    blocks = blocks.select(F.trim(F.element_at("lines", 1)).try_cast("long").alias("graph_id"), "lines").where("graph_id is not null")
    parts = blocks.select("graph_id", F.explode("lines").alias("line")).select("graph_id", F.split(F.trim("line"), r"\s+").alias("p"))
    at = lambda k: F.element_at("p", k).cast("int")
    vertices = parts.where((F.element_at("p", 1) == "v") & (F.size("p") >= 3)).select("graph_id", at(2).alias("vid"), at(3).alias("label"))
    edges = parts.where((F.element_at("p", 1) == "e") & (F.size("p") >= 3)).select("graph_id", at(2).alias("src"), at(3).alias("dst"), F.coalesce(F.try_element_at("p", F.lit(4)).cast("int"), F.lit(0)).alias("elabel"))
    return GraphDb(vertices, clean_edges(edges, directed), directed, blocks.count(), "blocks")


def write_transactions(db: GraphDb, path: str) -> None:
    v = db.vertices.select(F.concat_ws(" ", F.lit("v"), "graph_id", "vid", "label").alias("value"))
    e = db.edges.select(F.concat_ws(" ", F.lit("e"), "graph_id", "src", "dst", "elabel").alias("value"))
    v.unionByName(e).write.mode("overwrite").text(path)


def read_taxonomy(spark: SparkSession, path: str, fmt: str = "csv", rels: tuple[str, ...] = ("is_a", "part_of")) -> Taxonomy:
    """Links (child, parent, rel) by name; links of other relations are ignored."""
    links = _load(spark, path, fmt, "child string, parent string, rel string").where(F.col("rel").isNull() | F.col("rel").isin(*rels))
    links = cut(links.select("child", "parent").distinct(), "taxonomy-links")
    if links.limit(SMALL_LINKS + 1).count() <= SMALL_LINKS:
        parents: dict[str, list[str]] = {}
        for r in links.collect():  # at most SMALL_LINKS
            parents.setdefault(r["child"], []).append(r["parent"])
        return Taxonomy.of(spark, parents)
    # a large taxonomy is numbered where it lies: names in order, by partitions of ranges
    names = links.select(F.col("child").alias("name")).union(links.select("parent")).distinct()
    labels = cut(names.repartitionByRange("name").sortWithinPartitions("name").withColumn("at", F.monotonically_increasing_id()), "taxonomy-names")
    part = (F.shiftright("at", 33)).cast("int")
    sizes = labels.groupBy(part.alias("part")).count().orderBy("part").collect()  # a row per partition
    first, starts = 1, []
    for r in sizes:
        starts.append((r["part"], first))
        first += r["count"]
    offset = F.broadcast(spark.createDataFrame(starts, "part int, first int"))
    row = F.col("at") - F.shiftleft(F.col("part").cast("long"), 33)
    labels = cut(labels.withColumn("part", part).join(offset, "part").select((F.col("first") + row).cast("int").alias("label_id"), "name"), "taxonomy-labels")
    a, b = labels.select(F.col("name").alias("child"), F.col("label_id").alias("c")), labels.select(F.col("name").alias("parent"), F.col("label_id").alias("p"))
    return Taxonomy(labels, links.join(a, "child").join(b, "parent").select(F.col("c").alias("child"), F.col("p").alias("parent")))


def nested(db: GraphDb) -> DataFrame:
    """One row per graph: graph_id, vertices array<struct<vid,label>>, adj array of each vertex's half-edges."""
    v = db.vertices.groupBy("graph_id").agg(F.array_sort(F.collect_list(F.struct("vid", "label"))).alias("vertices"))
    there = db.edges.select("graph_id", F.col("src").alias("vid"), F.struct("dst", "elabel", F.lit(1 if db.directed else 0).alias("dir")).alias("h"))
    back = db.edges.select("graph_id", F.col("dst").alias("vid"), F.struct(F.col("src").alias("dst"), "elabel", F.lit(2 if db.directed else 0).alias("dir")).alias("h"))
    adj = there.unionByName(back).groupBy("graph_id", "vid").agg(F.array_sort(F.collect_list("h")).alias("half")).groupBy("graph_id").agg(F.array_sort(F.collect_list(F.struct("vid", "half"))).alias("adj"))
    return v.join(adj, "graph_id", "left")


def write_graphs(db: GraphDb, table: str, buckets: int = 64) -> None:
    """The nested graphs as a bucketed table: later joins on graph_id need no shuffle of it."""
    nested(db).write.mode("overwrite").bucketBy(buckets, "graph_id").sortBy("graph_id").saveAsTable(table)


def read_graphs(spark: SparkSession, table: str, directed: bool) -> GraphDb:
    rows = spark.table(table)
    vertices = rows.select("graph_id", F.explode("vertices").alias("v")).select("graph_id", "v.vid", "v.label")
    edges = rows.select("graph_id", F.explode("adj").alias("a")).select("graph_id", F.col("a.vid").alias("src"), F.explode("a.half").alias("h"))
    # each edge stands in both ends' lists: keep the outgoing one, or the smaller end's
    edges = edges.where(F.col("h.dir") == 1 if directed else F.col("src") < F.col("h.dst")).select("graph_id", "src", F.col("h.dst").alias("dst"), F.col("h.elabel").alias("elabel"))
    return GraphDb(vertices, edges, directed, rows.count(), table)


def write_patterns(patterns: DataFrame, path: str, fmt: str = "parquet") -> None:
    """Partitioned by n_edges, so that readers of one size skip the rest."""
    patterns.write.mode("overwrite").partitionBy("n_edges").format(fmt).save(path)


def append_stats(stats: DataFrame, path: str) -> None:
    stats.write.mode("append").parquet(path)


def register(spark: SparkSession, tax: Taxonomy, db: GraphDb, patterns: DataFrame) -> None:
    """Temporary views tax_labels, tax_closure, graph_vertices, graph_edges and patterns, and the SQL function support_of(code)."""
    tax.labels.createOrReplaceTempView("tax_labels")
    tax.closure().createOrReplaceTempView("tax_closure")
    db.vertices.createOrReplaceTempView("graph_vertices")
    db.edges.createOrReplaceTempView("graph_edges")
    patterns.createOrReplaceTempView("patterns")
    if "code" in patterns.columns:
        spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION support_of(pattern STRING) RETURNS BIGINT RETURN (SELECT max(support_cnt) FROM patterns WHERE code = pattern)")
