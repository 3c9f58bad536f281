"""Graph databases over the given tables, each with its taxonomy.

Builders only declare DataFrames; vertex numbers are dense per graph, and windows are per graph (an order, a
customer, a session), whose size is bounded by the data model.
"""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.html import elements_of
from ..model import GraphDb, clean_edges
from ..shipping import ship
from ..sources.tables import read
from ..storage import cut
from ..taxonomy import Local, Taxonomy

Built = tuple[GraphDb, Taxonomy]


def _by_name(df: DataFrame, tax: Taxonomy, name: str = "name") -> DataFrame:
    """df with ``label``, the id of the label named in a column."""
    return df.join(F.broadcast(tax.labels.select(F.col("name").alias(name), F.col("label_id").alias("label"))), name)


def _graphs(vertices: DataFrame, edges: DataFrame, directed: bool, name: str) -> GraphDb:
    """The database, with the number of its graphs and the vertices of the largest, counted in one pass."""
    n, largest = vertices.groupBy("graph_id").agg(F.count(F.lit(1)).alias("n")).agg(F.count(F.lit(1)), F.coalesce(F.max("n"), F.lit(0))).first()
    return GraphDb(vertices, edges, directed, n, name, {"largest": largest})


def _path(rows: DataFrame, order: list[str], tax: Taxonomy, graph: str = "graph_id", name: str = "name", directed: bool = True, db_name: str = "path") -> GraphDb:
    """A graph per value of ``graph`` whose vertices, in order, follow one another."""
    by = Window.partitionBy(graph).orderBy(*order)
    placed = _by_name(rows.withColumn("vid", (F.row_number().over(by) - 1).cast("int")), tax, name)
    vertices = placed.select(F.col(graph).alias("graph_id"), "vid", "label")
    edges = vertices.where("vid > 0").select("graph_id", (F.col("vid") - 1).cast("int").alias("src"), F.col("vid").alias("dst"), F.lit(0).alias("elabel"))
    return _graphs(vertices, edges, directed, db_name)


def nation_taxonomy(spark: SparkSession, folder: str) -> Taxonomy:
    """nation -> region -> world."""
    n = read(spark, folder, "nation").select("n_nationkey", "n_regionkey").collect()  # 25 rows
    parents = {f"N{r['n_nationkey']}": [f"R{r['n_regionkey']}"] for r in n}
    parents |= {f"R{r['n_regionkey']}": ["world"] for r in n}
    return Taxonomy.of(spark, parents)


def trade_star(spark: SparkSession, folder: str, edge_labels: bool = False) -> Built:
    """An order: its buyer, and an edge to each supplier of its line items."""
    tax = nation_taxonomy(spark, folder)
    lines = read(spark, folder, "lineitem").select(F.col("l_orderkey").alias("graph_id"), "l_suppkey", "l_returnflag").distinct()
    orders = read(spark, folder, "orders").select(F.col("o_orderkey").alias("graph_id"), "o_custkey")
    customers = read(spark, folder, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_nationkey")
    suppliers = read(spark, folder, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_nationkey")
    placed = lines.withColumn("vid", F.dense_rank().over(Window.partitionBy("graph_id").orderBy("l_suppkey")).cast("int"))
    sold = placed.join(suppliers, "l_suppkey").select("graph_id", "vid", F.concat(F.lit("N"), F.col("s_nationkey")).alias("name")).distinct()
    bought = orders.join(lines.select("graph_id").distinct(), "graph_id", "left_semi").join(customers, "o_custkey").select("graph_id", F.lit(0).alias("vid"), F.concat(F.lit("N"), F.col("c_nationkey")).alias("name"))
    vertices = cut(_by_name(bought.unionByName(sold), tax).select("graph_id", "vid", "label"), "vertices")  # several passes read what five joins made
    elabel = F.when(F.col("l_returnflag") == "A", 1).when(F.col("l_returnflag") == "N", 2).otherwise(3) if edge_labels else F.lit(0)
    edges = clean_edges(placed.select("graph_id", F.lit(0).alias("src"), F.col("vid").alias("dst"), elabel.alias("elabel")), True)
    return _graphs(vertices, edges, True, "trade_star"), tax


def part_taxonomy(spark: SparkSession, folder: str) -> Taxonomy:
    """part -> (type, brand) cell -> type and brand -> any.  Leaves are numbered by key, so that they may be many."""
    part = read(spark, folder, "part").select("p_partkey", "p_type", "p_brand")
    cells = part.select("p_type", "p_brand").distinct().orderBy("p_type", "p_brand").collect()  # types times brands
    types, brands = sorted({r["p_type"] for r in cells}), sorted({r["p_brand"] for r in cells})
    number = {("any",): 1}
    number |= {("t", t): 2 + k for k, t in enumerate(types)}
    number |= {("b", b): 2 + len(types) + k for k, b in enumerate(brands)}
    number |= {("c", r["p_type"], r["p_brand"]): 2 + len(types) + len(brands) + k for k, r in enumerate(cells)}
    first_leaf = len(number) + 1
    names = {("any",): "any"} | {k: k[1] for k in number if k[0] in "tb" and len(k) == 2} | {k: f"{k[1]}|{k[2]}" for k in number if k[0] == "c"}
    labels = spark.createDataFrame([(v, names[k]) for k, v in number.items()], "label_id int, name string")
    links = [(v, 1) for k, v in number.items() if k[0] in ("t", "b")] + [x for k, v in number.items() if k[0] == "c" for x in ((v, number["t", k[1]]), (v, number["b", k[2]]))]
    isa = spark.createDataFrame(links, "child int, parent int")
    cell = spark.createDataFrame([(k[1], k[2], v) for k, v in number.items() if k[0] == "c"], "p_type string, p_brand string, parent int")
    leaf = part.withColumn("label_id", (F.col("p_partkey") + F.lit(first_leaf)).cast("int"))
    labels = labels.unionByName(leaf.select("label_id", F.concat(F.lit("P"), F.col("p_partkey")).alias("name")))
    isa = isa.unionByName(leaf.join(F.broadcast(cell), ["p_type", "p_brand"]).select(F.col("label_id").alias("child"), "parent"))
    tax = Taxonomy(labels, isa)
    tax.first_leaf = first_leaf
    return tax


def _items(spark: SparkSession, folder: str, tax: Taxonomy, graph: str = "order") -> DataFrame:
    """(graph_id, vid, label): line items of an order (or a customer), numbered in shipping order."""
    lines = read(spark, folder, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_shipdate")
    if graph == "customer":
        owners = read(spark, folder, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("graph_id"))
        lines = lines.join(owners, "l_orderkey")
    else:
        lines = lines.withColumn("graph_id", F.col("l_orderkey"))
    order = Window.partitionBy("graph_id").orderBy("l_shipdate", "l_linenumber", "l_partkey", "l_suppkey", "l_orderkey")
    placed = lines.withColumn("vid", (F.row_number().over(order) - 1).cast("int"))
    return placed.select("graph_id", "vid", (F.col("l_partkey") + F.lit(tax.first_leaf)).cast("int").alias("label"))


def basket_chain(spark: SparkSession, folder: str, window: int = 1, graph: str = "order") -> Built:
    """An order (or a customer): its line items in shipping order, joined when at most ``window`` ranks apart."""
    tax = part_taxonomy(spark, folder)
    vertices = _items(spark, folder, tax, graph)
    steps = vertices.withColumn("step", F.explode(F.sequence(F.lit(1), F.lit(window))))
    edges = steps.where(F.col("vid") >= F.col("step")).select("graph_id", (F.col("vid") - F.col("step")).cast("int").alias("src"), F.col("vid").alias("dst"), F.lit(0).alias("elabel"))
    return _graphs(vertices, edges, False, "basket_chain"), tax


def basket_windows(spark: SparkSession, folder: str, window: int) -> Built:
    """The orders of ``basket_chain`` for all windows up to ``window``: an edge's ``lvl`` is the least window that has it.

    The lines are read and sorted once; an order is then a row.
    """
    tax = part_taxonomy(spark, folder)
    items = _items(spark, folder, tax).where("graph_id IS NOT NULL").groupBy("graph_id").agg(F.sort_array(F.collect_list(F.struct("vid", "label"))).alias("items"))
    paths = cut(items.select("graph_id", F.col("items")["label"].alias("labels")), "paths")
    vertices = paths.select("graph_id", F.posexplode("labels").alias("vid", "label"))
    steps = vertices.withColumn("lvl", F.explode(F.sequence(F.lit(1), F.lit(window))))
    edges = steps.where(F.col("vid") >= F.col("lvl")).select("graph_id", (F.col("vid") - F.col("lvl")).cast("int").alias("src"), F.col("vid").alias("dst"), F.lit(0).alias("elabel"), "lvl")
    n, largest = paths.agg(F.count(F.lit(1)), F.coalesce(F.max(F.size("labels")), F.lit(0))).first()
    return GraphDb(vertices, edges, False, n, "basket_windows", {"largest": largest}, paths, window), tax


def history_taxonomy(spark: SparkSession, folder: str, one_root: bool = True) -> Taxonomy:
    """status|priority -> status and priority (-> any)."""
    leaves = read(spark, folder, "orders").select("o_orderstatus", "o_orderpriority").distinct().collect()  # 3 times 5
    parents = {f"{r[0]}|{r[1]}": [r[0], r[1]] for r in leaves}
    if one_root:
        parents |= {x: ["any"] for r in leaves for x in (r[0], r[1])}
    return Taxonomy.of(spark, parents)


def _history(spark: SparkSession, folder: str) -> DataFrame:
    return read(spark, folder, "orders").select(F.col("o_custkey").alias("graph_id"), F.concat_ws("|", "o_orderstatus", "o_orderpriority").alias("name"), "o_orderdate", "o_orderkey")


def customer_history(spark: SparkSession, folder: str, one_root: bool = True) -> Built:
    """A customer: the orders in time, each followed by the next."""
    tax = history_taxonomy(spark, folder, one_root)
    return _path(_history(spark, folder), ["o_orderdate", "o_orderkey"], tax, db_name="customer_history"), tax


def nation_cohort(spark: SparkSession, folder: str, nation: int, size: int | None = 30) -> Built:
    """The histories of a nation's customers with the smallest keys, or of all; every such customer with orders counts."""
    tax = history_taxonomy(spark, folder)
    customers = read(spark, folder, "customer").where(F.col("c_nationkey") == nation).select(F.col("c_custkey").alias("graph_id"))
    with_orders = customers.join(_history(spark, folder).select("graph_id").distinct(), "graph_id", "left_semi")
    chosen = with_orders if size is None else F.broadcast(with_orders.orderBy("graph_id").limit(size))
    rows = _history(spark, folder).join(chosen, "graph_id", "left_semi")
    return _path(rows, ["o_orderdate", "o_orderkey"], tax, db_name=f"cohort{nation}"), tax


def nation_cohorts(spark: SparkSession, folder: str, size: int | None = 30) -> tuple[GraphDb, DataFrame, Taxonomy]:
    """All 25 cohorts as one database with (graph_id, grp), the nation of each graph; size None takes all customers."""
    tax = history_taxonomy(spark, folder)
    customers = read(spark, folder, "customer").select(F.col("c_custkey").alias("graph_id"), F.col("c_nationkey").cast("int").alias("grp"))
    with_orders = customers.join(_history(spark, folder).select("graph_id").distinct(), "graph_id", "left_semi")
    chosen = with_orders
    if size is not None:
        chosen = with_orders.withColumn("r", F.row_number().over(Window.partitionBy("grp").orderBy("graph_id"))).where(F.col("r") <= size).select("graph_id", "grp")
    rows = _history(spark, folder).join(chosen, "graph_id", "left_semi")
    return _path(rows, ["o_orderdate", "o_orderkey"], tax, db_name="cohorts"), chosen, tax


def sessions(events: DataFrame, gap_hours: int = 12) -> DataFrame:
    """events with session, the first event's id of the user's session that it is in."""
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    new = F.coalesce(F.col("ts") - F.lag("ts").over(order) > F.expr(f"INTERVAL {gap_hours} HOURS"), F.lit(True))
    marked = events.withColumn("new", new)
    start = F.last(F.when(F.col("new"), F.col("event_id")), ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, 0))
    return marked.withColumn("session", start).drop("new")


def band(value):
    return F.when(value < 15, "0").when(value < 35, "1").when(value < 70, "2").otherwise("3")


def session_taxonomy(spark: SparkSession) -> Taxonomy:
    kinds = {"view": "engage", "click": "engage", "purchase": "convert", "signup": "convert", "error": "fault"}
    parents = {f"{k}|{b}": [k] for k in kinds for b in "0123"} | {k: [v] for k, v in kinds.items()} | {v: ["any"] for v in kinds.values()}
    return Taxonomy.of(spark, parents)


def session_path(spark: SparkSession, folder: str, gap_hours: int = 12) -> Built:
    """A session: a user's events without a gap of more than so many hours."""
    tax = session_taxonomy(spark)
    rows = sessions(read(spark, folder, "events"), gap_hours).withColumn("name", F.concat_ws("|", "event_type", band(F.col("value"))))
    return _path(rows, ["ts", "event_id"], tax, graph="session", db_name="session_path"), tax


#: The page taxonomy: tag -> families; fixed values.
TAG_FAMILIES = {
    "head": ["metadata"], "meta": ["metadata"], "title": ["metadata"], "style": ["metadata"], "script": ["metadata"],
    "html": ["sectioning"], "body": ["sectioning"], "nav": ["sectioning"], "article": ["sectioning"], "footer": ["sectioning"], "h1": ["sectioning"],
    "p": ["flow"], "ul": ["flow"], "li": ["flow"], "div": ["flow"],
    "b": ["phrasing"], "br": ["phrasing"], "a": ["phrasing", "interactive"],
}


def tag_taxonomy(spark: SparkSession) -> Taxonomy:
    return Taxonomy.of(spark, TAG_FAMILIES | {f: ["element"] for fs in TAG_FAMILIES.values() for f in fs})


def page_tag_chain(spark: SparkSession, folder: str) -> Built:
    """A page: its opening tags in order."""
    tax = tag_taxonomy(spark)
    rows = read(spark, folder, "pages").select(F.col("page_id").alias("graph_id"), F.posexplode(F.regexp_extract_all("html", F.lit("<([a-z][a-z0-9]*)"), F.lit(1))).alias("at", "name"))
    return _path(rows, ["at"], tax, db_name="page_tag_chain"), tax


def page_elements(spark: SparkSession, folder: str) -> DataFrame:
    """(page_id, vid, parent, tag) of every element, parent -1 for the top."""
    ship(spark)

    def run(frames):
        for frame in frames:
            rows = [(p, *e) for p, h in zip(frame["page_id"], frame["html"], strict=True) for e in elements_of(h)]
            yield pd.DataFrame(rows, columns=["page_id", "vid", "parent", "tag"])

    return read(spark, folder, "pages").select("page_id", "html").mapInPandas(run, "page_id long, vid int, parent int, tag string")


def page_dom(spark: SparkSession, folder: str) -> Built:
    """A page: its elements, with edges from parents to children."""
    tax = tag_taxonomy(spark)
    rows = page_elements(spark, folder)
    vertices = _by_name(rows.withColumnRenamed("page_id", "graph_id").withColumnRenamed("tag", "name"), tax)
    edges = rows.where("parent >= 0").select(F.col("page_id").alias("graph_id"), F.col("parent").alias("src"), F.col("vid").alias("dst"), F.lit(0).alias("elabel"))
    vertices = vertices.select("graph_id", "vid", "label")
    return GraphDb(vertices, clean_edges(edges, True), True, vertices.select("graph_id").distinct().count(), "page_dom"), tax


def dialogue_path(spark: SparkSession, folder: str) -> Built:
    """A conversation: its turns in order, labelled by role and length."""
    kinds = {"user": "human", "assistant": "machine", "system": "machine"}
    parents = {f"{k}|{b}": [k] for k in kinds for b in range(4)} | {k: [v] for k, v in kinds.items()} | {v: ["speaker"] for v in kinds.values()}
    tax = Taxonomy.of(spark, parents)
    rows = read(spark, folder, "conversations").select(
        F.col("conv_id").alias("graph_id"), "turn", F.concat_ws("|", "role", F.least(F.floor(F.length("text") / 200), F.lit(3)).cast("string")).alias("name")
    )
    return _path(rows, ["turn", "name"], tax, db_name="dialogue_path"), tax


def document_lines(spark: SparkSession, folder: str) -> Built:
    """A source: its documents, neighbours in id order being joined when they share a line that repeats."""
    docs = read(spark, folder, "documents").select("doc_id", "text", "lang", "source")
    marks = read(spark, folder, "labels").groupBy("doc_id").agg(F.max("quality").alias("quality"))
    named = docs.join(marks, "doc_id", "left").withColumn(
        "rating", F.when(F.col("quality").isNull(), "unrated").when(F.col("quality") > 0, "good").otherwise("poor")
    )
    langs = [r[0] for r in docs.select("lang").where("lang is not null").distinct().collect()]
    ratings = ("good", "poor", "unrated")
    parents = {f"{a}|{b}": [a, b] for a in langs for b in ratings} | {a: ["any"] for a in [*langs, *ratings]}
    tax = Taxonomy.of(spark, parents)
    graph = F.xxhash64("source")
    vertices = _by_name(named.select(graph.alias("graph_id"), F.col("doc_id").cast("int").alias("vid"), F.concat_ws("|", "lang", "rating").alias("name")), tax).select("graph_id", "vid", "label")
    lines = docs.select(graph.alias("graph_id"), F.col("doc_id").cast("int").alias("vid"), F.explode(F.split("text", "\n")).alias("line")).where(F.length("line") > 20)
    lines = lines.select("graph_id", "vid", F.xxhash64("line").alias("h")).distinct()
    # a chain through the documents of a line joins them without listing their pairs
    before = F.lag("vid").over(Window.partitionBy("graph_id", "h").orderBy("vid"))
    edges = lines.withColumn("src", before).where("src is not null").select("graph_id", "src", F.col("vid").alias("dst"), F.lit(0).alias("elabel"))
    return GraphDb(vertices, clean_edges(edges, False), False, vertices.select("graph_id").distinct().count(), "document_lines"), tax


def vector_neighbours(spark: SparkSession, folder: str, least: float = 0.3) -> Built:
    """A cluster label: its vectors, joined when they agree in the first six signs and have cosine at least ``least``."""
    sign = lambda v, k: F.when(F.element_at(v, k) >= 0, "+").otherwise("-")
    rows = read(spark, folder, "embeddings").where("embedding is not null").select(
        F.col("label").cast("long").alias("graph_id"), F.col("vec_id").cast("int").alias("vid"), F.col("embedding").cast("array<double>").alias("v")
    )
    rows = rows.withColumn("name", F.concat(*[sign("v", k) for k in (1, 2, 3)])).withColumn("key", F.concat(*[sign("v", k) for k in range(1, 7)]))
    codes = ["".join(x) for x in [(a, b, c) for a in "+-" for b in "+-" for c in "+-"]]
    parents = {c: [c[:2] + "*"] for c in codes} | {c[:2] + "*": [c[0] + "**"] for c in codes} | {c[0] + "**": ["***"] for c in codes}
    tax = Taxonomy.of(spark, parents)
    vertices = _by_name(rows, tax).select("graph_id", "vid", "label")
    dot = F.aggregate(F.zip_with("a.v", "b.v", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    norm = lambda v: F.sqrt(F.aggregate(F.transform(v, lambda x: x * x), F.lit(0.0), lambda s, x: s + x))
    near = rows.alias("a").join(rows.alias("b"), ["graph_id", "key"]).where("a.vid < b.vid").where(dot >= least * norm(F.col("a.v")) * norm(F.col("b.v")))
    edges = near.select("graph_id", F.col("a.vid").alias("src"), F.col("b.vid").alias("dst"), F.lit(0).alias("elabel"))
    return GraphDb(vertices, edges, False, vertices.select("graph_id").distinct().count(), "vector_neighbours"), tax


# -- generated data ---------------------------------------------------------------------------------------


def level_sizes(n_concepts: int, depth: int) -> list[int]:
    """Labels per level, from one root on: each level is larger than the one above by the same factor, as far as whole
    numbers allow; the last takes the rest."""
    depth = min(depth, n_concepts)
    low, high = 1.0, float(n_concepts)
    for _ in range(60):
        r = (low + high) / 2
        low, high = (low, r) if sum(r**k for k in range(depth)) > n_concepts else (r, high)
    sizes = [1]
    for k in range(1, depth):
        left = n_concepts - sum(sizes) - (depth - 1 - k)  # one at least for each level that follows
        sizes.append(left if k == depth - 1 else max(1, min(left, round(low**k))))
    return sizes


def synthetic_links(sizes: list[int], n_links: int, seed: int = 1) -> set[tuple[int, int]]:
    """Is-a links between labels that are numbered level by level from 0, by arithmetic alone.

    Each label has one parent on the level above; the remaining links go to labels of higher levels, without repeats.
    """
    first = [sum(sizes[:k]) for k in range(len(sizes))]
    level = [lv for lv, size in enumerate(sizes) for _ in range(size)]
    links = {(k, first[level[k] - 1] + (k * 7 + seed) % sizes[level[k] - 1]) for k in range(1, len(level))}
    for step in range(20 * n_links if len(sizes) > 1 else 0):
        if len(links) >= n_links:
            break
        k = 1 + (step * 31 + seed * 17) % (len(level) - 1)
        up = (step * 13 + seed) % level[k]
        links.add((k, first[up] + (step * 11 + k) % sizes[up]))
    return links


def synthetic_taxonomy(spark: SparkSession, n_concepts: int, n_links: int, depth: int, seed: int = 1) -> Taxonomy:
    """n_concepts labels on ``depth`` levels, which widen downwards, with n_links is-a links; label C00000 is the root."""
    sizes = level_sizes(n_concepts, depth)
    parents: dict[int, list[int]] = {}
    for c, p in sorted(synthetic_links(sizes, n_links, seed)):
        parents.setdefault(c + 1, []).append(p + 1)
    tax = Taxonomy.from_local(spark, Local({k + 1: f"C{k:05d}" for k in range(n_concepts)}, parents, set()))
    tax.by_level = {lv: list(range(sum(sizes[:lv]) + 1, sum(sizes[: lv + 1]) + 1)) for lv in range(len(sizes))}
    return tax


#: Hash values of the generators: the first eight hexadecimal digits of an md5, which SQL can follow.
_SPREAD = 1 << 32


def _hash(*parts):
    return F.conv(F.substring(F.md5(F.concat_ws(":", *[F.lit(p) if isinstance(p, (str, int)) else p.cast("string") for p in parts])), 1, 8), 16, 10).cast("long")


def synthetic_graphs(spark: SparkSession, n: int, tax: Taxonomy, density: float, max_edges: int | None = None, max_nodes: int | None = None, n_elabels: int = 10, seed: int = 1) -> GraphDb:
    """n undirected graphs whose sizes are uniform up to the maximum and whose density is 2 * edges / nodes^2.

    With max_edges the number of edges is drawn and that of the nodes follows from the density; with max_nodes the other way
    round.  Labels are uniform over the levels, then over the labels of a level; everything comes from hashes of ids.  A
    graph gets a random tree first, as far as its number of edges goes, then further pairs in hash order.
    """
    graphs = spark.range(1, n + 1).select(F.col("id").alias("graph_id"))
    if max_edges is not None:
        graphs = graphs.withColumn("e", 1 + _hash(seed, "e", F.col("graph_id")) % max_edges)
        graphs = graphs.withColumn("v", F.greatest(F.lit(2), F.round(F.sqrt(2 * F.col("e") / F.lit(density)))).cast("int"))
    else:
        graphs = graphs.withColumn("v", (2 + _hash(seed, "v", F.col("graph_id")) % (max_nodes - 1)).cast("int"))
        graphs = graphs.withColumn("e", F.greatest(F.lit(1), F.round(F.col("v") * F.col("v") * F.lit(density / 2))))
    graphs = graphs.withColumn("e", F.least("e", F.col("v") * (F.col("v") - 1) / 2).cast("int")).select("graph_id", "v", "e")
    levels = sorted(tax.by_level)
    # one parsed expression: a call into the JVM for each of thousands of labels takes seconds
    table = F.expr("array(" + ", ".join("array(" + ", ".join(map(str, tax.by_level[lv])) + ")" for lv in levels) + ")")
    vertices = graphs.select("graph_id", F.explode(F.sequence(F.lit(0), F.col("v") - 1)).alias("vid"))
    own = F.element_at(table, (_hash(seed, "level", F.col("graph_id"), F.col("vid")) % len(levels) + 1).cast("int"))
    vertices = vertices.withColumn("own", own).select("graph_id", "vid", F.element_at("own", (_hash(seed, "label", F.col("graph_id"), F.col("vid")) % F.size("own") + 1).cast("int")).alias("label"))
    ends = graphs.select("graph_id", "v", "e", F.explode(F.sequence(F.lit(1), F.col("v") - 1)).alias("dst"))
    ends = ends.withColumn("up", (_hash(seed, "tree", F.col("graph_id"), F.col("dst")) % F.col("dst")).cast("int"))
    tree = ends.where("dst <= e").select("graph_id", F.col("up").alias("src"), "dst")
    pairs = ends.where("e >= v").select("*", F.explode(F.sequence(F.lit(0), F.col("dst") - 1)).alias("src")).where("src <> up")
    rank = F.row_number().over(Window.partitionBy("graph_id").orderBy(_hash(seed, "pair", F.col("graph_id"), F.col("src"), F.col("dst")), "src", "dst"))
    more = pairs.withColumn("r", rank).where(F.col("r") <= F.col("e") - F.col("v") + 1).select("graph_id", "src", "dst")
    elabel = (_hash(seed, "edge", F.col("graph_id"), F.col("src"), F.col("dst")) % n_elabels).cast("int")
    return GraphDb(vertices, tree.unionByName(more).withColumn("elabel", elabel), False, n, "synthetic")


#: Sets of the published table of data sets: graphs, largest number of edges or nodes, density; concepts, links, depth of the
#: taxonomy.  Fixed values.  Where the published runs take a biological taxonomy, which is not given here, a generated one of
#: as many concepts (7,800) and levels (14) stands in, with two links a concept.
_SETS = {f"D{n}": (n, 20, None, 0.26, 7800, 15600, 14) for n in (1000, 2000, 3000, 4000, 5000)}
_SETS |= {f"NC{e}": (4000, e, None, d, 7800, 15600, 14) for e, d in ((10, 0.30), (20, 0.26), (30, 0.21), (40, 0.18))}
_SETS |= {f"ED{round(100 * d):02d}": (3000, None, 25, d, 7800, 15600, 14) for d in (0.06, 0.09, 0.10, 0.11)}
_SETS |= {f"TD{d}": (4000, 40, None, 0.18, 1000, 2000, d) for d in range(5, 16)}
_SETS |= {f"TS{c}": (4000, 40, None, 0.18, c, 2 * c, 5) for c in (25, 50, 100, 200, 400, 800, 1600, 3200)}


def published_set(spark: SparkSession, name: str) -> Built:
    """A generated database with the published parameters; written once, as every method reads it again."""
    n, edges, nodes, density, concepts, links, depth = _SETS[name]
    tax = synthetic_taxonomy(spark, concepts, links, depth)
    made = synthetic_graphs(spark, n, tax, density, edges, nodes)
    return GraphDb(cut(made.vertices, "set-vertices"), cut(made.edges, "set-edges"), False, n, name), tax


DATABASES: dict[str, Callable[[SparkSession, str], Built]] = {
    "trade_star": trade_star,
    "basket_chain": basket_chain,
    "customer_history": customer_history,
    "session_path": session_path,
    "page_tag_chain": page_tag_chain,
    "page_dom": page_dom,
    "dialogue_path": dialogue_path,
    "document_lines": document_lines,
    "vector_neighbours": vector_neighbours,
}
