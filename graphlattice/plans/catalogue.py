"""The registered queries, each next to its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import measures
from ..functions import udfs
from ..model import GraphDb, profile
from ..operators import baselines, growth, occindex
from ..operators import patterns as given
from ..operators.class_first import ALL, Enhancements, global_label_support, mine, mine_classes, mine_groups, mine_nested, mine_supports
from ..operators.walkcode import edges_of, labels_of
from ..sources.tables import read
from ..streaming import stream
from ..taxonomy import Taxonomy, most_general
from . import databases as db
from . import sql, workloads

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if oracle is not None:
            SQL[name] = oracle
        return f

    return add


# -- patterns as text ---------------------------------------------------------------------------------------


def as_text(patterns: DataFrame) -> DataFrame:
    """(pattern, support_cnt) of one-edge patterns, two-edge chains in walking order, and pairs of arms out of a middle."""
    at = lambda p: F.element_at("labels", p + 1)
    e0, e1 = F.element_at("edges", 1), F.try_element_at("edges", F.lit(2))
    one = F.when(e0["dir"] > 0, F.concat(at(e0["i"]), F.lit(" > "), at(e0["j"]))).otherwise(
        F.concat(F.least(at(e0["i"]), at(e0["j"])), F.lit(" - "), F.greatest(at(e0["i"]), at(e0["j"])))
    )
    forward = F.concat(at(e0["i"]), F.lit(" > "), at(e0["j"]), F.lit(" > "), at(e1["j"]))
    backward = F.concat(at(e1["i"]), F.lit(" > "), at(e1["j"]), F.lit(" > "), at(e0["j"]))
    star = F.concat(F.least(at(e0["j"]), at(e1["j"])), F.lit(" < "), at(e0["i"]), F.lit(" > "), F.greatest(at(e0["j"]), at(e1["j"])))
    two = F.when(e0["j"] == e1["i"], forward).when(e1["j"] == e0["i"], backward).when(e0["i"] == e1["i"], star).otherwise(F.col("code"))
    return patterns.select(F.when(F.col("n_edges") == 1, one).otherwise(two).alias("pattern"), "support_cnt")


def chain_text(patterns: DataFrame) -> DataFrame:
    """(pattern, support_cnt) of directed chains of any length, in walking order."""
    onward = F.map_from_entries(F.transform("edges", lambda e: F.struct(e["i"], e["j"])))
    start = F.element_at(F.array_except(F.transform("edges", lambda e: e["i"]), F.transform("edges", lambda e: e["j"])), 1)
    walk = F.aggregate(F.sequence(F.lit(1), F.col("n_edges")), F.array(start), lambda path, _: F.array_append(path, F.element_at(onward, F.element_at(path, -1))))
    return patterns.select(F.array_join(F.transform(walk, lambda p: F.element_at("labels", p + 1)), " > ").alias("pattern"), "support_cnt")


def _mined(build, eps: float, max_edges: int, method: str = "class_first", **options) -> Query:
    def run(spark: SparkSession, folder: str) -> DataFrame:
        graphs, tax = build(spark, folder)
        patterns, _ = measures.METHODS[method](graphs, tax, eps, max_edges=max_edges, **options)
        return as_text(patterns)

    return run


def _register_mined() -> None:
    cases = [
        ("trade", db.trade_star, sql.TRADE, 0.05, True),
        ("history", db.customer_history, sql.HISTORY, 0.2, True),
        ("basket", db.basket_chain, sql.basket(), 0.05, False),
        ("session", db.session_path, sql.SESSION, 0.05, True),
        ("tag_chain", db.page_tag_chain, sql.TAGS, 0.3, True),
        ("dialogue", db.dialogue_path, sql.DIALOGUE, 0.1, True),
    ]
    for name, build, base, eps, directed in cases:
        query(f"mined_1edge_{name}", sql.mined_1edge(base, eps, directed))(_mined(build, eps, 1))
        query(f"naive_1edge_{name}", sql.mined_1edge(base, eps, directed))(_mined(build, eps, 1, "naive"))
    query("mined_2edge_dialogue", sql.mined_2edge(sql.DIALOGUE, 0.2))(_mined(db.dialogue_path, 0.2, 2))
    query("mined_2edge_tag_chain", sql.mined_2edge(sql.TAGS, 0.5))(_mined(db.page_tag_chain, 0.5, 2))
    query("bitmap_2edge_dialogue", sql.mined_2edge(sql.DIALOGUE, 0.2))(_mined(db.dialogue_path, 0.2, 2, physical="bitmap"))
    query("rows_2edge_dialogue", sql.mined_2edge(sql.DIALOGUE, 0.2))(_mined(db.dialogue_path, 0.2, 2, physical="rows"))
    query("join_enumerator_dialogue", sql.mined_2edge(sql.DIALOGUE, 0.2))(_mined(db.dialogue_path, 0.2, 2, enumerator="join"))
    query("level_join_dialogue", sql.mined_2edge(sql.DIALOGUE, 0.2))(_mined(db.dialogue_path, 0.2, 2, "level_join"))
    query("plain_dialogue", sql.mined_2edge(sql.DIALOGUE, 0.2))(_mined(db.dialogue_path, 0.2, 2, "plain_class_first"))
    query("naive_2edge_dialogue", sql.mined_2edge(sql.DIALOGUE, 0.2))(_mined(db.dialogue_path, 0.2, 2, "naive"))
    query("exact_1edge_trade", sql.exact_1edge(sql.TRADE, 0.005))(_mined(db.trade_star, 0.005, 1, "exact"))
    query("mined_1edge_dom")(_mined(db.page_dom, 0.5, 1))
    query("mined_2edge_dom")(_mined(db.page_dom, 0.9, 2))
    query("mined_1edge_lines", sql.mined_1edge(sql.LINES, 0.3, False))(_mined(db.document_lines, 0.3, 1))
    query("mined_1edge_vectors", sql.mined_1edge(sql.VECTORS, 0.3, False))(_mined(db.vector_neighbours, 0.3, 1))
    query("mined_2edge_trade", sql.mined_2edge_star(sql.TRADE, 0.05))(_mined(db.trade_star, 0.05, 2))
    query("mined_3edge_dialogue", sql.mined_3edge(sql.DIALOGUE, 0.2))(lambda s, f: chain_text(mine(*db.dialogue_path(s, f), 0.2, max_edges=3)[0]))
    query("mined_3edge_tag_chain", sql.mined_3edge(sql.TAGS, 0.7))(lambda s, f: chain_text(mine(*db.page_tag_chain(s, f), 0.7, max_edges=3)[0]))
    query("level_join_3edge_dialogue", sql.mined_3edge(sql.DIALOGUE, 0.2))(lambda s, f: chain_text(baselines.level_join(*db.dialogue_path(s, f), 0.2, 3)[0]))
    for name, build, base, eps, _ in cases:
        if name in ("tag_chain", "dialogue", "session"):
            query(f"overgeneral_1edge_{name}", sql.overgeneral_1edge(base, eps))(_overgeneral(build, eps))


def _overgeneral(build, eps: float) -> Query:
    def run(spark: SparkSession, folder: str) -> DataFrame:
        """One-edge patterns before and after the over-general ones are dropped."""
        graphs, tax = build(spark, folder)
        # contraction skips over-general vectors; without it every frequent one is made
        _, stats = mine(graphs, tax, eps, Enhancements(contract=False, start_lower=False), max_edges=1)
        v = stats.values
        return spark.createDataFrame([(int(v["vectors"]), int(v["pattern_count"]))], "n_frequent long, n_kept long")

    return run


_register_mined()

# -- taxonomy -------------------------------------------------------------------------------------------------


def _closure_names(tax: Taxonomy) -> DataFrame:
    a = tax.labels.select(F.col("label_id").alias("label"), F.col("name").alias("ln"))
    b = tax.labels.select(F.col("label_id").alias("anc"), F.col("name").alias("an"))
    return tax.closure().join(a, "label").join(b, "anc").select(F.col("ln").alias("label"), F.col("an").alias("anc"), "dist")


for _name, _build, _par in (
    ("part", db.part_taxonomy, sql.PART_PAR),
    ("nation", db.nation_taxonomy, sql.NATION_PAR),
    ("history", db.history_taxonomy, sql.HISTORY_PAR),
):
    query(f"tax_closure_{_name}", sql.closure(_par))(lambda s, f, b=_build: _closure_names(b(s, f)))


@query("tax_levels_part", sql.levels(sql.PART_PAR))
def tax_levels_part(spark, folder):
    tax = db.part_taxonomy(spark, folder)
    return tax.levels().join(tax.labels, F.col("label") == F.col("label_id")).select(F.col("name").alias("label"), "level")


@query("tax_descendants_nation", f"SELECT anc AS label, label AS descendant FROM ({sql.closure(sql.NATION_PAR)})")
def tax_descendants_nation(spark, folder):
    return _closure_names(db.nation_taxonomy(spark, folder)).select(F.col("anc").alias("label"), F.col("label").alias("descendant"))


@query("tax_roots_history", f"WITH lv AS ({sql.HISTORY_LEAVES}) SELECT s || '|' || p AS label, s AS root FROM lv UNION SELECT s || '|' || p, p FROM lv UNION SELECT s, s FROM lv UNION SELECT p, p FROM lv")
def tax_roots_history(spark, folder):
    tax = db.history_taxonomy(spark, folder, one_root=False)
    a, b = tax.labels.select(F.col("label_id").alias("label"), F.col("name").alias("ln")), tax.labels.select(F.col("label_id").alias("root"), F.col("name").alias("rn"))
    return tax.roots_of().join(a, "label").join(b, "root").select(F.col("ln").alias("label"), F.col("rn").alias("root"))


@query("tax_unified_roots_history", f"WITH lv AS ({sql.HISTORY_LEAVES}), l AS (SELECT s || '|' || p AS x FROM lv UNION SELECT s FROM lv UNION SELECT p FROM lv) SELECT x AS label, CAST(1 AS BIGINT) AS n_roots, true AS artificial FROM l")
def tax_unified_roots_history(spark, folder):
    tax = db.history_taxonomy(spark, folder, one_root=False).unify_roots()
    art = tax.labels.select(F.col("label_id").alias("root"), "is_artificial")
    named = tax.roots_of().join(art, "root").join(tax.labels.where("not is_artificial").select(F.col("label_id").alias("label"), "name"), "label")
    return named.groupBy(F.col("name").alias("label")).agg(F.count_distinct("root").alias("n_roots"), F.bool_and("is_artificial").alias("artificial"))


@query("tax_validate_cycles", "SELECT 'part' AS taxonomy, CAST(0 AS BIGINT) AS cycle_labels UNION ALL SELECT 'planted', 3")
def tax_validate_cycles(spark, folder):
    planted = Taxonomy.of(spark, {"a": ["b"], "b": ["c"], "c": ["a"], "d": ["e"]})
    rows = [("part", db.part_taxonomy(spark, folder).cycle_labels().count()), ("planted", planted.cycle_labels().count())]
    return spark.createDataFrame(rows, "taxonomy string, cycle_labels long")


@query("tax_average_ancestors", f"SELECT round(avg(n), 6) AS avg_ancestors FROM (SELECT label, count(*) AS n FROM ({sql.closure(sql.PART_PAR)}) GROUP BY label)")
def tax_average_ancestors(spark, folder):
    return measures.average_ancestors(db.part_taxonomy(spark, folder))


# -- databases and step 1 ---------------------------------------------------------------------------------------

for _name, _build, _base in (("history", db.customer_history, sql.HISTORY), ("session", db.session_path, sql.SESSION), ("dialogue", db.dialogue_path, sql.DIALOGUE), ("tag_chain", db.page_tag_chain, sql.TAGS)):
    query(f"gdb_profile_{_name}", sql.profile(_base))(lambda s, f, b=_build: profile(b(s, f)[0]))


@query("gdb_profile_all")
def gdb_profile_all(spark, folder):
    return workloads.w9_profiles(spark, folder)


@query("gdb_density", f"WITH RECURSIVE {sql.DIALOGUE}, v AS (SELECT g, count(*) AS v FROM rows_ GROUP BY g), x AS (SELECT g, count(*) AS e FROM e GROUP BY g) SELECT g AS graph_id, round(2 * coalesce(e, 0) / CAST(v * v AS DOUBLE), 6) AS density FROM v LEFT JOIN x USING (g)")
def gdb_density(spark, folder):
    graphs, _ = db.dialogue_path(spark, folder)
    v = graphs.vertices.groupBy("graph_id").agg(F.count(F.lit(1)).alias("v"))
    e = graphs.edges.groupBy("graph_id").agg(F.count(F.lit(1)).alias("e"))
    return v.join(e, "graph_id", "left").select("graph_id", F.round(2 * F.coalesce("e", F.lit(0)) / (F.col("v") * F.col("v")), 6).alias("density"))


def _relabelled(graphs, tax) -> DataFrame:
    tax = tax.unify_roots()
    names = tax.labels.select(F.col("label_id").alias("label"), F.col("name").alias("ln"))
    roots = tax.labels.select(F.col("label_id").alias("root"), F.col("name").alias("rn"))
    return most_general(graphs.vertices, tax).join(F.broadcast(names), "label").join(F.broadcast(roots), "root").groupBy(F.col("ln").alias("label"), F.col("rn").alias("root")).agg(F.count(F.lit(1)).alias("n_vertices"))


@query("relabel_trade_star", f"WITH RECURSIVE {sql.TRADE}, v AS (SELECT DISTINCT g, 0 AS k, a AS l FROM e UNION ALL SELECT g, v, b FROM e) SELECT l AS label, 'world' AS root, count(*) AS n_vertices FROM v GROUP BY l")
def relabel_trade_star(spark, folder):
    return _relabelled(*db.trade_star(spark, folder))


@query("relabel_history", "SELECT o_orderstatus || '|' || o_orderpriority AS label, '*1' AS root, count(*) AS n_vertices FROM orders GROUP BY 1")
def relabel_history(spark, folder):
    out = _relabelled(*db.customer_history(spark, folder, one_root=False))
    return out.withColumn("root", F.when(F.col("root").startswith("*"), "*1").otherwise(F.col("root")))


@query("label_support_trade", sql.label_support(sql.TRADE))
def label_support_trade(spark, folder):
    graphs, tax = db.trade_star(spark, folder)
    return global_label_support(graphs.vertices, tax).join(tax.labels, "label_id").select(F.col("name").alias("label"), "n_graphs")


@query("label_support_rollup", """
SELECT coalesce('N' || s_nationkey, 'R' || n_regionkey, 'world') AS label, count(DISTINCT l_orderkey) AS n_graphs
FROM lineitem JOIN supplier ON s_suppkey = l_suppkey JOIN nation ON n_nationkey = s_nationkey GROUP BY ROLLUP (n_regionkey, s_nationkey)""")
def label_support_rollup(spark, folder):
    """Support of supplier labels by rollup: on a tree it equals counting over the closure."""
    lines = read(spark, folder, "lineitem").select("l_orderkey", "l_suppkey").join(read(spark, folder, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_nationkey"), "l_suppkey")
    nations = read(spark, folder, "nation").select(F.col("n_nationkey").alias("s_nationkey"), "n_regionkey")
    rolled = lines.join(F.broadcast(nations), "s_nationkey").rollup("n_regionkey", "s_nationkey").agg(F.count_distinct("l_orderkey").alias("n_graphs"))
    return rolled.select(F.coalesce(F.concat(F.lit("N"), "s_nationkey"), F.concat(F.lit("R"), "n_regionkey"), F.lit("world")).alias("label"), "n_graphs")


@query("frequent_labels_part", f"""WITH RECURSIVE {sql.PART_PAR}, lab AS (SELECT child AS l FROM par UNION SELECT parent FROM par),
anc(l, x) AS (SELECT l, l FROM lab UNION SELECT anc.l, par.parent FROM anc JOIN par ON par.child = anc.x)
SELECT x AS label, count(DISTINCT l_orderkey) AS n_graphs FROM lineitem JOIN anc ON 'P' || l_partkey = anc.l GROUP BY x
HAVING count(DISTINCT l_orderkey) >= (SELECT CAST(ceil(0.01 * count(DISTINCT l_orderkey) - 1e-9) AS BIGINT) FROM lineitem)""")
def frequent_labels_part(spark, folder):
    graphs, tax = db.basket_chain(spark, folder)
    support = global_label_support(graphs.vertices, tax).where(F.col("n_graphs") >= graphs.min_count(0.01))
    return support.join(tax.labels, "label_id").select(F.col("name").alias("label"), "n_graphs")


# -- step 2 and the index ---------------------------------------------------------------------------------------


def _seeds(build, eps: float) -> Query:
    def run(spark, folder):
        graphs, tax = build(spark, folder)
        tax = tax.unify_roots()
        vertices = most_general(graphs.vertices, tax).select("graph_id", "vid", F.col("root").alias("mine"), F.col("label").alias("orig"))
        triples = growth.frequent_triples(growth.half_edges(vertices, graphs.edges, graphs.directed), graphs.min_count(eps)).where("dir < 2")
        a = tax.labels.select(F.col("label_id").alias("vl"), F.col("name").alias("source"))
        b = tax.labels.select(F.col("label_id").alias("dl"), F.col("name").alias("target"))
        return triples.join(a, "vl").join(b, "dl").select("source", "target", F.col("elabel").cast("int").alias("elabel"), F.col("n_graphs").alias("support_cnt"))

    return run


query("class_seeds_trade", f"""WITH RECURSIVE {sql.TRADE}
SELECT 'world' AS source, 'world' AS target, CASE l_returnflag WHEN 'A' THEN 1 WHEN 'N' THEN 2 ELSE 3 END AS elabel, count(DISTINCT l_orderkey) AS support_cnt
FROM lineitem JOIN orders ON o_orderkey = l_orderkey GROUP BY l_returnflag HAVING count(DISTINCT l_orderkey) >= {sql._least(0.1)}""")(_seeds(lambda s, f: db.trade_star(s, f, edge_labels=True), 0.1))
query("class_seeds_basket", f"WITH RECURSIVE {sql.basket()} SELECT 'any' AS source, 'any' AS target, 0 AS elabel, count(DISTINCT g) AS support_cnt FROM e HAVING count(DISTINCT g) >= {sql._least(0.1)}")(_seeds(db.basket_chain, 0.1))
query("class_seeds_tag_chain", f"WITH RECURSIVE {sql.TAGS} SELECT 'element' AS source, 'element' AS target, 0 AS elabel, count(DISTINCT g) AS support_cnt FROM e HAVING count(DISTINCT g) >= {sql._least(0.1)}")(_seeds(db.page_tag_chain, 0.1))


def _two_edge_shapes(build, eps: float) -> Query:
    def run(spark, folder):
        graphs, tax = build(spark, folder)
        mined = mine_classes(graphs, tax.unify_roots(), graphs.min_count(eps), 2)
        rows = []
        for cid, code in mined.codes.items():
            if len(code) == 2 and len(labels_of(code)) == 3:
                (a, b, *_), (c, d, *_) = edges_of(code)
                rows.append(("out" if a == c else "in" if b == d else "chain", mined.counts[cid]))
        return spark.createDataFrame(rows, "shape string, support_cnt long")

    return run


query("classes_2edge_trade", sql.two_edge_classes_star(sql.TRADE, 0.1))(_two_edge_shapes(db.trade_star, 0.1))
query("classes_2edge_history", sql.two_edge_classes_path(sql.HISTORY, 0.1))(_two_edge_shapes(db.customer_history, 0.1))


def _relabelled_history(spark, folder):
    graphs, tax = db.customer_history(spark, folder)
    roots = most_general(graphs.vertices, tax).select("graph_id", "vid", F.col("root").alias("label"))
    return GraphDb(roots, graphs.edges, graphs.directed, graphs.n_graphs, "relabelled"), tax


# classes of the relabelled database are those of the database itself: both queries have the same SQL
query("classes_2edge_relabelled_history", sql.two_edge_classes_path(sql.HISTORY, 0.1))(_two_edge_shapes(_relabelled_history, 0.1))


@query("occ_index_trade", sql.occurrence_index(sql.TRADE, 0.05))
def occ_index_trade(spark, folder):
    graphs, tax = db.trade_star(spark, folder)
    m = graphs.min_count(0.05)
    mined = mine_classes(graphs, tax, m, 1)
    entry = occindex.entries(mined.occ, tax, m)
    return entry.join(F.broadcast(tax.labels), F.col("label") == F.col("label_id")).select("pos", F.col("name").alias("label"), "n_occ", "n_graphs")


@query("covered_trade", f"SELECT pos, label FROM ({sql.occurrence_index(sql.TRADE, 1e-9)})")
def covered_trade(spark, folder):
    """The labels that each position of the one-edge class covers."""
    graphs, tax = db.trade_star(spark, folder)
    covered = occindex.covered(mine_classes(graphs, tax, 1, 1).occ, tax)
    return covered.join(F.broadcast(tax.labels), F.col("label") == F.col("label_id")).select("pos", F.col("name").alias("label"))


@query("occ_bitmaps_trade", f"SELECT pos, label, n_occ FROM ({sql.occurrence_index(sql.TRADE, 1e-9)})")
def occ_bitmaps_trade(spark, folder):
    """Occurrence sets as bitmaps: the bits set equal the occurrences counted."""
    graphs, tax = db.trade_star(spark, folder)
    mined = mine_classes(graphs, tax, 1, 1)
    bits = occindex.bitmaps(mined.occ, tax).groupBy("pos", "label").agg(F.sum(F.bitmap_count("bitmap")).alias("n_occ"))
    return bits.join(F.broadcast(tax.labels), F.col("label") == F.col("label_id")).select("pos", F.col("name").alias("label"), "n_occ")


@query("iso_tests_trade", sql.iso_tests(sql.TRADE, 0.05))
def iso_tests_trade(spark, folder):
    graphs, tax = db.trade_star(spark, folder)
    _, shared = mine(graphs, tax, 0.05, max_edges=1)
    _, alone = baselines.naive(graphs, tax, 0.05, max_edges=1)
    return spark.createDataFrame([(int(shared.values["iso_tests"]), int(alone.values["iso_tests"]))], "class_tests long, pattern_tests long")


@query("gen_count_per_pattern", f"SELECT pattern, an * bn AS n_generalised FROM (SELECT x.l || ' > ' || y.l AS pattern, count(DISTINCT x.anc) AS an, count(DISTINCT y.anc) AS bn FROM (SELECT label AS l, anc FROM ({sql.closure(sql.NATION_PAR)})) x, (SELECT label AS l, anc FROM ({sql.closure(sql.NATION_PAR)})) y WHERE x.l IN ('N0', 'N1', 'R0', 'world') AND y.l IN ('N0', 'N1', 'R0', 'world') GROUP BY x.l, y.l)")
def gen_count_per_pattern(spark, folder):
    tax = db.nation_taxonomy(spark, folder)
    some = tax.labels.where(F.col("name").isin("N0", "N1", "R0", "world")).select("label_id", "name").collect()
    rows = [(f"{a['name']} > {b['name']}", k, x["label_id"]) for a in some for b in some for k, x in enumerate((a, b))]
    return measures.generalisation_counts(spark.createDataFrame(rows, "key string, pos int, label int"), tax).select(F.col("key").alias("pattern"), "n_generalised")


@query("index_updates_trade", f"WITH RECURSIVE {sql.TRADE}, {sql._UP}, n AS (SELECT l, count(DISTINCT x) AS k FROM anc GROUP BY l) SELECT CAST(sum(p.k + q.k) AS BIGINT) AS updates FROM (SELECT DISTINCT g, v, a, b FROM e) e JOIN n p ON p.l = e.a JOIN n q ON q.l = e.b")
def index_updates_trade(spark, folder):
    graphs, tax = db.trade_star(spark, folder)
    mined = mine_classes(graphs, tax, 1, 1)
    return measures.index_updates(mined.occ, tax).agg(F.sum("updates").alias("updates"))


@query("index_space_trade", f"SELECT count(*) AS labels, CAST(sum(n_occ) AS BIGINT) AS occurrence_bits FROM ({sql.occurrence_index(sql.TRADE, 0.05)})")
def index_space_trade(spark, folder):
    graphs, tax = db.trade_star(spark, folder)
    m = graphs.min_count(0.05)
    return measures.index_space(occindex.entries(mine_classes(graphs, tax, m, 1).occ, tax, m)).select("labels", "occurrence_bits")


@query("support_given_patterns", f"""WITH RECURSIVE {sql.TRADE}, {sql._UP}, p AS (SELECT * FROM (VALUES ('R1', 'R4'), ('world', 'R1'), ('N3', 'world'), ('N1', 'N1')) t(a, b)),
one AS (SELECT p.a || ' > ' || p.b AS pattern, count(DISTINCT e.g) AS support_cnt FROM p LEFT JOIN (e JOIN anc u ON u.l = e.a JOIN anc v ON v.l = e.b) ON u.x = p.a AND v.x = p.b GROUP BY p.a, p.b),
two AS (SELECT 'R0 < world > R1' AS pattern, count(DISTINCT x.g) AS support_cnt FROM e x JOIN e y ON x.g = y.g AND x.v <> y.v JOIN anc u ON u.l = x.b AND u.x = 'R0' JOIN anc w ON w.l = y.b AND w.x = 'R1')
SELECT * FROM one UNION ALL SELECT * FROM two""")
def support_given_patterns(spark, folder):
    """Supports of patterns that are handed in, matched together."""
    graphs, tax = db.trade_star(spark, folder)
    number = {n: x for x, n in tax.local().names.items()}
    names = [("R1", "R4"), ("world", "R1"), ("N3", "world"), ("N1", "N1")]
    codes = {k: given.code_of([number[a], number[b]], [(0, 1, 0, 1)]) for k, (a, b) in enumerate(names)}
    codes[len(names)] = given.code_of([number["world"], number["R0"], number["R1"]], [(0, 1, 0, 1), (0, 2, 0, 1)])
    shown = spark.createDataFrame([(k, f"{a} > {b}") for k, (a, b) in enumerate(names)] + [(len(names), "R0 < world > R1")], "cid int, pattern string")
    return given.support(graphs, tax, codes).join(shown, "cid").select("pattern", "support_cnt")


@query("overgeneral_literal_dialogue", f"{sql.frequent_pairs(sql.DIALOGUE, 0.2)} SELECT f.a || ' > ' || f.b AS pattern, f.n AS support_cnt FROM f JOIN over_ o ON f.a = o.a AND f.b = o.b AND f.n = o.n")
def overgeneral_literal_dialogue(spark, folder):
    """Over-general patterns found by comparing patterns with each other, as the definition words it: the more special one may
    have further edges (in a path no two vertices do)."""
    graphs, tax = db.dialogue_path(spark, folder)
    frequent, _ = baselines.frequent_generalised(graphs, tax, 0.2, 1)
    return as_text(given.overgeneral(frequent, tax, "one_way"))


@query("overgeneral_rules_toy", "SELECT * FROM (VALUES ('both', 0), ('one_way', 3)) t(rule, n_overgeneral)")
def overgeneral_rules_toy(spark, folder):
    """Two triangles of one label: three-node chains have the support of the triangle, one edge less.  The literal rule
    calls them over-general for that, the rule inside a class does not.  A triangle's corners differ in the edge opposite."""
    tax = Taxonomy.of(spark, {"b": ["a"]})
    number = {n: x for x, n in tax.local().names.items()}
    vertices = spark.createDataFrame([(g, v, number["b"]) for g in (1, 2) for v in range(3)], "graph_id long, vid int, label int")
    edges = spark.createDataFrame([(g, i, j, el) for g in (1, 2) for i, j, el in ((0, 1, 1), (1, 2, 2), (0, 2, 3))], "graph_id long, src int, dst int, elabel int")
    patterns, _ = mine(GraphDb(vertices, edges, False, 2), tax, 1.0)
    return spark.createDataFrame([(rule, given.overgeneral(patterns, tax, rule).count()) for rule in ("both", "one_way")], "rule string, n_overgeneral int")


@query("gen_sub_iso_graphs", f"""WITH RECURSIVE {sql.DIALOGUE}, {sql._UP} SELECT g AS graph_id, bool_or(u.x = 'human' AND v.x = 'machine') AS matches FROM e JOIN anc u ON u.l = e.a JOIN anc v ON v.l = e.b GROUP BY g""")
def gen_sub_iso_graphs(spark, folder):
    """Whether a pattern generalises some part of each graph, by the pairwise test."""
    graphs, tax = db.dialogue_path(spark, folder)
    number = {n: x for x, n in tax.local().names.items()}
    v = graphs.vertices.groupBy("graph_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("vid", "label"))), lambda x: x["label"]).alias("labels"))
    e = graphs.edges.groupBy("graph_id").agg(F.collect_list(F.struct(F.col("src").alias("i"), F.col("dst").alias("j"), "elabel", F.lit(1).alias("dir"))).alias("edges"))
    rows = v.join(e, "graph_id").select("graph_id", F.struct("labels", "edges").alias("g"))
    pattern = F.struct(F.array(F.lit(number["human"]), F.lit(number["machine"])).alias("labels"), F.array(F.struct(F.lit(0).alias("i"), F.lit(1).alias("j"), F.lit(0).alias("elabel"), F.lit(1).alias("dir"))).alias("edges"))
    return rows.select("graph_id", udfs.gen_sub_iso(tax)(pattern, F.col("g")).alias("matches"))


@query("growth_shapes", """WITH d AS (SELECT event_type AS k, date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS x, count(*) AS n FROM events GROUP BY ALL),
p AS (SELECT 'arrivals ' || k AS series, CAST(x AS DOUBLE) AS x, CAST(sum(n) OVER (PARTITION BY k ORDER BY x) AS DOUBLE) AS t FROM d
      UNION ALL SELECT 'values ' || event_type, floor(value / 10), CAST(count(*) AS DOUBLE) FROM events GROUP BY ALL)
SELECT series, CASE WHEN regr_r2(ln(t), x) > regr_r2(t, x) THEN 'exponential' ELSE 'linear' END AS shape FROM p GROUP BY series""")
def growth_shapes(spark, folder):
    """How events of each kind add up over the days, and how their numbers fall with the value."""
    rows = read(spark, folder, "events").select("event_type", F.unix_date(F.col("ts").cast("date")).cast("double").alias("day"), F.floor(F.col("value") / 10).cast("double").alias("band"))
    daily = rows.groupBy("event_type", F.col("day").alias("x")).agg(F.count(F.lit(1)).alias("n"))
    arrived = F.sum("n").over(Window.partitionBy("event_type").orderBy("x"))  # a row per kind and day
    points = daily.select(F.concat(F.lit("arrivals "), "event_type").alias("series"), "x", arrived.cast("double").alias("t")).unionByName(
        rows.groupBy(F.concat(F.lit("values "), "event_type").alias("series"), F.col("band").alias("x")).agg(F.count(F.lit(1)).cast("double").alias("t"))
    )
    return measures.growth_shape(points).select("series", "shape")


# -- comparisons and workloads ----------------------------------------------------------------------------------


@query("implicit_gain_trade", f"SELECT (SELECT count(*) FROM ({sql.exact_1edge(sql.TRADE, 0.05)})) AS n_exact, (SELECT count(*) FROM ({sql.mined_1edge(sql.TRADE, 0.05)})) AS n_taxonomy")
def implicit_gain_trade(spark, folder):
    graphs, tax = db.trade_star(spark, folder)
    a, _ = baselines.exact(graphs, tax, 0.05, 1)
    b, _ = mine(graphs, tax, 0.05, max_edges=1)
    return spark.createDataFrame([(a.count(), b.count())], "n_exact long, n_taxonomy long")


@query("methods_agree", "SELECT * FROM (VALUES ('rows', CAST(1.0 AS DOUBLE), CAST(1.0 AS DOUBLE)), ('bitmap', 1.0, 1.0), ('join_enumerator', 1.0, 1.0), ('level_join', 1.0, 1.0), ('naive', 1.0, 1.0), ('plain_class_first', 1.0, 1.0)) t(method, precision, recall)")
def methods_agree(spark, folder):
    """Precision and recall of every method's pattern set against the class-first miner's."""
    graphs, tax = db.dialogue_path(spark, folder)
    base, _ = mine(graphs, tax, 0.2, max_edges=2)
    others = {
        "rows": mine(graphs, tax, 0.2, max_edges=2, physical="rows")[0],
        "bitmap": mine(graphs, tax, 0.2, max_edges=2, physical="bitmap")[0],
        "join_enumerator": mine(graphs, tax, 0.2, max_edges=2, enumerator="join")[0],
        "level_join": baselines.level_join(graphs, tax, 0.2, 2)[0],
        "naive": baselines.naive(graphs, tax, 0.2, 2)[0],
        "plain_class_first": baselines.plain(graphs, tax, 0.2, 2)[0],
    }
    out = None
    for name, patterns in others.items():
        row = measures.exactness(as_text(patterns).withColumnRenamed("pattern", "pattern_id"), as_text(base).withColumnRenamed("pattern", "pattern_id")).select(F.lit(name).alias("method"), F.col("precision").cast("double").alias("precision"), F.col("recall").cast("double").alias("recall"))
        out = row if out is None else out.unionByName(row)
    return out


_SETTINGS = ", ".join(f"('{n}')" for n in workloads.settings())


@query("ablation_counts", f"SELECT switches, pattern_count FROM (VALUES {_SETTINGS}) t(switches), (SELECT count(*) AS pattern_count FROM ({sql.mined_2edge(sql.DIALOGUE, 0.2)}))")
def ablation_counts(spark, folder):
    """All 32 settings of the five switches give one pattern set."""
    return workloads.w10_ablation(spark, db.dialogue_path(spark, folder), eps=0.2, workers=4).select("switches", "pattern_count")


@query("ablation_counters_dom")
def ablation_counters_dom(spark, folder):
    """What each switch saves, on the page trees; the tests check the direction of each counter."""
    one_off = {k: v for k, v in workloads.settings().items() if "," not in k or k.count(",") == 4}
    return workloads.w10_ablation(spark, db.page_dom(spark, folder), eps=0.5, max_edges=1, chosen=one_off, workers=4).drop("time_ms")


_COHORTS = range(25)
#: As a LIMIT of the SQL, beyond any table: a cohort is all customers of a nation.
_ALL = 1 << 60


@query("cohort_conservation", f"WITH c AS ({' UNION ALL '.join(f'SELECT {k} AS cohort, count(*) AS pattern_count FROM ({sql.mined_1edge(sql.cohort(k, _ALL), 0.2)})' for k in _COHORTS)}) SELECT CAST(cohort AS INTEGER) AS cohort, pattern_count, CAST(rank() OVER (ORDER BY pattern_count DESC) AS INTEGER) AS rank FROM c")
def cohort_conservation(spark, folder):
    """All cohorts in one run; the one with most patterns is the most conserved."""
    patterns, _ = mine_groups(*db.nation_cohorts(spark, folder, None), 0.2, max_edges=1)
    counts = spark.range(25).select(F.col("id").cast("int").alias("cohort")).join(patterns.groupBy(F.col("grp").alias("cohort")).agg(F.count(F.lit(1)).alias("pattern_count")), "cohort", "left")
    return measures.conservation_rank(counts.select("cohort", F.coalesce("pattern_count", F.lit(0)).alias("pattern_count")))


@query("mined_2edge_cohorts", " UNION ALL ".join(f"SELECT CAST({k} AS INTEGER) AS cohort, pattern, support_cnt FROM ({sql.mined_2edge(sql.cohort(k, _ALL), 0.2)})" for k in _COHORTS))
def mined_2edge_cohorts(spark, folder):
    patterns, _ = mine_groups(*db.nation_cohorts(spark, folder, None), 0.2, max_edges=2)
    walk = as_text(patterns.withColumn("labels", F.transform("labels", lambda x: F.concat(F.col("grp").cast("string"), F.lit("\x1f"), x))))
    own = F.split_part("pattern", F.lit("\x1f"), F.lit(1)).cast("int")
    return walk.select(own.alias("cohort"), F.regexp_replace("pattern", "[0-9]+\x1f", "").alias("pattern"), "support_cnt")


@query("hidden_overgeneral_cohorts", f"SELECT CAST(sum(n_frequent) AS BIGINT) AS n_frequent, CAST(sum(n_kept) AS BIGINT) AS n_kept FROM ({' UNION ALL '.join(f'SELECT * FROM ({sql.overgeneral_1edge(sql.cohort(k, _ALL), 0.2)})' for k in _COHORTS)})")
def hidden_overgeneral_cohorts(spark, folder):
    """Over all cohorts: frequent one-edge patterns, and those that are left without the over-general."""
    # contraction skips over-general vectors; without it every frequent one is made
    _, runs = mine_groups(*db.nation_cohorts(spark, folder, None), 0.2, max_edges=1, enh=Enhancements(contract=False, start_lower=False))
    total = {k: sum(run.values[k] for run in runs.values()) for k in ("vectors", "copies", "pattern_count")}
    return spark.createDataFrame([(total["vectors"] - total["copies"], total["pattern_count"])], "n_frequent long, n_kept long")


@query("conserved_fragments", f"""WITH c AS ({' UNION ALL '.join(f"SELECT CAST({k} AS INTEGER) AS cohort, count(*) AS pattern_count FROM ({sql.mined_2edge(sql.cohort(k, _ALL), 0.2)})" for k in _COHORTS)}),
g AS (SELECT c_nationkey AS cohort, o_custkey AS g, count(*) AS v FROM orders JOIN customer ON c_custkey = o_custkey GROUP BY ALL),
p AS (SELECT cohort, count(*) AS n_graphs, round(avg(v), 6) AS avg_nodes, round(avg(v - 1), 6) AS avg_edges FROM g GROUP BY cohort)
SELECT cohort, pattern_count, coalesce(n_graphs, 0) AS n_graphs, avg_nodes, avg_edges, CAST(rank() OVER (ORDER BY pattern_count DESC) AS INTEGER) AS rank FROM c LEFT JOIN p USING (cohort)""")
def conserved_fragments(spark, folder):
    """Each cohort by a run of its own, with the sizes of its graphs."""
    return workloads.w7_conserved_fragments(spark, folder, workers=4).drop("time_ms")


# -- sweeps over generated databases with the published parameters ----------------------------------------------


def _set_sql(name: str) -> str:
    n, edges, nodes, density, concepts, links, depth = db._SETS[name]
    return sql.synthetic(n, edges, nodes, density, db.level_sizes(concepts, depth), links)


def _by_size(spark, runs: dict[str, Callable]) -> DataFrame:
    """Numbers of patterns by size of several runs."""

    def counted(param: str, run: Callable) -> list[tuple]:
        return [(param, r["n_edges"], r["count"]) for r in run().groupBy("n_edges").count().collect()]

    rows = workloads.at_once([lambda x=x: counted(*x) for x in runs.items()])
    return spark.createDataFrame([r for part in rows for r in part], "param string, n_edges int, pattern_count long")


def _published(name: str, sets: list[str]) -> None:
    """Patterns of every size of some published sets, at support 0.2; the SQL knows of one and two edges, and none is larger."""
    oracle = " UNION ALL ".join(f"SELECT '{p}' AS param, CAST(n_edges AS INTEGER) AS n_edges, pattern_count FROM ({sql.undirected_counts(_set_sql(p), 0.2)})" for p in sets)
    query(name, oracle)(lambda spark, folder: _by_size(spark, {p: lambda p=p: mine(*db.published_set(spark, p), 0.2)[0] for p in sets}))


_published("size_sweep", [f"D{n}" for n in (1000, 2000, 3000, 4000, 5000)])
_published("graph_size_sweep", [f"NC{n}" for n in (10, 20, 30, 40)])
_published("density_sweep", ["ED06", "ED09", "ED10", "ED11"])
_published("depth_sweep", [f"TD{n}" for n in range(5, 16)])
_published("taxonomy_size_sweep", [f"TS{n}" for n in (25, 50, 100, 200, 400, 800, 1600, 3200)])

_SUPPORTS = (0.6, 0.5, 0.4, 0.3, 0.2, 0.1, 0.05, 0.02)


@query("support_sweep", " UNION ALL ".join(f"SELECT 'eps={e}' AS param, CAST(n_edges AS INTEGER) AS n_edges, pattern_count FROM ({sql.undirected_counts(_set_sql('D4000'), e)})" for e in _SUPPORTS[:-2]))
def support_sweep(spark, folder):
    """Supports down to a tenth, patterns of every size; below, three edges appear and SQL ends."""
    built = db.published_set(spark, "D4000")
    return _by_size(spark, {f"eps={e}": lambda e=e: mine(*built, e)[0] for e in _SUPPORTS[:-2]})


@query("support_sweep_low")
def support_sweep_low(spark, folder):
    """The lowest supports, where the number of patterns jumps."""
    built = db.published_set(spark, "D4000")
    return _by_size(spark, {f"eps={e}": lambda e=e: mine(*built, e)[0] for e in _SUPPORTS[-2:]})


@query("published_profiles", " UNION ALL ".join(f"""SELECT '{p}' AS name, n_graphs, avg_nodes, avg_edges, distinct_labels, avg_density FROM (
WITH RECURSIVE {_set_sql(p)}, c AS (SELECT g, v, coalesce(k, 0) AS e FROM graph_ LEFT JOIN (SELECT g, count(*) AS k FROM one GROUP BY g) USING (g))
SELECT count(*) AS n_graphs, round(avg(v), 6) AS avg_nodes, round(avg(e), 6) AS avg_edges, (SELECT count(DISTINCT l) FROM vert) AS distinct_labels, round(avg(2 * e / CAST(v * v AS DOUBLE)), 6) AS avg_density FROM c)""" for p in db._SETS))
def published_profiles(spark, folder):
    """The profile of every generated set, as the published table has it."""
    rows = workloads.at_once([lambda n=n: (n, *profile(db.published_set(spark, n)[0]).first()) for n in db._SETS])
    return spark.createDataFrame(rows, "name string, n_graphs long, avg_nodes double, avg_edges double, avg_density double, distinct_labels long")


def _sweep_sql(points: list[tuple[str, str, float, bool]]) -> str:
    return " UNION ALL ".join(f"SELECT '{p}' AS param, count(*) AS pattern_count FROM ({sql.mined_1edge(base, eps, directed)})" for p, base, eps, directed in points)


def _sweep(name: str, points: list[tuple[str, Callable, str, float, bool]]) -> None:
    """One-edge pattern counts along a parameter over whole tables, without times, so that SQL can follow."""

    def run(spark, folder):
        counted = lambda p, build, eps: (p, mine(*build(spark, folder), eps, max_edges=1)[0].count())
        rows = workloads.at_once([lambda p=p, b=b, e=e: counted(p, b, e) for p, b, _, e, _ in points])
        return spark.createDataFrame(rows, "param string, pattern_count long")

    query(name, _sweep_sql([(p, *rest) for p, _, *rest in points]))(run)


_BASKET_SUPPORTS = (0.6, 0.4, 0.2, 0.1, 0.05)


@query("support_sweep_basket", _sweep_sql([(f"eps={e}", sql.basket(), e, False) for e in _BASKET_SUPPORTS]))
def support_sweep_basket(spark, folder):
    """The orders are read, and their classes mined, once for all supports."""
    runs = mine_supports(*db.basket_chain(spark, folder), list(_BASKET_SUPPORTS), max_edges=1)
    return spark.createDataFrame([(f"eps={e}", run.values["pattern_count"]) for e, (_, run) in zip(_BASKET_SUPPORTS, runs, strict=True)], "param string, pattern_count long")


_BASKET_WINDOWS = (1, 2, 3)


@query("density_sweep_basket", _sweep_sql([(f"w{w}", sql.basket(window=w), 0.1, False) for w in _BASKET_WINDOWS]))
def density_sweep_basket(spark, folder):
    """The orders are read, and their classes mined, once, with the widest window; the narrower ones lie in it."""
    runs = mine_nested(*db.basket_windows(spark, folder, max(_BASKET_WINDOWS)), 0.1, list(_BASKET_WINDOWS), max_edges=1)
    return spark.createDataFrame([(f"w{w}", run.values["pattern_count"]) for w, (_, run) in zip(_BASKET_WINDOWS, runs, strict=True)], "param string, pattern_count long")


_sweep("customer_basket", [("NC", lambda s, f: db.basket_chain(s, f, graph="customer"), sql.basket("o_custkey", "JOIN orders ON o_orderkey = l_orderkey"), 0.3, False)])


@query("shared_occurrences_toy", "SELECT CAST(4 AS INTEGER) AS shared_tests, CAST(6 AS INTEGER) AS separate_tests, CAST(2 AS INTEGER) AS patterns")
def shared_occurrences_toy(spark, folder):
    return workloads.w11_shared_occurrences(spark, folder)


@query("top_patterns_trade", f"SELECT * FROM ({sql.mined_1edge(sql.TRADE, 0.05)}) ORDER BY support_cnt DESC, pattern LIMIT 10")
def top_patterns_trade(spark, folder):
    return _mined(db.trade_star, 0.05, 1)(spark, folder).orderBy(F.desc("support_cnt"), "pattern").limit(10)


@query("pattern_filter_subtree", f"WITH p AS ({sql.mined_1edge(sql.TRADE, 0.05)}), under AS (SELECT label FROM ({sql.closure(sql.NATION_PAR)}) WHERE anc = 'R1') SELECT DISTINCT p.* FROM p JOIN under u ON split_part(pattern, ' > ', 1) = u.label OR split_part(pattern, ' > ', 2) = u.label")
def pattern_filter_subtree(spark, folder):
    graphs, tax = db.trade_star(spark, folder)
    patterns, _ = mine(graphs, tax, 0.05, max_edges=1)
    return as_text(patterns.where(udfs.touches_subtree(tax, "R1") & udfs.max_edges(1) & udfs.min_support(0.05)))


# -- sessions and streams -----------------------------------------------------------------------------------------


@query("session_graphs", f"WITH {sql.SESSIONS} SELECT session, user_id, count(*) AS n_events, string_agg(event_type || '|' || {sql._BAND}, ' > ' ORDER BY ts, event_id) AS path FROM s1 GROUP BY session, user_id")
def session_graphs(spark, folder):
    rows = db.sessions(read(spark, folder, "events")).withColumn("name", F.concat_ws("|", "event_type", db.band(F.col("value"))))
    steps = rows.groupBy("session", "user_id").agg(F.array_sort(F.collect_list(F.struct("ts", "event_id", "name"))).alias("s"))
    return steps.select("session", "user_id", F.size("s").cast("long").alias("n_events"), F.array_join(F.transform("s", lambda x: x["name"]), " > ").alias("path"))


def _closed(column: str, gap_hours: int) -> str:
    """What a stream has closed: windows that end before the watermark, which trails the last event by an hour."""
    return f"{column} + INTERVAL {gap_hours} HOUR <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)"


@query("stream_session_graphs", f"WITH {sql.SESSIONS}, g AS (SELECT session, user_id, count(*) AS n_events, max(ts) AS last_ts, string_agg(event_type || '|' || {sql._BAND}, ' > ' ORDER BY ts, event_id) AS path FROM s1 GROUP BY session, user_id) SELECT user_id, n_events, path FROM g WHERE {_closed('last_ts', 12)}")
def stream_session_graphs(spark, folder):
    """Sessions that a stream has closed; an event exactly one gap later opens a new one in a session window."""
    rows = stream.run_once(stream.session_graphs(stream.events(spark, f"{folder}/events.parquet")))
    return rows.select("user_id", F.col("n_events").cast("long").alias("n_events"), F.array_join("path", " > ").alias("path"))


def _windowed(hours: int, slide: int | None) -> str:
    grid = slide or hours
    starts = f"time_bucket(INTERVAL {grid} HOUR, ts, TIMESTAMP '1970-01-01') - INTERVAL {grid} HOUR * k"
    return f"""WITH RECURSIVE {sql.SESSION_PAR}, {sql._UP},
w AS (SELECT {starts} AS start, event_type || '|' || {sql._BAND} AS l, ts FROM events, (SELECT unnest(range({hours // grid})) AS k)),
c AS (SELECT start, x AS general, count(*) AS n FROM w JOIN anc ON w.l = anc.l GROUP BY 1, 2)
SELECT strftime(start, '%Y-%m-%d %H:%M:%S') AS start, general, n FROM c WHERE {_closed('start', hours)}"""


def _label_counts(window: str, slide: str | None) -> Query:
    def run(spark, folder):
        counted = stream.label_counts(stream.events(spark, f"{folder}/events.parquet"), db.session_taxonomy(spark), window, slide)
        return stream.run_once(counted).select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "general", "n")

    return run


query("stream_label_tumbling", _windowed(6, None))(_label_counts("6 hours", None))
query("stream_label_sliding", _windowed(6, 3))(_label_counts("6 hours", "3 hours"))


@query("stream_view_purchase", "SELECT v.user_id, v.event_id AS view_id, b.event_id AS buy_id FROM events v JOIN events b ON v.user_id = b.user_id AND b.ts BETWEEN v.ts AND v.ts + INTERVAL 2 HOUR WHERE v.event_type = 'view' AND b.event_type = 'purchase'")
def stream_view_purchase(spark, folder):
    return stream.run_once(stream.view_to_purchase(stream.events(spark, f"{folder}/events.parquet")))


@query("stream_distinct_events", "SELECT DISTINCT event_id FROM events")
def stream_distinct_events(spark, folder):
    return stream.run_once(stream.distinct_events(stream.events(spark, f"{folder}/events.parquet")).select("event_id"))


@query("stream_error_sessions", f"""WITH {sql.SESSIONS}, l AS (SELECT user_id, max(session_no) AS last_no FROM (SELECT *, sum(CASE WHEN fresh THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS session_no FROM s0) GROUP BY user_id),
n AS (SELECT *, sum(CASE WHEN fresh THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS session_no FROM s0)
SELECT user_id, count(*) AS n_events, count(*) FILTER (event_type = 'error') AS errors FROM n JOIN l USING (user_id) WHERE session_no = last_no GROUP BY user_id""")
def stream_error_sessions(spark, folder):
    """Events and errors of every user's last session, from keyed state."""
    return stream.run_once(stream.error_sessions(stream.events(spark, f"{folder}/events.parquet")), "update")


# -- surrounding operators ----------------------------------------------------------------------------------------


@query("join_range_bands", "SELECT b.band, count(*) AS n, CAST(round(sum(value), 2) AS DOUBLE) AS total FROM events JOIN (VALUES (0, -1e18, 15), (1, 15, 35), (2, 35, 70), (3, 70, 1e18)) b(band, low, high) ON value >= low AND value < high GROUP BY b.band")
def join_range_bands(spark, folder):
    bands = spark.createDataFrame([(0, -1e18, 15.0), (1, 15.0, 35.0), (2, 35.0, 70.0), (3, 70.0, 1e18)], "band int, low double, high double")
    joined = read(spark, folder, "events").join(F.broadcast(bands), (F.col("value") >= F.col("low")) & (F.col("value") < F.col("high")))  # four rows
    return joined.groupBy("band").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 2).alias("total"))


@query("join_asof_error", "SELECT event_id, coalesce((SELECT arg_max(p.event_id, (p.ts, p.event_id)) FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'purchase' AND (p.ts < e.ts OR p.ts = e.ts AND p.event_id < e.event_id)), -1) AS purchase_id FROM events e WHERE event_type = 'error'")
def join_asof_error(spark, folder):
    """The last purchase before each error: one sort per user instead of a join of all pairs."""
    order = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    bought = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(order)
    return read(spark, folder, "events").select("event_id", "user_id", "ts", "event_type").withColumn("purchase_id", bought).where("event_type = 'error'").select("event_id", F.coalesce("purchase_id", F.lit(-1)).alias("purchase_id"))


@query("set_ops_methods", f"WITH a AS ({sql.mined_1edge(sql.DIALOGUE, 0.1)}), b AS ({sql.exact_1edge(sql.DIALOGUE, 0.1)}) SELECT (SELECT count(*) FROM (SELECT * FROM a INTERSECT SELECT * FROM b)) AS both_, (SELECT count(*) FROM (SELECT * FROM a EXCEPT SELECT * FROM b)) AS only_taxonomy, (SELECT count(*) FROM (SELECT * FROM b EXCEPT SELECT * FROM a)) AS only_exact")
def set_ops_methods(spark, folder):
    graphs, tax = db.dialogue_path(spark, folder)
    a = as_text(mine(graphs, tax, 0.1, max_edges=1)[0])
    b = as_text(baselines.exact(graphs, tax, 0.1, 1)[0])
    return spark.createDataFrame([(a.intersect(b).count(), a.exceptAll(b).count(), b.subtract(a).count())], "both_ long, only_taxonomy long, only_exact long")


@query("window_frames_events", "SELECT event_id, rank() OVER (PARTITION BY user_id ORDER BY value DESC, event_id) AS value_rank, CAST(ntile(4) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS INTEGER) AS quarter, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS last_hour FROM events")
def window_frames_events(spark, folder):
    own = Window.partitionBy("user_id")
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    rows = read(spark, folder, "events").withColumn("at", at)
    return rows.select(
        "event_id",
        F.rank().over(own.orderBy(F.desc("value"), "event_id")).cast("long").alias("value_rank"),
        F.ntile(4).over(own.orderBy("ts", "event_id")).alias("quarter"),
        F.count(F.lit(1)).over(own.orderBy("at").rangeBetween(-3_600_000_000, 0)).alias("last_hour"),
    )


@query("cube_region_flag", "SELECT coalesce(r_name, '*') AS region, coalesce(l_returnflag, '*') AS flag, CAST(grouping(r_name) + grouping(l_returnflag) AS INTEGER) AS folded, count(*) AS n FROM lineitem JOIN supplier ON s_suppkey = l_suppkey JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY CUBE (r_name, l_returnflag)")
def cube_region_flag(spark, folder):
    s = read(spark, folder, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").alias("n_nationkey"))
    n = read(spark, folder, "nation").select("n_nationkey", F.col("n_regionkey").alias("r_regionkey"))
    r = read(spark, folder, "region").select("r_regionkey", "r_name")
    places = s.join(F.broadcast(n), "n_nationkey").join(F.broadcast(r), "r_regionkey").select("l_suppkey", "r_name")
    cubed = read(spark, folder, "lineitem").select("l_suppkey", "l_returnflag").join(places, "l_suppkey").cube("r_name", "l_returnflag")
    counted = cubed.agg((F.grouping("r_name") + F.grouping("l_returnflag")).cast("int").alias("folded"), F.count(F.lit(1)).alias("n"))
    return counted.select(F.coalesce("r_name", F.lit("*")).alias("region"), F.coalesce("l_returnflag", F.lit("*")).alias("flag"), "folded", "n")


@query("json_props_labels", "SELECT CAST(json_extract(props, '$.k') AS BIGINT) % 5 AS bucket, count(*) AS n FROM events GROUP BY 1")
def json_props_labels(spark, folder):
    return read(spark, folder, "events").select((F.from_json("props", "k long")["k"] % 5).alias("bucket")).groupBy("bucket").agg(F.count(F.lit(1)).alias("n"))


@query("array_map_functions", f"SELECT label, count(*) AS n_ancestors, string_agg(anc, ',' ORDER BY anc) AS ancestors FROM ({sql.closure(sql.HISTORY_PAR)}) GROUP BY label")
def array_map_functions(spark, folder):
    """Ancestor sets as a map of arrays."""
    named = _closure_names(db.history_taxonomy(spark, folder)).groupBy("label").agg(F.collect_set("anc").alias("a"))
    as_map = named.select(F.map_from_arrays(F.array("label"), F.array(F.array_sort("a"))).alias("m"))
    pairs = as_map.select(F.explode("m").alias("label", "a"))
    return pairs.select("label", F.size("a").cast("long").alias("n_ancestors"), F.array_join("a", ",").alias("ancestors"))


@query("udtf_generalisations", f"SELECT label, anc AS ancestor, dist AS distance FROM ({sql.closure(sql.NATION_PAR)})")
def udtf_generalisations(spark, folder):
    tax = db.nation_taxonomy(spark, folder)
    udfs.register_table_functions(spark, tax)
    tax.labels.createOrReplaceTempView("lattice_labels")
    return spark.sql("SELECT a.name AS label, b.name AS ancestor, g.distance FROM lattice_labels a, LATERAL generalisations(a.label_id) g JOIN lattice_labels b ON b.label_id = g.ancestor")


@query("gen_iso_pairs", f"""WITH RECURSIVE {sql.NATION_PAR}, {sql._UP}, p AS (SELECT * FROM (VALUES ('N0', 'N1'), ('R0', 'N1'), ('R0', 'R1'), ('world', 'R1'), ('world', 'world')) t(a, b))
SELECT t.a || ' > ' || t.b AS general, s.a || ' > ' || s.b AS special, EXISTS (SELECT 1 FROM anc u, anc v WHERE u.l = s.a AND u.x = t.a AND v.l = s.b AND v.x = t.b) AS iso FROM p t, p s""")
def gen_iso_pairs(spark, folder):
    tax = db.nation_taxonomy(spark, folder)
    number = {r["name"]: r["label_id"] for r in tax.labels.collect()}
    shapes = [("N0", "N1"), ("R0", "N1"), ("R0", "R1"), ("world", "R1"), ("world", "world")]
    graph = lambda s: {"labels": [number[x] for x in s], "edges": [{"i": 0, "j": 1, "elabel": 0, "dir": 1}]}
    rows = [(f"{x[0]} > {x[1]}", f"{y[0]} > {y[1]}", graph(x), graph(y)) for x in shapes for y in shapes]
    pairs = spark.createDataFrame(rows, f"general string, special string, a {udfs.GRAPH}, b {udfs.GRAPH}")
    return pairs.select("general", "special", udfs.gen_iso(tax)("a", "b").alias("iso"))


@query("dom_elements")
def dom_elements(spark, folder):
    return db.page_elements(spark, folder).groupBy("tag").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("page_id").alias("n_pages"))


@query("ordered_generalisations", f"SELECT x.anc || ' > ' || y.anc AS pattern FROM ({sql.closure(sql.NATION_PAR)}) x, ({sql.closure(sql.NATION_PAR)}) y WHERE x.label = 'N0' AND y.label = 'N1'")
def ordered_generalisations(spark, folder):
    """All generalisations of one pattern: the product of its labels' ancestors."""
    tax = db.nation_taxonomy(spark, folder)
    number = {r["name"]: r["label_id"] for r in tax.labels.collect()}
    vectors = udfs.generalised_patterns([number["N0"], number["N1"]], tax)
    a, b = (tax.labels.select(F.col("label_id").alias(k), F.col("name").alias(n)) for k, n in (("x", "xn"), ("y", "yn")))
    return vectors.select(F.element_at("vec", 1).alias("x"), F.element_at("vec", 2).alias("y")).join(a, "x").join(b, "y").select(F.concat("xn", F.lit(" > "), "yn").alias("pattern"))


def flagship(spark: SparkSession, folder: str) -> DataFrame:
    """Class-first mining of the trade stars with all enhancements, up to two edges."""
    graphs, tax = db.trade_star(spark, folder)
    patterns, _ = mine(graphs, tax, 0.05, ALL, max_edges=2)
    return patterns


query("flagship_trade")(flagship)


# -- patterns of every size ---------------------------------------------------------------------------------------


def _every_size(build, eps: float, method: str) -> Query:
    def run(spark: SparkSession, folder: str) -> DataFrame:
        graphs, tax = build(spark, folder)
        patterns, _ = measures.METHODS[method](graphs, tax, eps, max_edges=None)
        return patterns.select("code", "n_edges", "support_cnt")

    return run


for _method in ("class_first", "plain_class_first", "level_join", "naive", "exact"):
    query(f"{_method}_dialogue_every_size")(_every_size(db.dialogue_path, 0.6, _method))


@query("flagship_trade_every_size")
def flagship_trade_every_size(spark, folder):
    """The flagship without a limit of edges, at a support where growth ends by itself."""
    graphs, tax = db.trade_star(spark, folder)
    patterns, _ = mine(graphs, tax, 0.6, ALL)
    return patterns
