"""Experiment workloads over the given tables: parameter sweeps that report time, patterns and profile per method."""

from __future__ import annotations

import time
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession

from .. import measures
from ..model import GraphDb, profile
from ..operators.class_first import Enhancements, mine, mine_classes, mine_groups
from ..storage import cut
from ..taxonomy import Taxonomy
from . import databases as db

RESULT = "workload string, param string, x double, method string, time_ms double, pattern_count long, iso_tests double, n_graphs long, avg_nodes double, avg_edges double, density double, budget_exceeded boolean"
#: Embedding rows of one level beyond which a method counts as out of memory.
BUDGET = 20_000_000


def _run(spark: SparkSession, workload: str, points, methods, eps, max_edges, budget: int = BUDGET, with_profile: bool = True) -> DataFrame:
    """points: (param, x, (graph database, taxonomy), eps or None)."""
    rows = []
    for param, x, (graphs, tax), own_eps in points:
        facts = profile(graphs).first() if with_profile else None
        for method in methods:
            options = {"max_edges": max_edges}
            if method in ("class_first", "naive", "level_join"):
                options["row_budget"] = budget
            _, m = measures.timed(method, graphs, tax, own_eps or eps, **options)
            rows.append((workload, param, float(x), method, m["time_ms"], m["pattern_count"], float(m.get("iso_tests", 0)), graphs.n_graphs, *((facts["avg_nodes"], facts["avg_edges"], facts["avg_density"]) if facts else (None, None, None)), bool(m.get("budget_exceeded", False))))
    return spark.createDataFrame(rows, RESULT)


THREE = ("class_first", "uncut_class_first", "level_join")


def at_once(jobs: list, workers: int = 4) -> list:
    """Results of several independent runs that go side by side: each is a chain of small Spark jobs.  Not for timing."""
    with ThreadPoolExecutor(workers) as pool:
        return [f.result() for f in [pool.submit(job) for job in jobs]]


def _sets(spark: SparkSession, workload: str, points: dict[str, float], methods, eps, max_edges, **options) -> DataFrame:
    return _run(spark, workload, [(name, x, db.published_set(spark, name), None) for name, x in points.items()], methods, eps, max_edges, **options)


def w1_database_size(spark, folder=None, sizes=(1000, 2000, 3000, 4000, 5000), eps=0.2, max_edges=None, methods=THREE, **options) -> DataFrame:
    return _sets(spark, "W1", {f"D{n}": n for n in sizes}, methods, eps, max_edges, **options)


def w2_graph_size(spark, folder=None, edges=(10, 20, 30, 40), eps=0.2, max_edges=None, methods=THREE, **options) -> DataFrame:
    return _sets(spark, "W2", {f"NC{e}": e for e in edges}, methods, eps, max_edges, **options)


def w3_edge_density(spark, folder=None, density=(6, 9, 10, 11), eps=0.2, max_edges=None, methods=("class_first",)) -> DataFrame:
    return _sets(spark, "W3", {f"ED{d:02d}": d / 100 for d in density}, methods, eps, max_edges)


def w4_taxonomy_depth(spark, folder=None, depths=tuple(range(5, 16)), eps=0.2, max_edges=None, methods=("class_first",)) -> DataFrame:
    return _sets(spark, "W4", {f"TD{d}": d for d in depths}, methods, eps, max_edges)


def w5_taxonomy_size(spark, folder=None, sizes=(25, 50, 100, 200, 400, 800, 1600, 3200), eps=0.2, max_edges=None, methods=("class_first",)) -> DataFrame:
    return _sets(spark, "W5", {f"TS{s}": s for s in sizes}, methods, eps, max_edges)


def w6_support(spark, folder=None, supports=(0.6, 0.5, 0.4, 0.3, 0.2, 0.1, 0.05, 0.02), max_edges=None, methods=("class_first", "level_join"), **options) -> DataFrame:
    graphs = db.published_set(spark, "D4000")
    return _run(spark, "W6", [(f"eps={e}", e, graphs, e) for e in supports], methods, None, max_edges, **options)


def w7_conserved_fragments(spark, folder, eps=0.2, max_edges=2, size: int | None = None, workers: int = 1) -> DataFrame:
    """A row per cohort: the time of its own run, its patterns and their rank, its graphs and their average nodes and edges."""

    def cohort(k: int) -> tuple:
        graphs, tax = db.nation_cohort(spark, folder, k, size)
        if not graphs.n_graphs:
            return k, 0.0, 0, 0, None, None
        graphs = GraphDb(cut(graphs.vertices, "cohort-vertices"), cut(graphs.edges, "cohort-edges"), True, graphs.n_graphs, graphs.name)
        facts = profile(graphs).first()
        at = time.perf_counter()
        _, run = mine(graphs, tax, eps, max_edges=max_edges)
        return k, 1000 * (time.perf_counter() - at), run.values["pattern_count"], graphs.n_graphs, facts["avg_nodes"], facts["avg_edges"]

    rows = at_once([lambda k=k: cohort(k) for k in range(25)], workers)
    counts = spark.createDataFrame(rows, "cohort int, time_ms double, pattern_count long, n_graphs long, avg_nodes double, avg_edges double")
    return measures.conservation_rank(counts)


def w8_small_alphabet(spark, folder, supports=(0.9, 0.7, 0.5, 0.3), max_edges=4, methods=("class_first",)) -> DataFrame:
    graphs = db.page_dom(spark, folder)
    return _run(spark, "W8", [(f"eps={e}", e, graphs, e) for e in supports], methods, None, max_edges)


def w9_profiles(spark, folder, generated: tuple[str, ...] = ()) -> DataFrame:
    """Profiles of the databases over the given tables, and of generated ones by name."""
    from pyspark.sql import functions as F

    out = None
    for name, build in (db.DATABASES | {n: lambda s, f, n=n: db.published_set(s, n) for n in generated}).items():
        row = profile(build(spark, folder)[0]).withColumn("name", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out


def settings() -> dict[str, Enhancements]:
    """All 32 settings of the five switches, named by those that are off."""
    names = list(Enhancements.__dataclass_fields__)
    out = {}
    for k in range(1 << len(names)):
        off = [n for i, n in enumerate(names) if k >> i & 1]
        out["no " + ", ".join(off) if off else "all"] = Enhancements(**dict.fromkeys(off, False))
    return out


ABLATION = "switches string, time_ms double, pattern_count long, and_operations long, index_labels long, lowered long, contracted long, vectors long, overgeneral long, hidden long, labels_kept long"


def w10_ablation(spark, built: tuple[GraphDb, Taxonomy], eps=0.1, max_edges=2, chosen: dict[str, Enhancements] | None = None, workers: int = 1, **options) -> DataFrame:
    """Settings of the switches: time of steps 1 and 3, patterns and counters.  The classes are mined once: no switch bears on them."""
    graphs, tax = built
    classes = mine_classes(graphs, tax.unify_roots(), graphs.min_count(eps), max_edges)
    every = len(tax.local().names)

    def setting(name: str, enh: Enhancements) -> tuple:
        v = mine(graphs, tax, eps, enh, max_edges, classes=classes, **options)[1].values
        return name, 1000 * (v["step1_s"] + v["step3_s"]), *[int(v.get(k, 0)) for k in ("pattern_count", "and_operations", "index_labels", "lowered", "contracted", "vectors", "overgeneral", "hidden")], int(v.get("labels_kept", every))

    return spark.createDataFrame(at_once([lambda x=x: setting(*x) for x in (chosen or settings()).items()], workers), ABLATION)


def w11_shared_occurrences(spark, folder=None, shape=None) -> DataFrame:
    """The toy of three graphs: isomorphism tests with shared occurrences and without."""
    tax = Taxonomy.of(spark, {"b": ["a"], "c": ["a"]})
    number = {r["name"]: r["label_id"] for r in tax.labels.collect()}
    shape = shape or {1: [("b", "a")], 2: [("b", "a"), ("c", "a")], 3: [("a", "c")]}
    vertices = [(g, 2 * k + s, number[x]) for g, es in shape.items() for k, e in enumerate(es) for s, x in enumerate(e)]
    edges = [(g, 2 * k, 2 * k + 1, 0) for g, es in shape.items() for k in range(len(es))]
    graphs = GraphDb(spark.createDataFrame(vertices, "graph_id long, vid int, label int"), spark.createDataFrame(edges, "graph_id long, src int, dst int, elabel int"), True, 3)
    patterns, run = mine(graphs, tax, 2 / 3)
    reported = patterns.collect()
    shared = int(run.values["iso_tests"])
    # without sharing, every reported pattern is matched by itself: the occurrences of each, by its one edge
    above = tax.local().reach()
    label = {(g, v): x for g, v, x in vertices}
    alone = 0
    for r in reported:
        (edge,) = r["edges"]
        ends = (edge["i"], edge["j"]) if edge["dir"] > 0 else (edge["j"], edge["i"])
        a, b = (number[r["labels"][k]] for k in ends)
        alone += sum(a in above[label[g, s]] and b in above[label[g, d]] for g, s, d, _ in edges)
    return spark.createDataFrame([(shared, alone, len(reported))], "shared_tests int, separate_tests int, patterns int")


def w12_implicit_patterns(spark, folder, eps=0.9, max_edges=1) -> DataFrame:
    graphs = db.dialogue_path(spark, folder)
    return _run(spark, "W12", [(f"eps={eps}", eps, graphs, eps)], ("class_first", "exact"), eps, max_edges)


def w13_other_databases(spark, folder, supports=(0.3, 0.1, 0.05), max_edges=1, methods=("class_first",)) -> DataFrame:
    points = [(f"{name}/eps={e}", e, built, e) for name in ("trade_star", "session_path", "document_lines", "vector_neighbours") for built in [db.DATABASES[name](spark, folder)] for e in supports]
    return _run(spark, "W13", points, methods, None, max_edges)
