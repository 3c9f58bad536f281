import random

import numpy as np
import pytest
from bruteforce import mine as brute

from graphlattice import measures
from graphlattice.model import GraphDb, clean_edges, profile
from graphlattice.operators import baselines, class_first, growth, specialize
from graphlattice.operators.class_first import ALL, NONE, Enhancements
from graphlattice.operators.walkcode import smallest_code
from graphlattice.plans import workloads
from graphlattice.taxonomy import Taxonomy


def database(spark, tax, graphs, directed):
    """graphs: [(label names, [(src, dst, elabel)])]"""
    number = {r["name"]: r["label_id"] for r in tax.labels.collect()}
    v = [(g, k, number[x]) for g, (labels, _) in enumerate(graphs, 1) for k, x in enumerate(labels)]
    e = [(g, *x) for g, (_, edges) in enumerate(graphs, 1) for x in edges]
    edges = spark.createDataFrame(e, "graph_id long, src int, dst int, elabel int")
    return GraphDb(spark.createDataFrame(v, "graph_id long, vid int, label int"), clean_edges(edges, directed), directed, len(graphs)), number


def single_edges(pairs_per_graph):
    return [([x for p in pairs for x in p], [(2 * k, 2 * k + 1, 0) for k in range(len(pairs))]) for pairs in pairs_per_graph]


TOYS = {
    "shared": ({"b": ["a"], "c": ["a"]}, [[("b", "a")], [("b", "a"), ("c", "a")], [("a", "c")]], True, 2, {("a", "a"): 3, ("b", "a"): 2}),
    "hidden": ({"b": ["a"], "c": ["a"]}, [[("b", "c")], [("b", "c")], [("c", "b")]], True, 2, {("a", "a"): 3, ("b", "c"): 2}),
    "auto": ({"b": ["a"], "c": ["a"]}, [[("b", "c")], [("c", "b")]], False, 2, {("b", "c"): 2}),
    "dag": ({"b": ["a"], "c": ["a"], "d": ["b", "c"], "f": ["b", "c"], "e": ["b"], "z": []}, [[("d", "z")], [("f", "z")], [("e", "z")]], False, 1, {("b", "z"): 3, ("c", "z"): 2, ("d", "z"): 1, ("e", "z"): 1, ("f", "z"): 1}),
    "roots": ({"x": ["r1", "r2"], "y": ["r2", "r3"], "w": []}, [[("x", "w")], [("y", "w")], [("r2", "w")]], False, 1, {("r2", "w"): 3, ("w", "x"): 1, ("w", "y"): 1}),
}


def as_pairs(patterns, directed):
    out = {}
    for r in patterns.collect():
        (e,) = r["edges"]
        pair = (r["labels"][e["i"]], r["labels"][e["j"]])
        out[pair if directed else tuple(sorted(pair))] = r["support_cnt"]
    return out


@pytest.mark.parametrize("name", TOYS)
def test_toys(spark, name):
    parents, pairs, directed, m, want = TOYS[name]
    tax = Taxonomy.of(spark, parents)
    db, _ = database(spark, tax, single_edges(pairs), directed)
    eps = m / len(pairs)
    patterns, run = class_first.mine(db, tax, eps)
    assert as_pairs(patterns, directed) == want
    if name == "shared":
        assert run.values["iso_tests"] == 4
        assert baselines.naive(db, tax, eps)[1].values["iso_tests"] == 6
    assert as_pairs(class_first.mine(db, tax, eps, physical="bitmap")[0], directed) == want


def random_case(seed, directed):
    rng = random.Random(seed)
    parents = {"b": ["a"], "c": ["a"], "d": ["b"], "e": ["b", "c"], "y": ["x"], "z": ["x"]}
    leaves = ["b", "c", "d", "e", "y", "z", "a"]
    graphs = []
    for _ in range(6):
        n = rng.randint(1, 4)
        labels = [rng.choice(leaves) for _ in range(n)]
        edges = {(a, b, rng.randint(0, 1)) for a in range(n) for b in range(n) if a != b and rng.random() < 0.35}
        graphs.append((labels, sorted(edges)))
    return parents, graphs


@pytest.mark.parametrize(("seed", "directed"), [(1, True), (2, False), (3, True)])
def test_all_methods_equal_brute_force(spark, seed, directed):
    parents, graphs = random_case(seed, directed)
    tax = Taxonomy.of(spark, parents)
    db, number = database(spark, tax, graphs, directed)
    ids = {number[c]: [number[p] for p in ps] for c, ps in parents.items()}
    truth = brute([([number[x] for x in labels], edges) for labels, edges in graphs], ids, 2, 3, directed)
    runs = {
        "class_first": lambda: class_first.mine(db, tax, 2 / 6, max_edges=3),
        "bitmap": lambda: class_first.mine(db, tax, 2 / 6, max_edges=3, physical="bitmap"),
        "join": lambda: class_first.mine(db, tax, 2 / 6, max_edges=3, enumerator="join"),
        "plain": lambda: baselines.plain(db, tax, 2 / 6, 3),
        "naive": lambda: baselines.naive(db, tax, 2 / 6, 3),
        "level_join": lambda: baselines.level_join(db, tax, 2 / 6, 3),
    }
    for name, run in runs.items():
        found = {}
        for r in run()[0].collect():
            found[smallest_code(tuple(number[x] for x in r["labels"]), tuple((e["i"], e["j"], e["elabel"], e["dir"]) for e in r["edges"]))] = r["support_cnt"]
        assert found == truth, name


def test_enhancements_do_not_change_the_result(spark):
    parents, graphs = random_case(5, True)
    tax = Taxonomy.of(spark, parents)
    db, _ = database(spark, tax, graphs, True)
    result = lambda *a, **k: {(r["code"], r["support_cnt"]) for r in class_first.mine(db, tax, 2 / 6, *a, **k)[0].collect()}
    want = result(ALL, 2)
    assert want and NONE != ALL
    for off in ("descend_cut", "start_lower", "index_cut"):
        assert result(Enhancements(**{off: False}), 2) == want, off
    for how in ({"physical": "rows"}, {"small_class": 0}, {"physical": "rows", "dedupe": "distinct"}, {"dedupe": "distinct"}, {"chunk_rows": 5}):
        assert result(ALL, 2, **how) == want, how
    assert result(NONE, 2, physical="rows") == want


def test_counters_agree_between_forms(spark):
    parents, graphs = random_case(7, True)
    tax = Taxonomy.of(spark, parents)
    db, _ = database(spark, tax, graphs, True)
    for enh in (ALL, NONE, Enhancements(contract=False, start_lower=False)):
        by = {}
        for how in ("auto", "rows", "bitmap"):
            v = class_first.mine(db, tax, 2 / 6, enh, 2, physical=how)[1].values
            by[how] = {k: v[k] for k in (*specialize.COUNTERS, "pattern_count", "artificial")}
        if not enh.descend_cut:  # the bit sets and the walk try children of infrequent vectors alike; rows see only those met
            for v in by.values():
                v.pop("and_operations")
        assert by["auto"] == by["rows"] == by["bitmap"], enh
        v = by["auto"]
        assert v["vectors"] == v["copies"] + v["overgeneral"] + v["artificial"] + v["pattern_count"] and v["hidden"] <= v["overgeneral"]


def test_listing_extensions_beforehand_changes_nothing(spark, monkeypatch):
    for seed, directed in ((11, True), (12, False)):
        parents, graphs = random_case(seed, directed)
        tax = Taxonomy.of(spark, parents)
        db, _ = database(spark, tax, graphs, directed)
        runs = []
        for limit in (growth.LISTED, 0):
            monkeypatch.setattr(growth, "LISTED", limit)
            mined = class_first.mine_classes(db, tax.unify_roots(), 2)
            occ = sorted((mined.codes[r["cid"]], r["graph_id"], tuple(r["vmap"]), tuple(r["orig"])) for r in mined.occ.collect())
            runs.append(({c: mined.counts[k] for k, c in mined.codes.items()}, occ))
        assert runs[0] == runs[1] and runs[0][1]


def test_every_setting_in_memory():
    """All switches of step 3 on random classes: one result, and each switch saves what it is for."""
    rng = np.random.default_rng(0)
    parents = {2: [1], 3: [1], 4: [2], 5: [2, 3], 6: [4], 7: [5], 8: [3], 9: [8]}
    reach = {}
    for x in range(1, 10):
        todo, above = [x], {x}
        while todo:
            more = [p for p in parents.get(todo.pop(), ()) if p not in above]
            above.update(more)
            todo += more
        reach[x] = sorted(above)
    saved = dict.fromkeys(("descend", "lower", "contract", "index", "distinct", "hidden"), 0)
    for case in range(60):
        graph = rng.integers(0, 6, 24)
        orig = rng.choice([4, 6, 7, 9] if case % 3 else [6, 7], (24, 2))
        run = lambda least=3, entry=3, top=True, rest=True, dedupe="canonical": specialize.specialise_class(graph, orig, (1, 1), [(0, 1), (1, 0)], reach, parents, 3, least, entry, top, rest, dedupe)  # noqa: B023, E731
        want, base = run()
        for least in (1, 3):
            for entry in (1, 3):
                for top in (False, True):
                    for rest in (False, True):
                        for dedupe in ("canonical", "distinct"):
                            assert sorted(run(least, entry, top, rest, dedupe)[0]) == sorted(want)
        saved["descend"] += run(least=1)[1]["and_operations"] - base["and_operations"]
        saved["index"] += run(entry=1)[1]["index_labels"] - base["index_labels"]
        saved["lower"] += base["lowered"] - run(top=False)[1]["lowered"]
        saved["contract"] += base["contracted"] - run(rest=False)[1]["contracted"]
        saved["distinct"] += run(dedupe="distinct")[1]["duplicates"] - base["duplicates"]
        saved["hidden"] += base["hidden"]
        assert run(top=False)[1]["contracted"] == base["contracted"] and run(rest=False)[1]["lowered"] == base["lowered"]
    assert all(n > 0 for n in saved.values()), saved


def test_classes_of_the_relabelled_database_are_the_same(spark):
    """Mining classes again on labels that are already most general gives the same classes and supports."""
    parents, graphs = random_case(9, True)
    tax = Taxonomy.of(spark, parents).unify_roots()
    db, _ = database(spark, tax, graphs, True)
    roots = class_first.most_general(db.vertices, tax).selectExpr("graph_id", "vid", "root AS label")
    one, two = (class_first.mine_classes(GraphDb(v, db.edges, True, db.n_graphs), tax, 2, 3) for v in (db.vertices, roots))
    assert {c: one.counts[k] for k, c in one.codes.items()} == {c: two.counts[k] for k, c in two.codes.items()} and one.codes


def test_single_vertex_graphs_count_and_loops_do_not(spark):
    tax = Taxonomy.of(spark, {"b": ["a"], "c": ["a"]})
    db, _ = database(spark, tax, [(["b"], []), (["b", "c"], [(0, 1, 0), (0, 1, 0), (1, 1, 0)])], True)
    patterns, _ = class_first.mine(db, tax, 0.5)
    assert [(r["support_cnt"], r["support"]) for r in patterns.collect()] == [(1, 0.5)]
    assert class_first.mine(db, tax, 1.0)[0].count() == 0
    row = profile(db).first()
    assert (row["n_graphs"], row["avg_nodes"], row["avg_edges"], row["avg_density"]) == (2, 1.5, 0.5, 0.25)


def test_thresholds():
    db = GraphDb(None, None, True, 30)
    assert db.min_count(0.2) == 6 and db.min_count(1) == 30 and db.min_count(0.001) == 1
    for bad in (0, 1.5):
        with pytest.raises(ValueError):
            db.min_count(bad)


def test_shared_occurrence_workload(spark):
    assert tuple(workloads.w11_shared_occurrences(spark).first()) == (4, 6, 2)


def test_growth_shape_and_rank(spark):
    points = spark.createDataFrame([("s", x, float(3 * x)) for x in range(1, 6)] + [("e", x, float(2.0**x)) for x in range(1, 9)], "series string, x int, t double")
    assert {r["series"]: r["shape"] for r in measures.growth_shape(points).collect()} == {"s": "linear", "e": "exponential"}
    ranks = measures.conservation_rank(spark.createDataFrame([("a", 5), ("b", 9)], "cohort string, pattern_count long")).collect()
    assert {r["cohort"]: r["rank"] for r in ranks} == {"a": 2, "b": 1}
