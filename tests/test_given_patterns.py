import pytest
from bruteforce import mine as brute
from test_mining import database, random_case

from graphlattice.api import mine
from graphlattice.model import GraphDb
from graphlattice.operators import baselines, class_first, growth, patterns
from graphlattice.operators.walkcode import edges_of, labels_of
from graphlattice.taxonomy import Taxonomy


@pytest.fixture(scope="module")
def case(spark):
    parents, graphs = random_case(11, True)
    tax = Taxonomy.of(spark, parents)
    db, number = database(spark, tax, graphs, True)
    ids = {number[c]: [number[p] for p in ps] for c, ps in parents.items()}
    truth = brute([([number[x] for x in labels], edges) for labels, edges in graphs], ids, 2, 2, True)
    return tax, db, number, truth


def test_support_of_given_patterns(spark, case):
    tax, db, number, truth = case
    codes = dict(enumerate(sorted(truth)))
    never = patterns.code_of([number["x"], number["x"]], [(0, 1, 9, 1)])
    got = {r["cid"]: r["support_cnt"] for r in patterns.support(db, tax, codes | {-1: never}).collect()}
    assert got == {k: truth[c] for k, c in codes.items()} | {-1: 0}


def test_supports_grow_upward(spark, case):
    tax, db, number, truth = case
    code = max(truth, key=lambda c: (len(c), c))
    local = tax.local()
    above = {}
    for k, label in enumerate(labels_of(code)):
        for p in local.parents.get(label, ()):
            labels = labels_of(code)
            labels[k] = p
            above[len(above)] = patterns.code_of(labels, edges_of(code))
    for r in patterns.support(db, tax, above).collect() if above else ():
        assert r["support_cnt"] >= truth[code]


def test_classes_and_predicate(spark, case):
    tax, db, number, truth = case
    a = patterns.code_of([number["b"], number["c"]], [(0, 1, 0, 1)])
    b = patterns.code_of([number["d"], number["a"]], [(0, 1, 0, 1)])
    c = patterns.code_of([number["d"], number["y"]], [(0, 1, 0, 1)])
    assert patterns.same_class(a, b, tax) and not patterns.same_class(a, c, tax)
    code = max(truth, key=truth.get)
    assert patterns.is_pattern(db, tax, 2 / 6, labels_of(code), edges_of(code))
    assert not patterns.is_pattern(db, tax, 2 / 6, [number["a"]] * 3, [(0, 1, 0, 1)])  # a vertex apart
    assert not patterns.is_pattern(db, tax, 2 / 6, [number["a"]], [])


def test_overgeneral_by_definition(spark, case):
    tax, db, _, truth = case
    everything, _ = baselines.frequent_generalised(db, tax, 2 / 6, 2)
    gone = patterns.overgeneral(everything, tax)
    kept, _ = class_first.mine(db, tax, 2 / 6, max_edges=2)
    left = everything.join(gone, "pattern_id", "left_anti")
    assert {r["pattern_id"] for r in left.collect()} == {r["pattern_id"] for r in kept.collect()}
    assert kept.count() == len(truth)
    # the literal definition lets the more special pattern have further edges: it never removes less
    assert patterns.overgeneral(everything, tax, "one_way").count() >= gone.count()


def test_growth_in_chunks_and_budget(spark, case):
    tax, db, _, _ = case
    vertices = db.vertices.selectExpr("graph_id", "vid", "label AS mine", "label AS orig")
    whole, _ = growth.mine(growth.half_edges(vertices, db.edges, True), 1, 3)
    parts, stats = growth.mine(growth.half_edges(vertices, db.edges, True), 1, 3, chunk_rows=5)
    as_set = lambda levels: {(c, level.counts[cid]) for level in levels for cid, c in level.codes.items()}
    assert as_set(whole) == as_set(parts) and len(parts) > len(whole)
    assert len({cid for level in parts for cid in level.codes}) == sum(len(level.codes) for level in parts)
    _, run = baselines.level_join(db, tax, 1 / 6, 3, row_budget=1)
    assert run.values["budget_exceeded"]
    with pytest.raises(RuntimeError):
        growth.mine(growth.half_edges(vertices, db.edges, True), 1, 1, max_classes=1)


def test_one_door(spark, case):
    tax, db, number, truth = case
    bad = db.vertices.unionByName(spark.createDataFrame([(1, 99, 12345)], "graph_id long, vid int, label int"))
    broken = GraphDb(bad, db.edges, True, db.n_graphs)
    with pytest.raises(ValueError):
        mine(broken, tax, 2 / 6, check="fail")
    assert mine(broken, tax, 2 / 6, max_edges=2, check="drop_vertex")[0].count() == len(truth)
    with pytest.raises(ValueError):
        mine(db, tax, 0.5, method="guess")


def test_groups_equal_single_runs(spark, case):
    tax, db, _, _ = case
    groups = spark.createDataFrame([(g, g % 2) for g in range(1, 7)], "graph_id long, grp int")
    together, _ = class_first.mine_groups(db, groups, tax, 0.5, max_edges=2)
    for k in (0, 1):
        own = groups.where(f"grp = {k}")
        one = GraphDb(db.vertices.join(own, "graph_id", "left_semi"), db.edges.join(own, "graph_id", "left_semi"), True, 3)
        want = sorted((sorted(r["labels"]), r["support_cnt"], r["support"]) for r in class_first.mine(one, tax, 0.5, max_edges=2)[0].collect())
        got = sorted((sorted(r["labels"]), r["support_cnt"], r["support"]) for r in together.where(f"grp = {k}").collect())
        assert got == want
