"""Graphs folded by equal rows, large classes counted as numbers, several supports and unequal groups in one run."""

import random

import bruteforce
import pytest

from graphlattice.model import GraphDb
from graphlattice.operators import class_first, fold, specialize
from graphlattice.operators.walkcode import edges_of
from graphlattice.taxonomy import Taxonomy

PARENTS = {"a": ["x"], "b": ["x", "y"], "c": ["y"], "d": ["b"], "e": ["b", "c"], "x": ["top"], "y": ["top"]}


def database(spark, graphs, directed):
    v = [(g, k, x) for g, (labels, _) in enumerate(graphs) for k, x in enumerate(labels)]
    e = [(g, *x) for g, (_, edges) in enumerate(graphs) for x in edges]
    return GraphDb(spark.createDataFrame(v, "graph_id long, vid int, label int"), spark.createDataFrame(e, "graph_id long, src int, dst int, elabel int"), directed, len(graphs))


def some(seed, number, n=8):
    """Graphs of which some are equal; one has no edge."""
    rng = random.Random(seed)
    one = [([number[rng.choice("abcde")] for _ in range(3)], [(0, 1, 0), (1, 2, 0)] + [(0, 2, 0)] * rng.randint(0, 1)) for _ in range(n)]
    return [*one, *one[:3], one[0], ([number["a"]], [])]


def shapes(patterns):
    return sorted((r["n_edges"], tuple(sorted(r["labels"])), r["support_cnt"]) for r in patterns.collect())


@pytest.mark.parametrize("directed", [True, False])
def test_coded_classes_equal_brute_force(spark, directed):
    tax = Taxonomy.of(spark, PARENTS)
    number = {n: x for x, n in tax.local().names.items()}
    name = tax.local().names
    graphs = some(7, number)
    want = bruteforce.mine(graphs, tax.local().parents, 4, 2, directed)
    want = sorted((len(edges_of(c)), tuple(sorted(name[x] for x in class_first.labels_of(c))), n) for c, n in want.items())
    for size in (0, class_first.SMALL_CLASS):
        got, _ = class_first.mine(database(spark, graphs, directed), tax, 4 / len(graphs), max_edges=2, small_class=size)
        assert shapes(got) == want


def test_equal_stars_are_grown_once(spark):
    """Arms in any order, of labels that matter only by their root: one graph that weighs all."""
    tax = Taxonomy.of(spark, {c: ["top"] for c in "abcdefgh"})
    number = {n: x for x, n in tax.local().names.items()}
    rng = random.Random(1)
    graphs = [([number[rng.choice("abcdefgh")] for _ in range(6)], [(0, k, 0) for k in range(1, 6)]) for _ in range(40)]
    db = database(spark, graphs, True)
    folded = fold.fold(db, tax, 40)
    assert folded.half.select("graph_id", "w").distinct().select("w").collect() == [(40,)]
    patterns, run = class_first.mine(db, tax, 1.0)
    assert sorted((r["n_edges"], r["support_cnt"]) for r in patterns.collect()) == [(k, 40) for k in range(1, 6)]
    assert run.values["occurrences"] == 40 * (5 + 20 + 60 + 120 + 120)  # placements in all graphs, as before


def test_supports_in_one_run(spark, monkeypatch):
    tax = Taxonomy.of(spark, PARENTS)
    graphs = some(3, {n: x for x, n in tax.local().names.items()})
    db = database(spark, graphs, False)
    folds = []
    plain = fold.fold
    monkeypatch.setattr(fold, "fold", lambda *a: folds.append(a) or plain(*a))
    together = class_first.mine_supports(db, tax, [0.7, 0.4, 0.2], 1, small_class=0)
    assert len(folds) == 1
    for eps, (patterns, run) in zip([0.7, 0.4, 0.2], together, strict=True):
        assert shapes(patterns) == shapes(class_first.mine(db, tax, eps, max_edges=1)[0])
        assert run.values["pattern_count"] == patterns.count()


def test_groups_of_unequal_size_in_one_run(spark):
    tax = Taxonomy.of(spark, PARENTS)
    graphs = some(5, {n: x for x, n in tax.local().names.items()})
    db = database(spark, graphs, True)
    groups = spark.createDataFrame([(g, 0 if g < 3 else 1) for g in range(len(graphs))], "graph_id long, grp int")
    for size in (0, class_first.SMALL_CLASS):
        together, runs = class_first.mine_groups(db, groups, tax, 0.5, max_edges=2, small_class=size)
        assert len(runs) == 1  # one pass, though least counts differ
        for k, n in ((0, 3), (1, len(graphs) - 3)):
            own = groups.where(f"grp = {k}")
            one = GraphDb(db.vertices.join(own, "graph_id", "left_semi"), db.edges.join(own, "graph_id", "left_semi"), True, n)
            assert shapes(together.where(f"grp = {k}")) == shapes(class_first.mine(one, tax, 0.5, max_edges=2)[0])


def test_large_taxonomy_and_too_many_kinds(spark, monkeypatch):
    """Without a local copy of the taxonomy, and without numbers for label vectors, the result is the same."""
    tax = Taxonomy.of(spark, PARENTS)
    graphs = some(9, {n: x for x, n in tax.local().names.items()})
    db = database(spark, graphs, False)
    want = shapes(class_first.mine(db, tax, 0.4, max_edges=1)[0])
    far = Taxonomy(tax.labels, tax.isa)
    far._asked = True
    assert shapes(class_first.mine(db, far, 0.4, max_edges=1)[0]) == want
    monkeypatch.setattr(specialize, "MAX_KINDS", 1)
    assert shapes(class_first.mine(db, tax, 0.4, max_edges=1, small_class=0)[0]) == want
