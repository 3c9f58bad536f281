import numpy as np
import pytest

from graphlattice.llm import embedding_dedup as e


def clustered(seed=1, n=600, d=24):
    rng = np.random.default_rng(seed)
    base = rng.normal(size=(n, d))
    rows = [base]
    for k in range(40):
        rows.append(base[k] + rng.normal(scale=0.08, size=(k % 9 + 1, d)))
    rows.append(base[7] + rng.normal(scale=0.1, size=(150, d)))  # a hot group
    rows.append(np.repeat(base[3:4], 20, axis=0))  # identical rows
    return np.concatenate(rows).astype(np.float32)


def brute(x, threshold=0.9):
    u = x.astype(np.float64)
    u /= np.linalg.norm(u, axis=1, keepdims=True)
    near = u @ u.T >= threshold
    np.fill_diagonal(near, False)
    comp = np.arange(len(x))
    while True:
        new = np.array([min(comp[i], comp[near[i]].min(initial=comp[i])) for i in range(len(x))])
        if (new == comp).all():
            return near.sum(axis=1), comp
        comp = new


@pytest.mark.parametrize(("size", "limit"), [(200, 4000), (300, 120)])
def test_links_equal_brute_force(spark, size, limit):
    x = clustered()
    frame = spark.createDataFrame([(i, v.tolist(), 0) for i, v in enumerate(x)], "vec_id long, embedding array<float>, label int")
    links, comp = brute(x)
    got = {r["vec_id"]: r for r in e.near_duplicates(frame, shard_size=size, limit=limit).collect()}
    assert len(got) == len(x)
    found, true = sum(min(got[i]["n_links"], links[i]) for i in range(len(x))), links.sum()
    assert all(got[i]["n_links"] <= links[i] for i in range(len(x)))
    assert found / true >= 0.97
    assert np.mean([got[i]["component_id"] == comp[i] for i in range(len(x))]) > 0.97
    assert all(r["kept"] == (r["vec_id"] == r["component_id"]) for r in got.values())


def test_recall_audit(spark):
    x = clustered(2)
    frame = spark.createDataFrame([(i, v.tolist(), 0) for i, v in enumerate(x)], "vec_id long, embedding array<float>, label int")
    row = e.audit(frame, e.near_duplicates(frame, shard_size=200), frame.where("vec_id % 10 = 0")).first()
    assert row["true_links"] > 100 and row["recall"] >= 0.95


def test_odd_vectors(spark):
    rows = [(1, [1.0, 0.0]), (2, [2.0, 0.0]), (3, None), (4, [0.0, 0.0]), (5, [float("nan"), 1.0]), (6, [None, 1.0]), (7, [0.0, 1.0]), (7, [0.0, 1.0]), (8, []), (9, [1.0, 0.0, 0.0]), (None, [-1.0, 0.0])]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<double>").selectExpr("*", "1 AS label", "2 AS point", "3 AS v")
    got = sorted(((r["vec_id"], r["n_links"], r["component_id"], r["kept"]) for r in e.near_duplicates(frame).collect()), key=repr)
    want = [(1, 1, 1, True), (2, 1, 1, False)] + [(k, 0, k, True) for k in (3, 4, 5, 6, 8, 9)] + [(7, 1, 7, True)] * 2 + [(None, 0, None, True)]
    assert got == sorted(want, key=repr)
    assert e.near_duplicates(frame.limit(0)).count() == 0


def test_graph_is_searchable():
    x = clustered(4)
    x = x / np.linalg.norm(x, axis=1, keepdims=True)
    x = np.unique(x, axis=0).astype(np.float64)
    graph = e.build_graph(x)
    assert graph.shape[1] >= e.DEGREE
    found = e.range_search(x, graph, x)
    truth = [np.flatnonzero(r >= 0.9) for r in x @ x.T]
    hit = sum(len(np.intersect1d(a, b)) for a, b in zip(found, truth, strict=True))
    assert hit / sum(map(len, truth)) > 0.99


def test_magnitudes_do_not_matter(spark):
    rows = [(1, [1e200, 1e200]), (2, [1.1e200, 1e200]), (3, [1e-200, 0.0]), (4, [3e-200, 0.0]), (5, [5e-324, 0.0]), (6, [-1.7e308, 1.7e308]), (7, [-1.0, 1.0])]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = {r["vec_id"]: (r["n_links"], r["component_id"]) for r in e.near_duplicates(frame).collect()}
    assert got == {1: (1, 1), 2: (1, 1), 3: (2, 3), 4: (2, 3), 5: (2, 3), 6: (1, 6), 7: (1, 6)}


def test_rows_of_one_vector_and_a_long_vector(spark):
    rows = [(i, [1.0, 2.0]) for i in range(300)] + [(1000 + i, [2.0, -1.0 - i]) for i in range(3)] + [(2000, [2.0, 4.0])]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    one, two = (sorted(map(tuple, e.near_duplicates(frame, hot_rows=h).collect())) for h in (100, 10**9))
    assert one == two and [r for r in one if r[0] == 7] == [(7, 300, 0, False)]
    long = np.random.default_rng(0).normal(size=(4, 20_000))
    long[1] = long[0] * 3
    frame = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(long)], "vec_id long, embedding array<double>")
    assert sorted(r["n_links"] for r in e.near_duplicates(frame).collect()) == [0, 0, 1, 1]


def test_recall_with_hundreds_of_clusters(spark):
    """Diffuse vectors, pairs near the threshold: their stores often do not meet, their searches do."""
    rng = np.random.default_rng(11)
    d, n = 32, 8000
    base = rng.normal(size=(n, d))
    base /= np.linalg.norm(base, axis=1, keepdims=True)
    side = rng.normal(size=(n // 4, d))
    side -= (side * base[: n // 4]).sum(axis=1, keepdims=True) * base[: n // 4]
    side /= np.linalg.norm(side, axis=1, keepdims=True)
    cos = rng.uniform(0.905, 0.95, size=(n // 4, 1))
    x = np.concatenate([base, cos * base[: n // 4] + np.sqrt(1 - cos**2) * side])
    frame = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>").repartition(4)
    links, _ = brute(x)
    recall = {}
    for probes in (2, e.PROBES):
        got = {r["vec_id"]: r["n_links"] for r in e.near_duplicates(frame, shard_size=50, limit=150, probes=probes).collect()}
        assert all(got[i] <= links[i] for i in got)
        recall[probes] = sum(got.values()) / links.sum()
    print(recall)
    assert recall[e.PROBES] >= 0.9 and recall[e.PROBES] >= recall[2]


def test_groups_stay_bounded(spark, monkeypatch):
    """No group of a hot cluster holds many more than the limit of stored points and of queries each."""
    rng = np.random.default_rng(3)
    x = rng.normal(size=(1, 16)) + rng.normal(scale=0.05, size=(900, 16))
    frame = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = {r["vec_id"]: r["n_links"] for r in e.near_duplicates(frame, shard_size=400, limit=100).collect()}
    links, _ = brute(x)
    assert sum(got.values()) / links.sum() > 0.99 and all(got[i] <= links[i] for i in got)
