from collections import Counter

import duckdb
import pytest

from graphlattice.llm import catalogue, mixing

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def docs(spark, rows):
    return spark.createDataFrame([(i, t, "en", s, len(t or "")) for i, t, s in rows], SCHEMA)


def water_fill(sizes, weights=(3, 1, 2), budget=1.5, repeat=2):
    """Targets by sharing and resharing the excess, as the contract words it."""
    names = sorted((s for s in sizes if s is not None), key=lambda s: s.encode("utf-32-be")) + ([None] if None in sizes else [])
    w = {s: weights[k % len(weights)] for k, s in enumerate(names)}
    total, target, open_ = budget * sum(sizes.values()), {}, set(names)
    while open_:
        left = total - sum(target.values())
        share = {s: left * w[s] / sum(w[x] for x in open_) for s in open_}
        above = {s for s in open_ if share[s] > repeat * sizes[s]}
        if not above:
            return target | share
        target |= {s: float(repeat * sizes[s]) for s in above}
        open_ -= above
    return target


def test_targets_follow_resharing(spark):
    rows = [(i, " ".join(["w"] * n), s) for i, (n, s) in enumerate([(900, "a"), (5, "b"), (40, "Z"), (3, None), (60, "é"), (1, "c"), (200, "d")])]
    plan = mixing.plan_mix(docs(spark, rows)).collect()
    want = water_fill({s: len(t.split()) for _, t, s in rows})
    assert {r["source"]: r["target"] for r in plan} == pytest.approx(want)
    assert all(r["taken"] <= 2 * r["size"] for r in plan)


def test_taken_comes_near_the_target_and_repeats(spark):
    rows = [(i, " ".join(["w"] * (1 + (i * 7919) % 90)), f"s{i % 3}") for i in range(3000)]
    one, two = (sorted(map(tuple, mixing.plan_mix(docs(spark, rows).repartition(n)).collect())) for n in (2, 5))
    assert one == two
    taken, target, variance = Counter(), {}, Counter()
    for r in mixing.plan_mix(docs(spark, rows)).collect():
        part = r["rate"] - int(r["rate"])
        taken[r["source"]] += r["taken"]
        target[r["source"]] = r["target"]
        variance[r["source"]] += part * (1 - part) * r["size"] ** 2
        assert r["copies"] in (int(r["rate"]), int(r["rate"]) + 1)
    for s in target:  # as independent draws allow, and within a few hundredths
        assert abs(taken[s] - target[s]) <= 4 * variance[s] ** 0.5 + 1e-6
        assert taken[s] == pytest.approx(target[s], rel=0.1)


def test_draws_of_rows_without_an_id_differ_with_their_texts(spark):
    rows = [(None, f"w{i}", "a") for i in range(400)] + [(10_000 + i, "b " * 3, "b") for i in range(400)]
    plan = mixing.plan_mix(docs(spark, rows)).collect()
    of_a = [r["copies"] for r in plan if r["source"] == "a"]
    rate = next(r["rate"] for r in plan if r["source"] == "b")
    assert 1 < rate < 2 and {r["copies"] for r in plan if r["source"] == "b"} == {1, 2}
    assert set(of_a) == {2}  # capped: every document twice


def test_very_long_text_and_many_sources(spark):
    rows = [(1, "w " * 1_000_000, "a")] + [(i, "x y", f"s{i}") for i in range(2, 400)]
    plan = {r["doc_id"]: r for r in mixing.plan_mix(docs(spark, rows)).collect()}
    assert len(plan) == 399 and plan[1]["size"] == 1_000_000
    assert {i: r["target"] for i, r in plan.items()} == pytest.approx({i: t for i, t in zip([1, *range(2, 400)], [water_fill({s: len(t.split()) for _, t, s in rows})[s] for _, _, s in rows], strict=True)})


def test_sql_agrees(spark):
    folder = "/root/testdata/sf0.001"
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{folder}/documents.parquet'")
    names = ["doc_id", "size", "source_size", "target", "taken"]
    want = sorted(con.execute(f"SELECT {', '.join(names)} FROM ({catalogue.OP1_SQL})").fetchall())
    got = sorted(tuple(r[n] for n in names) for r in catalogue.op1_source_mixing(spark, folder).collect())
    assert got == want


def test_mix_repeats_rows_and_keeps_columns(spark):
    frame = docs(spark, [(1, "a b c", "x"), (2, None, "x"), (None, "d e", None), (3, "a", "y"), (3, "a", "y")]).selectExpr("*", "1 AS mix_copies", "2 AS size")
    out = mixing.mix(frame)
    assert out.columns == frame.columns
    plan = {r["doc_id"]: r["copies"] for r in mixing.plan_mix(frame).collect()}
    got = Counter(r["doc_id"] for r in out.collect())
    assert got[1] == plan[1] and got[None] == plan[None]
    assert mixing.mix(frame.limit(0)).count() == 0
