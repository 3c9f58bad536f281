import pytest
from pyspark.errors import PySparkException

from graphlattice.llm.compaction import ShardStore, placement

SCHEMA = "doc_id long, text string, extra string"


def batch(spark, lo, hi, n):
    return spark.range(lo, hi, 1, n).selectExpr("id AS doc_id", "repeat(concat('word', id, ' '), 20) AS text", "cast(null AS string) AS extra")


def test_compaction_keeps_all_rows_and_old_versions(spark, tmp_path):
    store = ShardStore(spark, f"file://{tmp_path}/store", target_bytes=40_000, fan_in=4)
    for k in range(3):
        store.append(batch(spark, 1000 * k, 1000 * (k + 1), 6))
    before = store.versions()[-1]
    assert len(store.manifest()[2]) == 18
    store.compact()
    shards = store.manifest()[2]
    assert len(shards) < 18 and not store._runs(shards)
    assert sum(s.rows for s in shards) == 3000
    assert store.read().selectExpr("count(*)", "count(distinct doc_id)", "sum(doc_id)").first() == (3000, 3000, 2999 * 1500)
    assert store.read(before).count() == 3000  # not vacuumed yet
    assert store.vacuum() == 0 and store.read(before).count() == 3000  # too young to go
    assert store.vacuum(older_than_s=-5, keep_versions=100) == 0
    old = {s.name for s in store.manifest(before)[2]} - {s.name for s in shards}
    assert store.vacuum(older_than_s=-5) >= len(old) > 10
    assert store.read().count() == 3000
    assert placement(store).count() == 3000


def test_leftovers_wait_for_more_or_for_the_end(spark, tmp_path):
    store = ShardStore(spark, f"file://{tmp_path}/store", target_bytes=10_000_000, fan_in=4)
    store.append(batch(spark, 0, 300, 3))
    assert store.compact() == store.versions()[-1] and len(store.manifest()[2]) == 3
    store.compact(final=True)
    assert [s.rows for s in store.manifest()[2]] == [300]


def test_many_versions_read_back_through_snapshots(spark, tmp_path):
    store = ShardStore(spark, f"file://{tmp_path}/store", fan_in=4)
    store.append(batch(spark, 0, 10, 2))
    _, schema, start = store.manifest()
    for _ in range(70):
        version, _, shards = store.manifest()
        assert store._commit(version, schema, shards, [], set())
    assert store.versions()[-1] == 71 and store.manifest()[2] == start and store.manifest(40)[2] == start
    version, _, shards = store.manifest()
    assert store._commit(version, schema, shards, [], {shards[0].name}) and store.manifest()[2] == start[1:]


def test_a_version_is_committed_once(spark, tmp_path):
    store = ShardStore(spark, f"file://{tmp_path}/store")
    store.append(batch(spark, 0, 10, 1))
    version, schema, shards = store.manifest()
    assert store._commit(version, schema, shards, [], set())
    assert not store._commit(version, schema, shards, [], set())  # another writer took the version
    assert store.versions() == [1, 2]


def test_two_compactors_never_repeat_rows(spark, tmp_path):
    one, two = (ShardStore(spark, f"file://{tmp_path}/store", target_bytes=10_000_000) for _ in range(2))
    one.append(batch(spark, 0, 40, 8))
    _, schema, shards = two.manifest()
    late = two._runs(shards)
    one.compact()  # replaces the shards that the second has planned to merge
    assert not two._merge(schema, late)
    assert two.read().count() == 40 and two.compact() == one.versions()[-1]
    # an append between plan and commit is kept
    one.append(batch(spark, 40, 80, 8))
    plan = two._runs(two.manifest()[2])
    one.append(batch(spark, 80, 90, 1))
    assert two._merge(schema, plan)
    assert one.read().selectExpr("count(*)", "sum(doc_id)").first() == (90, 89 * 45)


def test_an_append_that_comes_second_tries_again(spark, tmp_path, monkeypatch):
    one, two = (ShardStore(spark, f"file://{tmp_path}/store") for _ in range(2))
    one.append(batch(spark, 0, 5, 1))
    old = two.manifest()
    one.append(batch(spark, 5, 10, 1))
    fresh, stale = two.manifest, [old]
    monkeypatch.setattr(two, "manifest", lambda *a: stale.pop() if stale else fresh(*a))
    two.append(batch(spark, 10, 15, 1))
    assert one.read().selectExpr("count(*)", "sum(doc_id)").first() == (15, 105)


def test_stored_columns_may_be_named_like_hidden_ones(spark, tmp_path):
    store = ShardStore(spark, f"file://{tmp_path}/store")
    store.append(spark.createDataFrame([(1, "m", "s"), (2, None, None)], "doc_id long, _metadata string, shard string"))
    assert placement(store).count() == 2 and {r["doc_id"] for r in placement(store).collect()} == {1, 2}


def test_a_very_long_text_is_stored_whole(spark, tmp_path):
    store = ShardStore(spark, f"file://{tmp_path}/store")
    store.append(spark.createDataFrame([(1, "long " * 2_000_000, None), (2, "", "e")], SCHEMA).repartition(2))
    store.compact(final=True)
    assert store.read().selectExpr("max(length(text))", "count(*)").first() == (10_000_000, 2)


def test_empty_and_repeated_rows(spark, tmp_path):
    store = ShardStore(spark, f"file://{tmp_path}/store")
    with pytest.raises((ValueError, PySparkException)):
        store.read()
    store.append(batch(spark, 0, 0, 1))
    assert store.read().count() == 0 and placement(store).count() == 0
    rows = [(None, None, "x"), (1, "a", None), (1, "a", None)]
    store.append(spark.createDataFrame(rows, SCHEMA))
    store.compact()
    assert sorted(map(tuple, store.read().collect()), key=repr) == sorted(rows, key=repr)
