import hashlib

from pyspark.sql import functions as F

from graphlattice.llm import exact_dedup

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
ROWS = [(1, "Hello", "en", "s", 5), (2, "hELLO", "en", "s", 5), (3, "hello ", "en", "s", 6), (4, None, None, None, None), (5, "", "en", "s", 0), (6, "É", "fr", "s", 1), (7, "é", "fr", "s", 1), (9, "x", "en", "s", 1), (9, "x", "en", "s", 1), (None, "x", "en", "s", 1), (None, "alone", "en", "s", 5)]
_AZ = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def brute(rows):
    groups = {}
    for r in rows:
        groups.setdefault((r[1] or "").translate(_AZ), []).append(r[0])
    out = []
    for text, ids in groups.items():
        known = [i for i in ids if i is not None]
        keep = max(known) if known else None
        out += [(i, keep, len(ids), i == keep, hashlib.sha256(text.encode()).hexdigest()) for i in ids]
    return sorted(out, key=repr)


def test_decisions_equal_brute_force(spark):
    got = sorted(map(tuple, exact_dedup.decide(spark.createDataFrame(ROWS, SCHEMA)).collect()), key=repr)
    assert got == brute(ROWS)


def test_a_weak_digest_is_split_by_full_bytes(spark):
    weak = lambda text: F.length(text).cast("string")
    got = {(r["doc_id"], r["keep_id"], r["group_size"]) for r in exact_dedup.decide(spark.createDataFrame(ROWS, SCHEMA), digest=weak).collect()}
    assert got == {x[:3] for x in brute(ROWS)}


def test_keep_rows(spark):
    frame = spark.createDataFrame(ROWS, SCHEMA).selectExpr("*", "1 AS dedup_digest")
    out = exact_dedup.keep_rows(frame)
    assert out.columns == frame.columns
    assert sorted((r["doc_id"] for r in out.collect()), key=repr) == sorted([2, 3, 5, 6, 7, 9, None], key=repr)
    assert exact_dedup.keep_rows(frame.limit(0)).count() == 0


def test_later_arrivals_meet_the_same_state(spark):
    stream = exact_dedup.DedupStream(spark)
    part = lambda *rows: spark.createDataFrame(list(rows), stream.schema)
    stream.append(part((1, "a", "f#1"), (2, "b", "f#2")))
    stream.advance()
    stream.append(part((5, "a", "g#1"), (3, "c", "g#2")))
    stream.advance()
    stream.advance()  # nothing new
    assert {tuple(r) for r in stream.keepers().collect()} == {("a", 5, "g#1", 2), ("b", 2, "f#2", 1), ("c", 3, "g#2", 1)}


def test_collisions_are_told_by_the_content_at_the_locator(spark, tmp_path):
    from pyspark.sql import functions as F

    rows = [(i, f"Text {i % 7}" if i % 5 else None, "en", "s", 1) for i in range(60)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").repartition(4).write.parquet(f"{tmp_path}/d")
    table = spark.read.parquet(f"{tmp_path}/d")
    groups = {}
    for i, t, *_ in rows:
        groups.setdefault((t or "").lower(), []).append(i)
    want = sorted((i, max(g), len(g)) for g in groups.values() for i in g)
    for weak in (lambda c: F.lit("one"), lambda c: F.substring(F.sha2(c, 256), 1, 1), exact_dedup.sha256_of):
        got = exact_dedup.decide(table, digest=weak)
        assert sorted((r["doc_id"], r["keep_id"], r["group_size"]) for r in got.collect()) == want
    assert table.select(exact_dedup._locator(table).alias("at")).distinct().count() == 60
