import random

import xxhash

from graphlattice.llm import simhash
from graphlattice.llm.components import connected_components

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def reference_fingerprint(text):
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    shingles = [b" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or [b" ".join(words)]
    hashes = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def brute_components(prints, radius=3):
    """prints: [(doc_id, fp)] -> {(doc_id, fp): smallest id reachable}."""
    n = len(prints)
    parent = list(range(n))

    def top(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(n):
        for j in range(i):
            if bin((prints[i][1] ^ prints[j][1]) & (2**64 - 1)).count("1") <= radius:
                parent[top(i)] = top(j)
    least = {}
    for i, (d, _) in enumerate(prints):
        r = top(i)
        least[r] = d if r not in least or d < least[r] else least[r]
    return [(d, f, least[top(i)]) for i, (d, f) in enumerate(prints)]


def test_fingerprints():
    for text in ("", " \t ", "One", "one two", "A b C", "the cat sat on the mat the cat sat", "é É x\x0by z w", "a " * 50):
        assert simhash.fingerprint(text.encode()) == reference_fingerprint(text)


def test_every_pair_within_the_radius_meets_in_some_table():
    rng = random.Random(1)
    for family in range(simhash.FAMILIES):
        masks = simhash.masks(family)
        for _ in range(3000):
            flips = sum(1 << b for b in rng.sample(range(64), rng.randint(1, 3)))
            assert any(not flips & m for m in masks)


def _check(spark, prints, limit=simhash.BUCKET_LIMIT):
    frame = spark.createDataFrame([(simhash._signed(f),) for f in {f for _, f in prints}], "fp long")
    edges = simhash.fingerprint_links(frame, limit=limit)
    roots = {r["node"]: r["root"] for r in connected_components(edges).collect()}
    got = {}
    for d, f in prints:
        r = roots.get(simhash._signed(f), simhash._signed(f))
        got[r] = min(d, got.get(r, d))
    assert sorted((d, f, got[roots.get(simhash._signed(f), simhash._signed(f))]) for d, f in prints) == sorted(brute_components(prints))


def test_groups_equal_brute_force_also_in_split_buckets(spark):
    rng = random.Random(3)
    prints = []
    for c in range(12):
        at = rng.getrandbits(64)
        for _ in range(25):
            prints.append((len(prints), at))
            at ^= sum(1 << b for b in rng.sample(range(64), rng.randint(0, 3 if c % 2 else 5)))
    _check(spark, prints)
    _check(spark, prints, limit=3)


def test_rows_nulls_repeats_and_keep_one(spark):
    rows = [(4, "a b c d", "en", "s", 7), (2, "a B c D", "en", "s", 7), (7, None, "en", "s", 0), (8, " ", "en", "s", 1), (9, "q r s t u v", None, None, None), (9, "q r s t u v", None, None, None), (None, "zz yy xx", "en", "s", 8)]
    frame = spark.createDataFrame(rows, SCHEMA).selectExpr("*", "1 AS fp", "2 AS root")
    got = sorted(((r["doc_id"], r["component_id"]) for r in simhash.near_duplicate_groups(frame).collect()), key=repr)
    assert got == sorted([(4, 2), (2, 2), (7, 7), (8, 7), (9, 9), (9, 9), (None, None)], key=repr)
    kept = simhash.keep_one(frame)
    assert kept.columns == frame.columns
    assert sorted((r["doc_id"] for r in kept.collect()), key=repr) == sorted([2, 7, 9, None], key=repr)
    assert simhash.near_duplicate_groups(frame.limit(0)).count() == 0


def test_table_equals_brute_force(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    prints = [(r["doc_id"], reference_fingerprint(r["text"])) for r in docs.select("doc_id", "text").collect()]
    from graphlattice.llm.catalogue import op10_simhash_near_dedup

    got = sorted((r["doc_id"], int(r["fingerprint"], 16), r["component_id"]) for r in op10_simhash_near_dedup(spark, "/root/testdata/sf0.001").collect())
    assert got == sorted(brute_components(prints))


def test_components_of_paths_and_stars(spark):
    edges = [(i, i + 1) for i in range(0, 60)] + [(100, 100 + i) for i in range(1, 200)] + [(500, 500)]
    got = {}
    for r in connected_components(spark.createDataFrame(edges, "a long, b long")).collect():
        got.setdefault(r["root"], set()).add(r["node"])
    assert sorted(map(len, got.values())) == [61, 200]
