import random
from collections import defaultdict

from graphlattice.llm import packing

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def reference(pieces, capacity):
    """The tightest compatible bin by looking at all of them."""
    room, sources, clusters, out = [], [], [], []
    for size, s, c in pieces:
        fit = [(room[k], k) for k in range(len(room)) if room[k] >= size and s not in sources[k] and c not in clusters[k]]
        k = min(fit)[1] if fit else len(room)
        if not fit:
            room.append(capacity)
            sources.append(set())
            clusters.append(set())
        room[k] -= size
        sources[k].add(s)
        clusters[k].add(c)
        out.append(k)
    return out


def test_best_fit_equals_an_exhaustive_search():
    rng = random.Random(2)
    for _ in range(30):
        pieces = [(rng.randint(1, 50), rng.choice([0, 0, 0, 1, 2, 3]), rng.randint(0, 40)) for _ in range(200)]
        assert packing.best_fit(pieces, 60) == reference(pieces, 60)


def test_packs_whole_documents_without_conflicts(spark):
    rng = random.Random(5)
    rows = [(i, " ".join(rng.choice(["Aa", "b", "c", "d"]) for _ in range(rng.choice([0, 1, 5, 30, 90]))) if i % 9 else None, "en", rng.choice(["x", "x", "y", "z", None]), 1) for i in range(400)]
    rows += [rows[10], rows[10], (7777, rows[11][1], "en", "q", 1)]
    frame = spark.createDataFrame(rows, SCHEMA).selectExpr("*", "1 AS size", "2 AS shard", "3 AS cluster")
    out = packing.pack(frame, capacity=40, shard_docs=100).collect()
    size = {r[0]: len((r[1] or "").split()) for r in rows}
    text = {r[0]: (r[1] or "").lower() for r in rows}
    source = {r[0]: r[3] for r in rows}
    words, bins = defaultdict(int), defaultdict(list)
    for r in out:
        words[r["doc_id"]] += r["n_words"]
        if r["bin_id"] is not None:
            bins[r["bin_id"]].append(r)
    assert words == {d: n * (3 if d == rows[10][0] else 1) for d, n in size.items()}
    for members in bins.values():
        assert sum(m["n_words"] for m in members) <= 40
        assert members[0]["room_left"] == 40 - sum(m["n_words"] for m in members)
        assert len({text[m["doc_id"]] for m in members}) == len(members)
        assert len({source[m["doc_id"]] for m in members}) == len(members)
        assert sorted(m["slot"] for m in members) == list(range(len(members)))
    assert packing.pack(frame.limit(0)).count() == 0


def test_bins_do_not_depend_on_how_the_table_is_cut(spark):
    rng = random.Random(8)
    rows = [(i, " ".join(rng.choice(["a", "b"]) for _ in range(rng.randint(0, 60))), "en", rng.choice("xyz"), 1) for i in range(500)]
    rows += [rows[3]] * 5 + [(None, "a a b", "en", None, 1)] * 3000
    frame = spark.createDataFrame(rows, SCHEMA)
    one, two = (sorted(map(repr, packing.pack(frame.repartition(n), capacity=64, shard_docs=90).collect())) for n in (1, 7))
    assert one == two and len(one) >= len(rows)


def test_given_clusters_are_kept_apart(spark):
    rows = [(i, "w " * 5, "en", f"s{i}", 1) for i in range(40)]
    frame = spark.createDataFrame(rows, SCHEMA).selectExpr("*", "doc_id % 4 AS grp", "'c' AS copy")
    bins = defaultdict(list)
    for r in packing.pack(frame.withColumn("text", packing.F.concat("text", packing.F.col("doc_id").cast("string"))), capacity=1000, cluster="grp").collect():
        bins[r["bin_id"]].append(r["doc_id"] % 4)
    assert all(sorted(b) == [0, 1, 2, 3] for b in bins.values()) and len(bins) == 10


def test_query_keeps_near_duplicates_and_sources_apart_and_equals_an_exhaustive_search(spark):
    from graphlattice.llm import catalogue

    folder = "/root/testdata/sf0.001"
    out = catalogue.op5_best_fit_packing(spark, folder).collect()
    docs = {r["doc_id"]: r for r in spark.read.parquet(f"{folder}/documents.parquet").collect()}
    component = {r["doc_id"]: r["component_id"] for r in catalogue.op10_simhash_near_dedup(spark, folder).collect()}
    words, bins = defaultdict(int), defaultdict(list)
    for r in out:
        words[r["doc_id"]] += r["n_words"]
        if r["bin_id"] is not None:
            bins[r["bin_id"]].append(r)
    assert words == {d: len((r["text"] or "").split()) for d, r in docs.items()}
    for members in bins.values():
        assert len({component[m["doc_id"]] for m in members}) == len({docs[m["doc_id"]]["source"] for m in members}) == len(members)
        assert sum(m["n_words"] for m in members) + members[0]["room_left"] == packing.CAPACITY
    # one shard holds all documents here: the same bins come from looking at every bin for every piece
    pieces = sorted((r for r in out if r["bin_id"] is not None), key=lambda r: (r["n_words"] < packing.CAPACITY, -r["n_words"], -words[r["doc_id"]], str(r["doc_id"]), r["piece"]))
    placed = reference([(r["n_words"], docs[r["doc_id"]]["source"], component[r["doc_id"]]) for r in pieces], packing.CAPACITY)
    assert len(set(placed)) == len(bins) and [f"0-{k}" for k in placed] == [r["bin_id"] for r in pieces]


def test_a_very_long_text_fills_bins_of_its_own(spark):
    out = packing.pack(spark.createDataFrame([(1, "w " * 1_000_001, "en", "x", 1), (2, None, "en", "x", 1)], SCHEMA), capacity=2048).collect()
    assert sum(r["n_words"] for r in out) == 1_000_001 and len({r["bin_id"] for r in out if r["doc_id"] == 1}) == 489
