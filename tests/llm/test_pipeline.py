import corpus_pipeline
from graphlattice.llm import quality, simhash

SF = "/root/testdata/sf0.001"
COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def test_stages_equal_brute_force(spark):
    from test_exact_dedup import _AZ
    from test_simhash import brute_components, reference_fingerprint

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    kept = {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, SF)
        assert docs.columns == COLUMNS
        rows = docs.collect()
        kept[name] = rows
        docs = spark.createDataFrame(rows, docs.schema)
    everything = spark.read.parquet(f"{SF}/documents.parquet")
    model = quality.train(everything, labels)
    good = {r["doc_id"] for r in quality.with_scores(everything, model, ["doc_id"], "s").collect() if r["s"] >= 0.5}
    assert {r["doc_id"] for r in kept["quality_classifier"]} == good
    # clean documents stay
    clean = {r["doc_id"] for r in labels.where("quality = 1").collect()}
    assert len(clean & good) >= 0.97 * len(clean & {r["doc_id"] for r in everything.select("doc_id").collect()})
    last = {}
    for r in kept["quality_classifier"]:
        key = r["text"].translate(_AZ)
        last[key] = max(last.get(key, -1), r["doc_id"])
    assert {r["doc_id"] for r in kept["exact_dedup"]} == set(last.values())
    groups = brute_components([(r["doc_id"], reference_fingerprint(r["text"])) for r in kept["exact_dedup"]])
    assert {r["doc_id"] for r in kept["simhash_near_dedup"]} == {d for d, _, c in groups if d == c}
    assert {r["doc_id"] for r in kept["source_mixing"]} <= {r["doc_id"] for r in kept["simhash_near_dedup"]}
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, SF).collect()
    words = {}
    for r in packed:
        words[r["doc_id"]] = words.get(r["doc_id"], 0) + r["n_words"]
    taken = {}
    for r in kept["source_mixing"]:
        taken[r["doc_id"]] = taken.get(r["doc_id"], 0) + len(r["text"].encode().split())
    assert words == taken


def test_run_and_stage_names(spark):
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_classifier", "exact_dedup", "simhash_near_dedup", "source_mixing", "best_fit_packing"]
    assert corpus_pipeline.run(spark, SF).count() > 0


def test_stages_on_empty_tables(spark):
    empty = spark.read.parquet(f"{SF}/documents.parquet").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, SF).count() == 0
    assert simhash.RADIUS == 3
