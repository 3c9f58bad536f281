"""The registered queries of this subpackage, and SQL for those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import compaction, embedding_dedup, exact_dedup, html_extraction, language_id, lm_scoring, mixing, packing, quality, simhash
from .shared import crc_mod, table, word_count


def op1_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.plan_mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op2_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = quality.train(docs, table(spark, sf_dir, "labels"))
    scored = quality.with_scores(docs, model, ["doc_id"], "score")
    return scored.select("doc_id", (crc_mod(F.col("doc_id"), 3) == 1).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op3_embedding_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embedding_dedup.near_duplicates(table(spark, sf_dir, "embeddings"))


def op4_shard_compaction(spark: SparkSession, sf_dir: str) -> DataFrame:
    store = compaction.ShardStore(spark)
    store.append(table(spark, sf_dir, "documents"))
    store.compact(final=True)
    store.vacuum(older_than_s=0)  # this query is the store's only writer and reader
    return compaction.placement(store)


def op5_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").withColumn("size", word_count(F.col("text")))
    # near-duplicates, exact copies among them, are the duplicate clusters
    grouped = simhash.near_duplicate_groups(docs, more=("source", "size"))
    return packing.pack_sizes(grouped.select(F.col("doc_id").cast("string").alias("doc_id"), F.col("source").cast("string").alias("source"), F.col("root").alias("cluster"), "size"))


def op6_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_extraction.extract_pages(table(spark, sf_dir, "pages"))


def op7_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.decide(table(spark, sf_dir, "documents")).withColumnRenamed("digest", "text_sha256")


def op8_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    found = language_id.identify(docs, language_id.train(docs))
    return found.select("doc_id", (crc_mod(F.col("doc_id"), 5) == 0).alias("held_out"), "lang_pred", "score", "rejected")


def op9_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = lm_scoring.fit(docs.where(~lm_scoring.held_out(F.col("doc_id"))))
    return lm_scoring.score(docs, model).withColumn("held_out", lm_scoring.held_out(F.col("doc_id")))


def op10_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    groups = simhash.near_duplicate_groups(table(spark, sf_dir, "documents"))
    return groups.select("doc_id", simhash.fingerprint_hex(F.col("fp")).alias("fingerprint"), "component_id")


def queries():
    return {
        f.__name__: f
        for f in (
            op1_source_mixing,
            op2_quality_classifier,
            op3_embedding_near_dedup,
            op4_shard_compaction,
            op5_best_fit_packing,
            op6_html_extraction,
            op7_exact_dedup,
            op8_language_id,
            op9_lm_scoring,
            op10_simhash_near_dedup,
        )
    }


_SIZE = r"len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))"
_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

# the targets by sharing and resharing in rounds, as the contract words it: in each round the open sources share what the
# closed ones leave, and those whose share is above their cap are closed
OP1_SQL = rf"""
WITH RECURSIVE d AS (
  SELECT doc_id, source, CAST({_SIZE} AS BIGINT) AS size,
         CAST('0x' || substr(md5('mix:' || coalesce(CAST(doc_id AS VARCHAR), 'text:' || md5(coalesce(text, '')))), 1, 13) AS BIGINT) / CAST(4503599627370496 AS DOUBLE) AS draw
  FROM documents),
s AS (
  SELECT source, sum(size) AS source_size, 2.0 * CAST(sum(size) AS DOUBLE) AS cap,
         CAST([3, 1, 2][1 + (row_number() OVER (ORDER BY encode(source) NULLS LAST) - 1) % 3] AS DOUBLE) AS w
  FROM d GROUP BY source),
shares(round, source, source_size, cap, w, closed) AS (
  SELECT 0, source, source_size, cap, w, false FROM s
  UNION ALL
  SELECT round + 1, source, source_size, cap, w,
         closed OR cap < (sum(source_size) OVER () * CAST(1.5 AS DOUBLE) - coalesce(sum(cap) FILTER (closed) OVER (), 0)) / sum(w) FILTER (NOT closed) OVER () * w
  FROM shares WHERE round <= (SELECT count(*) FROM s)),
t AS (
  SELECT source, source_size,
         CASE WHEN closed THEN cap
              ELSE (sum(source_size) OVER () * CAST(1.5 AS DOUBLE) - coalesce(sum(cap) FILTER (closed) OVER (), 0)) / sum(w) FILTER (NOT closed) OVER () * w END AS target
  FROM shares WHERE round = (SELECT max(round) FROM shares)),
r AS (
  SELECT d.*, CAST(source_size AS BIGINT) AS source_size, target, CASE WHEN source_size > 0 THEN target / source_size ELSE 0.0 END AS rate
  FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target,
       CAST(size * (floor(rate) + CASE WHEN draw < rate - floor(rate) THEN 1 ELSE 0 END) AS BIGINT) AS taken
FROM r
"""

OP7_SQL = f"""
WITH d AS (SELECT doc_id, {_LOWER} AS t FROM documents),
g AS (SELECT t, max(doc_id) AS keep_id, count(*) AS group_size FROM d GROUP BY t)
SELECT doc_id, keep_id, group_size, doc_id IS NOT DISTINCT FROM keep_id AS kept, sha256(d.t) AS text_sha256
FROM d JOIN g ON d.t = g.t
"""


def oracle_sql() -> dict[str, str]:
    return {"op1_source_mixing": OP1_SQL, "op7_exact_dedup": OP7_SQL}
