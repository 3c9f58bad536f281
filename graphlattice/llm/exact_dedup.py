"""Exact deduplication by a stateful stream, with DataFrame functions only.

Arrivals (digest, id, locator of the content) are appended to a log of Parquet files.  A streaming
aggregation reads the log and keeps, per digest and without any expiry, the largest id, the locator of
its content and the number of rows so far; its state lives in RocksDB on the executors' disks and is
checkpointed to the shared folder, so a lost executor resumes and later arrivals join the same state.
Every group with a hit is then checked on its full bytes: the stored locator leads to the content of the row that the
state keeps, read at its place in its file, and the texts that arrived under the digest, folded to the smallest and the
largest of each task before anything is shuffled, must both equal it.  So a hot group costs no more than any other.
Where a digest has collided its rows are grouped by the text itself.  Rows of tables that are not read from files have no
locator; there the smallest and the largest text are compared with each other.

Texts are equal when identical after lower-casing A-Z.  Defined results: a null text counts as empty; the
row with the largest id stays, a null id being smallest; of repeated rows (same id, same text) ``keep_rows``
keeps one, while decisions mark each of them; an empty table gives an empty table; other columns pass.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import cut, free_name, has_column, lower_ascii, new_folder, one_row_each

#: Digests with hits that are sent to all tasks, to keep texts without a hit from the shuffle.
BROADCAST_HITS = 200_000
ROCKSDB = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


class DedupStream:
    """An arrivals log with its stateful deduplication; ``append`` and ``advance`` may alternate at will."""

    def __init__(self, spark: SparkSession, folder: str | None = None):
        self.spark = spark
        self.folder = folder or new_folder(spark, "dedup")
        self.arrivals, self.updates, self.progress = (f"{self.folder}/{x}" for x in ("arrivals", "updates", "progress"))
        self.schema = "doc_id long, digest string, locator string"

    def append(self, arrivals: DataFrame) -> None:
        arrivals.select("doc_id", "digest", "locator").write.mode("append").parquet(self.arrivals)

    def advance(self, max_files: int | None = None) -> None:
        """Take in what has arrived since the last call."""
        reader = self.spark.readStream.schema(self.schema)
        if max_files:
            reader = reader.option("maxFilesPerTrigger", max_files)
        state = (
            reader.parquet(self.arrivals)
            .groupBy("digest")
            .agg(F.max(F.struct(F.col("doc_id"), F.col("locator"))).alias("keeper"), F.count(F.lit(1)).alias("group_size"))
        )
        folder = self.updates

        def store(batch: DataFrame, batch_id: int) -> None:
            batch.select("digest", "keeper.doc_id", "keeper.locator", "group_size").write.mode("overwrite").parquet(f"{folder}/batch={batch_id}")

        settings = {
            "spark.sql.streaming.stateStore.providerClass": ROCKSDB,
            "spark.sql.streaming.stateStore.rocksdb.changelogCheckpointing.enabled": "true",
            # many small stores: do not pre-allocate megabytes of log for each
            "spark.sql.streaming.stateStore.rocksdb.allowFAllocate": "false",
            "spark.sql.streaming.stateStore.rocksdb.boundedMemoryUsage": "true",
            "spark.sql.streaming.stateStore.rocksdb.maxMemoryUsageMB": "256",
        }
        before = {k: self.spark.conf.get(k, None) for k in settings}
        try:
            for k, v in settings.items():
                self.spark.conf.set(k, v)
            query = (
                state.writeStream.outputMode("update").option("checkpointLocation", self.progress).trigger(availableNow=True).foreachBatch(store).start()
            )
            query.awaitTermination()
        finally:
            for k, v in before.items():
                self.spark.conf.unset(k) if v is None else self.spark.conf.set(k, v)

    def keepers(self) -> DataFrame:
        """(digest, keep_id, locator, group_size): the latest state of each digest."""
        updates = self.spark.read.schema("digest string, doc_id long, locator string, group_size long").parquet(f"{self.updates}/batch=*")
        latest = updates.groupBy("digest").agg(F.max(F.struct("group_size", "doc_id", "locator")).alias("s"))
        return latest.select("digest", F.col("s.doc_id").alias("keep_id"), F.col("s.locator").alias("locator"), F.col("s.group_size").alias("group_size"))


def _locator(docs: DataFrame):
    """Where a row's content lies: its file and row, for tables read from files."""
    if has_column(docs, "_metadata.row_index"):
        return F.concat_ws("#", F.col("_metadata.file_path"), F.col("_metadata.row_index").cast("string"))
    return F.lit(None).cast("string")


def sha256_of(normal):
    return F.sha2(normal, 256)


def decide(docs: DataFrame, digest=sha256_of) -> DataFrame:
    """Per row of docs: doc_id, keep_id, group_size, kept, digest.

    ``digest`` maps the normalised text to a string column; weak digests only cost time, since collisions
    are split by the full bytes.
    """
    spark = docs.sparkSession
    normal = lower_ascii(F.col("text"))
    stream = DedupStream(spark)
    stream.append(docs.select(F.col("doc_id").cast("long").alias("doc_id"), digest(normal).alias("digest"), _locator(docs).alias("locator")))
    arrivals = spark.read.schema(stream.schema).parquet(stream.arrivals)
    if arrivals.isEmpty():
        keepers = spark.createDataFrame([], "digest string, keep_id long, locator string, group_size long")
    else:
        stream.advance()
        keepers = stream.keepers()
    keepers = cut(keepers, "dedup-keepers")
    hits = keepers.where("group_size > 1").select("digest", "locator")
    few = hits.limit(BROADCAST_HITS + 1).count() <= BROADCAST_HITS
    sent = F.broadcast(hits) if few else hits
    texts = docs.select(digest(normal).alias("digest"), normal.alias("bytes"))
    # with more hits every digest is compared: copies are folded to two texts per task before the shuffle either way
    arrived = (texts.join(sent.select("digest"), "digest", "left_semi") if few else texts).groupBy("digest").agg(F.min("bytes").alias("low"), F.max("bytes").alias("high"))
    # the content that the state's locator names, one text per digest with hits: told by place, with nothing hashed again
    stored = docs.select(_locator(docs).alias("at"), F.col("text").alias("raw")).join(sent.withColumnRenamed("locator", "at"), "at").select("digest", lower_ascii(F.col("raw")).alias("held"))
    same = F.coalesce(F.col("held"), F.col("low"))
    collided = cut(arrived.join(stored, "digest", "left").where((F.col("low") != same) | (F.col("high") != same)).select("digest").distinct(), "dedup-collided")
    decisions = arrivals.join(keepers, "digest").select("doc_id", "digest", "keep_id", "group_size")
    if not collided.isEmpty():
        texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), digest(normal).alias("digest"), normal.alias("bytes")).join(collided, "digest", "left_semi")
        groups = texts.groupBy("digest", "bytes").agg(F.max("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size"))
        split = texts.join(groups, ["digest", "bytes"]).select("doc_id", "digest", "keep_id", "group_size")
        decisions = decisions.join(collided, "digest", "left_anti").unionByName(split)
    return decisions.select("doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), "digest")


def keep_rows(docs: DataFrame) -> DataFrame:
    """docs without the rows whose text another row, of a larger id, has too; same columns."""
    kept = decide(docs).where("kept").select(F.col("doc_id").alias("kept_id"), F.col("digest").alias("kept_digest")).distinct()
    name = free_name(docs, "dedup_digest")
    hashed = docs.withColumn(name, sha256_of(lower_ascii(docs["text"])))
    stay = hashed.join(kept, hashed["doc_id"].eqNullSafe(kept["kept_id"]) & (hashed[name] == kept["kept_digest"]), "left_semi")
    return one_row_each(stay, ["doc_id", name]).select(*docs.columns)
