"""Conflict-constrained best-fit packing of documents into fixed-length sequences.

Documents are dealt by a hash to packing shards of about ``SHARD_DOCS`` documents, which are packed
independently: a shard never grows with the input, and a hot source or group of copies is spread over all.  The hash is
of id, source, cluster, size and the ordinal among rows equal in these, so bins do not depend on how the table is cut.
In a shard the longest pieces go first.  Open bins stand in the order of their residual room, and each
carries two bitmaps, of the sources and of the duplicate clusters it holds.  The search begins at the
first bin with room enough and steps to its successors until a bin shares no bit with the piece: the
tightest compatible bin.  Without one, a bin is opened.

Duplicate clusters come with the documents (a column, such as the groups of near-duplicates), or else are the groups
of equal texts.  A document longer than a bin is cut into full bins and a rest; pieces of one document share its cluster
and so never meet.  Nothing is dropped or cut off.

Defined results: a null text or a text without words has no piece and gets one row with bin_id null; null
sources form one source; repeated rows are packed separately (they share a cluster, so in separate bins);
an empty table gives an empty table; other columns are ignored.
"""

from __future__ import annotations

from bisect import bisect_left, insort

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphlattice.shipping import ship

from .shared import cut, lower_ascii, word_count

CAPACITY = 2048
SHARD_DOCS = 4000
#: Equal rows that are listed at a time.
STEP = 1000

_SCHEMA = "doc_id string, piece int, start long, n_words long, bin_id string, slot int, room_left long"


def best_fit(pieces: list[tuple[int, int, int]], capacity: int) -> list[int]:
    """Bin number of each (size, source bit, cluster bit); pieces are placed in the given order."""
    order: list[tuple[int, int]] = []  # (residual, bin) of the open bins, ascending
    sources: list[int] = []
    clusters: list[int] = []
    placed = []
    for size, source, cluster in pieces:
        if not 0 < size <= capacity:
            raise ValueError("a piece must have a size from 1 to the capacity")
        s, c = 1 << source, 1 << cluster
        at = bisect_left(order, (size, -1))
        while at < len(order) and (sources[order[at][1]] & s or clusters[order[at][1]] & c):
            at += 1
        if at < len(order):
            residual, k = order.pop(at)
        else:
            residual, k = capacity, len(sources)
            sources.append(0)
            clusters.append(0)
        sources[k] |= s
        clusters[k] |= c
        if residual > size:
            insort(order, (residual - size, k))
        placed.append(k)
    return placed


def _pack_shard(rows: pd.DataFrame, capacity: int) -> pd.DataFrame:
    rows = rows.sort_values(["size", "doc_id", "source", "cluster"], ascending=[False, True, True, True], na_position="last", kind="stable")
    shard = int(rows["shard"].iloc[0])
    source_bit = {s: i for i, s in enumerate(dict.fromkeys(rows["source"].where(rows["source"].notna(), None)))}
    cluster_bit = {c: i for i, c in enumerate(dict.fromkeys(rows["cluster"]))}
    full, rest = [], []
    for doc, source, cluster, size in zip(rows["doc_id"], rows["source"].where(rows["source"].notna(), None), rows["cluster"], rows["size"], strict=True):
        for k in range(0, size, capacity):
            n = min(capacity, size - k)
            (full if n == capacity else rest).append((n, source_bit[source], cluster_bit[cluster], doc, k // capacity, k))
    pieces = full + sorted(rest, key=lambda p: -p[0])
    bins = best_fit([p[:3] for p in pieces], capacity)
    used: dict[int, int] = {}
    slots: dict[int, int] = {}
    out = []
    for (n, _, _, doc, piece, start), k in zip(pieces, bins, strict=True):
        slots[k] = slots.get(k, -1) + 1
        used[k] = used.get(k, 0) + n
        out.append((doc, piece, start, n, f"{shard}-{k}", slots[k], k))
    frame = pd.DataFrame(out, columns=["doc_id", "piece", "start", "n_words", "bin_id", "slot", "k"])
    frame["room_left"] = [capacity - used[k] for k in frame["k"]]
    return frame.drop(columns="k")


def sizes(docs: DataFrame, cluster: str | None = None) -> DataFrame:
    """(doc_id, source, cluster, size) of docs: all that packing needs.  Without a column of clusters equal texts are one."""
    of = F.col(cluster) if cluster else lower_ascii(F.col("text"))
    return docs.select(F.col("doc_id").cast("string").alias("doc_id"), F.col("source").cast("string").alias("source"), F.xxhash64(of).alias("cluster"), word_count(F.col("text")).alias("size"))


def pack(docs: DataFrame, capacity: int = CAPACITY, shard_docs: int = SHARD_DOCS, cluster: str | None = None) -> DataFrame:
    """Per piece of a document: doc_id, piece, start (word), n_words, bin_id, slot in the bin, room_left in the bin.

    Only ids, sources, sizes and the digests that tell duplicate clusters are shuffled.
    """
    return pack_sizes(sizes(docs, cluster), capacity, shard_docs)


def _numbered(slim: DataFrame) -> DataFrame:
    """slim with ``copy``, the ordinal among equal rows.  Equal rows are counted, not sorted, and listed in steps."""
    key = slim.columns
    counted = slim.groupBy(*key).agg(F.count(F.lit(1)).alias("n"))
    steps = counted.withColumn("from", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n") - 1, F.lit(STEP).cast("long"))))
    last = F.least(F.col("n") - 1, F.col("from") + F.lit(STEP - 1))
    return steps.withColumn("copy", F.explode(F.sequence(F.col("from"), last))).select(*key, "copy")


def pack_sizes(slim: DataFrame, capacity: int = CAPACITY, shard_docs: int = SHARD_DOCS) -> DataFrame:
    """``pack`` for (doc_id, source, cluster, size)."""
    ship(slim.sparkSession)
    slim = cut(slim, "pack-sizes")
    shards = max(1, -(-slim.count() // shard_docs))
    shard = F.pmod(F.xxhash64("doc_id", "source", "cluster", "size", "copy"), F.lit(shards))
    dealt = _numbered(slim.where("size > 0")).withColumn("shard", shard).drop("copy")

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        return _pack_shard(rows, capacity)

    packed = dealt.groupBy("shard").applyInPandas(run, _SCHEMA)
    empty = slim.where("size = 0").select("doc_id", F.lit(0).alias("piece"), F.lit(0).cast("long").alias("start"), F.lit(0).cast("long").alias("n_words"), F.lit(None).cast("string").alias("bin_id"), F.lit(0).alias("slot"), F.lit(capacity).cast("long").alias("room_left"))
    # ids travel as text: pandas would round large whole numbers in a column with nulls
    return packed.unionByName(empty).withColumn("doc_id", F.col("doc_id").cast("long"))
