"""SimHash near-duplicate groups by covering locality-sensitive hashing.

Fingerprint: 64 bits over the hashes of 3-word shingles; a bit is set if it is set in over half of
the shingle hashes.  Two fingerprints link at ``RADIUS`` or fewer differing bits.

Search: each of the 64 positions gets a non-zero vector of RADIUS + 1 bits; table v (v runs over the
2**(RADIUS+1) - 1 non-zero vectors) keeps the positions whose vector has an odd overlap with v.  Up to
RADIUS differing positions span a space smaller than RADIUS + 1 dimensions, so some v is orthogonal to
all of them, and in table v the pair has equal keys: no pair within the radius is missed.

A bucket with more than BUCKET_LIMIT distinct fingerprints is split by a second, independent covering
family on top of the first key (and then a third): the same argument shows that each pair within the
radius still meets, and three families leave so few free positions that a bucket is bounded.  In a bucket
the work is a bit-count matrix; what leaves it is one edge per linked fingerprint, to the smallest of
its group inside the bucket, which keeps every link's connectivity without listing pairs.

Defined results: a null or wordless text has fingerprint 0 and links like any other; equal rows share
a fingerprint and so a group; null ids are grouped too, and a group of null ids only has component null;
an empty table gives an empty table; other columns are ignored by ``near_duplicate_groups`` and kept by ``keep_one``.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphlattice.shipping import ship

from .components import connected_components
from .shared import cut, free_name, one_row_each

RADIUS = 3
SHINGLE = 3
SEED = 42
#: Distinct fingerprints that one bucket may hold before it is split.
BUCKET_LIMIT = 2048
FAMILIES = 3
#: Distinct fingerprints that one task lists for all tables.
PRINTS_PER_TASK = 100_000

_BITS_OF_BYTE = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1, bitorder="little").astype(np.int64)


def fingerprint(text: bytes, shingle: int = SHINGLE) -> int:
    """The 64-bit fingerprint of one UTF-8 text."""
    import xxhash

    words = text.lower().split()  # bytes: A-Z only, and ASCII white space only
    if not words:
        return 0
    joined = b" ".join(words)
    digest = xxhash.xxh64_intdigest
    if len(words) <= shingle:
        hashes = np.array([digest(joined, SEED)], dtype=np.uint64)
    else:
        ends = np.cumsum(np.fromiter(map(len, words), dtype=np.int64, count=len(words)) + 1) - 1
        starts = np.concatenate(([0], ends[: -shingle] + 1))
        hashes = np.fromiter((digest(joined[a:b], SEED) for a, b in zip(starts.tolist(), ends[shingle - 1 :].tolist(), strict=True)), dtype=np.uint64, count=len(starts))
    columns = hashes.view(np.uint8).reshape(-1, 8)
    counts = np.concatenate([np.bincount(columns[:, k], minlength=256) @ _BITS_OF_BYTE for k in range(8)])
    return int(sum(1 << int(i) for i in np.flatnonzero(2 * counts > len(hashes))))


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def with_fingerprints(docs: DataFrame, columns: list[str], name: str) -> DataFrame:
    """The given columns of docs and the fingerprint of its text as a long (two's complement)."""
    ship(docs.sparkSession)
    columns = list(columns)
    source = docs.select(*[docs[c] for c in columns], F.coalesce(docs["text"], F.lit("")).cast("binary").alias("_text_bytes"))
    schema = docs.select(*columns).withColumn(name, F.lit(0).cast("long")).schema

    def run(batches):
        for batch in batches:
            prints = [_signed(fingerprint(t)) for t in batch.column(batch.num_columns - 1).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(prints, pa.int64())], names=[*columns, name])

    return source.mapInArrow(run, schema)


def masks(family: int = 0, radius: int = RADIUS) -> list[int]:
    """The covering masks of one family, as unsigned 64-bit numbers.

    Families differ in how positions are dealt to vectors, by an odd multiplier, so a second family cuts
    the buckets of the first independently.
    """
    vectors = (1 << (radius + 1)) - 1
    stride = (1, 7, 11, 13)[family % 4]
    dealt = [((i * stride + (i // vectors) * family * 5) % vectors) + 1 for i in range(64)]
    return [sum(1 << i for i in range(64) if bin(dealt[i] & v).count("1") % 2) for v in range(1, vectors + 1)]


def _bucket_edges(members: np.ndarray, radius: int) -> list[tuple[int, int]]:
    """For each linked member, one edge to the smallest member of its group in this bucket."""
    n = len(members)
    codes = members.view(np.uint64)
    left, edges = np.ones(n, dtype=bool), []
    for first in range(n):
        if not left[first]:
            continue
        left[first] = False
        front, group = np.array([first]), []
        while len(front):
            rest = np.flatnonzero(left)
            if not len(rest):
                break
            near = np.zeros(len(rest), dtype=bool)
            for block in range(0, len(front), 256):
                apart = np.bitwise_count(codes[rest][None, :] ^ codes[front[block : block + 256]][:, None])
                near |= (apart <= radius).any(axis=0)
            front = rest[near]
            left[front] = False
            group.append(front)
        edges += [(int(members[i]), int(members[first])) for part in group for i in part]
    return edges


def fingerprint_links(prints: DataFrame, radius: int = RADIUS, limit: int = BUCKET_LIMIT) -> DataFrame:
    """Edges (a, b) between distinct fingerprints whose connectivity is that of all links within the radius.

    prints has one distinct long column ``fp``.
    """
    ship(prints.sparkSession)
    found = None
    level = prints.select("fp", F.array().cast("array<long>").alias("key"))
    for family in range(FAMILIES):
        keyed = level.select(
            "fp",
            F.posexplode(F.array(*[F.col("fp").bitwiseAND(F.lit(_signed(m))) for m in masks(family, radius)])).alias("t", "masked"),
            "key",
        ).select("fp", F.concat("key", F.array(F.col("t").cast("long"), F.col("masked"))).alias("key"))
        last = family == FAMILIES - 1
        if not last:
            large = keyed.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > limit).select("key")
            large = cut(large, "simhash-large")
            split = not large.isEmpty()
            here = keyed.join(large, "key", "left_anti") if split else keyed
        else:
            split, here = False, keyed
        buckets = here.groupBy("key").agg(F.collect_set("fp").alias("members")).where(F.size("members") > 1).select("members")

        def run(batches):
            for batch in batches:
                members = batch.column(0)
                edges = []
                for row in members:
                    edges += _bucket_edges(np.sort(row.values.to_numpy(zero_copy_only=False)), radius)
                if edges:
                    a, b = zip(*edges, strict=True)
                    yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

        part = buckets.mapInArrow(run, "a long, b long")
        found = part if found is None else found.unionByName(part)
        if not split:
            break
        level = keyed.join(large, "key", "left_semi").select("fp", "key")
    return found.distinct()


def near_duplicate_groups(docs: DataFrame, radius: int = RADIUS, limit: int = BUCKET_LIMIT, more: tuple[str, ...] = ()) -> DataFrame:
    """Per row of docs: doc_id, fp (long), component_id (smallest doc_id reachable over links), root (one fp of the group).

    more: further columns of docs to keep.
    """
    prints = cut(with_fingerprints(docs, ["doc_id", *more], "fp"), "simhash-prints")
    firsts = cut(prints.groupBy("fp").agg(F.min("doc_id").alias("first_id")), "simhash-firsts")
    # a row becomes one per table: they are spread over all tasks first, not left in the few files that they fill
    tasks = max(docs.sparkSession.sparkContext.defaultParallelism, -(-firsts.count() // PRINTS_PER_TASK))
    edges = cut(fingerprint_links(firsts.select("fp").repartition(tasks, "fp"), radius, limit), "simhash-edges")
    roots = connected_components(edges)
    linked = firsts.join(roots.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    smallest = linked.groupBy("root").agg(F.min("first_id").alias("component_id"))
    named = cut(linked.join(smallest, "root").select("fp", "root", "component_id"), "simhash-groups")
    return prints.join(named, "fp").select("doc_id", "fp", "component_id", "root", *more)


def fingerprint_hex(column):
    return F.lpad(F.lower(F.hex(column)), 16, "0")


def keep_one(docs: DataFrame, radius: int = RADIUS) -> DataFrame:
    """docs with one document of each near-duplicate group: the one with the smallest id."""
    groups = near_duplicate_groups(docs, radius)
    kept = (
        groups.where(F.col("doc_id").eqNullSafe(F.col("component_id")))
        .groupBy("root")
        .agg(F.min(F.struct("fp", "doc_id")).alias("first"))
        .select(F.col("first.doc_id").alias("kept_id"), F.col("first.fp").alias("kept_fp"))
    )
    fp = free_name(docs, "simhash_fp")
    printed = with_fingerprints(docs, docs.columns, fp)
    stay = printed.join(kept, printed["doc_id"].eqNullSafe(kept["kept_id"]) & (printed[fp] == kept["kept_fp"]), "left_semi")
    return one_row_each(stay, ["doc_id", fp]).select(*docs.columns)
