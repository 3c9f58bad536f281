"""Language-model scoring with an interpolated modified Kneser-Ney trigram model of the whole corpus.

Counting is done in Spark over every training text.  Tasks count the words of their rows and send, per hash
bucket, one row with the sorted keys and counts of that bucket, delta-coded and compressed; the reducers
merge them and write each bucket as sorted arrays into the shared folder.  Words get dense numbers (bucket
offset + position).  A pair of words is keyed exactly by its two numbers, and lies in the bucket that a mix of them names;
a trigram is keyed exactly by the place of its first pair in that pair's bucket and its last word.  The number of buckets
grows with the corpus (linearly, then with its square root), and a bucket is a slice of hash space, so neither a frequent
word nor a frequent pair makes a large bucket.  Workers memory-map the arrays; no table is gathered on the driver
or copied to an executor's heap, so the model may outgrow any one memory.

Model, with a text's words between a start mark (history only) and one end token, lower-cased for A-Z:
P(w | u v) = (c(uvw) - D(c)) / c(uv) + g(uv) * P(w | v), where the pair of words u v has occurred; else P(w | v) stands alone.
A pair seen once begins one trigram at most: the word that follows is written beside the pair.  P(w | v) discounts the distinct words before the pair
v w likewise (after the start mark, occurrences), and is interpolated with P(w), from the distinct words before w, and that
with the uniform distribution over the vocabulary and one unknown word.  Three discounts per order, from the counts of counts.

Defined results: a null or empty text has just the end token; repeated rows count and score as often as they
occur; without training texts N = V = 0 and every token has probability 1; an empty table gives an empty table;
other columns are ignored.
"""

from __future__ import annotations

import mmap
import os
import uuid
import zlib
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphlattice.shipping import ship

from .bytetext import mix64, slices, words
from .shared import crc_mod, cut, posix_folder

END = np.uint64(0x5EED0E2D5EED0E2D)
#: Bytes of text that one bucket of pairs stands for, up to so many buckets; beyond, their number grows with the square root.
CHARS_PER_BUCKET = 16 << 20
LINEAR_BUCKETS = 4096
#: Entries a task holds before it folds them, and sends them on if more than half are distinct.
FLUSH = 8_000_000
#: Bytes of text looked up at once: every bucket is asked once a slice.
LM_SLICE = 2 << 20


def _planes(values: np.ndarray) -> bytes:
    """Whole numbers as planes of bytes, as many as the largest needs: high planes are nearly constant and compress away."""
    width = max(1, (int(values.max()).bit_length() + 7) // 8) if len(values) else 1
    return bytes([width]) + np.ascontiguousarray(values.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width].T).tobytes()


def packed(keys: np.ndarray, *counts: np.ndarray) -> bytes:
    """Sorted distinct keys and parallel counts (up to 64 bits) as compressed bytes."""
    gaps = np.diff(keys, prepend=np.uint64(0))
    return zlib.compress(b"".join([len(keys).to_bytes(8, "little"), _planes(gaps), *[_planes(c) for c in counts]]), 1)


def unpacked(blob: bytes, counts: int) -> list[np.ndarray]:
    raw = zlib.decompress(blob)
    n, at, out = int.from_bytes(raw[:8], "little"), 8, []
    for _ in range(counts + 1):
        width = raw[at]
        whole = np.zeros((n, 8), dtype=np.uint8)
        whole[:, :width] = np.frombuffer(raw, dtype=np.uint8, count=n * width, offset=at + 1).reshape(width, n).T
        out.append(whole.reshape(-1).view("<u8"))
        at += 1 + n * width
    return [np.cumsum(out[0].astype(np.uint64), dtype=np.uint64), *[c.astype(np.int64) for c in out[1:]]]


def narrow(counts: np.ndarray) -> np.ndarray:
    """Counts in the narrowest whole-number type that holds them all."""
    return counts.astype(np.min_scalar_type(int(counts.max()) if len(counts) else 0))


def merged(parts: list[list[np.ndarray]]) -> list[np.ndarray]:
    """Distinct sorted keys of several (keys, counts...) with the counts summed."""
    keys = np.concatenate([p[0] for p in parts])
    order = np.argsort(keys, kind="stable")
    keys = keys[order]
    first = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1]))) if len(keys) else np.zeros(0, dtype=np.int64)
    return [keys[first], *[np.add.reduceat(np.concatenate([p[k] for p in parts])[order], first) if len(first) else np.zeros(0, dtype=np.int64) for k in range(1, len(parts[0]))]]


class _Tally:
    """Counts of keys within one task, sent on as packed rows per bucket.

    The bucket of a key follows from a function; with None it is given with the keys, which then may recur in others.
    """

    def __init__(self, buckets: int, bucket_of_keys=None):
        self.buckets, self.of = buckets, bucket_of_keys
        self.parts: dict[int, list] = {}
        self.size = 0

    def add(self, keys: np.ndarray) -> None:
        """Keys whose bucket is told by the function, or a slice of key space."""
        if self.of is None:
            self._put(-1, *np.unique(keys, return_counts=True))
            return
        distinct, counts = np.unique(keys, return_counts=True)
        bucket = self.of(distinct, self.buckets)
        order = np.argsort(bucket, kind="stable")
        for b, x, y in spans(bucket[order]):
            self._put(b, distinct[order[x:y]], counts[order[x:y]])

    def add_in(self, bucket: np.ndarray, keys: np.ndarray) -> None:
        b, k, counts = counted_by_bucket(bucket, keys)
        for own, x, y in spans(b):
            self._put(own, k[x:y], counts[x:y])

    def _put(self, bucket: int, keys: np.ndarray, counts: np.ndarray) -> None:
        self.parts.setdefault(bucket, []).append([keys, counts])
        self.size += len(keys)

    def fold(self) -> None:
        self.parts = {b: [merged(p)] if len(p) > 1 else p for b, p in self.parts.items()}
        self.size = sum(len(p[0][0]) for p in self.parts.values())

    def rows(self):
        self.fold()
        for bucket, [(keys, counts)] in sorted(self.parts.items()):
            if bucket >= 0:
                yield bucket, packed(keys, counts)
                continue
            for b, x, y in spans(bucket_of(keys, self.buckets)):
                yield b, packed(keys[x:y], counts[x:y])
        self.parts, self.size = {}, 0


def bucket_of(keys: np.ndarray, buckets: int) -> np.ndarray:
    """Bucket of each key: equal slices of 64-bit space."""
    if buckets == 1:
        return np.zeros(len(keys), dtype=np.int64)
    return np.minimum(keys // np.uint64((1 << 64) // buckets), np.uint64(buckets - 1)).astype(np.int64)


def bucket_count(n_bytes: int, per_bucket: int) -> int:
    """Buckets for so much text: files, reducers and rows to the driver stay in the hundred thousands at 100 TB, entries of
    a bucket within a task's memory."""
    wanted = max(1, -(-n_bytes // per_bucket))
    return wanted if wanted <= LINEAR_BUCKETS else int((LINEAR_BUCKETS * wanted) ** 0.5)


def spans(sorted_buckets: np.ndarray):
    """(bucket, begin, end) of each run: work follows the buckets that are touched, not all there are."""
    if len(sorted_buckets):
        begin = np.flatnonzero(np.concatenate(([True], sorted_buckets[1:] != sorted_buckets[:-1])))
        for x, y in zip(begin.tolist(), [*begin[1:].tolist(), len(sorted_buckets)], strict=True):
            yield int(sorted_buckets[x]), x, y


def _batch(rows: list[tuple], names: list[str]) -> pa.RecordBatch:
    kinds = {"bucket": pa.int32(), "blob": pa.binary()}
    return pa.RecordBatch.from_arrays([pa.array(x, kinds[n]) for x, n in zip(zip(*rows, strict=True), names, strict=True)], names=names)


def tokens(text: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of words and end tokens in order; offsets of the texts within them."""
    hashes, at = words(text, offsets)
    n = len(at) - 1
    out = np.full(len(hashes) + n, END, dtype=np.uint64)
    spread = np.arange(len(hashes)) + np.repeat(np.arange(n), np.diff(at))
    out[spread] = hashes
    return out, at + np.arange(n + 1)


def _write(path: str, arrays: dict[str, np.ndarray]) -> None:
    """Write a bucket's arrays; a task that runs twice replaces like with like."""
    for name, array in arrays.items():
        draft = f"{path}.{name}.{uuid.uuid4().hex}"
        with open(draft, "wb") as f:
            np.save(f, array)
        os.replace(draft, f"{path}.{name}.npy")


@lru_cache(maxsize=1 << 15)
def _mapped(path: str) -> np.ndarray:
    """An array of a bucket.  Slices ask the buckets in turn, so all arrays have to stay mapped, without an open file each."""
    with open(path, "rb") as f:
        np.lib.format.read_magic(f)
        shape, _, dtype = np.lib.format.read_array_header_1_0(f)
        if not shape[0]:  # an empty array cannot be mapped
            return np.zeros(0, dtype=dtype)
        return np.frombuffer(mmap.mmap(f.fileno(), 0, access=mmap.ACCESS_READ, trackfd=False), dtype=dtype, count=shape[0], offset=f.tell())


@lru_cache(maxsize=1 << 15)
def _has(path: str) -> bool:
    """Whether a bucket was written; asked only of what is complete."""
    return os.path.exists(path)


def find_keys(path: str, name: str, asked: np.ndarray) -> np.ndarray:
    """The place of each key in a sorted array, -1 where it is not."""
    keys = _mapped(f"{path}.{name}.npy")
    if not len(keys):
        return np.full(len(asked), -1, dtype=np.int64)
    at = np.minimum(np.searchsorted(keys, asked), len(keys) - 1)
    return np.where(keys[at] == asked, at, -1)


class Lexicon:
    """Numbers and counts of the words, from the bucket files.  The start mark has the number after the last word."""

    def __init__(self, folder: str, sizes: list[int]):
        self.folder, self.sizes = folder, sizes
        self.first = np.concatenate(([0], np.cumsum(sizes))).astype(np.int64)
        self.v = int(self.first[-1])

    def find(self, sorted_hashes: np.ndarray) -> np.ndarray:
        """Number of each of the sorted distinct hashes, -1 where unknown."""
        out = np.full(len(sorted_hashes), -1, dtype=np.int64)
        for b, x, y in spans(bucket_of(sorted_hashes, len(self.sizes))):
            if self.sizes[b]:
                at = find_keys(f"{self.folder}/word-{b}", "key", sorted_hashes[x:y])
                out[x:y] = np.where(at >= 0, at + self.first[b], -1)
        return out

    def column(self, kind: str, name: str, sorted_numbers: np.ndarray) -> np.ndarray:
        """Values of sorted word numbers (-1 gives 0)."""
        out = np.zeros(len(sorted_numbers), dtype=np.int64)
        for b, x, y in spans(np.searchsorted(self.first, sorted_numbers, side="right") - 1):
            if 0 <= b < len(self.sizes):
                out[x:y] = _mapped(f"{self.folder}/{kind}-{b}.{name}.npy")[sorted_numbers[x:y] - self.first[b]]
        return out

    def pairs(self, history: np.ndarray, word: np.ndarray) -> np.ndarray:
        """One exact key per pair of numbers."""
        return history.astype(np.uint64) * np.uint64(self.v + 1) + word.astype(np.uint64)

    def parts(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """History and word of pair keys."""
        return (keys // np.uint64(self.v + 1)).astype(np.int64), (keys % np.uint64(self.v + 1)).astype(np.int64)


def pair_buckets(keys: np.ndarray, buckets: int) -> np.ndarray:
    return bucket_of(mix64(keys), buckets)


def _joint(bucket: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.uint64] | None:
    """One number per bucket and key, in their order, and the factor of the bucket; None where 64 bits do not hold it."""
    span = int(keys.max()) + 1 if len(keys) else 1
    if len(keys) and (int(bucket.max()) + 1) * span >= 1 << 64:
        return None
    return bucket.astype(np.uint64) * np.uint64(span) + keys, np.uint64(span)


def _firsts(changed: np.ndarray, n: int) -> np.ndarray:
    return np.flatnonzero(np.concatenate(([True], changed))) if n else np.zeros(0, dtype=np.int64)


def by_bucket(bucket: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order by bucket and key, and the place of the distinct ones within it."""
    joint = _joint(bucket, keys)
    if joint is not None:
        order = np.argsort(joint[0])
        whole = joint[0][order]
        return order, _firsts(whole[1:] != whole[:-1], len(whole))
    order = np.lexsort((keys, bucket))
    b, k = bucket[order], keys[order]
    return order, _firsts((b[1:] != b[:-1]) | (k[1:] != k[:-1]), len(b))


def counted_by_bucket(bucket: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The distinct (bucket, key) in order, and how often each occurs."""
    joint = _joint(bucket, keys)
    if joint is not None:
        whole, counts = np.unique(joint[0], return_counts=True)
        return (whole // joint[1]).astype(np.int64), whole % joint[1], counts
    order, first = by_bucket(bucket, keys)
    return bucket[order][first], keys[order][first], np.diff(np.append(first, len(order)))


class _Pairs:
    """The pairs of a slice of text, each distinct one looked up once: its kind, place and bucket."""

    def __init__(self, lexicon: Lexicon, buckets: int, keys: np.ndarray, fine: np.ndarray):
        """keys: of all positions; fine: positions whose two words are known."""
        distinct, inverse = np.unique(keys, return_inverse=True)
        bucket = pair_buckets(distinct, buckets)
        order = np.argsort(bucket, kind="stable")  # keys stay ascending within a bucket
        place, single = np.full(len(distinct), -1, dtype=np.int64), np.full(len(distinct), -1, dtype=np.int64)
        self.spans, self.single_spans = [], []
        for b, x, y in spans(bucket[order]):
            at, path = order[x:y], f"{lexicon.folder}/pair-{b}"
            if not _has(f"{path}.count.npy"):
                continue
            place[at] = find_keys(path, "key", distinct[at])
            rest = at[place[at] < 0]
            single[rest] = find_keys(path, "once", distinct[rest])
            found, lone = at[place[at] >= 0], rest[single[rest] >= 0]
            if len(found):
                self.spans.append((path, found))
            if len(lone):
                self.single_spans.append((path, lone))
        self.size, self.inverse, self.fine = len(distinct), inverse, fine
        self.place, self.single, self.bucket = place, single, bucket

    def column(self, name: str, seen_once: int = 0) -> np.ndarray:
        """Values at all positions: of pairs seen more often from the files, of those seen once the given one."""
        out = np.where(self.single >= 0, seen_once, 0).astype(np.int64)
        for path, found in self.spans:
            out[found] = _mapped(f"{path}.{name}.npy")[self.place[found]]
        return np.where(self.fine, out[self.inverse], 0)

    def often(self) -> tuple[np.ndarray, np.ndarray]:
        """(bucket, place) at all positions, place -1 where the pair has not occurred twice."""
        return self.bucket[self.inverse], np.where(self.fine, self.place[self.inverse], -1)

    def once(self) -> np.ndarray:
        """The place among the pairs seen once at all positions, -1 where the pair is none."""
        return np.where(self.fine, self.single[self.inverse], -1)

    def following(self) -> np.ndarray:
        """At all positions whose pair has occurred once: the number of the word behind it and 1; 0 elsewhere."""
        out = np.zeros(self.size, dtype=np.int64)
        for path, lone in self.single_spans:
            out[lone] = _mapped(f"{path}.next.npy")[self.single[lone]]
        return np.where(self.fine, out[self.inverse], 0)


def _merge_blobs(frames, counts: int):
    """Group rows by bucket, which arrive sorted, and yield (bucket, merged arrays)."""
    bucket, parts = None, []
    for batch in frames:
        for b, blob in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            if bucket is not None and b != bucket:
                yield bucket, merged(parts)
                parts = []
            bucket = b
            parts.append(unpacked(blob.as_py(), counts))
            if sum(len(p[0]) for p in parts) > 8_000_000 and len(parts) > 1:
                parts = [merged(parts)]
    if bucket is not None:
        yield bucket, merged(parts)


def discounts(counts_of_counts: list[int]) -> list[float]:
    """Discounts of counts 1, 2 and 3 or more, from the numbers of items counted 1, 2, 3 and 4 times."""
    n1, n2, n3, n4 = counts_of_counts
    y = n1 / (n1 + 2 * n2) if n1 and n2 else 0.5
    raw = [r - (r + 1) * y * above / n if n else r * 0.5 for r, n, above in ((1, n1, n2), (2, n2, n3), (3, n3, n4))]
    return [min(max(d, 0.05), 0.95 * r) for r, d in enumerate(raw, 1)]


def _discount(counts: np.ndarray, d: list[float]) -> np.ndarray:
    return np.array([0.0, *d])[np.minimum(counts, 3)]


def _tally(counts: np.ndarray) -> list[int]:
    """How many are 1, 2, 3 and 4."""
    return [int(np.count_nonzero(counts == r)) for r in (1, 2, 3, 4)]


def _classes(counts: np.ndarray) -> list[np.ndarray]:
    return [counts == 1, counts == 2, counts > 2]


class CorpusModel:
    """What a worker needs beside the mapped files: bucket sizes and a few totals."""

    def __init__(self, lexicon: Lexicon, buckets: int, n: int, texts: int, words: list[int], pairs: list[int], trigrams: list[int], n_pairs: int, start: list[int]):
        """words, pairs, trigrams: counts of counts by order; start: followers of the start mark by count class."""
        self.lexicon, self.buckets = lexicon, buckets
        self.n, self.v, self.texts, self.start = n, lexicon.v, texts, start
        self.d1, self.d2, self.d3 = discounts(words), discounts(pairs), discounts(trigrams)
        self.n_pairs = n_pairs
        rest = self.v - sum(words[:2])
        self.word_mass = sum(d * m for d, m in zip(self.d1, [*words[:2], rest], strict=True)) / n_pairs if n_pairs else 1.0

    def positions(self, text: np.ndarray, offsets: np.ndarray) -> dict:
        """The tokens of a slice: numbers, whether they begin a text, and the pairs that they end."""
        hashes, at = tokens(text, offsets)
        distinct, inverse = np.unique(hashes, return_inverse=True)
        number = self.lexicon.find(distinct)
        begins = np.zeros(len(hashes), dtype=bool)
        begins[at[:-1]] = True
        word = number[inverse]
        history = np.where(begins, self.v, np.concatenate(([0], word[:-1])))
        fine = (word >= 0) & (history >= 0)
        keys = self.lexicon.pairs(np.where(fine, history, 0), np.where(fine, word, 0))
        return {"at": at, "number": number, "inverse": inverse, "begins": begins, "word": word, "history": history, "pairs": _Pairs(self.lexicon, self.buckets, keys, fine) if self.n else None}

    def score(self, text: np.ndarray, offsets: np.ndarray) -> dict[str, np.ndarray]:
        """Per text of a slice: n_tokens, n_known, base_score, score."""
        here = self.positions(text, offsets)
        at, number, inverse, begins = here["at"], here["number"], here["inverse"], here["begins"]
        order = np.argsort(number, kind="stable")

        def look_up(kind: str, name: str) -> np.ndarray:
            out = np.zeros(len(number), dtype=np.int64)
            out[order] = self.lexicon.column(kind, name, number[order])
            return out

        count = look_up("word", "count")
        base = np.log10((count + 1) / (self.n + 1.0 * (self.v + 1)))
        totals = lambda x: np.add.reduceat(x, at[:-1]) if len(at) > 1 else np.zeros(0)  # noqa: E731  every text has its end token
        p = np.full(len(inverse), 1.0 / (self.v + 1))
        if self.n:
            before = look_up("stat", "before")
            p = (np.maximum(before - _discount(before, self.d1), 0) / self.n_pairs + self.word_mass / (self.v + 1))[inverse]
            pairs: _Pairs = here["pairs"]
            raw = pairs.column("count", 1)
            # the word before, as a context of pairs: distinct words before each pair, after the start mark occurrences
            last = np.concatenate(([0], inverse[:-1]))
            context = lambda name, start: np.where(begins, start, look_up("stat", name)[last])
            c = np.where(begins, raw, pairs.column("before", 1))
            p = _interpolated(p, c, context("total", self.texts), [context(f"after{k}", self.start[k - 1]) for k in (1, 2, 3)], self.d2)
            # the pair before; where it has occurred once, one word is behind it
            behind = lambda x, none: np.concatenate(([none], x[:-1]))
            bucket, place = (behind(x, -1) for x in pairs.often())
            known = ~begins & (here["word"] >= 0)
            c = (known & (behind(pairs.following(), 0) == here["word"] + 1)).astype(np.int64)
            asked = np.flatnonzero(known & (place >= 0))
            c[asked] = self._trigrams(bucket[asked], place[asked], here["word"][asked])
            shift = lambda x: np.where(begins, 0, behind(x, 0))
            p = _interpolated(p, c, shift(raw), [shift(pairs.column(f"after{k}", int(k == 1))) for k in (1, 2, 3)], self.d3)
        return {
            "n_tokens": np.diff(at),
            "n_known": totals((count[inverse] > 0).astype(np.int64)),
            "base_score": totals(base[inverse]),
            "score": totals(np.log10(p)),
        }

    def trigram_keys(self, place: np.ndarray, word: np.ndarray) -> np.ndarray:
        return place.astype(np.uint64) * np.uint64(self.v + 1) + word.astype(np.uint64)

    def _trigrams(self, bucket: np.ndarray, place: np.ndarray, word: np.ndarray) -> np.ndarray:
        """Counts of trigrams, given by the place of their first pair."""
        keys = self.trigram_keys(place, word)
        order, first = by_bucket(bucket, keys)
        found = np.zeros(len(first), dtype=np.int64)
        b, k = bucket[order][first], keys[order][first]
        for own, x, y in spans(b):
            path = f"{self.lexicon.folder}/tri-{own}"
            if _has(f"{path}.count.npy"):
                got = find_keys(path, "key", k[x:y])
                often = got >= 0
                found[x:y][often] = _mapped(f"{path}.count.npy")[got[often]]
                found[x:y][~often] = find_keys(path, "once", k[x:y][~often]) >= 0
        out = np.zeros(len(keys), dtype=np.int64)
        out[order] = np.repeat(found, np.diff(np.append(first, len(order))))
        return out


def _interpolated(lower: np.ndarray, c: np.ndarray, total: np.ndarray, after: list[np.ndarray], d: list[float]) -> np.ndarray:
    """Discounted shares of a context of so many occurrences, and its remaining mass over the lower order; unseen contexts give that alone."""
    whole = np.maximum(total, 1)
    mass = sum(x * n for x, n in zip(d, after, strict=True)) / whole
    return np.where(total > 0, np.maximum(c - _discount(c, d), 0) / whole + mass * lower, lower)


def _sorted_by_bucket(rows: DataFrame, buckets: int) -> DataFrame:
    return rows.repartition(buckets, "bucket").sortWithinPartitions("bucket")


def _by_lexicon(lexicon: Lexicon, numbers: np.ndarray, *counts: np.ndarray):
    """Packed rows of (number within bucket, counts) for the lexicon bucket of each sorted number; the start mark has none."""
    for b, x, y in spans(np.searchsorted(lexicon.first, numbers, side="right") - 1):
        if b < len(lexicon.sizes):
            yield b, packed((numbers[x:y] - lexicon.first[b]).astype(np.uint64), *[c[x:y] for c in counts])


def _reported(rows: list[tuple], bucket: int, facts: list[int]):
    """A reducer's rows for the words, and one row with what the driver needs."""
    yield pa.RecordBatch.from_pydict({"bucket": pa.array([r[0] for r in rows], pa.int32()), "blob": pa.array([r[1] for r in rows], pa.binary()), "facts": pa.array([None] * len(rows), pa.list_(pa.int64()))})
    yield pa.RecordBatch.from_pydict({"bucket": pa.array([-1 - bucket], pa.int32()), "blob": pa.array([b""], pa.binary()), "facts": pa.array([facts], pa.list_(pa.int64()))})


def fit(docs: DataFrame, chars_per_bucket: int = CHARS_PER_BUCKET) -> CorpusModel:
    """Count all rows of docs (column text) and write the model's arrays to the shared folder."""
    spark = docs.sparkSession
    ship(docs.sparkSession)
    folder = posix_folder(spark, "lm")
    os.makedirs(folder, exist_ok=True)
    texts = docs.select(F.coalesce(F.col("text"), F.lit("")).alias("text"))
    n_texts, n_bytes = texts.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()
    buckets = bucket_count(int(n_bytes), chars_per_bucket)

    def tallied(batches, add, tallies):
        """Rows of what ``add`` counts, sent on whenever much has gathered.  tallies: (tally, offset, step) of bucket numbers."""

        def send():
            for tally, first, step in tallies:
                yield from (_batch([(first + step * b, blob)], ["bucket", "blob"]) for b, blob in tally.rows())

        for batch in batches:
            for _, _, text, offsets in slices(batch.column(0), LM_SLICE):
                add(text, offsets)
                if sum(t.size for t, *_ in tallies) > FLUSH:
                    for t, *_ in tallies:
                        t.fold()
                    if sum(t.size for t, *_ in tallies) > FLUSH // 2:
                        yield from send()
        yield from send()

    # -- words
    def count_words(batches):
        tally = _Tally(buckets)
        yield from tallied(batches, lambda text, offsets: tally.add(tokens(text, offsets)[0]), [(tally, 0, 1)])

    def write_words(batches):
        for b, (keys, counts) in _merge_blobs(batches, 1):
            _write(f"{folder}/word-{b}", {"key": keys, "count": narrow(counts)})
            yield pa.RecordBatch.from_pydict({"bucket": pa.array([b], pa.int32()), "size": pa.array([len(keys)], pa.int64()), "total": pa.array([int(counts.sum())], pa.int64())})

    counted = _sorted_by_bucket(texts.mapInArrow(count_words, "bucket int, blob binary"), buckets)
    said = {r["bucket"]: r for r in counted.mapInArrow(write_words, "bucket int, size long, total long").collect()}  # a row per bucket
    lexicon = Lexicon(folder, [said[b]["size"] if b in said else 0 for b in range(buckets)])
    n = sum(r["total"] for r in said.values())
    if (lexicon.v + 1) ** 2 >= 1 << 64:
        raise ValueError("more distinct words than a pair key can number")
    model = CorpusModel(lexicon, buckets, 0, int(n_texts), [0] * 4, [0] * 4, [0] * 4, 0, [0] * 3)
    start = lexicon.v

    # -- pairs
    def count_pairs(batches):
        tally = _Tally(buckets, pair_buckets)

        def add(text, offsets):
            here = model.positions(text, offsets)
            tally.add(lexicon.pairs(here["history"], here["word"]))

        yield from tallied(batches, add, [(tally, 0, 1)])

    def write_pairs(batches):
        for b, (keys, counts) in _merge_blobs(batches, 1):
            once = counts == 1
            _write(f"{folder}/pair-{b}", {"key": keys[~once], "once": keys[once], "count": narrow(counts[~once])})
            history, word = lexicon.parts(keys)
            rows = []
            numbers, before = np.unique(word, return_counts=True)
            nothing = np.zeros(len(numbers), dtype=np.int64)
            rows += list(_by_lexicon(lexicon, numbers, before, *[nothing] * 4))
            # a pair seen once has one word before it
            numbers, single = np.unique(history[once], return_counts=True)
            nothing = np.zeros(len(numbers), dtype=np.int64)
            rows += list(_by_lexicon(lexicon, numbers, nothing, single, single, nothing, nothing))
            begun = counts[history == start]
            end_once = int(np.count_nonzero(once & (word == end)))
            facts = [len(keys), *_tally(begun), *[int(np.count_nonzero(x)) for x in _classes(begun)], int(np.count_nonzero(once & (history != start))), int(once.sum()) - end_once]
            yield from _reported(rows, b, facts)

    end = int(lexicon.find(np.array([END]))[0]) if n else -1
    pair_rows = _sorted_by_bucket(texts.mapInArrow(count_pairs, "bucket int, blob binary"), buckets)
    of_pairs = cut(pair_rows.mapInArrow(write_pairs, "bucket int, blob binary, facts array<long>"), "lm-pairs")
    told = of_pairs.where("bucket < 0").select("facts").collect()  # a row per bucket
    n_pairs, b1, b2, b3, b4, s1, s2, s3, single, tails = [sum(r["facts"][k] for r in told) for k in range(10)] if told else [0] * 10

    # -- trigrams, under the pair that they begin with; and the distinct words before a pair, under that pair
    model.n = n

    def count_trigrams(batches):
        tris, befores, nexts = _Tally(buckets, None), _Tally(buckets, None), _Tally(buckets, None)

        def add(text, offsets):
            here = model.positions(text, offsets)
            bucket, place = here["pairs"].often()
            word, inner = here["word"], ~here["begins"]
            behind = np.concatenate(([0], here["history"][:-1]))  # the word two before, or the start mark
            first, at = np.concatenate(([0], bucket[:-1])), np.concatenate(([-1], place[:-1]))
            use = inner & (at >= 0)
            tris.add_in(first[use], model.trigram_keys(at[use], word[use]))
            use = inner & (place >= 0)
            befores.add_in(bucket[use], model.trigram_keys(place[use], behind[use]))
            alone = np.concatenate(([-1], here["pairs"].once()[:-1]))
            use = inner & (alone >= 0)
            nexts.add_in(first[use], model.trigram_keys(alone[use], word[use]))

        yield from tallied(batches, add, [(tris, 0, 3), (befores, 1, 3), (nexts, 2, 3)])

    def write_trigrams(batches):
        for b, (keys, counts) in _merge_blobs(batches, 1):
            path, kind = f"{folder}/pair-{b // 3}", b % 3
            often = _mapped(f"{path}.count.npy")
            place = (keys // np.uint64(lexicon.v + 1)).astype(np.int64)
            rows, facts = [], [0] * 8
            if kind == 0:
                once = counts == 1
                _write(f"{folder}/tri-{b // 3}", {"key": keys[~once], "once": keys[once], "count": narrow(counts[~once])})
                _write(path, {f"after{k}": narrow(np.bincount(place[x], minlength=len(often))) for k, x in enumerate(_classes(counts), 1)})
                facts[:4] = _tally(counts)
            elif kind == 2:
                after = np.zeros(len(_mapped(f"{path}.once.npy")), dtype=np.int64)
                after[place] = (keys % np.uint64(lexicon.v + 1)).astype(np.int64) + 1
                _write(path, {"next": narrow(after)})
            else:
                before = np.bincount(place, minlength=len(often))
                _write(path, {"before": narrow(before)})
                history, _ = lexicon.parts(_mapped(f"{path}.key.npy"))
                inner = history != start
                facts[4:] = _tally(before[inner])
                numbers, inverse = np.unique(history[inner], return_inverse=True)
                totals = [np.bincount(inverse, weights=x, minlength=len(numbers)).astype(np.int64) for x in (before[inner], *_classes(before[inner]))]
                rows += list(_by_lexicon(lexicon, numbers, np.zeros(len(numbers), dtype=np.int64), *totals))
            yield from _reported(rows, b, facts)

    tri_rows = _sorted_by_bucket(texts.mapInArrow(count_trigrams, "bucket int, blob binary"), 2 * buckets)
    of_trigrams = cut(tri_rows.mapInArrow(write_trigrams, "bucket int, blob binary, facts array<long>"), "lm-trigrams")
    told = of_trigrams.where("bucket < 0").select("bucket", "facts").collect()  # three rows per bucket
    facts = [sum(r["facts"][k] for r in told) for k in range(8)] if told else [0] * 8
    _fill(folder, buckets, {-1 - r["bucket"] for r in told})

    # -- statistics of words
    def write_statistics(batches):
        for b, (numbers, *columns) in _merge_blobs(batches, 5):
            def whole(values, numbers=numbers, size=lexicon.sizes[b]):
                out = np.zeros(size, dtype=np.int64)
                out[numbers.astype(np.int64)] = values
                return narrow(out)
            _write(f"{folder}/stat-{b}", {k: whole(v) for k, v in zip(("before", "total", "after1", "after2", "after3"), columns, strict=True)})
            yield pa.RecordBatch.from_pydict({"facts": pa.array([_tally(columns[0])], pa.list_(pa.int64()))})

    of_words = of_pairs.where("bucket >= 0").unionByName(of_trigrams.where("bucket >= 0")).select("bucket", "blob")
    before = [r["facts"] for r in _sorted_by_bucket(of_words, buckets).mapInArrow(write_statistics, "facts array<long>").collect()]  # a row per bucket
    of_word = [sum(c[k] for c in before) for k in range(4)] if before else [0] * 4
    # pairs seen once have one word before them, and those but at a text's end begin one trigram
    pair_counts = [facts[4] + single + b1, facts[5] + b2, facts[6] + b3, facts[7] + b4]
    return CorpusModel(lexicon, buckets, int(n), int(n_texts), of_word, pair_counts, [facts[0] + tails, *facts[1:4]], int(n_pairs), [s1, s2, s3])


def _fill(folder: str, buckets: int, told: set[int]) -> None:
    """Arrays of zeros for the few buckets of pairs in which nothing follows or precedes a repeated pair, or follows one seen once."""
    for b in range(buckets):
        path = f"{folder}/pair-{b}"
        if os.path.exists(f"{path}.count.npy"):
            for kind, names, size in ((0, ("after1", "after2", "after3"), "count"), (1, ("before",), "count"), (2, ("next",), "once")):
                if 3 * b + kind not in told:
                    _write(path, {name: np.zeros(len(_mapped(f"{path}.{size}.npy")), dtype=np.uint8) for name in names})


def score(docs: DataFrame, model: CorpusModel) -> DataFrame:
    """Per row of docs: doc_id, n_tokens, n_known, train_tokens, base_score, score, perplexity."""
    ship(docs.sparkSession)
    held = docs.sparkSession.sparkContext.broadcast(model)  # bucket sizes and totals; the tables stay on disk
    names = ["n_tokens", "n_known", "base_score", "score"]
    schema = docs.select("doc_id").schema.add("n_tokens", "long").add("n_known", "long").add("base_score", "double").add("score", "double")

    def run(batches):
        for batch in batches:
            got = {n: [] for n in names}
            for _, _, text, offsets in slices(batch.column(1), LM_SLICE):
                for k, v in held.value.score(text, offsets).items():
                    got[k].append(v)
            columns = [np.concatenate(got[n]) if got[n] else np.zeros(0) for n in names]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), *[pa.array(c.astype(np.int64) if n.startswith("n_") else c) for n, c in zip(names, columns, strict=True)]], names=["doc_id", *names]
            )

    scored = docs.select("doc_id", F.coalesce(F.col("text"), F.lit("")).alias("text")).mapInArrow(run, schema)
    return scored.withColumn("train_tokens", F.lit(model.n).cast("long")).withColumn("perplexity", F.pow(F.lit(10.0), -F.col("score") / F.col("n_tokens")))


def held_out(column):
    return crc_mod(column, 7) == 2
