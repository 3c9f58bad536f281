"""Quality classifier with supervised subword embeddings.

Every word, every two words in succession and every run of three and of four characters is a feature; features are hashed
to the rows of one embedding table.  Two words are hashed by the difference of their hashes, so that all immediate
repetitions share a row.  A text is the average of its features' vectors, and a softmax over two classes scores it.  Vectors and softmax
are learned together by stochastic gradient descent in numpy, from at most ``MAX_TRAIN`` labelled texts that have
at most ``TRAIN_CHARS`` characters together (documented bounds on the training set, not the scored one, and so on what
the driver takes in).  For scoring, the average and the softmax of two classes collapse to one weight per table row, so
a text costs one hash and one look-up per feature; all of a text is read, a long one in parts that keep every feature.

Defined results: null and empty texts have no feature and get the score of the learned bias; repeated rows
score alike; ids labelled twice with different marks are not learned from, and of rows that share a labelled id one text is;
without any labelled text the model scores 0.5 (predicted 1); an empty table gives an empty table; other columns
are ignored by ``score`` and kept by ``keep_good``.
"""

from __future__ import annotations

from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphlattice.shipping import ship

from .bytetext import slices, words
from .shared import crc_mod, cut, free_name

#: Rows of the embedding table for each of: words, three-character runs, four-character runs, pairs of words.
TABLE_BITS = 16
DIMENSIONS = 12
#: At most so many labelled texts are fitted, chosen by a hash of their id, and together at most so many characters.
MAX_TRAIN = 3000
TRAIN_CHARS = 16 << 20
EPOCHS = 6
#: Bytes of a long text that are looked at together.
PART = 4 << 20

_SPREAD = np.uint64(0x9E3779B97F4A7C15)


def table_rows(bits: int) -> int:
    """Rows for words, both kinds of runs, and pairs of words."""
    return 4 << bits


def code_points(text: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The characters of UTF-8 bytes, and the offsets of the texts within them."""
    starts = np.concatenate(([0], np.cumsum((text & 0xC0) != 0x80)))
    return np.frombuffer(text.tobytes().decode("utf-8", "replace").encode("utf-32-le"), dtype=np.uint32), starts[offsets]


def _runs(codes: np.ndarray, n: int, bits: int) -> np.ndarray:
    """Hashed rows of all runs of n characters (21 bits a character: three of them tell a run exactly, four are folded)."""
    if len(codes) < n:
        return np.zeros(0, dtype=np.int32)
    with np.errstate(over="ignore"):
        key = codes[: len(codes) - n + 1].astype(np.uint64)
        for k in range(1, n):
            key = key * np.uint64(0x1FFFFF) + codes[k : len(codes) - n + 1 + k]
        return ((key * _SPREAD) >> np.uint64(64 - bits)).astype(np.int32)


def _pairs(hashes: np.ndarray, bits: int) -> np.ndarray:
    """Hashed rows of the words that follow one another, by the difference of their hashes."""
    with np.errstate(over="ignore"):
        return (((hashes[1:] - hashes[:-1]) * _SPREAD) >> np.uint64(64 - bits)).astype(np.int32) + np.int32(3 << bits)


def feature_columns(text: np.ndarray, offsets: np.ndarray, bits: int = TABLE_BITS) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """For each kind of feature: (table rows in order, begin and end of each text within them)."""
    hashes, at = words(text, offsets, lower=False)
    pairs = _pairs(hashes, bits)
    begin = np.minimum(at[:-1], len(pairs))
    found = [((hashes >> np.uint64(64 - bits)).astype(np.int32), at[:-1], at[1:]), (pairs, begin, np.maximum(begin, np.minimum(at[1:] - 1, len(pairs))))]
    codes, at = code_points(text, offsets)
    for k, n in enumerate((3, 4), 1):
        rows = _runs(codes, n, bits) + np.int32(k << bits)
        # a run is counted in the text in which it lies as a whole
        begin = np.minimum(at[:-1], len(rows))
        found.append((rows, begin, np.maximum(begin, np.minimum(at[1:] - n + 1, len(rows)))))
    return found


def parts(text: np.ndarray, size: int = PART):
    """A long text in parts: (bytes, bytes of them that follow).  A cut lies behind white space; what follows is what the
    runs that begin before the cut still need."""
    at = 0
    while len(text) - at > 2 * size:
        space = np.flatnonzero(text[at + size : at + 2 * size] == 32)
        if not len(space):
            break
        end = at + size + int(space[0]) + 1
        more = end
        for _ in range(3):  # three characters
            more += 1
            while more < len(text) and text[more] & 0xC0 == 0x80:
                more += 1
        yield text[at : min(more, len(text))], min(more, len(text)) - end
        at = end
    yield text[at:], 0


def long_features(text: np.ndarray, bits: int):
    """Table rows of the features of one long text, part by part: words up to the cut, and runs that begin before it."""
    last = np.zeros(0, dtype=np.uint64)
    for piece, follow in parts(text):
        own = len(piece) - follow
        hashes, _ = words(piece[:own], np.array([0, own]), lower=False)
        out = [(hashes >> np.uint64(64 - bits)).astype(np.int32), _pairs(np.concatenate((last, hashes)), bits)]
        last = hashes[-1:] if len(hashes) else last
        codes, at = code_points(piece, np.array([0, own, len(piece)]))
        for k, n in enumerate((3, 4), 1):
            out.append(_runs(codes, n, bits)[: at[1]] + np.int32(k << bits))
        yield np.concatenate(out)


def _text_rows(text: np.ndarray, offsets: np.ndarray, bits: int):
    """Per text of a slice the table rows of its features, in parts."""
    if len(offsets) == 2 and len(text) > 2 * PART:
        yield long_features(text, bits)
        return
    columns = feature_columns(text, offsets, bits)
    for i in range(len(offsets) - 1):
        yield (rows[begin[i] : end[i]] for rows, begin, end in columns)


def _document_features(batches, bits: int):
    """Per text: its distinct table rows and their shares of its features."""
    for batch in batches:
        rows_out, share_out = [], []
        for _, _, text, offsets in slices(batch.column(0)):
            for found in _text_rows(text, offsets, bits):
                tally = np.zeros(0, dtype=np.int64)
                for rows in found:
                    more = np.bincount(rows)
                    wide = np.zeros(max(len(tally), len(more)), dtype=np.int64)
                    wide[: len(tally)] += tally
                    wide[: len(more)] += more
                    tally = wide
                rows = np.flatnonzero(tally)
                rows_out.append(rows.astype(np.int32))
                share_out.append((tally[rows] / max(1, tally.sum())).astype(np.float32))
        yield pa.RecordBatch.from_arrays(
            [pa.array(rows_out, pa.list_(pa.int32())), pa.array(share_out, pa.list_(pa.float32())), batch.column(1)], names=["rows", "shares", "label"]
        )


class QualityModel:
    """weights: one number per table row (difference of the two classes' softmax weights); bias likewise."""

    def __init__(self, weights: np.ndarray, bias: float, bits: int):
        self.weights, self.bias, self.bits = weights.astype(np.float32), float(bias), bits

    def _totals(self, text: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Per text of a slice: the sum of its features' weights, and their number."""
        if len(offsets) == 2 and len(text) > 2 * PART:
            found = [(float(self.weights[rows].sum(dtype=np.float64)), len(rows)) for rows in long_features(text, self.bits)]
            return np.array([sum(w for w, _ in found)]), np.array([sum(n for _, n in found)])
        total, n = np.zeros(len(offsets) - 1), np.zeros(len(offsets) - 1)
        for rows, begin, end in feature_columns(text, offsets, self.bits):
            running = np.zeros(len(rows) + 1)
            np.cumsum(self.weights[rows], out=running[1:])
            total += running[end] - running[begin]
            n += end - begin
        return total, n

    def scores(self, column: pa.Array) -> np.ndarray:
        out = [np.zeros(0)]
        for _, _, text, offsets in slices(column):
            total, n = self._totals(text, offsets)
            out.append(1 / (1 + np.exp(-np.clip(total / np.maximum(n, 1) + self.bias, -30, 30))))
        return np.concatenate(out)


def descend(examples: list[tuple[np.ndarray, np.ndarray, int]], bits: int = TABLE_BITS, dimensions: int = DIMENSIONS, epochs: int = EPOCHS, rate: float = 2.0, seed: int = 7) -> QualityModel:
    """Fit vectors and softmax by stochastic gradient descent, one text a step, with a falling rate."""
    rng = np.random.default_rng(seed)
    table = rng.uniform(-1 / dimensions, 1 / dimensions, (table_rows(bits), dimensions)).astype(np.float32)
    soft = np.zeros((dimensions, 2), dtype=np.float32)
    bias = np.zeros(2, dtype=np.float32)
    steps, step = max(1, epochs * len(examples)), 0
    for _ in range(epochs):
        for i in rng.permutation(len(examples)):
            rows, shares, label = examples[i]
            now = rate * (1 - step / steps)
            step += 1
            mean = shares @ table[rows]
            z = mean @ soft + bias
            p = np.exp(z - z.max())
            p /= p.sum()
            p[label] -= 1
            back = soft @ p
            soft -= now * np.outer(mean, p)
            bias -= 0.1 * now * p
            table[rows] -= (now * 10) * shares[:, None] * back[None, :]
    return QualityModel(table @ (soft[:, 1] - soft[:, 0]), bias[1] - bias[0], bits)


def train(docs: DataFrame, labels: DataFrame, max_train: int = MAX_TRAIN, bits: int = TABLE_BITS, max_chars: int = TRAIN_CHARS) -> QualityModel:
    """Fit on the labelled texts that are not held out (crc32(doc_id) mod 3 = 1), within the two bounds.

    The labelled ids are thinned by a hash before their texts are fetched.
    """
    ship(docs.sparkSession)
    marks = labels.where(F.col("quality").isNotNull() & F.col("doc_id").isNotNull() & (crc_mod(F.col("doc_id"), 3) != 1))
    marks = marks.groupBy("doc_id").agg(F.min("quality").alias("label"), F.max("quality").alias("high")).where("label = high").select(F.col("doc_id").alias("label_id"), F.col("label").cast("int").alias("label"))
    marks = cut(marks.orderBy(F.xxhash64("label_id"), "label_id").limit(max_train), "quality-marks")  # at most max_train small rows
    if marks.isEmpty():
        return QualityModel(np.zeros(table_rows(bits)), 0.0, bits)
    chosen = docs.select("doc_id", "text").join(F.broadcast(marks), F.col("doc_id") == F.col("label_id")).where("length(text) > 0")
    chosen = cut(chosen.groupBy("label_id").agg(F.min("text").alias("text"), F.min("label").alias("label")), "quality-texts")
    so_far = F.sum(F.length("text")).over(Window.orderBy(F.xxhash64("label_id"), "label_id"))
    within = chosen.select("label_id", so_far.alias("n")).where(F.col("n") <= max_chars).select("label_id")  # at most max_train small rows
    chosen = chosen.join(F.broadcast(within), "label_id", "left_semi").select("text", "label")

    def run(batches):
        return _document_features(batches, bits)

    got = chosen.mapInArrow(run, "rows array<int>, shares array<float>, label int").toArrow()
    label = got.column("label").to_numpy()
    rows, shares = got.column("rows").combine_chunks(), got.column("shares").combine_chunks()
    # the same order on every run, however tasks deliver the rows
    order = sorted(range(len(label)), key=lambda i: (len(rows[i]), int(label[i]), crc32(rows[i].values.to_numpy(zero_copy_only=False).tobytes())))
    examples = [(rows[i].values.to_numpy(zero_copy_only=False), shares[i].values.to_numpy(zero_copy_only=False), int(label[i] > 0)) for i in order]
    examples = [e for e in examples if len(e[0])]
    return descend(examples, bits) if examples else QualityModel(np.zeros(table_rows(bits)), 0.0, bits)


def with_scores(docs: DataFrame, model: QualityModel, columns: list[str], name: str, least: float | None = None) -> DataFrame:
    """The given columns of docs and the score; with ``least``, only rows that score at least that."""
    ship(docs.sparkSession)
    source = docs.select(*[docs[c] for c in columns], docs["text"].cast("string").alias("_scored_text"))
    schema = docs.select(*columns).withColumn(name, F.lit(0.0)).schema
    held = docs.sparkSession.sparkContext.broadcast(model)  # table_rows(bits) floats, whatever the corpus

    def run(batches):
        for batch in batches:
            scores = held.value.scores(batch.column(batch.num_columns - 1))
            out = pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(scores, pa.float64())], names=[*columns, name])
            yield out.filter(pa.array(scores >= least)) if least is not None else out

    return source.mapInArrow(run, schema)


def keep_good(docs: DataFrame, model: QualityModel, least: float = 0.5) -> DataFrame:
    """docs without the rows that score under ``least``; same columns."""
    name = free_name(docs, "quality_score")
    return with_scores(docs, model, docs.columns, name, least).select(*docs.columns)
