"""Language identification with interpolated Kneser-Ney character models.

A text is lower-cased, and every run of non-letters becomes one space.  Per language, character n-grams up to
``ORDER`` are counted; the model of a language interpolates absolutely discounted counts of each order with
the order below, lower orders counting distinct preceding characters (Kneser-Ney).  All languages share sorted
arrays of 64-bit n-gram hashes with one column per language.  A text is assigned to the language with the
lowest cross-entropy per character.  The confidence is a softmax over the cross-entropies whose sharpness is
calibrated on texts kept back from counting, and a text whose best cross-entropy is unusual for that language
(over the calibration mean by ``REJECT`` deviations) is marked rejected.

The model is fitted on at most ``MAX_TRAIN`` labelled texts, evenly over the languages, that have at most ``TRAIN_CHARS``
characters together (documented bounds on the training set, and so on what the driver takes in).  Scoring reads every
text whole; a long one is walked in parts, each of which continues the one before.

Defined results: a null text or one without a letter is ``und`` with score 0; repeated rows score alike;
without labelled texts every text is ``und`` with score 0; an empty table gives an empty table; other columns
are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphlattice.shipping import ship

from .bytetext import SLICE, mix64
from .shared import crc_mod, cut

ORDER = 5
MAX_TRAIN = 2000
TRAIN_CHARS = 16 << 20
#: Characters of a long text that are looked at together.
PART = 1 << 20
REJECT = 4.0
UNKNOWN = "und"

_letters: list[np.ndarray] = []


def _letter_table() -> np.ndarray:
    if not _letters:
        _letters.append(np.fromiter((chr(i).isalpha() for i in range(0x110000)), dtype=bool, count=0x110000))
    return _letters[0]


def characters(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(code points of all texts, padded; offsets of the texts within them; number of letters per text).

    Each text is ORDER - 1 zeros (the start), then its letters and single spaces.
    """
    pad = "\x00" * (ORDER - 1)
    lowered = [pad + (t or "").replace("\x00", " ").lower() + " " for t in texts]
    offsets = np.zeros(len(texts) + 1, dtype=np.int64)
    np.cumsum(np.fromiter(map(len, lowered), dtype=np.int64, count=len(texts)), out=offsets[1:])
    codes, keep, letter = _normal("".join(lowered))
    total = np.concatenate(([0], np.cumsum(keep)))
    of_letters = np.concatenate(([0], np.cumsum(letter)))
    return codes[keep], total[offsets], of_letters[offsets[1:]] - of_letters[offsets[:-1]]


def _normal(lowered: str, after_letter: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(code points with all but letters and starts as spaces, those that stay, letters): of a run of spaces the first stays."""
    codes = np.frombuffer(lowered.encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    letter = _letter_table()[codes]
    codes = np.where(letter, codes, np.where(codes == 0, 0, 32).astype(np.uint32))
    keep = codes != 32
    keep[1:] |= letter[:-1]
    keep[:1] |= after_letter
    return codes, keep, letter


def parts(text: str, size: int = PART):
    """A text in parts that end behind white space, where it has any."""
    at = 0
    while len(text) - at > 2 * size:
        end = max(text.find(" ", at + size, at + 2 * size), text.find("\n", at + size, at + 2 * size)) + 1
        end = end or at + size
        yield text[at:end]
        at = end
    yield text[at:]


def gram_keys(codes: np.ndarray) -> list[np.ndarray]:
    """Hashes of the n-grams of each order that end at each position: the key of (history, next)."""
    with np.errstate(over="ignore"):
        keys = [mix64(codes.astype(np.uint64) + np.uint64(1))]
        for _ in range(1, ORDER):
            last = keys[-1]
            before = np.concatenate((last[:1] * np.uint64(0), last[:-1]))
            keys.append(mix64(before * np.uint64(0x9E3779B97F4A7C15) + codes.astype(np.uint64) + np.uint64(1)))
    return keys


def _find(sorted_keys: np.ndarray, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    at = np.minimum(np.searchsorted(sorted_keys, wanted), max(0, len(sorted_keys) - 1))
    return at, sorted_keys[at] == wanted if len(sorted_keys) else np.zeros(len(wanted), dtype=bool)


class LanguageModel:
    """grams[j]: (sorted hashes, discounted probability per language); histories[j]: (sorted hashes, back-off mass per language)."""

    def __init__(self, languages: list[str]):
        self.languages = languages
        self.grams: list[tuple[np.ndarray, np.ndarray]] = []
        self.histories: list[tuple[np.ndarray, np.ndarray]] = []
        self.floor = 1.0
        self.sharpness = 1.0
        self.usual = np.zeros((len(languages), 2))

    @classmethod
    def fit(cls, texts: list[str], marks: list[str]) -> LanguageModel:
        languages = sorted(set(marks))
        model = cls(languages)
        held = [i for i in range(len(texts)) if i % 5 == 4]
        counted = [i for i in range(len(texts)) if i % 5 != 4] if len(texts) >= 10 * max(1, len(languages)) else list(range(len(texts)))
        per_order: list[list] = [[] for _ in range(ORDER)]
        symbols = set()
        for li, language in enumerate(languages):
            own = [texts[i] for i in counted if marks[i] == language] or [texts[i] for i in range(len(texts)) if marks[i] == language]
            codes, _, _ = characters(own)
            symbols.update(np.unique(codes[codes != 0]).tolist())
            keys = gram_keys(codes)
            real = codes != 0
            tables = []
            for j in range(ORDER):
                k, first, n = np.unique(keys[j][real], return_index=True, return_counts=True)
                where = np.flatnonzero(real)[first]
                history = keys[j - 1][where - 1] if j else np.zeros(len(k), dtype=np.uint64)
                lower = keys[j - 1][where] if j else None  # the n-gram without its first character
                tables.append([k, history, lower, n.astype(np.float64)])
            for j in range(ORDER - 1, 0, -1):
                # below the top order, count the distinct characters that precede an n-gram
                k, n = np.unique(tables[j][2], return_counts=True)
                at, hit = _find(tables[j - 1][0], k)
                tables[j - 1][3] = np.zeros(len(tables[j - 1][0]))
                tables[j - 1][3][at[hit]] = n[hit]
            for j in range(ORDER):
                per_order[j].append((li, *tables[j]))
        model.floor = 1.0 / (len(symbols) + 1)
        for j in range(ORDER):
            gram_keys_all = np.unique(np.concatenate([t[1] for t in per_order[j]])) if per_order[j] else np.zeros(0, dtype=np.uint64)
            hist_all = np.unique(np.concatenate([t[2] for t in per_order[j]])) if per_order[j] else np.zeros(0, dtype=np.uint64)
            share = np.zeros((len(gram_keys_all), len(languages)), dtype=np.float32)
            mass = np.ones((len(hist_all), len(languages)), dtype=np.float32)
            for li, k, history, _, n in per_order[j]:
                once, twice = np.count_nonzero(n == 1), np.count_nonzero(n == 2)
                discount = once / (once + 2 * twice) if once and twice else 0.5
                at = np.searchsorted(hist_all, history)
                total = np.bincount(at, weights=n, minlength=len(hist_all))
                kept = np.maximum(n - discount, 0)
                share[np.searchsorted(gram_keys_all, k), li] = kept / np.maximum(total[at], 1e-12)
                left = total - np.bincount(at, weights=kept, minlength=len(hist_all))
                mass[:, li] = np.where(total > 0, left / np.maximum(total, 1e-12), 1.0)
            model.grams.append((gram_keys_all, share))
            model.histories.append((hist_all, mass))
        model._calibrate([texts[i] for i in held] or texts, [marks[i] for i in held] or marks)
        return model

    def _bits(self, codes: np.ndarray, asked: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(nats of each distinct n-gram and language, which of them each asked position has)."""
        keys = gram_keys(codes)
        # a top-order n-gram decides its own probability: compute it once for each distinct one
        distinct, first, inverse = np.unique(keys[-1][asked], return_index=True, return_inverse=True)
        first = asked[first]
        p = np.full((len(distinct), len(self.languages)), self.floor)
        for j in range(ORDER):
            (grams, share), (histories, mass) = self.grams[j], self.histories[j]
            own = keys[j][first]
            history = keys[j - 1][np.maximum(first - 1, 0)] if j else np.zeros(len(first), dtype=np.uint64)
            at, hit = _find(histories, history)
            p *= np.where(hit[:, None], mass[at] if len(mass) else 1.0, 1.0)
            at, hit = _find(grams, own)
            if len(share):
                p += np.where(hit[:, None], share[at], 0.0)
        return -np.log(np.maximum(p, 1e-12)), inverse

    def cross_entropies(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """(nats per character for each text and language, letters per text)."""
        if len(texts) == 1 and len(texts[0] or "") > 2 * PART:
            return self._long(texts[0])
        codes, offsets, letters = characters(texts)
        out = np.zeros((len(texts), len(self.languages)))
        asked = np.flatnonzero(codes != 0)
        if not len(asked):
            return out, letters
        bits, which = self._bits(codes, asked)
        at = np.searchsorted(asked, offsets)
        n = at[1:] - at[:-1]
        for li in range(len(self.languages)):
            total = np.concatenate(([0.0], np.cumsum(bits[:, li][which])))
            out[:, li] = (total[at[1:]] - total[at[:-1]]) / np.maximum(n, 1)
        return out, letters

    def _long(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        """The same for one long text, part by part; each part begins with the last characters of the one before."""
        tail, after_letter = np.zeros(ORDER - 1, dtype=np.uint32), True
        total, n, letters = np.zeros(len(self.languages)), 0, 0
        for k, part in enumerate([*parts(text), " "]):  # a space ends every text
            codes, keep, letter = _normal(part.replace("\x00", " ").lower(), after_letter if k else False)
            after_letter = bool(letter[-1]) if len(letter) else after_letter
            letters += int(letter.sum())
            codes = np.concatenate((tail, codes[keep]))
            asked = np.arange(ORDER - 1, len(codes))
            if len(asked):
                bits, which = self._bits(codes, asked)
                total += np.bincount(which, minlength=len(bits)) @ bits
                n += len(asked)
                tail = codes[-(ORDER - 1) :]
        return (total / max(n, 1))[None, :], np.array([letters])

    def _calibrate(self, texts: list[str], marks: list[str]) -> None:
        ce, letters = self.cross_entropies(texts)
        true = np.array([self.languages.index(m) for m in marks])
        use = letters > 0
        if not use.any():
            return
        ce, true = ce[use], true[use]
        best = (np.inf, 1.0)
        for sharpness in (0.5, 1, 2, 4, 8, 16, 32, 64):
            z = -sharpness * (ce - ce.min(axis=1, keepdims=True))
            loss = -(z[np.arange(len(true)), true] - np.log(np.exp(z).sum(axis=1))).mean()
            best = min(best, (loss, float(sharpness)))
        self.sharpness = best[1]
        for li in range(len(self.languages)):
            own = ce[true == li, li]
            self.usual[li] = (own.mean(), max(own.std(), 0.05)) if len(own) else (ce.min(axis=1).mean(), 1.0)

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray, np.ndarray, np.ndarray]:
        """(language, score, best cross-entropy, rejected) of each text."""
        if not self.languages:
            return [UNKNOWN] * len(texts), np.zeros(len(texts)), np.zeros(len(texts)), np.ones(len(texts), dtype=bool)
        ce, letters = self.cross_entropies(texts)
        best = ce.argmin(axis=1)
        low = ce[np.arange(len(texts)), best]
        z = np.exp(-self.sharpness * (ce - low[:, None]))
        score = np.where(letters > 0, 1 / z.sum(axis=1), 0.0)
        rejected = (low > self.usual[best, 0] + REJECT * self.usual[best, 1]) | (letters == 0)
        names = [self.languages[b] if n else UNKNOWN for b, n in zip(best.tolist(), letters.tolist(), strict=True)]
        return names, score, low, rejected


def train(docs: DataFrame, max_train: int = MAX_TRAIN, max_chars: int = TRAIN_CHARS) -> LanguageModel:
    """Fit on at most max_train texts of a known language outside the held-out fifth (crc32(doc_id) mod 5 = 0).

    The texts are chosen evenly over the languages: those with the smallest hashes of each.
    """
    usable = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & (crc_mod(F.col("doc_id"), 5) != 0))
    counts = cut(usable.groupBy("lang").agg(F.count(F.lit(1)).alias("n")), "language-counts")  # a row per language
    languages = counts.count()
    if not languages:
        return LanguageModel([])
    each = max(20, max_train // languages)
    spread = F.pmod(F.xxhash64(F.col("doc_id")), F.lit(1 << 30))
    # a hash threshold that passes about twice as many texts of a language as are wanted, then the first of them
    below = F.when(F.col("n") <= 2 * each, F.lit(1 << 30)).otherwise(F.floor(F.lit(2.0 * each * (1 << 30)) / F.col("n")))
    some = usable.join(F.broadcast(counts.select("lang", below.alias("below"))), "lang").select("lang", "text", spread.alias("h"), "doc_id", F.length("text").alias("size"), "below").where("h < below")
    order = Window.partitionBy("lang").orderBy("h", "doc_id", "size", "text")
    some = cut(some.select("lang", "h", "doc_id", "text", F.row_number().over(order).alias("rank"), F.sum("size").over(order.rowsBetween(Window.unboundedPreceding, 0)).alias("so_far")), "language-texts")
    rows = some.where((F.col("rank") <= each) & ((F.col("so_far") <= max_chars // languages) | (F.col("rank") == 1) & (F.col("so_far") <= max_chars))).select("lang", "rank", "text").collect()  # within both bounds
    rows = sorted(rows, key=lambda r: (r["lang"], r["rank"]))
    return LanguageModel.fit([r["text"] for r in rows], [r["lang"] for r in rows])


def identify(docs: DataFrame, model: LanguageModel) -> DataFrame:
    """Per row of docs: doc_id, lang_pred, score, cross_entropy (nats per character), rejected."""
    ship(docs.sparkSession)
    held = docs.sparkSession.sparkContext.broadcast(model)  # bounded by the training set
    schema = docs.select("doc_id").withColumn("lang_pred", F.lit("")).withColumn("score", F.lit(0.0)).withColumn("cross_entropy", F.lit(0.0)).withColumn("rejected", F.lit(True)).schema

    def run(batches):
        model = held.value
        for batch in batches:
            texts = batch.column(1)
            names, score, low, rejected = [], [], [], []
            at = 0
            lengths = pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False)
            while at < len(texts):
                end, size = at, 0
                while end < len(texts) and (end == at or size + lengths[end] <= SLICE):
                    size += int(lengths[end])
                    end += 1
                a, b, c, d = model.predict(texts.slice(at, end - at).to_pylist())
                names += a
                score.append(b)
                low.append(c)
                rejected.append(d)
                at = end
            joined = [np.concatenate(x) if x else np.zeros(0) for x in (score, low, rejected)]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(names, pa.string()), pa.array(joined[0], pa.float64()), pa.array(joined[1], pa.float64()), pa.array(joined[2].astype(bool))],
                names=["doc_id", "lang_pred", "score", "cross_entropy", "rejected"],
            )

    return docs.select("doc_id", F.col("text").cast("string").alias("text")).mapInArrow(run, schema)
