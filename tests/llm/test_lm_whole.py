"""The trigram model without a cut-off, by plain dictionaries."""

import math
from collections import Counter, defaultdict

import numpy as np

from graphlattice.llm import lm_scoring

TEXTS = ["a b a b c", "a b c d", "b a b", "c c a b a", "", "x y z", "x y w", "q r s t", "solo", None, "Q R s u"]
ASKED = [*TEXTS, "q r s", "q r t", "y z", "x y z z", "unknown q r s", "r s u", "w"]


def reference(train, texts):
    toks = lambda t: [*(t or "").encode().lower().split(), None]
    c, pairs, tris = Counter(), Counter(), Counter()
    for t in train:
        w = ["<s>", *toks(t)]
        c.update(w[1:])
        pairs.update(zip(w, w[1:], strict=False))
        tris.update(zip(w, w[1:], w[2:], strict=False))
    before, left = defaultdict(set), defaultdict(set)
    for u, x, y in tris:
        before[x, y].add(u)
    for x, y in pairs:
        left[y].add(x)
    adjusted = {p: k if p[0] == "<s>" else len(before[p]) for p, k in pairs.items()}
    unigrams = {w: len(s) for w, s in left.items()}
    d = [lm_scoring.discounts([sum(k == r for k in x.values()) for r in (1, 2, 3, 4)]) for x in (unigrams, adjusted, tris)]

    def level(counts, own, d, lower):
        total = sum(counts)
        return (max(own - [0.0, *d][min(own, 3)], 0) + sum(d[min(k, 3) - 1] for k in counts) * lower) / total if total else lower

    def chance(u, x, y):
        p = level(list(unigrams.values()), unigrams.get(y, 0), d[0], 1 / (len(c) + 1))
        p = level([k for q, k in adjusted.items() if q[0] == x], adjusted.get((x, y), 0), d[1], p)
        return p if u is None else level([k for q, k in tris.items() if q[:2] == (u, x)], tris.get((u, x, y), 0), d[2], p)

    out = []
    for t in texts:
        w = [None, "<s>", *toks(t)]
        out.append(sum(math.log10(chance(*x)) for x in zip(w, w[1:], w[2:], strict=False)))
    return out


def test_pairs_seen_once_carry_their_trigram(spark):
    frame = lambda texts: spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for per_bucket in (1 << 20, 7):
        model = lm_scoring.fit(frame(TEXTS), chars_per_bucket=per_bucket)
        got = {r["doc_id"]: r["score"] for r in lm_scoring.score(frame(ASKED), model).collect()}
        assert np.allclose([got[k] for k in range(len(ASKED))], reference(TEXTS, ASKED), rtol=1e-9)


def test_order_by_bucket_with_and_without_one_number():
    rng = np.random.default_rng(2)
    for high in (50, 1 << 62):
        bucket, keys = rng.integers(0, 9, 3000), rng.integers(0, 50, 3000).astype(np.uint64) * np.uint64(high // 50)
        want = sorted(Counter(zip(bucket.tolist(), keys.tolist(), strict=True)).items())
        b, k, n = lm_scoring.counted_by_bucket(bucket, keys)
        assert list(zip(zip(b.tolist(), k.tolist(), strict=True), n.tolist(), strict=True)) == want
        order, first = lm_scoring.by_bucket(bucket, keys)
        assert [*zip(bucket[order][first].tolist(), keys[order][first].tolist(), strict=True)] == [x for x, _ in want]
