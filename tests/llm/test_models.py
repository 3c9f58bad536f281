"""Quality, language and language-model scoring: held-out accuracy, brute force and odd rows."""

import math
from collections import Counter, defaultdict
from zlib import crc32

import numpy as np
import pyarrow as pa

from graphlattice.llm import bytetext, catalogue, language_id, lm_scoring, quality

SF = "/root/testdata/sf0.01"
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
ODD = [(1, None, None, None, None), (2, "", "en", "s", 0), (3, " \n\t", "en", "s", 3), (4, "12 345 !!", "en", "s", 9), (5, "mot é ", "fr", "s", 6), (5, "mot é ", "fr", "s", 6), (None, "word " * 30000, "en", "s", 1)]


def odd(spark):
    return spark.createDataFrame(ODD, SCHEMA).selectExpr("*", "1 AS score", "2 AS rows", "3 AS label")


def auc(scores, truth):
    order = np.argsort(scores)
    rank = np.empty(len(order))
    rank[order] = np.arange(1, len(order) + 1)
    good = np.array(truth) > 0
    return (rank[good].sum() - good.sum() * (good.sum() + 1) / 2) / (good.sum() * (~good).sum())


def test_words_and_hashes():
    texts = ["The  cat", None, "", "\tthe\x0bCAT\r\n", "x" * 3000 + " the", "é The"]
    column = pa.array(texts)
    seen = {}
    for (_, _, text, offsets), want in zip(bytetext.slices(column), [texts], strict=True):
        hashes, at = bytetext.words(text, offsets)
        for i, t in enumerate(want):
            words = (t or "").encode().lower().split()
            got = hashes[at[i] : at[i + 1]].tolist()
            assert len(got) == len(words)
            for w, x in zip(words, got, strict=True):
                assert seen.setdefault(w, x) == x
    assert len(set(seen.values())) == len(seen)
    x = np.arange(1000, dtype=np.uint64) * np.uint64(123456789123)
    assert (bytetext.unmix64(bytetext.mix64(x)) == x).all()


def test_slices_cover_all_rows(monkeypatch):
    monkeypatch.setattr(bytetext, "SLICE", 10)
    column = pa.array(["aaaa", None, "b" * 50, "", "cc"]).slice(1)
    spans = [(a, b, bytes(t)) for a, b, t, _ in bytetext.slices(column)]
    assert [s[:2] for s in spans][-1][1] == 4 and b"".join(s[2] for s in spans) == b"b" * 50 + b"cc"


def test_quality_on_held_out_rows(spark):
    got = {r["doc_id"]: r for r in catalogue.op2_quality_classifier(spark, SF).collect()}
    truth = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    assert len(got) == 1000
    held = [d for d in truth if d in got and got[d]["held_out"]]
    assert all(got[d]["held_out"] == (crc32(str(d).encode()) % 3 == 1) for d in got)
    assert auc([got[d]["score"] for d in held], [truth[d] for d in held]) > 0.9
    assert np.mean([(got[d]["score"] >= 0.5) == (truth[d] > 0) for d in held]) > 0.9


def test_quality_odd_rows(spark):
    frame = odd(spark)
    labels = spark.createDataFrame([(4, 0), (5, 1), (5, None), (None, 1)], "doc_id long, quality int")
    model = quality.train(frame, labels)
    scored = quality.with_scores(frame, model, ["doc_id"], "score").collect()
    assert len(scored) == 7 and all(0 <= r["score"] <= 1 for r in scored)
    kept = quality.keep_good(frame, model)
    assert kept.columns == frame.columns
    none = quality.train(frame, labels.limit(0))
    assert {r["score"] for r in quality.with_scores(frame, none, ["doc_id"], "score").collect()} == {0.5}
    assert quality.with_scores(frame.limit(0), none, ["doc_id"], "score").count() == 0


def plain_features(text):
    """Words, pairs of words and runs of characters of one text, by the book."""
    words = (text or "").encode().split()
    runs = [(text or "")[i : i + n] for n in (3, 4) for i in range(len(text or "") - n + 1)]
    return len(words) + max(0, len(words) - 1) + len(runs)


def test_quality_scores_equal_plain_sums(spark, monkeypatch):
    """A text's score is its features' mean weight, however texts lie together and long ones are cut."""
    rng = np.random.default_rng(4)
    model = quality.QualityModel(rng.normal(size=quality.table_rows(10)) * 20, 0.25, 10)
    texts = ["", None, "a", "éa é", "the the the cat", " \n ", "x" * 40, "añb ñ " * 30, "ok. \u4e2d\u6587 \U0001f600 ok"]
    got = model.scores(pa.array(texts))
    for t, score in zip(texts, got, strict=True):
        if not t:
            assert math.isclose(score, 1 / (1 + math.exp(-0.25)))
            continue
        raw = np.frombuffer(t.encode(), dtype=np.uint8)
        hashes, _ = bytetext.words(raw, np.array([0, len(raw)]), lower=False)
        rows = [int(h) >> 54 for h in hashes.tolist()]
        rows += [(3 << 10) + (((b - a) * 0x9E3779B97F4A7C15 & (2**64 - 1)) >> 54) for a, b in zip(hashes.tolist(), hashes.tolist()[1:], strict=False)]
        for k, n in enumerate((3, 4), 1):
            for i in range(len(t) - n + 1):
                key = 0
                for c in t[i : i + n]:
                    key = (key * 0x1FFFFF + ord(c)) & (2**64 - 1)
                rows.append((k << 10) + ((key * 0x9E3779B97F4A7C15 & (2**64 - 1)) >> 54))
        assert len(rows) == plain_features(t)
        assert math.isclose(score, 1 / (1 + math.exp(-min(max(float(model.weights[rows].astype(np.float64).mean()) + 0.25, -30), 30))), rel_tol=1e-6)
    long = "añb cé ñññ the the " * 400
    whole = model.scores(pa.array([long]))
    monkeypatch.setattr(quality, "PART", 100)
    monkeypatch.setattr(quality.parts, "__defaults__", (100,))
    assert np.allclose(model.scores(pa.array([long])), whole, rtol=1e-9)
    (cut_up,) = quality._document_features([pa.RecordBatch.from_arrays([pa.array([long]), pa.array([1])], names=["t", "l"])], 10)
    assert math.isclose(float(np.sum(cut_up.column(1)[0].values.to_numpy())), 1, rel_tol=1e-5)


def test_quality_training_is_bounded_and_ids_may_repeat(spark):
    docs = spark.createDataFrame([(i % 40, f"good plain text {i}" if i % 2 else f"BAD!! {i}", "en", "s", 1) for i in range(200)] + [(41, "w " * 5000, "en", "s", 1)], SCHEMA)
    labels = spark.createDataFrame([(i, i % 2) for i in range(42)], "doc_id long, quality int")
    model = quality.train(docs, labels, max_train=30, max_chars=2000)
    scores = {r["doc_id"]: r["score"] for r in quality.with_scores(docs, model, ["doc_id"], "score").collect()}
    assert min(scores[k] for k in range(1, 40, 2)) > max(scores[k] for k in range(0, 40, 2))


def test_language_on_held_out_rows(spark):
    got = {r["doc_id"]: r for r in catalogue.op8_language_id(spark, SF).collect()}
    docs = spark.read.parquet(f"{SF}/documents.parquet").collect()
    held = [d for d in docs if got[d["doc_id"]]["held_out"]]
    assert held and np.mean([got[d["doc_id"]]["lang_pred"] == d["lang"] for d in held]) > 0.95


def test_language_probabilities_sum_to_one():
    texts, marks = ["abab abba", "aabb ba", "cdcd dc", "ccdd c"], ["x", "x", "y", "y"]
    model = language_id.LanguageModel.fit(texts, marks)
    symbols = sorted(set("".join(texts)))
    # every possible next character after a history, and one unseen character for the rest
    for history in ("ab", "zz", "cdc", ""):
        for li in range(2):
            total = 0.0
            for c in [*symbols, "q"]:
                total += _next(model, history, c, li)
            assert abs(total - 1) < 1e-5


def _next(model, history, c, li):
    codes = np.array([0] * (language_id.ORDER - 1) + [ord(x) for x in history + c], dtype=np.uint32)
    codes[codes == ord(" ")] = 32
    keys = language_id.gram_keys(codes)
    p = model.floor
    for j in range(language_id.ORDER):
        (grams, share), (histories, mass) = model.grams[j], model.histories[j]
        own = keys[j][-1:]
        before = keys[j - 1][-2:-1] if j else np.zeros(1, dtype=np.uint64)
        at, hit = language_id._find(histories, before)
        p *= mass[at[0], li] if hit[0] else 1.0
        at, hit = language_id._find(grams, own)
        p += share[at[0], li] if hit[0] else 0.0
    return float(p)


def test_language_cross_entropies_equal_a_walk_character_by_character(monkeypatch):
    texts, marks = ["abab abba", "aabb ba", "cdcd dc", "ccdd c"], ["x", "x", "y", "y"]
    model = language_id.LanguageModel.fit(texts, marks)
    asked = ["ab cd", "aabb!!ba", "  dd  cc ", "q", "abba" * 40 + " dc, dc"]
    together, letters = model.cross_entropies(asked)
    for t, found, n in zip(asked, together, letters, strict=True):
        clean = "".join(c if c.isalpha() else " " for c in t) + " "
        kept = "".join(c for i, c in enumerate(clean) if c != " " or i and clean[i - 1] != " ")
        want = [-sum(math.log(_next(model, kept[:i], c, li)) for i, c in enumerate(kept)) / len(kept) for li in range(2)]
        assert np.allclose(found, want, rtol=1e-5) and n == sum(c.isalpha() for c in t)
    long = "Abba cd, dc!  ab " * 300
    whole = model.cross_entropies([long])
    monkeypatch.setattr(language_id, "PART", 50)
    monkeypatch.setattr(language_id.parts, "__defaults__", (50,))
    cut_up = model.cross_entropies([long])
    assert np.allclose(cut_up[0], whole[0], rtol=1e-9) and cut_up[1] == whole[1]


def test_very_long_texts_are_read_whole(spark):
    long = "the cat sat on the mat " * 500_000
    docs = spark.createDataFrame([(1, long, "en", "s", 1), (2, "le chat noir", "fr", "s", 1)], SCHEMA)
    model = quality.QualityModel(np.zeros(quality.table_rows(8)), 0.0, 8)
    assert [r["score"] for r in quality.with_scores(docs, model, ["doc_id"], "score").collect()] == [0.5, 0.5]
    known = language_id.LanguageModel.fit(["the cat sat on a mat"] * 5 + ["le chat noir et blanc"] * 5, ["en"] * 5 + ["fr"] * 5)
    assert {r["doc_id"]: r["lang_pred"] for r in language_id.identify(docs, known).collect()} == {1: "en", 2: "fr"}
    lm = lm_scoring.fit(docs)
    scored = {r["doc_id"]: r for r in lm_scoring.score(docs, lm).collect()}
    assert scored[1]["n_tokens"] == 3_000_001 == scored[1]["n_known"] and lm.n == 3_000_005


def test_language_odd_rows(spark):
    frame = odd(spark)
    model = language_id.train(spark.read.parquet(f"{SF}/documents.parquet"))
    got = sorted(((r["doc_id"], r["lang_pred"], r["score"]) for r in language_id.identify(frame, model).collect()), key=repr)
    assert [g for g in got if g[0] in (1, 2, 3, 4)] == [(k, "und", 0.0) for k in (1, 2, 3, 4)]
    assert len(got) == 7 and all(0 <= g[2] <= 1 for g in got)
    assert {r["lang_pred"] for r in language_id.identify(frame, language_id.train(frame.limit(0))).collect()} == {"und"}
    assert language_id.identify(frame.limit(0), model).count() == 0


def reference_lm(train, texts, asked=None):
    """Base and trigram scores by plain dictionaries."""
    toks = lambda t: [*(t or "").encode().lower().split(), None]
    c, pairs, tris = Counter(), Counter(), Counter()
    for t in train:
        w = ["<s>", *toks(t)]
        c.update(w[1:])
        pairs.update(zip(w, w[1:], strict=False))
        tris.update(zip(w, w[1:], w[2:], strict=False))
    n, v, starts = sum(c.values()), len(c), len(train)
    before_pair, before_word = defaultdict(set), defaultdict(set)
    for u, x, y in tris:
        before_pair[x, y].add(u)
    for x, y in pairs:
        before_word[y].add(x)
    adjusted = {p: k if p[0] == "<s>" else len(before_pair[p]) for p, k in pairs.items()}
    of_word = {w: len(s) for w, s in before_word.items()}
    tally = lambda values: [sum(k == r for k in values) for r in (1, 2, 3, 4)]
    d1, d2, d3 = (lm_scoring.discounts(tally(x.values())) for x in (of_word, adjusted, tris))
    kept = {t: k for t, k in tris.items() if pairs[t[:2]] > 1}
    two, three = defaultdict(list), defaultdict(list)
    for p, k in adjusted.items():
        two[p[0]].append(k)
    for t, k in kept.items():
        three[t[:2]].append(k)
    share = lambda k, ds: max(k - [0.0, *ds][min(k, 3)], 0)
    mass = lambda ks, ds: sum(ds[min(k, 3) - 1] for k in ks)

    def chance(u, x, y):
        p = 1 / (v + 1)
        if not n:
            return p
        p = share(of_word.get(y, 0), d1) / len(pairs) + mass(of_word.values(), d1) / len(pairs) * p
        total = starts if x == "<s>" else sum(two[x])
        if total:
            p = share(adjusted.get((x, y), 0), d2) / total + mass(two[x], d2) / total * p
        if pairs.get((u, x), 0) > 1:
            p = share(kept.get((u, x, y), 0), d3) / pairs[u, x] + mass(three[u, x], d3) / pairs[u, x] * p
        return p

    if asked is not None:
        return chance(*asked)
    out = []
    for t in texts:
        w = [None, "<s>", *toks(t)]
        base = sum(math.log10((c[x] + 1) / (n + 1 * (v + 1))) for x in w[2:])
        score = sum(math.log10(chance(*x)) for x in zip(w, w[1:], w[2:], strict=False))
        out.append((len(w) - 2, sum(c[x] > 0 for x in w[2:]), n, base, score))
    return out


def test_lm_probabilities_sum_to_one():
    """Over the vocabulary and one unknown word, after any history."""
    train = ["a b a b c", "a b c", "b a b", "c c a b a", ""]
    for u, x in ((None, "<s>"), ("<s>", b"a"), (b"a", b"b"), (b"b", b"a"), (b"c", b"c"), (b"c", b"zz"), (b"zz", b"a")):
        assert abs(sum(reference_lm(train, [], (u, x, y)) for y in (b"a", b"b", b"c", None, b"zz")) - 1) < 1e-9, (u, x)


def test_lm_equals_dictionaries(spark):
    got = {r["doc_id"]: r for r in catalogue.op9_lm_scoring(spark, "/root/testdata/sf0.001").collect()}
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").collect()
    train = [d["text"] for d in docs if crc32(str(d["doc_id"]).encode()) % 7 != 2]
    for d, want in zip(docs, reference_lm(train, [d["text"] for d in docs]), strict=True):
        r = got[d["doc_id"]]
        assert r["held_out"] == (crc32(str(d["doc_id"]).encode()) % 7 == 2)
        assert (r["n_tokens"], r["n_known"], r["train_tokens"]) == want[:3]
        assert math.isclose(r["base_score"], want[3], rel_tol=1e-9) and math.isclose(r["score"], want[4], rel_tol=1e-9)
    held = [r for r in got.values() if r["held_out"]]
    assert sum(r["score"] for r in held) > sum(r["base_score"] for r in held)


def test_lm_in_many_buckets_and_odd_rows(spark):
    frame = odd(spark)
    model = lm_scoring.fit(frame, chars_per_bucket=5000)
    assert model.buckets > 10
    got = sorted(((r["doc_id"], r["n_tokens"], r["n_known"], r["base_score"], r["score"]) for r in lm_scoring.score(frame, model).collect()), key=repr)
    texts = [r[1] for r in ODD]
    want = sorted(((r[0], *x[:2], *x[3:]) for r, x in zip(ODD, reference_lm(texts, texts), strict=True)), key=repr)
    for g, w in zip(got, want, strict=True):
        assert g[:3] == w[:3] and np.allclose(g[3:], w[3:])
    none = lm_scoring.fit(frame.limit(0))
    assert {(r["base_score"], r["score"], r["n_known"]) for r in lm_scoring.score(frame, none).collect()} == {(0.0, 0.0, 0)}
    assert lm_scoring.score(frame.limit(0), none).count() == 0


def test_packed_rows_round_trip(tmp_path):
    rng = np.random.default_rng(1)
    keys = np.unique(rng.integers(0, 2**63, 5000).astype(np.uint64) * np.uint64(2))
    counts = rng.integers(1, 10**6, len(keys))
    counts[:4] = [2**32 - 1, 2**32, 2**33, 2**53 + 1]  # counts of a large corpus
    for n in (0, 1, len(keys)):
        back = lm_scoring.unpacked(lm_scoring.packed(keys[:n], counts[:n], counts[:n] // 2), 2)
        assert (back[0] == keys[:n]).all() and (back[1] == counts[:n]).all() and (back[2] == counts[:n] // 2).all()
    for some in (keys, keys[:3], keys[:0]):
        lm_scoring._write(f"{tmp_path}/{len(some)}", {"key": some})
        asked = np.unique(np.concatenate((some, some + np.uint64(1), np.array([0, 2**64 - 1], dtype=np.uint64))))
        place = {int(k): i for i, k in enumerate(some)}
        assert lm_scoring.find_keys(f"{tmp_path}/{len(some)}", "key", asked).tolist() == [place.get(int(x), -1) for x in asked]
    both = lm_scoring.merged([back, back])
    assert both[1][2] == 2**34 and lm_scoring.narrow(both[1]).dtype == np.uint64 and (lm_scoring.narrow(both[1]) == both[1]).all()
    assert lm_scoring.narrow(np.array([1, 255])).dtype == np.uint8


def test_buckets_at_every_size():
    counts = [lm_scoring.bucket_count(n, 16 << 20) for n in (0, 1, 1 << 30, 1 << 36, 1 << 37, 100 << 40)]
    assert counts == sorted(counts) and counts[0] == 1 and counts[2] == 64 and counts[-1] < 200_000
