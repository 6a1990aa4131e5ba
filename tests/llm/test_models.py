import math
import random
import zlib

import numpy as np
import pytest
from coupled_spark.llm.boosting import BoostedTrees, isotonic
from coupled_spark.llm.language import build, grams, identify, symbols
from coupled_spark.llm.quality import base_failed, count_text, estimate, judge, quality, repeated_cover
from coupled_spark.llm.toxicity import HIT, WordCoder, fit, score
from pyspark.sql import functions as F


def brute_cover(words, k=8):
    seen = {}
    for i in range(len(words) - k + 1):
        seen.setdefault(tuple(words[i : i + k]), []).append(i)
    return len({j for at in seen.values() if len(at) > 1 for i in at for j in range(i, i + k)})


def test_repeated_windows_equal_brute_force():
    r = random.Random(4)
    for _ in range(200):
        words = [r.choice("abc") for _ in range(r.randint(0, 60))] if r.random() < 0.5 else [r.choice("ab cdefg hij") for _ in range(r.randint(0, 40))] * r.randint(1, 2)
        ids = np.array([ord(w) for w in words], dtype=np.int64)
        assert repeated_cover(ids) == brute_cover(words)


def test_counts():
    got = count_text("a b #c\n\n a b #c\na b #c x\n")
    assert got[:4] == (9, sum(map(len, ["a", "b", "#c", "a", "b", "#c", "a", "b", "#c x"])), 3, 0)
    assert count_text("x y\nx y\n\n\nx y")[3] == 2 and count_text("") == (0,) * len(count_text(""))


def test_em_learns_who_is_right():
    r = np.random.default_rng(0)
    good = r.random(4000) < 0.7
    right = [(0.97, 0.6, 0.9), (0.97, 0.5, 0.9), (0.9, 0.7, 0.6), (0.9, 0.1, 1.0)]  # on good, on bad, how often it votes
    votes = np.stack([np.where(r.random(4000) < c, np.where(r.random(4000) < np.where(good, a, b), np.where(good, 1, -1), np.where(good, -1, 1)), 0) for a, b, c in right], axis=1)
    patterns, n = np.unique(votes, axis=0, return_counts=True)
    accuracy, posterior, share = estimate(patterns, n.astype(float))
    assert abs(share - 0.7) < 0.05 and np.abs(accuracy - np.array([x[:2] for x in right]).T).max() < 0.08
    by = {tuple(p): x for p, x in zip(patterns, posterior, strict=True)}
    assert by[1, 1, 1, 1] > 0.8 and by[-1, -1, -1, 1] < 0.1


def test_em_over_patterns_equals_em_over_documents():
    r = np.random.default_rng(5)
    votes = r.choice([-1, 0, 1], (300, 3), p=[0.2, 0.3, 0.5])
    patterns, inverse, n = np.unique(votes, axis=0, return_inverse=True, return_counts=True)
    _, posterior, share = estimate(patterns, n.astype(float))
    a, b, pi = [0.95] * 3, [0.3] * 3, 0.8
    for _ in range(500):
        post = []
        for v in votes:
            good, bad = pi, 1 - pi
            for k, x in enumerate(v):
                good *= a[k] if x == 1 else 1 - a[k] if x == -1 else 1
                bad *= 1 - b[k] if x == 1 else b[k] if x == -1 else 1
            post.append(good / (good + bad))
        bound = lambda x: min(max(x, 1e-3), 1 - 1e-3)
        a = [bound((sum(p for p, v in zip(post, votes, strict=True) if v[k] == 1) + 4 * 0.95) / (sum(p for p, v in zip(post, votes, strict=True) if v[k]) + 4)) for k in range(3)]
        b = [bound((sum(1 - p for p, v in zip(post, votes, strict=True) if v[k] == -1) + 4 * 0.3) / (sum(1 - p for p, v in zip(post, votes, strict=True) if v[k]) + 4)) for k in range(3)]
        pi = (sum(post) + 4 * 0.8) / (len(post) + 4)
    assert abs(share - pi) < 1e-4 and np.abs(posterior[inverse] - np.array(post)).max() < 1e-4


def brute_score(train, text, order=4):
    """Cross-entropy of a text by the textbook recursion over dictionaries, in nats a symbol."""
    def stream(t):
        out, before = ["\x01"] * (order - 1), None
        for c in t.lower():
            c = c if c.isalpha() else " "
            if not (c == " " == before):
                out.append(c)
            before = c
        return out

    counts = {order: {}}
    for t in train:
        x = stream(t)
        for k in range(order - 1, len(x)):
            g = tuple(x[k - order + 1 : k + 1])
            counts[order][g] = counts[order].get(g, 0) + 1
    for n in range(order - 1, 0, -1):
        counts[n] = {}
        for g in counts[n + 1]:
            counts[n][g[1:]] = counts[n].get(g[1:], 0) + 1
    alphabet = {g[0] for g in counts[1]}

    def discount(n):
        once, twice = (sum(c == k for c in counts[n].values()) for k in (1, 2))
        return min(0.95, max(0.1, once / (once + 2 * twice))) if once else 0.5

    def p(g):
        n = len(g)
        if not n:
            return 1 / (len(alphabet) + 1)
        total = sum(c for k, c in counts[n].items() if k[:-1] == g[:-1])
        kinds = sum(k[:-1] == g[:-1] for k in counts[n])
        if not total:
            return p(g[1:])
        d = discount(n)
        return max(counts[n].get(g, 0) - d, 0) / total + d * kinds / total * p(g[1:])

    x = stream(text)
    return -sum(math.log(p(tuple(x[k - order + 1 : k + 1]))) for k in range(order - 1, len(x))) / (len(x) - order + 1)


def test_cross_entropy_equals_brute_force(spark, docs_of):
    r = random.Random(3)
    rows = [(i, speak(r, ["ka", "mo", "ti"], 12), "xx") for i in range(30)] + [(500, "Ka mo, tiq 12 zka", None)]
    by_id = {q.doc_id: q for q in identify(docs_of(rows)).collect()}
    train = [t for i, t, lang in rows if lang and zlib.crc32(str(i).encode()) % 4 != 2]
    for i in (500, 4, 7):
        assert abs(by_id[i].entropy - brute_score(train, dict((a, b) for a, b, _ in rows)[i])) < 1e-4
    with pytest.raises(ValueError):
        identify(docs_of(rows), order=5)


def test_quality_keeps_prose_and_drops_junk(spark, docs_of):
    r = random.Random(1)
    prose = lambda: "\n".join(" ".join(r.choice(["river", "stone", "walks", "slowly", "under", "bridges", f"q{chr(97 + r.randrange(26))}x"]) + ("." if k == 7 else "") for k in range(8)) for _ in range(12))
    rows = [(i, prose()) for i in range(60)] + [(100 + i, " ".join(f"ab{i}$$$ c%%%" for _ in range(30))) for i in range(8)] + [(200, None), (201, ""), (202, "too short"), (203, "Word!! " * 60), (204, "Word!! " * 60)]
    got = {q.doc_id: q for q in quality(docs_of(rows, clash=True)).collect()}
    assert all(got[i].kept for i in range(60)) and not any(got[100 + i].kept for i in range(8))
    assert got[200].n_words == 0 and got[200].base_failed and not got[202].kept and not got[203].kept
    assert quality(docs_of([])).count() == 0 and judge(quality(docs_of([])).drop("base_failed", "posterior", "kept")).count() == 0
    assert "n_words" in str(base_failed())


def speak(r, syllables, n):
    return " ".join("".join(r.choice(syllables) for _ in range(r.randint(1, 3))) for _ in range(n))


def test_languages_are_told_apart(spark, docs_of):
    r = random.Random(7)
    tongues = {"aa": ["ka", "mo", "ti", "lu"], "bb": ["sch", "er", "ung", "keit"], "cc": ["eau", "ou", "que", "é"]}
    rows = [(i, speak(r, tongues[x], 40), x) for i, x in enumerate(list(tongues) * 60)]
    extra = [(1000, None, "aa"), (1001, "", "aa"), (1002, "12 34 !", "aa"), (1003, speak(r, tongues["bb"], 30), None), (1004, "日本語のテキスト" * 20, None), (1005, speak(r, tongues["aa"], 20_000), "aa"), (5, rows[5][1], rows[5][2])]
    got = {q.doc_id: q for q in identify(docs_of(rows + extra, clash=True)).collect()}
    held = [i for i, _, _ in rows if got[i].held_out]
    assert held and all(got[i].lang_pred == rows[i][2] for i in held)
    assert not any(got[i].rejected for i, _, _ in rows)
    assert all(got[i].lang_pred == "und" and got[i].score == 0 and got[i].rejected for i in (1000, 1001, 1002))
    assert got[1003].lang_pred == "bb" and got[1004].rejected and got[1005].lang_pred == "aa"
    assert all(0 <= q.score <= 1 for q in got.values())
    assert identify(docs_of([])).count() == 0
    assert [q.lang_pred for q in identify(docs_of([(1, "abc", None)])).collect()] == ["und"]


def test_models_beyond_one_table_lose_no_gram(spark, docs_of):
    r = random.Random(8)
    hot = [(i, speak(r, ["ka", "mo", "ti", "lu", "ne"], 60), "hot") for i in range(150)]
    rare = [(1000 + i, speak(r, ["sch", "er", "ung"], 6), "rare") for i in range(6)]
    rows = [*hot, *rare, hot[3], (7, "another text of a known number", "hot"), (2000, None, "hot"), (2001, "12 !", None), (2002, "日本語の", None), (None, hot[5][1], None)]
    key = lambda q: (str(q.doc_id), q.n, q.lang_pred)
    whole, parts = (sorted((q for q in identify(docs_of(rows), max_grams=most).withColumn("n", F.round(F.col("entropy"), 4)).collect()), key=key) for most in (600_000, 200))
    assert len(whole) == len(parts) == len(rows)
    for a, b in zip(whole, parts, strict=True):
        assert a[:3] == b[:3] and a.rejected == b.rejected and abs(a.score - b.score) < 1e-6 and abs(a.entropy - b.entropy) < 1e-4
    assert all(q.lang_pred == "rare" for q in parts if q.doc_id and 1000 <= q.doc_id < 1006)


def test_calibration_sees_unseen_texts_only(spark, docs_of):
    r = random.Random(2)
    rows = [(i, speak(r, ["ka", "mo"] if i % 2 else ["mo", "ti"], 3), "aa" if i % 2 else "bb") for i in range(300)]
    got = {q.doc_id: q for q in identify(docs_of(rows), reject_sd=1e9).collect()}
    for held in (True, False):
        some = [i for i, _, _ in rows if got[i].held_out == held]
        right = np.mean([got[i].lang_pred == rows[i][2] for i in some])
        if held:
            assert abs(np.mean([got[i].score for i in some]) - right) < 0.1


def test_a_small_model_still_sums_to_one():
    symbol, _ = symbols(["abra cadabra", "abracad"], 3)
    keys, n = np.unique(grams(symbol, 3)[symbol != 1], return_counts=True)
    models = build({"x": (keys, n)}, 3)
    alphabet = np.unique(symbol[symbol != 1]).astype(np.uint64)
    for context in (np.uint64(ord("a")) << np.uint64(32) | np.uint64(ord("b")) << np.uint64(16), np.uint64(ord("z")) << np.uint64(32) | np.uint64(ord("a")) << np.uint64(16)):
        total = np.exp(models.logp(context | alphabet)).sum() + np.exp(models.logp(np.array([context | np.uint64(9999)]))).sum()
        assert abs(total - 1) < 1e-5


def test_trees_and_isotonic():
    r = np.random.default_rng(3)
    x = r.random((2000, 3))
    y = ((x[:, 0] > 0.6) ^ (x[:, 1] > 0.5)).astype(int)
    t = BoostedTrees().fit(x[:1000], y[:1000]).calibrate(x[1000:1500], y[1000:1500])
    assert ((t.score(x[1500:]) > 0.5) == y[1500:]).mean() > 0.95
    px, py = isotonic(np.array([1.0, 2, 3, 4]), np.array([0, 1, 0, 1]))
    assert (np.diff(py) >= 0).all() and np.interp(2.5, px, py) == 0.5
    assert len(BoostedTrees().score(np.zeros((0, 3)))) == 0


def test_toxicity_is_learned_and_clean_texts_left_alone(spark, docs_of):
    r = random.Random(11)
    words = [f"word{k}" for k in range(80)]

    def text(bad):
        w = r.choices(words, k=60)
        if bad:
            for b in r.choices(["grumph", "snark", "blorg"], k=3):
                w.insert(r.randrange(60), b)
        return " ".join(w)

    rows = [(i, text(i % 4 == 0)) for i in range(800)]
    labels = spark.createDataFrame([(i, 1, int(i % 4 == 0)) for i in range(600)] + [(601, 1, None), (5, 1, 0)], "doc_id long, quality int, toxic int")
    model = fit(docs_of(rows), labels)
    assert {"grumph", "snark", "blorg"} <= set(model.lexicon)
    extra = [(9000, None), (9001, ""), (9002, "Sn4rk " * 3 + " ".join(words)), (9003, text(True) * 200)]
    got = {q.doc_id: q for q in score(docs_of(rows + extra, clash=True), model).collect()}
    held = [i for i in range(600, 800)]
    assert np.mean([got[i].predicted == (i % 4 == 0) for i in held]) > 0.97
    assert got[9000].score == got[9001].score and got[9000].predicted == 0
    assert WordCoder(model.lexicon)("Sn4rk") & HIT
    none = fit(docs_of([]), labels.limit(0))
    assert [q.score for q in score(docs_of([(1, "x")]), none).collect()] == [0.0]
    # words of the other fold alone: noise that a text brings itself earns it nothing
    noise = [(i, text(False) + f" own{i}") for i in range(400)]
    marked = fit(docs_of(noise), spark.createDataFrame([(i, 1, i % 3 // 2) for i in range(400)], "doc_id long, quality int, toxic int"))
    scores = np.array([q.score for q in score(docs_of(noise), marked).orderBy("doc_id").collect()])
    assert abs(scores[np.arange(400) % 3 == 2].mean() - scores[np.arange(400) % 3 != 2].mean()) < 0.15
    one_kind = fit(docs_of(rows), labels.filter("toxic = 1"))
    assert all(0 <= q.score <= 1 for q in score(docs_of(rows[:3]), one_kind).collect())
