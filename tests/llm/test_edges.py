"""Nulls, repeated rows, clashing columns, ties and very long texts, operator by operator; kernels against plain sums."""

import hashlib
import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from trailsearch.llm import bpe, language, latent, neardup, quality, token_counts, transducer

from .conftest import prose


@pytest.fixture(scope="module")
def library():
    tokenizers, public = pytest.importorskip("tokenizers"), pytest.importorskip("trailsearch._tokenizer_assets")
    return tokenizers.Tokenizer.from_file(public.path(bpe.VOCABULARY))


@pytest.fixture(scope="module")
def odd(spark):
    """Null ids, repeated rows, an id with two texts, nulls in every column, and columns named like the operators' own."""
    rnd = random.Random(1)
    a, b = prose(rnd, 80), prose(rnd, 80)
    rows = [(1, a), (1, a), (2, b), (2, a), (None, a), (None, None), (3, None), (4, ""), (5, a + " " + b)]
    return spark.createDataFrame([(i, t, None, "k", None, 7) for i, t in rows], "doc_id long, text string, lang string, node string, score double, n long").repartition(3)


@pytest.fixture(scope="module")
def long_text():
    """Over 5 MB: words, blanks of all kinds, one very long word, letters beyond ASCII."""
    rng, word = np.random.default_rng(3), [prose(random.Random(i), 2) for i in range(3000)]
    text = " ".join(word[i] for i in rng.integers(0, 3000, 500_000)) + "\n\t " + "x" * 200_000 + " ñandú é " * 50
    assert len(text) > 5_000_000
    return text


def test_rows_come_out_as_they_went_in(spark, odd):
    ids = sorted((r[0] is None, r[0] or 0) for r in odd.select("doc_id").collect())
    got = lambda df: sorted((r[0] is None, r[0] or 0) for r in df.select("doc_id").collect())
    labels = spark.createDataFrame([(1, 1, 0), (2, 0, 0), (None, 1, 1)], "doc_id long, quality int, toxic int")
    assert got(quality.score(odd, quality.train(odd, labels))) == ids
    assert got(language.predict(odd, language.learn(odd))) == ids
    assert got(token_counts.token_counts(odd)) == ids and got(transducer.digests(odd)) == ids
    assert got(neardup.jaccard_classes(odd)) == [x for x in ids if not x[0]]


def test_equal_rows_score_alike(spark, odd):
    labels = spark.createDataFrame([(1, 1, 0), (2, 0, 0)], "doc_id long, quality int, toxic int")
    d = odd.where("doc_id = 1")
    assert len({tuple(r) for r in quality.score(d, quality.train(odd, labels)).collect()}) == 1
    assert len({tuple(r) for r in language.predict(d, language.learn(odd)).collect()}) == 1


def test_likelihood_falls_and_gradient_is_right():
    """The fitted model against numeric derivatives of its own penalised likelihood, and probabilities by hand."""
    rng = np.random.default_rng(2)
    n = 300
    dense = rng.normal(size=(n, quality.DENSE)) * 0.3
    grade = np.clip((dense[:, 0] * 6 + rng.normal(size=n) > 0).astype(int) + (dense[:, 0] * 6 + rng.normal(size=n) > 2), 0, 2)
    none = np.zeros(0, np.int64)
    model = quality.fit(none, none, dense, grade, steps=15000, rate=0.2)

    def loss(shares, thresholds):
        s = dense @ shares
        p = 1 / (1 + np.exp(s[:, None] - np.concatenate(([-50], thresholds, [50]))[None, :]))
        return -np.log(np.maximum(p[np.arange(n), grade + 1] - p[np.arange(n), grade], 1e-12)).mean()

    here = loss(model.shares, model.thresholds)
    assert here < loss(np.zeros(quality.DENSE), np.log(np.array([1.0, 2.0]) / np.array([2.0, 1.0]))) - 0.2
    for j in range(quality.DENSE):  # a minimum: derivatives vanish
        step = np.eye(quality.DENSE)[j] * 1e-4
        assert abs(loss(model.shares + step, model.thresholds) - loss(model.shares - step, model.thresholds)) / 2e-4 < 2e-3
    for j in range(2):
        step = np.eye(2)[j] * 1e-4
        assert abs(loss(model.shares, model.thresholds + step) - loss(model.shares, model.thresholds - step)) / 2e-4 < 2e-3
    tails = model.tails(none, none, dense[:3])
    for i in range(3):
        assert tails[i] == pytest.approx([1 - 1 / (1 + np.exp(-(t - dense[i] @ model.shares))) for t in model.thresholds])


def out_of_place(own, other, ranks):
    at = {g: k for k, g in enumerate(other)}
    return sum(abs(at[g] - k) if g in at else ranks for k, g in enumerate(own))


def plain_profile(text, ranks):
    counts = {}
    for word in "".join(c if c.isalpha() else " " for c in text.lower()).split():
        for n in (1, 2, 3):
            padded = word if n == 1 else f"\x00{word}\x00"
            for k in range(len(padded) - n + 1):
                g = padded[k : k + n]
                if "\x00" not in g[1:-1]:
                    counts[g] = counts.get(g, 0) + 1
    number = lambda g: sum((language._EDGE if c == "\x00" else ord(c)) << language._BITS * (len(g) - 1 - i) for i, c in enumerate(g))
    return [number(g) for g in sorted(counts, key=lambda g: (-counts[g], number(g)))[:ranks]]


def test_out_of_place_distance_against_plain_code():
    rnd = random.Random(8)
    texts = {x: prose(rnd, 300, x) for x in ("ae", "iou", "aeiou")}
    profiles = {x: np.array(plain_profile(t, language.RANKS), np.int64) for x, t in texts.items()}
    model = language.Profiles(profiles)
    for t in [prose(rnd, rnd.randint(1, 80), rnd.choice(list(texts))) for _ in range(40)] + ["ñandú É it's", "Ωμέγα", "日本語"]:
        own = plain_profile(t, language.RANKS)
        away = {x: out_of_place(own, p.tolist(), language.RANKS) for x, p in profiles.items()}
        best = min(sorted(away), key=away.get)
        assert model.predict(t) == (best, pytest.approx(1 - away[best] / (language.RANKS * len(own))))


def test_ties_go_to_the_smaller_name_and_scripts_stay_apart():
    profile = np.array([ord("a"), ord("b")], np.int64)
    model = language.Profiles({"zz": profile, "aa": profile})
    assert model.predict("ab")[0] == "aa"
    rnd = random.Random(3)
    known = language.Profiles({x: np.array(plain_profile(prose(rnd, 4000, x), language.RANKS), np.int64) for x in ("ae", "iou")})
    noise = "".join(rnd.choice("abcdefghijklmnopqrstuvwxyz     ") for _ in range(2000))
    assert known.predict(prose(rnd, 100, "ae"))[1] > language.LEAST_SCORE > known.predict(noise)[1]
    assert known.predict("это просто текст " * 9)[1] == known.predict("カタカナの文章です" * 9)[1] == 0


def test_very_long_texts(spark, long_text, library):
    d = spark.createDataFrame([(1, long_text), (2, long_text), (3, "short one"), (4, long_text[:-3])], "doc_id long, text string").repartition(2)
    want = library.encode(long_text, add_special_tokens=False).ids
    got = {r["doc_id"]: r for r in transducer.digests(d, words=[]).collect()}
    assert got[1]["ids_sha256"] == got[2]["ids_sha256"] == hashlib.sha256(",".join(map(str, want)).encode()).hexdigest() and got[1]["n_tokens"] == len(want)
    assert got[1]["decoded_sha256"] == hashlib.sha256(long_text.encode()).hexdigest()
    assert {r["doc_id"]: r["n_tokens"] for r in token_counts.token_counts(d).collect()}[1] == len(want)
    classes = {r["doc_id"]: (r["class_id"], r["n_links"]) for r in neardup.jaccard_classes(d).collect()}
    assert classes == {1: (1, 2), 2: (1, 2), 3: (3, 0), 4: (1, 2)}
    labels = spark.createDataFrame([(1, 1, 0), (3, 0, 0)], "doc_id long, quality int, toxic int")
    scores = {r["doc_id"]: r["expected_grade"] for r in quality.score(d, quality.train(d, labels)).collect()}
    assert scores[1] == scores[2]
    said = {r["doc_id"]: r["lang_pred"] for r in language.predict(d, {"xx": np.array(plain_profile(long_text[:4000], 300), np.int64)}).collect()}
    assert set(said.values()) == {"xx"}


def test_leaks_in_long_texts_and_odd_rows(spark, long_text):
    rnd = random.Random(14)
    item = " ".join(f"q{rnd.randrange(10**6)}" for _ in range(30))
    plain = [(100 + i, prose(rnd, 120)) for i in range(60)]
    planted = long_text[:3_000_000] + " " + item + " " + long_text[3_000_000:]
    rows = [*plain, (1, planted), (2, item), (2, item), (3, None), (None, item), (4, item + " " + item)]
    d = spark.createDataFrame([(i, t, "c", 1, 0.5) for i, t in rows], "doc_id long, text string, item_id string, n long, cosine double").repartition(3)
    b = spark.createDataFrame([(0, item, "t"), (0, item, "t"), (1, None, "t"), (None, item, "t")], "item_id long, text string, doc_id string")
    assert sorted((r["doc_id"], r["item_id"]) for r in latent.find_leaks(d, b).collect()) == [(1, 0), (2, 0), (4, 0)]


def test_many_benchmark_blocks_give_the_same(spark, monkeypatch):
    rnd = random.Random(15)
    items = [(k, prose(rnd, 20) + f" z{k}") for k in range(40)]
    rows = [(i, prose(rnd, 60) + " " + items[i][1] + " " + prose(rnd, 50)) for i in range(40)] + [(100 + i, prose(rnd, 150)) for i in range(40)]
    d, b = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    whole = {(r["doc_id"], r["item_id"]) for r in latent.find_leaks(d, b).collect()}
    monkeypatch.setattr(latent, "ITEMS", 7)
    assert {(r["doc_id"], r["item_id"]) for r in latent.find_leaks(d, b).collect()} == whole >= {(i, i) for i in range(40)}


def test_held_out_by_the_id_alone(spark):
    d = spark.range(50).select(F.col("id").alias("doc_id"), F.lit("abc").alias("text"), F.lit("x").alias("lang"))
    for r in language.predict(d, language.learn(d)).collect():
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2)
