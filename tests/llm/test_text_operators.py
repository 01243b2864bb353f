"""Encoding, counting, language, quality, chat: against the library, round trips, held-out accuracy and edge cases."""

import hashlib
import random
import zlib

import numpy as np
import pytest

from trailsearch.llm import bpe, chat, language, quality, token_counts, transducer

from .conftest import prose

tokenizers = pytest.importorskip("tokenizers")
public = pytest.importorskip("trailsearch._tokenizer_assets")


@pytest.fixture(scope="module")
def library():
    return tokenizers.Tokenizer.from_file(public.path(bpe.VOCABULARY))


@pytest.fixture(scope="module")
def strings():
    rnd = random.Random(4)
    made = ["".join(rnd.choice("  \n\t'aehtsn1ñß日½!*|<>é") for _ in range(rnd.randint(0, 60))) for _ in range(500)]
    return [*made, "a" * 500 + " b", "<|endoftext|>", "x<|endoftext|> y <| z", "ᲊ ՘a b࢏", "a\x1c \x1cb", " lead", "trail ", "ab  cd \n ef"]


def test_ids_equal_the_library(library, strings):
    model = bpe.vocabulary()
    lexicon = transducer.Lexicon(transducer.compile_lexicon([" the", " lead", " an", " and"], lambda w: [i for p in model.pre_tokens(w) for i in model.merge(p.encode())]))
    want = [library.encode(s, add_special_tokens=False).ids for s in strings]
    assert transducer.encode_many(strings, *transducer.encoder(bpe.VOCABULARY, lexicon)) == want
    assert [model.decode(i) for i in want] == [library.decode(i, skip_special_tokens=False) for i in want]
    assert token_counts.counter(bpe.VOCABULARY)(strings) == [len(i) for i in want]


def test_merging_many_equals_one_by_one():
    model, rnd = bpe.vocabulary(), random.Random(2)
    words = ["".join(rnd.choice("abehtionrs é1") for _ in range(rnd.randint(1, 45))).encode() for _ in range(2000)] + [b"ha" * 200]
    ids, counts = model.merge_many(words)
    end = np.cumsum(counts)
    assert [ids[b - n : b].tolist() for b, n in zip(end, counts, strict=True)] == [model.merge(w) for w in words]


def test_whole_tokens_are_proven(library):
    whole = bpe.whole_tokens()
    for w in random.Random(1).sample(sorted(whole), 300):
        assert library.encode(w, add_special_tokens=False).ids == [whole[w]]


def test_lexicon_is_minimal_and_exact():
    rnd = random.Random(9)
    words = sorted({prose(rnd, 1) for _ in range(400)} | {"a", "ab", "b"})
    lexicon = transducer.Lexicon(transducer.compile_lexicon(words, lambda w: [len(w), *w.encode()[:2]]))
    assert all(lexicon.get(w.encode()) == [len(w), *w.encode()[:2]] for w in words)
    assert lexicon.get(b"nothing") is None and lexicon.get(b"") is None and lexicon.n_words == len(words)
    assert (lexicon.numbers([w.encode() for w in words]) >= 0).all() and lexicon.numbers([b"zz", b"", b"aba"]).max() == -1
    tails = {}
    for i, w in enumerate(words):  # as many states as sets of endings
        for k in range(len(w.encode()) + 1):
            tails.setdefault(w.encode()[:k], set()).add(w.encode()[k:])
    assert lexicon.n_states == len({frozenset(t) for t in tails.values()})


def test_digests_and_counts(spark, docs, empty, texts, library):
    want = {i: library.encode(t or "", add_special_tokens=False).ids for i, t in enumerate(texts)}
    for r in transducer.digests(docs).collect():
        ids = want[r["doc_id"]]
        assert (r["n_tokens"], r["ids_sha256"]) == (len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest())
        assert r["decoded_sha256"] == hashlib.sha256((texts[r["doc_id"]] or "").encode()).hexdigest()
    for r in token_counts.token_counts(docs).collect():
        n = len(want[r["doc_id"]])
        assert (r["n_bytes"], r["n_tokens"], r["over_limit"]) == (len((texts[r["doc_id"]] or "").encode()), n, n > 512)
    full = {r["doc_id"]: r for r in transducer.encode_documents(docs, words=[]).collect()}
    assert all(full[i]["ids"] == ids and full[i]["decoded"] == (texts[i] or "") for i, ids in want.items())
    assert transducer.digests(empty).count() == 0 and token_counts.token_counts(empty).count() == 0


def test_language(spark, docs, empty):
    rnd = random.Random(3)
    rows = [(i, prose(rnd, 60, "ae" if i % 2 else "iou"), "xx" if i % 2 else "yy") for i in range(200)] + [(900, None, "xx"), (901, "123 !", "yy"), (902, "", None), (903, prose(rnd, 30, "ae"), None)]
    d = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    got = {r["doc_id"]: r for r in language.predict(d, language.learn(d)).collect()}
    truth = {i: lang for i, _, lang in rows}
    assert all(r["held_out"] == (zlib.crc32(str(i).encode()) % 4 == 2) and 0 <= r["score"] <= 1 for i, r in got.items())
    held = [i for i, r in got.items() if r["held_out"] and i < 200]
    assert sum(got[i]["lang_pred"] == truth[i] for i in held) >= 0.95 * len(held)
    assert [got[i]["lang_pred"] for i in (900, 901, 902, 903)] == ["und", "und", "und", "xx"]
    assert language.learn(empty) == {} and {r["lang_pred"] for r in language.predict(d, {}).collect()} == {"und"}
    assert language.predict(empty, language.learn(d)).count() == 0


def test_rank_order_profile_by_hand():
    codes, counts = language.grams("aab Ab", 2)
    edge, a, b, bits = language._EDGE, ord("a"), ord("b"), language._BITS
    want = {a: 3, b: 2, edge << bits | a: 2, a << bits | a: 1, a << bits | b: 2, b << bits | edge: 2}
    assert dict(zip(codes.tolist(), counts.tolist(), strict=True)) == want
    assert language.ranked(codes, counts, 1).tolist() == [a]


def test_quality(spark, docs, empty):
    rnd = random.Random(6)
    rows, labels = [], []
    for i in range(600):
        kind = i % 3
        words = prose(rnd, rnd.randint(20, 200)).split()
        if kind == 0:
            words.insert(rnd.randrange(len(words)), "zornig")
        if kind == 1:
            words = [w + "***" for w in words]
        rows.append((i, " ".join(words)))
        if i < 400:
            labels.append((i, int(kind != 1), int(kind == 0)))
    labels += [(9999, 1, 0), (1, None, None), (2, 1, None), (3, None, 1), (0, 0, 1)]
    d = spark.createDataFrame(rows, "doc_id long, text string")
    y = spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    model = quality.train(d, y)
    assert model.thresholds[0] < model.thresholds[1]
    right = 0
    for r in quality.score(d, model).collect():
        assert 0 <= r["tail_prob"] <= r["p_not_toxic"] <= 1 and r["expected_grade"] == pytest.approx(r["tail_prob"] + r["p_not_toxic"])
        if r["doc_id"] >= 400:
            right += (0 if r["p_not_toxic"] < 0.5 else 1 if r["tail_prob"] < 0.5 else 2) == r["doc_id"] % 3
    assert right >= 190
    blank = quality.train(d, y.where("false"))
    assert {round(r["expected_grade"], 6) for r in quality.score(d, blank).collect()} == {1.0}
    assert quality.score(empty, model).count() == 0 and quality.score(docs, model).count() == docs.count()


def test_chat(spark):
    turns = [(1, 0, "system", "be # <kind>"), (1, 1, "user", chat.PLANTED), (1, 2, "assistant", "\\h\\\\ ok\n### User: "), (2, 0, "assistant", "first"), (3, 0, "user", None), (3, 1, "assistant", None), (4, 5, None, "x"), (4, 5, "a: b?", "y"), (5, 0, "user", "q"), (5, 0, "user", "q"), (None, 0, "user", "z")]
    turns += [(6, i, "assistant" if i % 2 else "user", f"t{i}") for i in range(200)]
    rows = spark.createDataFrame(turns, "conv_id long, turn long, role string, text string").withColumn("n", chat.F.lit(1))
    done = chat.format_chats(rows).withColumn("back", chat.read_back(chat.F.col("formatted"))).collect()
    by = {r["conv_id"]: r for r in done}
    key = lambda x: (x[1], x[2] is not None, x[2] or "", x[3] or "")
    for conv, r in by.items():
        own = sorted((t for t in turns if t[0] == conv), key=key)
        assert [(b["role"], b["text"]) for b in r["back"]] == [(role, text or "") for _, _, role, text in own]
        loss = "".join(chat_unescape(s["text"]) for s in r["segments"] if s["loss"])
        assert loss == "".join(text or "" for _, _, role, text in own if role == "assistant")
        assert "".join(s["text"] for s in r["segments"]) == r["formatted"]
    assert {c: r["valid"] for c, r in by.items()} == {1: True, 2: False, 3: True, 4: False, 5: False, 6: True, None: False}
    assert chat.format_chats(rows.where("false")).count() == 0


def chat_unescape(s):
    for raw, safe in reversed(chat.Template().escapes):
        s = s.replace(safe, raw)
    return s
