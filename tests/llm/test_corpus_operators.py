"""Near duplicates, repeated substrings, benchmark leaks, nearest vectors: against brute force."""

import hashlib
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from trailsearch.llm import factoring, graph, latent, neardup, routing, suffixes, textkit, topk

from .conftest import prose


def covered(flags, window):
    out = np.zeros(len(flags), bool)
    for i in np.flatnonzero(flags):
        out[i : i + window] = True
    return out


def test_repeated_bytes(spark, docs, empty, texts):
    seen, want = set(), {}
    for i, t in enumerate(texts):
        b = (t or "").encode()
        flags = np.zeros(len(b), bool)
        for k in range(len(b) - 99):
            flags[k] = b[k : k + 100] in seen
            seen.add(b[k : k + 100])
        gone = covered(flags, 100)
        kept = bytes(x for x, g in zip(b, gone, strict=True) if not g)
        want[i] = len(b), int(gone.sum()), int(gone[:1].sum()) + int((gone[1:] & ~gone[:-1]).sum()), hashlib.sha256(kept).hexdigest()
    assert sum(w[1] for w in want.values()) > 1000
    got = routing.applied(*routing.repeats(docs, suffixes.KIND), _bytes_kept, suffixes.SCHEMA)
    assert {r["doc_id"]: tuple(r)[1:] for r in got.collect()} == want
    assert suffixes.drop_repeats(empty).count() == 0
    odd = docs.select(F.when(F.col("doc_id") > 3, F.col("doc_id")).alias("doc_id"), "text")
    assert suffixes.drop_repeats(odd.unionByName(odd)).count() == 2 * docs.count()


def _bytes_kept(ids, texts, runs, carried):
    import pyarrow as pa

    got = [suffixes._kept(t, r) for t, r in zip(texts, runs, strict=True)]
    return pa.RecordBatch.from_arrays([ids, pa.array([len(t) for t in texts]), pa.array([n for _, n, _ in got]), pa.array([s for _, _, s in got]), pa.array([hashlib.sha256(b).hexdigest() for b, _, _ in got])], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])


def test_repeated_words(spark, docs, empty, texts):
    seen, want = {}, {}
    for i, t in enumerate(texts):
        w = (t or "").encode().split()
        flags = np.array([seen.setdefault(tuple(w[k : k + 50]), i) < i for k in range(len(w) - 49)] + [False] * min(49, len(w)), bool)
        gone = covered(flags[: len(w)], 50)[: len(w)]
        want[i] = len(w), int(gone.sum()), b" ".join(x for x, g in zip(w, gone, strict=True) if not g).decode()
    assert sum(w[1] for w in want.values()) > 300
    assert {r["doc_id"]: (r["n_words"], r["n_removed"], r["text"]) for r in factoring.drop_repeats(docs).collect()} == want
    assert factoring.drop_repeats(empty).count() == 0


def words_without_repeats(rows):
    """(n_words, n_removed, text) by id, from all rows in the order of their ids."""
    seen, out = {}, {}
    for i, t in sorted(rows):
        w = t.encode().split()
        flags = np.array([seen.setdefault(tuple(w[k : k + 50]), i) < i for k in range(len(w) - 49)] + [False] * min(49, len(w)), bool)
        gone = covered(flags[: len(w)], 50)[: len(w)]
        out[i] = len(w), int(gone.sum()), b" ".join(x for x, g in zip(w, gone, strict=True) if not g).decode()
    return out


def in_partitions(spark, *parts):
    """Documents whose rows lie in partitions, hence Arrow batches, of their own."""
    return spark.createDataFrame(spark.sparkContext.parallelize([list(p) for p in parts], len(parts)).flatMap(lambda p: p), "doc_id long, text string")


def test_repeats_inside_a_copy_in_another_batch(spark):
    rnd = random.Random(21)
    lines, twice, part = prose(rnd, 10) + " ", prose(rnd, 220), prose(rnd, 240)
    small = [(1, lines * 100), (2, prose(rnd, 30) + " " + twice), (3, prose(rnd, 20) + " " + part[60:-60] + " " + prose(rnd, 20))]
    large = [(11, lines * 100), (12, twice + " " + prose(rnd, 40) + " " + twice), (13, part + " " + prose(rnd, 9) + " " + part)]
    want = words_without_repeats(small + large)
    assert want[11][1] == 1000 and want[12][1] == 440
    got = {r["doc_id"]: (r["n_words"], r["n_removed"], r["text"]) for r in factoring.drop_repeats(in_partitions(spark, large, small)).collect()}
    assert got == want


def test_repeated_rows_are_no_repeats_of_themselves(spark):
    rnd = random.Random(22)
    own, inside, shared = prose(rnd, 90), prose(rnd, 60), prose(rnd, 50)
    rows = [(3, shared), (5, own), (6, inside + " " + prose(rnd, 9) + " " + inside), (7, shared + " " + prose(rnd, 40))]
    want = {3: (shared, 0), 5: (own, 0)}
    for i, t, gone in ((6, rows[2][1], len(inside)), (7, rows[3][1], len(shared))):
        at = t.rindex(inside) if i == 6 else 0
        want[i] = t[:at] + t[at + gone :], gone
    for parts in ([rows + rows], [rows, rows], [rows[::-1], rows, rows[2:]]):
        got = suffixes.drop_repeats(in_partitions(spark, *parts)).collect()
        assert len(got) == sum(map(len, parts)) and all(want[r["doc_id"]] == (r["text"], r["n_removed"]) for r in got)


def covered_places(docs, kind):
    return {r["deal"]: set(np.flatnonzero(textkit.covered(100_000, np.array(r["runs"]) >> 15, np.array(r["runs"]) & 32767, 1)).tolist()) for r in routing.repeats(docs, kind)[1].collect()}


@pytest.mark.parametrize("kind", [suffixes.KIND, factoring.KIND])
def test_a_hot_gram_is_split_by_longer_grams(spark, docs, monkeypatch, kind):
    rnd = random.Random(23)
    phrase = prose(rnd, 30)
    tails = [prose(rnd, 60) for _ in range(40)]
    rows = [(1000 + i, tails[i % 40][i % 5 :] + " " + phrase + " " + tails[i * 7 % 40] + " " + prose(rnd, i % 3)) for i in range(160)]
    d = docs.select("doc_id", "text").unionByName(in_partitions(spark, rows[::2], rows[1::2], rows[:9])).cache()

    def levels(bounds):
        monkeypatch.setattr(routing, "HOT", bounds)
        asked = routing._asked(routing._groups(d, kind).repartition("route"))
        return {r["level"]: r["n"] for r in asked.groupBy("level").agg(F.count("*").alias("n")).collect()}, covered_places(d, kind)

    (plain, want), (second, got), (third, every) = levels((10**6, 10**7)), levels((4, 10**7)), levels((2, 4))
    assert set(plain) == {0} and second[1] > 50 and third[2] > 50
    assert got == want and every == want


@pytest.mark.parametrize("kind", [suffixes.KIND, factoring.KIND])
def test_any_layout_gives_the_same(spark, docs, kind):
    """One partition, many, and batches of a single row; the blocks of documents differ, the result does not."""
    whole = covered_places(docs.coalesce(1), kind)
    assert sum(map(len, whole.values())) > 100
    for n in (2, 40):
        assert covered_places(docs.repartition(n, "text"), kind) == whole
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "1")
    try:
        assert covered_places(docs.repartition(2, "text"), kind) == whole
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


def thue_morse(n, letters):
    """Strings whose sums of letter * base**place agree modulo 2**64 for any base, from 1,024 letters on."""
    x = [0]
    while len(x) < n:
        x += [1 - i for i in x]
    return "".join(letters[i] for i in x[:n]), "".join(letters[1 - i] for i in x[:n])


@pytest.mark.parametrize("n", [1024, 2048, 4096])
def test_colliding_words_and_texts_stay_apart(spark, n):
    rnd = random.Random(n)
    a, b = thue_morse(n, "ab")
    left, right = prose(rnd, 30), prose(rnd, 30)
    rows = [(1, f"{left} {a} {right}"), (2, f"{left} {b} {right}"), (3, a), (4, b), (5, f"{left} {a} {right}")]
    for parts in ([rows], [rows[:1], rows[1:2], rows[2:]]):
        d = in_partitions(spark, *parts)
        got = {r["doc_id"]: r["n_removed"] for r in factoring.drop_repeats(d).collect()}
        assert got == {1: 0, 2: 0, 3: 0, 4: 0, 5: 61}
        links = {r["doc_id"]: (r["class_id"], r["n_links"], r["n_copies"]) for r in neardup.jaccard_classes(d).collect()}
        assert links == {1: (1, 2, 2), 2: (1, 2, 1), 3: (3, 0, 1), 4: (4, 0, 1), 5: (1, 2, 2)}  # 52 of 62 shingles agree
        seen, want = set(), {}
        for i, t in rows:
            flags = np.zeros(len(t), bool)
            for k in range(len(t) - 99):
                flags[k] = t[k : k + 100] in seen
                seen.add(t[k : k + 100])
            want[i] = "".join(x for x, g in zip(t, covered(flags, 100), strict=True) if not g)
        assert {r["doc_id"]: r["text"] for r in suffixes.drop_repeats(d).collect()} == want
    starts = textkit.word_hashes(*(lambda x, o: (x, *textkit.words(x, o)[:2]))(*textkit.joined([a.encode(), b.encode()])))
    assert starts[0] != starts[1]


def test_very_long_texts_in_slices(spark):
    """Texts of over 8 MB: a fresh one, one that repeats parts of it and of itself, and one letter over and over."""
    rng, word = np.random.default_rng(9), [prose(random.Random(i), 1) + str(i) for i in range(4000)]
    own = [word[i] for i in rng.integers(0, 4000, 1_250_000)]
    again = own[100_000:100_300] + [word[i] for i in rng.integers(0, 4000, 1_200_000)] + own[600_000:600_060]
    again += again[400_000:400_200]
    rows = [(1, " ".join(own)), (2, " ".join(again)), (3, "x" * 9_400_000), (4, "x" * 9_300_000)]
    assert all(len(t) > routing.LOCAL for _, t in rows)
    d = in_partitions(spark, rows[:1], rows[1:3], rows[3:])
    got = {r["doc_id"]: r["n_removed"] for r in factoring.drop_repeats(d).collect()}
    assert got == {1: 0, 2: 360, 3: 0, 4: 0}
    got = {r["doc_id"]: r["n_removed"] for r in suffixes.drop_repeats(d).collect()}
    first, last, twice = (len(" ".join(x)) for x in (again[:300], own[600_000:600_060], again[400_000:400_200]))
    assert got[1] == 0 and got[3] == 9_399_999 and got[4] == 9_300_000
    # a repeat may go on by the blanks beside it and by equal letters beyond
    assert first + last + twice <= got[2] <= first + last + twice + 40
    for kind, n in ((suffixes.KIND, 99), (factoring.KIND, 49)):
        pieces = list(kind.sliced(rows[0][1].encode(), routing.LOCAL, n))
        assert len(pieces) > 1 and max(len(t) for _, t in pieces) < routing.LOCAL + 2_000
        units = [kind.units([t])[0] for _, t in pieces]
        whole = np.concatenate([u[: len(u) - n] for u in units[:-1]] + [units[-1]])
        assert np.array_equal(whole, kind.units([rows[0][1].encode()])[0])


def test_factors_cross_no_gap():
    words = [bytes([97 + i % 26, 97 + i // 26]) for i in range(60)]
    index = {}
    for k in range(26):
        index[hash(tuple(words[k : k + 5]))] = [(words[40:], 3), (words[:30], k)]  # the first one only shares the hash
    text = [b"zz", *words[3:20], b"yy", *words[10:30]]
    seeds = [hash(tuple(text[k : k + 5])) for k in range(len(text) - 4)]
    factors, fresh = factoring.factor(text, list(range(len(seeds))), seeds, index, 5)
    assert factors == [(1, 17), (19, 20)] and [k for _, k in fresh] == [0, *range(14, 19)]


@pytest.mark.parametrize("letters", [1, 2, 3, 256])
def test_suffix_array(letters):
    rng = np.random.default_rng(letters)
    for n in (1, 2, 3, 50, 400):
        t = rng.integers(0 if letters == 256 else 97, 97 + letters if letters < 256 else 256, n).astype(np.uint8)
        sa = suffixes.suffix_array(t, 16)
        assert sorted(sa.tolist()) == list(range(n))
        padded = t.tobytes() + b"\0" * 16
        if letters < 256:
            keys = [t.tobytes()[i : i + 16] for i in sa]
            assert keys == sorted(keys)
        same = suffixes.common_prefix_at_least(t, sa, 16)
        assert same.tolist() == [k > 0 and max(sa[k], sa[k - 1]) + 16 <= n and padded[sa[k] : sa[k] + 16] == padded[sa[k - 1] : sa[k - 1] + 16] for k in range(n)]


def test_equal_windows_select_equal_anchors():
    rng = np.random.default_rng(5)
    part = rng.integers(1, 1 << 60, 40).astype(np.uint64)
    a = np.concatenate((rng.integers(1, 1 << 60, 33).astype(np.uint64), part, rng.integers(1, 1 << 60, 20).astype(np.uint64)))
    b = np.concatenate((rng.integers(1, 1 << 60, 11).astype(np.uint64), part))
    text, lo, count, fp = textkit.anchors(np.concatenate((a, b)), np.array([0, len(a), len(a) + len(b)]), 20, 8)
    of = {(int(t), int(s)): int(g) for t, l, n, g in zip(text, lo, count, fp, strict=True) for s in range(l, l + n)}
    assert len(of) == len(a) + len(b) - 38
    assert all(of[0, 33 + k] == of[1, 11 + k] for k in range(21))


def jaccard_truth(texts):
    sets = {}
    for i, t in enumerate(texts):
        w = (t or "").split()
        sets[i] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()
    links = {i: {j for j in sets if j != i and sets[i] and sets[j] and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]) - 1e-9} for i in sets}
    classes = {}
    for i in sets:
        if i not in classes:
            todo = [i]
            while todo:
                j = todo.pop()
                if j not in classes:
                    classes[j] = i
                    todo += links[j]
    return {i: (classes[i], len(links[i]), len({frozenset(sets[j]) for j in links[i]} - {frozenset(sets[i])})) for i in sets}


def test_near_duplicates(spark, docs, empty, texts):
    ascii_texts = [t if t is None or "\x85" not in t else t.replace("\x85", "").replace("\xa0", "") for t in texts]
    d = docs.withColumn("text", F.regexp_replace("text", "[\x85\xa0]", ""))
    got = {r["doc_id"]: (r["class_id"], r["n_links"], r["n_text_links"]) for r in neardup.jaccard_classes(d).collect()}
    assert got == jaccard_truth(ascii_texts)
    assert neardup.jaccard_classes(empty).count() == 0


def test_a_large_group_goes_through_tiles(spark, monkeypatch):
    rnd = random.Random(8)
    base = prose(rnd, 120).split()
    rows = []
    for i in range(40):
        w = list(base)
        w[rnd.randrange(len(w))] = f"v{i}"
        rows.append((i, " ".join(w)))
    monkeypatch.setattr(neardup, "BLOCK", 7)
    got = {r["doc_id"]: (r["class_id"], r["n_links"], r["n_text_links"]) for r in neardup.jaccard_classes(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == jaccard_truth([t for _, t in rows])


def test_prefix_depth():
    d = neardup.depth_for(0.9999, 24, 0.8, 8)
    assert 1 - (1 - 0.8**d) ** 24 >= 0.9999 and 1 - (1 - 0.8 ** (d + 1)) ** 24 < 0.9999
    assert neardup.depth_for(0.5) == neardup.LONGEST and neardup.depth_for(1.0) == 1


def test_prefixes_are_shortened_until_the_recall_is_reached():
    assert neardup.shortened([]) == (5, neardup.shortened([])[1])  # nothing to go by: the bound for single pairs
    assert neardup.shortened([(8, 1.0, 10**6)])[0] == 8  # all alike: the longest prefixes find them
    some = [neardup.shortened([(8, 0.95, 10_000), (8, 0.8, n)])[0] for n in (0, 40, 900, 10_000)]
    assert some == sorted(some, reverse=True) and some[0] > some[-1] == 5
    assert all(neardup.shortened([(8, 0.9, 1000), (6, 0.82, n)])[1] >= 0.9999 for n in (0, 10, 1000))


def test_tries_find_all_groups(spark, monkeypatch):
    """Groups by sorted labels, cut into stretches, against groups by equal prefixes."""
    rng = np.random.default_rng(4)
    base = rng.integers(0, 256, (30, neardup.TREES * neardup.LONGEST)).astype(np.uint8)
    label = base[rng.integers(0, 30, 400)]
    change = rng.random(label.shape) < 0.12
    label = np.where(change, rng.integers(0, 256, label.shape), label).astype(np.uint8)
    rows = [(i.to_bytes(16, "big"), x.tobytes()) for i, x in enumerate(label)]
    nodes = spark.createDataFrame(rows, "node binary, labels binary").repartition(3)
    x = label.reshape(400, neardup.TREES, neardup.LONGEST)
    alike = np.array([[(a == b).mean() for b in label] for a in label])
    for group in (512, 5):
        monkeypatch.setattr(neardup, "GROUP", group)
        links, depth, reached = neardup.candidates(nodes)
        assert depth <= 8 and reached >= neardup.RECALL - 1e-9
        root = {r["node"]: r["root"] for r in graph.components(links).collect()}
        named = [bytes(root.get(n, n)) for n, _ in rows]
        for i in range(400):
            for j in range(i):
                together = (x[i, :, :depth] == x[j, :, :depth]).all(1).any()
                if together and alike[i, j] >= neardup.SIMILARITY - neardup.SLACK:
                    assert named[i] == named[j]
        assert group < 512 or len(set(named)) >= 30  # loose matches do not grow together


def test_measured_recall_of_the_forest(spark):
    """Pairs planted at similarities from the threshold on: all are candidates."""
    rnd, rows = random.Random(77), []
    for i in range(300):
        w = prose(rnd, 104).split()
        v = list(w)
        for k in rnd.sample(range(len(v)), rnd.randint(1, 2)):
            v[k] = f"v{i}w{k}"
        rows += [(2 * i, " ".join(w)), (2 * i + 1, " ".join(v))]
    got = {r["doc_id"]: (r["class_id"], r["n_links"], r["n_text_links"]) for r in neardup.jaccard_classes(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    want = jaccard_truth([t for _, t in rows])
    assert sum(x[1] for x in want.values()) > 400 and got == want


def test_components(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, 200), (200, 300), (7, 7)]
    got = {r["node"]: r["root"] for r in graph.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {**{i: 0 for i in range(1, 41)}, 200: 100, 300: 100}


def test_leaks(spark, docs, empty):
    rnd = random.Random(12)
    items = [prose(rnd, n) for n in (14, 20, 30, 45, 58, 130)]
    rows = [(i, prose(rnd, rnd.randint(50, 300))) for i in range(120)]
    planted = set()
    for k, item in enumerate(items):
        rows.append((1000 + k, prose(rnd, 80) + " " + item + " " + prose(rnd, 70)))
        w = item.split()
        for _ in range(len(w) // 8):
            w[rnd.randrange(len(w))] = prose(rnd, 1)
        rows.append((2000 + k, prose(rnd, 33) + " " + " ".join(w).upper() + "! " + prose(rnd, 50)))
        planted |= {(1000 + k, k), (2000 + k, k)}
    rows += [(3000, None), (3001, ""), (None, items[0])]
    d = spark.createDataFrame(rows, "doc_id long, text string")
    b = spark.createDataFrame([*enumerate(items), (90, None), (91, "  ")], "item_id long, text string")
    assert {(r["doc_id"], r["item_id"]) for r in latent.find_leaks(d, b).collect()} == planted
    assert latent.find_leaks(empty, b).count() == 0 and latent.find_leaks(d, b.where("false")).count() == 0


def test_loose_paraphrases_against_brute_force():
    rnd = random.Random(31)
    words = [f"{a}{b}{c}" for a in "bcdfglmnprst" for b in ("a", "ei", "o", "u") for c in ("b", "dan", "fo", "gil", "ka", "lum", "mer", "not", "pis", "ra", "sut", "te")]

    def drawn(n):  # words of about equal weight
        return " ".join(rnd.choice(words) for _ in range(n))

    sizes = [14, 15, 16, 17, 18, 20, 24, 31, 33, 34, 36, 40, 47, 59, 64]
    items = [drawn(n) for n in sizes]
    rows = [(i, drawn(200)) for i in range(60)]
    for k, item in enumerate(items):
        for j in range(12):
            w = item.split()
            for x in rnd.sample(range(len(w)), len(w) * 4 // 10 if j else 0):
                w[x] = drawn(1)
            rows.append((1000 + 100 * k + j, drawn(rnd.randint(0, 70)) + " " + " ".join(w) + " " + drawn(60)))
    plain, first = latent.word_ids([drawn(200).encode() for _ in range(600)])  # the corpus that the axes come from
    start, _ = latent.blocks(first, latent.PASSAGE)
    counts = np.zeros((len(start), latent.TERMS))
    np.add.at(counts, (np.repeat(np.arange(len(start)), np.diff(np.append(start, len(plain)))), latent.terms(plain)), 1)
    idf, fold = latent.latent_space(len(start), (counts > 0).sum(0), counts.T @ (counts @ latent.random_matrix()))
    held = latent.Items(list(range(len(items))), [t.encode() for t in items], idf, fold)
    want = set()
    for i, t in rows:
        h = latent.word_ids([t.encode()])[0].tolist()
        for k, m in enumerate(sizes):
            p = next(n for n in latent.LENGTHS if n >= m)
            for s in range(0, len(h), p // 2):
                share, told = held.check(k, h[max(0, s - m // 2) : s + p + m // 2])
                if share >= latent.COMMON and told >= latent.ANSWER:
                    want.add((i, k))
    h, near = latent.candidates([t.encode() for _, t in rows], held, np.ascontiguousarray(fold.T, np.float32), latent.COSINE)
    got = set()
    for i, lo, hi, k, _, begin, end in near:
        share, told = held.check(k, h[max(begin, lo - sizes[k] // 2) : min(end, hi + sizes[k] // 2)].tolist())
        if share >= latent.COMMON and told >= latent.ANSWER:
            got.add((rows[i][0], k))
    assert {(1000 + 100 * k, k) for k in range(len(items))} <= want and len(want) > 100
    assert (len(got & want), len(got - want)) == (len(want), 0)


def test_common_subsequence():
    rnd = random.Random(3)
    for _ in range(100):
        a, b = ([rnd.randrange(4) for _ in range(rnd.randint(1, 12))] for _ in range(2))
        row = [0] * (len(b) + 1)
        for x in a:
            row = [0, *row[1:]]
            new = [0]
            for j, y in enumerate(b):
                new.append(row[j] + 1 if x == y else max(row[j + 1], new[j]))
            row = new
        bits = {}
        for j, y in enumerate(b):
            bits[y] = bits.get(y, 0) | 1 << j
        assert latent.common_subsequence(a, bits, len(b)) == row[-1]


def brute_top(rows, queries, k):
    out = {}
    for q, v in queries:
        out[q] = sorted(((-int(np.dot(v, c)), i) for i, c in rows if i != q and len(c) == len(v)))[:k]
    return {(q, r + 1, i, -s) for q, x in out.items() for r, (s, i) in enumerate(x)}


@pytest.mark.parametrize("spread", [1, 40])
def test_top_k(spark, spread, monkeypatch):
    monkeypatch.setattr(topk, "BUCKET", 16)
    rng = np.random.default_rng(spread)
    centre = rng.normal(size=(5, 8))
    data = [(i, ((centre[i % 5] + rng.normal(size=8) * 0.2) * (1 + spread * rng.random() ** 4)).tolist()) for i in range(300)]
    data += [(300, data[3][1]), (301, data[3][1]), (302, [0.0] * 8), (303, [1.0, 2.0])]
    bad = [(400, None), (401, [1.0, None] + [0.0] * 6), (402, [float("nan")] * 8), (403, [float("inf")] * 8)]
    rows = topk.vectors(spark.createDataFrame(data + bad, "vec_id long, embedding array<double>"))
    whole = [(i, np.floor(256 * np.array(v)).astype(np.int64)) for i, v in data]
    want = brute_top(whole, [x for x in whole if x[0] % 50 == 0], 5)
    for cells in ((1, 1), (3, 2), (12, 3)):
        assert {tuple(r) for r in topk.top_k(rows, rows.where("vec_id % 50 = 0"), 5, *cells).collect()} == want
    assert topk.top_k(rows.where("false"), rows, 5).count() == 0


def test_top_k_skips_blocks_of_short_vectors(spark, monkeypatch):
    """Lengths that fall off: queries go only to the blocks that can hold one of their best."""
    rng = np.random.default_rng(7)
    v = rng.normal(size=(400, 8))
    v /= np.linalg.norm(v, axis=1)[:, None]
    data = [(i, (x * 40 * 0.97**i).tolist()) for i, x in enumerate(v)]
    rows = topk.vectors(spark.createDataFrame([*data, (None, data[0][1])], "vec_id long, embedding array<double>"))
    cells = []
    real = topk.cell_top_k
    whole = [(i, np.floor(256 * np.array(x)).astype(np.int64)) for i, x in data]
    assert {tuple(r) for r in topk.top_k(rows, rows.where("vec_id % 50 = 0"), 5, 8, 1).collect()} == brute_top(whole, [x for x in whole if x[0] % 50 == 0], 5)
    order = sorted(whole, key=lambda x: -float((x[1] ** 2).sum()))
    first = order[:50]
    for q, x in whole:
        if q % 50 == 0:
            least = sorted((int(np.dot(x, c)) for i, c in first if i != q), reverse=True)[4]
            far = [c for _, c in order[200:]]
            cells.append(max(np.linalg.norm(c) for c in far) * np.linalg.norm(x) < least)
    assert sum(cells) > 5 and real is topk.cell_top_k
