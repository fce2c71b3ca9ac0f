import hashlib
import random
from collections import Counter

import numpy as np
from nested_boxes import _tokenizer_assets
import pytest

from nested_boxes.llm import decontaminate, language, licenses, minhash, packing, pseudonyms, quality, suffix_dedup, token_counts, topk
from nested_boxes.llm.textcore import word_list

BPE = _tokenizer_assets.path("word_bpe_49k.json")
PIECES = _tokenizer_assets.path("piece_bpe_32k.model")
EDGES = [None, "", "   ", "!!!", "a", "é ñ", "one two three", "中文 字", "x" * 5000]


def docs(spark, texts, **more):
    return spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")


def words(rng, n, vocabulary):
    return " ".join(rng.choice(vocabulary) for _ in range(n))


def test_lyndon_suffix_array():
    rng = random.Random(1)
    for _ in range(300):
        x = [rng.randint(0, rng.choice([1, 2, 5])) for _ in range(rng.randint(0, 50))]
        order = suffix_dedup.lyndon_suffix_array(x)
        assert order == sorted(range(len(x)), key=lambda i: x[i:])
        shared = suffix_dedup.common_prefixes(x, order)
        for r in range(1, len(x)):
            a, b = x[order[r - 1] :], x[order[r] :]
            assert shared[r] == next((i for i, (p, q) in enumerate(zip(a, b, strict=False)) if p != q), min(len(a), len(b)))


@pytest.mark.parametrize(("small", "big"), [(48, 20_000), (2, 20_000), (2, 4)])
def test_repeats_against_brute_force(spark, small, big):
    rng = random.Random(2)
    some = lambda n: "".join(rng.choice("abcdefg é") for _ in range(n))
    passages = [some(rng.randint(390, 600)) for _ in range(4)]
    texts = [*EDGES, *("".join(rng.choice([some(200), rng.choice(passages), rng.choice(passages)[:450]]) for _ in range(4)) for _ in range(40))]
    texts += texts[12:18]
    got = {r.doc_id: r for r in suffix_dedup.digest(suffix_dedup.remove_repeats(docs(spark, texts), small=small, big=big)).collect()}
    check_repeats(texts, got)


def covered(raw, length):
    """For each text, its bytes inside strings of a length that start at another place too."""
    seen = Counter(t[i : i + length] for t in raw for i in range(len(t) - length + 1))
    for t in raw:
        hit = bytearray(len(t))
        for i in range(len(t) - length + 1):
            if seen[t[i : i + length]] > 1:
                hit[i : i + length] = b"\1" * length
        yield hit


def check_repeats(texts, got):
    raw = [(t or "").encode() for t in texts]
    for d, (t, hit, near) in enumerate(zip(raw, covered(raw, 400), covered(raw, 256), strict=True)):
        assert (got[d].n_bytes, got[d].n_removed, got[d].n_repeated) == (len(t), sum(hit), sum(near))
        assert got[d].n_spans == bytes(hit).replace(b"\0", b" ").count(b" \1") + (hit[:1] == b"\1")
        assert got[d].kept_sha256 == hashlib.sha256(bytes(b for b, h in zip(t, hit, strict=True) if not h)).hexdigest()


@pytest.mark.parametrize("big", [20_000, 30])
def test_planted_passages(spark, big):
    """Passages of over 50 words in otherwise unlike texts: the long ones are removed, all are reported, clean texts are left alone."""
    rng = random.Random(21)
    vocabulary = ["".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 9))) for _ in range(3000)]
    planted = [words(rng, n, vocabulary) for n in (52, 55, 60, 75, 90, 120)]
    texts = [words(rng, rng.randint(60, 200), vocabulary) for _ in range(40)]
    texts += [f"{words(rng, 40, vocabulary)}\n{rng.choice(planted)} {words(rng, 30, vocabulary)}" for _ in range(120)]
    got = {r.doc_id: r for r in suffix_dedup.digest(suffix_dedup.remove_repeats(docs(spark, texts), big=big)).collect()}
    check_repeats(texts, got)
    assert all(got[d].n_repeated == 0 for d in range(40))
    assert all(got[d].n_repeated >= 256 for d in range(40, 160))


def test_near_duplicates(spark):
    rng = random.Random(3)
    vocabulary = ["".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 7))) for _ in range(2000)]
    texts = list(EDGES)
    for _ in range(25):
        base = words(rng, rng.randint(30, 200), vocabulary).split()
        for _ in range(rng.randint(1, 6)):
            own = list(base)
            for _ in range(rng.randint(0, max(1, len(own) // 25))):
                own[rng.randrange(len(own))] = rng.choice(vocabulary)
            texts.append(", ".join(own))
    bags = [Counter(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if (w := word_list(t)) else Counter() for t in texts]
    root = list(range(len(texts)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(bags)):
        for j in range(i):
            if bags[i] and bags[j] and sum((bags[i] & bags[j]).values()) >= 0.8 * sum((bags[i] | bags[j]).values()):
                a, b = sorted((find(i), find(j)))
                root[b] = a
    got = {r.doc_id: r for r in minhash.near_duplicates(docs(spark, texts)).collect()}
    assert [got[i].class_id for i in range(len(texts))] == [find(i) for i in range(len(texts))]
    kept = minhash.keep_one(docs(spark, [*texts]).unionByName(docs(spark, texts[:3]))).collect()
    assert sorted(r.doc_id for r in kept) == sorted({find(i) for i in range(len(texts))})


def shingle_bag(text):
    w = word_list(text)
    return Counter(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else Counter()


def brute_links(texts):
    """Linked pairs of different texts, by comparing all."""
    bags = [shingle_bag(t) for t in texts]
    return [(i, j) for j in range(len(bags)) for i in range(j) if 10 * (both := (bags[i] & bags[j]).total()) >= 8 * (bags[i].total() + bags[j].total() - both) > 0]


def changed(rng, base, n, vocabulary):
    own = list(base)
    for at in rng.sample(range(len(own)), n):
        own[at] = rng.choice(vocabulary)
    return own


def test_least_sums(monkeypatch):
    rng = np.random.default_rng(5)
    bags = [(np.unique(rng.integers(0, 60, n)).astype(np.uint64), None) for n in rng.integers(1, 50, 23)]
    bags = [(k, rng.integers(1, 4, len(k))) for k, _ in bags]
    want = [[sum(min(c, d) for k, c in zip(*x, strict=True) for e, d in zip(*y, strict=True) if k == e) for y in bags[9:]] for x in bags[:9]]
    for share, columns, listed in ((1 / 16, 4096, 1 << 22), (0.4, 7, 50), (2, 7, 1)):
        monkeypatch.setattr(minhash, "DENSE_SHARE", share)
        monkeypatch.setattr(minhash, "DENSE_COLUMNS", columns)
        monkeypatch.setattr(minhash, "LISTED", listed)
        assert minhash.least_sums(bags[:9], bags[9:]).tolist() == want


def test_links_of_a_large_group_are_complete(spark, monkeypatch):
    if hasattr(minhash, "BLOCK_NODES"):
        monkeypatch.setattr(minhash, "BLOCK_NODES", 50)
    rng = random.Random(11)
    vocabulary = [f"w{i}" for i in range(3000)]
    base = words(rng, 200, vocabulary).split()
    texts = [*EDGES, *(" ".join(changed(rng, base, rng.randint(0, 3), vocabulary)) for _ in range(160))]
    texts += [" ".join(changed(rng, other, 1, vocabulary)) for other in (words(rng, 90, vocabulary).split() for _ in range(4)) for _ in range(3)]
    texts.append(texts[-1])
    degree = Counter(x for pair in brute_links([t or "" for t in texts]) for x in pair)
    got = {r.doc_id: r.n_links for r in minhash.near_duplicates(docs(spark, texts)).collect()}
    assert max(degree.values()) > 100
    assert [got[i] for i in range(len(texts))] == [degree[i] for i in range(len(texts))]


def test_classes_past_hubs_and_shared_passages(spark, monkeypatch):
    if hasattr(minhash, "BLOCK_NODES"):
        monkeypatch.setattr(minhash, "BLOCK_NODES", 30)
    rng = random.Random(12)
    vocabulary = [f"w{i}" for i in range(3000)]
    texts = []
    # a hub with many variants, and texts that are linked to one variant each but not to the hub
    hub = words(rng, 200, vocabulary).split()
    near = [changed(rng, hub, 1, vocabulary) for _ in range(150)]
    off = [[*x[18:], *words(rng, 18, vocabulary).split()] for x in near[:60]]
    # and chains that go on from these
    texts += [hub, *near, *off, *([*x[16:], *words(rng, 16, vocabulary).split()] for x in off[:20])]
    # texts that share a long passage but are unlike, each with a twin
    passage = words(rng, 140, vocabulary).split()
    for _ in range(40):
        own = [*passage, *words(rng, 50, vocabulary).split()]
        texts += [own, changed(rng, own, 2, vocabulary)]
    texts = [" ".join(t) for t in texts]
    rng.shuffle(texts)
    root = list(range(len(texts)))
    links = brute_links(texts)
    for _ in root:
        before = list(root)
        for i, j in links:
            root[i] = root[j] = min(root[i], root[j])
        if root == before:
            break
    got = {r.doc_id: r.class_id for r in minhash.near_duplicates(docs(spark, texts)).collect()}
    assert 40 <= len(set(root)) < len(texts) / 2
    assert [got[i] for i in range(len(texts))] == root
    assert sorted(r.doc_id for r in minhash.keep_one(docs(spark, texts)).collect()) == sorted(set(root))


def test_signature_estimates_similarity():
    rng = np.random.default_rng(0)
    key = rng.integers(0, 2**63, 600).astype(np.uint64)
    weight = rng.integers(1, 6, 600).astype(float)
    other = np.where(rng.random(600) < 0.3, rng.integers(1, 6, 600), weight).astype(float)
    sig = minhash.dart_signatures(np.repeat([0, 1], 600), np.concatenate([key, key]), np.concatenate([weight, other]), 2, 1024)
    true = np.minimum(weight, other).sum() / np.maximum(weight, other).sum()
    assert abs((sig[0] == sig[1]).mean() - true) < 0.05


def test_fm_index_and_decontamination(spark):
    rng = np.random.default_rng(1)
    text = rng.integers(0, 4, 400)
    text[-1] = 0
    index = decontaminate.FMIndex(text, 3)
    for n in (1, 2, 3, 5):
        phrases = rng.integers(1, 4, (30, n))
        low, high = index.search(phrases)
        for p, a, b in zip(phrases, low, high, strict=True):
            want = [i for i in range(400 - n + 1) if text[i : i + n].tolist() == p.tolist()]
            assert sorted(index.locate(np.arange(a, b)).tolist()) == want
    item = "alpha beta gamma delta one two three four five six seven"
    set_ = decontaminate.PhraseSet([("7", item), ("a", "tiny Item"), ("z", None), ("y", "...")])
    texts = [*EDGES, f"xx {item.upper()}! yy", "a tiny, item and tiny item", item[:40]]
    got = {r.doc_id: r for r in decontaminate.find_leaks(docs(spark, texts), set_).collect()}
    assert [got[i].n_hit for i in range(len(texts))] == [0] * len(EDGES) + [11, 4, 0]
    assert got[len(EDGES)].items == ["7"]
    cut = {r.doc_id: r.text for r in decontaminate.remove_leaks(docs(spark, texts), set_).collect()}
    assert cut[len(EDGES)] == "xx ! yy"
    assert cut[0] is None


def test_benchmark_items_without_id(spark):
    passage, shared = "one two three four five six seven eight nine ten", "red blue green black white pink grey gold brown teal"
    benchmark = spark.createDataFrame([(None, passage), (None, shared), ("s", shared), (None, None), (None, "...")], "item_id string, text string")
    set_ = decontaminate.phrase_sets(benchmark)
    texts = [f"a {passage} b", f"{shared} {passage}", "nothing here"]
    got = {r.doc_id: r for r in decontaminate.find_leaks(docs(spark, texts), set_).collect()}
    assert [(got[i].n_hit, got[i].n_items, got[i].items) for i in range(3)] == [(10, 1, [None]), (20, 2, [None, "s"]), (0, 0, [])]
    verdict = {r.doc_id: (r.contaminated, r.items_sha256) for r in decontaminate.digest(decontaminate.find_leaks(docs(spark, texts), set_)).collect()}
    assert verdict == {0: (True, hashlib.sha256(b"").hexdigest()), 1: (True, hashlib.sha256(b"s").hexdigest()), 2: (False, hashlib.sha256(b"").hexdigest())}
    assert {r.doc_id: r.text for r in decontaminate.remove_leaks(docs(spark, texts), set_).collect()} == {0: "a  b", 2: "nothing here"}


def test_benchmark_in_several_sets(spark):
    """Sets of few words give what one set gives, also where passages of different sets meet in a text."""
    rng = random.Random(31)
    vocabulary = [f"w{i}" for i in range(60)]
    items = [(str(i), words(rng, rng.randint(3, 25), vocabulary)) for i in range(30)]
    benchmark = spark.createDataFrame([*items, (None, items[3][1]), ("x", None)], "item_id string, text string")
    texts = [*EDGES, *(" ".join([words(rng, rng.randint(0, 5), vocabulary), rng.choice(items)[1], rng.choice(items)[1]]) for _ in range(60))]
    texts += texts[-3:]
    one, many = decontaminate.phrase_sets(benchmark), decontaminate.phrase_sets(benchmark, block_words=40)
    assert len(one) == 1
    assert len(many) > 5
    frame = docs(spark, texts)
    assert sorted(map(str, decontaminate.find_leaks(frame, one).collect())) == sorted(map(str, decontaminate.find_leaks(frame, many).collect()))
    assert sorted(map(str, decontaminate.remove_leaks(frame, one).collect())) == sorted(map(str, decontaminate.remove_leaks(frame, many).collect()))


def test_licenses(spark):
    texts = [*EDGES, "All rights  reserved. cc-by CC BY", "Licensed under the Apache License, Version 2.0.", "Permission is hereby granted, free of charge, to any other person obtaining a copy of this software"]
    got = {r.doc_id: r for r in licenses.scan_licenses(docs(spark, texts + texts[-3:-2])).collect()}
    n = len(EDGES)
    assert (got[n].n_base, got[n].first_word, got[n].last_word, got[n].base_labels) == (3, 0, 5, "cc-by,reserved")
    assert got[n + 1].labels == "apache-2.0"
    assert got[n + 2].labels == "mit"
    assert (got[0].n_words, got[0].labels, got[0].score, got[0].first_word) == (0, "", 0.0, None)


def test_pseudonyms(spark):
    key = b"k" * 32
    assert sorted(pseudonyms.permute(i, 1000, key, "t") for i in range(1000)) == list(range(1000))
    text = "Mail a.b1@x.org or a.b1@x.org, call +1 (456) 555-2186, card 4111 1111 1111 1111, 2020-02-29, 10.0.0.1, 999.1.1.1, DE89 3704 0044 0532 0130 00, 123-45-6789, 4111111111111112"
    out, kinds = pseudonyms.pseudonymise(text, key)
    assert sorted(kinds) == sorted(["email", "email", "phone", "card", "date", "ip", "iban", "ssn"])
    assert len(out.split("@")[0]) == len(text.split("@")[0])
    card = next(w for w in out.split("card ")[1:])[:19]
    assert pseudonyms.luhn(card.replace(" ", "")) == 0
    assert "999.1.1.1" in out
    assert "4111111111111112" in out
    mails = [w.strip(",") for w in out.split() if "@" in w]
    assert mails[0] == mails[1] != "a.b1@x.org"
    got = pseudonyms.digest(pseudonyms.hide_private(docs(spark, EDGES), key)).orderBy("doc_id").collect()
    assert [r.text for r in got] == EDGES


def test_language(spark):
    rng = random.Random(4)
    make = lambda letters: words(rng, 60, ["".join(rng.choice(letters) for _ in range(4)) for _ in range(40)])
    rows = [(i, make("abcde" if i % 2 else "stuvw"), "x" if i % 2 else "y") for i in range(60)]
    frame = spark.createDataFrame([*rows, (99, None, "x"), (100, "12 !", None)], "doc_id long, text string, lang string")
    found = {r.doc_id: r["__lang"] for r in language.identify(frame, language.learn(frame)).collect()}
    assert all(found[i] == lang for i, _, lang in rows)
    assert found[99] == found[100] == "und"
    assert language.Profiles({}).compare("abc") == ("und", 0.0)


def test_packing(spark):
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(BPE)
    texts = [*EDGES[1:], "it's DON'T <|endoftext|> a..b, c,. d", "wörter. und, mehr!? 12,5", "İx ΑΣ", "hello " * 9000]
    assert packing.coder(BPE).encode(texts) == [np.array(tokenizer.encode(t, add_special_tokens=False).ids, dtype="<u4").tobytes() for t in texts]
    got = packing.pack(docs(spark, [*EDGES, *texts]), BPE).toPandas()
    sizes = got.groupby("sequence_id").length.sum()
    assert sizes.max() <= 4096
    ordered = got.sort_values(["sequence_id", "offset"])
    assert (ordered.groupby("sequence_id").length.cumsum() - ordered.length == ordered.offset).all()
    assert (got[got.piece < got.groupby("doc_id").piece.transform("max")].length == 4096).all()
    histogram = {int(n): int(c) for n, c in zip(*np.unique(np.random.default_rng(0).integers(1, 1500, 20_000), return_counts=True), strict=True)}
    plan = packing.plan(histogram)
    back = Counter()
    for row, times in plan:
        assert sum(row) <= 4096
        for n in row:
            back[n] += times
    assert back == histogram
    assert sum(t for _, t in plan) <= 1.005 * sum(n * c for n, c in histogram.items()) / 4096 + 1


def test_program_places_the_bulk():
    """On length histograms of few and of many pieces a length the program places most sequences, and never more than best fit needs."""
    rng = np.random.default_rng(6)
    for pieces, spread in ((1000, 1.0), (10_000, 1.0), (60_000, 0.6), (3, 1.0), (0, 1.0)):
        sizes = np.minimum(4096, np.ceil(rng.lognormal(5.8, spread, pieces))).astype(int).tolist()
        histogram = Counter(sizes)
        plan, by_program = packing.planned(histogram)
        total = sum(t for _, t in plan)
        assert sum((Counter({n: t * row.count(n) for n in set(row)}) for row, t in plan), Counter()) == histogram
        assert total <= sum(t for _, t in packing.best_fit(histogram, 4096))
        assert pieces < 1000 or by_program >= 0.75 * total


def best_by_hand(vectors, asks, k):
    """(query_id, rank, vec_id, score) of the sound rows, with Python's integers."""
    import math
    from fractions import Fraction

    sound = [(i, [math.floor(Fraction(v) * 64) for v in x]) for i, x in vectors if i is not None and x is not None and all(v is not None and math.isfinite(v) for v in x)]
    for q_id, q in sound:
        if asks(q_id):
            scores = sorted((-sum(a * b for a, b in zip(q, x, strict=False)), i) for i, x in sound if i != q_id)
            yield from ((q_id, rank, i, max(-(2**63), min(2**63 - 1, -s))) for rank, (s, i) in enumerate(scores[:k], 1))


VECTORS = "vec_id long, embedding array<double>"


def test_topk_is_exact(spark):
    from pyspark.sql import functions as F

    rng = np.random.default_rng(2)
    plain = [(i, x) for i, x in enumerate(np.round(rng.normal(0, 0.4, (400, 8)), 2).tolist())]
    odd = [(0, [1.0, 2.0]), (1, None), (2, [float("nan"), 1.0]), (3, [0.5, 0.5]), (4, [1.0]), (5, []), (6, [float("inf")]), (7, [None, 1.0]), (None, [1.0]), (8, [0.5, 0.5])]
    huge = [(0, [2.0**41, 1.0]), (1, [1.0, 1.0]), (2, [0.5, 0.5]), (3, [2.0**30 + 0.5, 3.0]), (4, [-(2.0**30), 2.0**29]), (5, [1e307, -1e307]), (6, [1e307, 1.0]), (7, [-1.0, 1e-300]), (8, [2.0**30 + 0.25, 3.0]), (9, [5e306, 0.0])]
    for rows, every, k in ((plain, 20, 7), (odd, 1, 5), (huge, 1, 20), (plain[:3], 1, 20), ([], 1, 3)):
        frame = spark.createDataFrame(rows, VECTORS).withColumn("v", F.lit("clash")).withColumn("asks", F.lit(1)).withColumn("score", F.lit(0))
        for limit in (topk.BROADCAST_BYTES, 0):
            got = topk.top_k(frame, F.col("vec_id") % every == 0, k, broadcast_bytes=limit).collect()
            assert sorted((r.query_id, r["rank"], r.vec_id, r.score) for r in got) == sorted(best_by_hand(rows, lambda i, e=every: i % e == 0, k))
    names = spark.createDataFrame([(f"n{i}", x) for i, x in plain[:50]], "vec_id string, embedding array<double>")
    assert topk.top_k(names, F.col("vec_id") == "n7", 3).count() == 3


def test_topk_stops_before_the_ends_of_the_lists(spark):
    """On skewed lists a small part is read; on isotropic ones nearly all, but seldom all."""
    from pyspark.sql import functions as F

    rng = np.random.default_rng(3)
    skewed = (rng.pareto(1.5, (4000, 1)) + 0.1) * np.abs(rng.normal(1, 0.1, (4000, 6)))
    even = rng.normal(0, 1, (4000, 32))
    even /= np.linalg.norm(even, axis=1, keepdims=True)
    for x, most in ((skewed, 0.1), (even, 0.999)):
        rows = [(i, v) for i, v in enumerate(x.tolist())]
        frame = spark.createDataFrame(rows, VECTORS).coalesce(1)
        shares = [r.share for r in topk.shares_read(frame, F.col("vec_id") % 100 == 0, 5).collect()]
        assert len(shares) == 40
        assert np.mean([s <= most for s in shares]) >= 0.8
        got = topk.top_k(frame, F.col("vec_id") % 100 == 0, 5).collect()
        assert sorted((r.query_id, r["rank"], r.vec_id, r.score) for r in got) == sorted(best_by_hand(rows, lambda i: i % 100 == 0, 5))


def test_token_counts(spark):
    from tokenizers import Tokenizer, models, pre_tokenizers

    vocabulary = token_counts.read_vocabulary(PIECES)
    exact = Tokenizer(models.Unigram(vocabulary, 0, False))
    exact.pre_tokenizer = pre_tokenizers.Metaspace(replacement="▁", prepend_scheme="always", split=True)
    texts = [*EDGES[1:], " a  b ", "▁▁x", "<unk> x<unk>y", "\n\na b\n", "😀😀 字字字", "Überraschung in Straßen", "a" * 40]
    got = {r.doc_id: r.n_tokens for r in token_counts.count_tokens(docs(spark, texts), PIECES).collect()}
    assert [got[i] for i in range(len(texts))] == [len(exact.encode(t, add_special_tokens=False).ids) for t in texts]


def test_quality(spark):
    rng = random.Random(5)
    vocabulary = ["".join(rng.choice("abcdefghij") for _ in range(4)) for _ in range(200)]
    rows, marks = [], []
    for i in range(400):
        bad, toxic = i % 4 == 0, i % 5 == 0
        text = words(rng, 40, vocabulary)
        rows.append((i, text.replace(" ", " ### ") if bad else text + (" vile" if toxic else ""), f"h{i % 3}", f"h{i % 3}/p{i % 2}"))
        marks.append((i, int(not bad), int(toxic and not bad)))
    rows.append((1000, None, None, None))
    frame = spark.createDataFrame(rows, "doc_id long, text string, host string, path string")
    labels = spark.createDataFrame(marks, "doc_id long, quality int, toxic int")
    got = {r.doc_id: r for r in quality.classify(frame, labels).collect()}
    assert len(got) == 401
    assert np.mean([(got[i].score >= 0.5) == bool(q) for i, q, _ in marks]) > 0.97
    assert np.mean([(got[i].toxic_score >= 0.5) == bool(t) for i, q, t in marks if q]) > 0.97
    none = quality.classify(frame.limit(5), labels.limit(0)).collect()
    assert {round(r.score, 6) for r in none} == {0.5}


def test_empty_tables(spark):
    empty = docs(spark, ["a"]).limit(0)
    assert minhash.near_duplicates(empty).count() == 0
    assert suffix_dedup.remove_repeats(empty).count() == 0
    assert licenses.scan_licenses(empty).count() == 0
    assert packing.pack(empty, BPE).count() == 0
    assert decontaminate.find_leaks(empty, decontaminate.PhraseSet([])).count() == 0
    assert token_counts.count_tokens(empty, PIECES).count() == 0


def test_pipeline_runs(spark):
    import corpus_pipeline

    got = corpus_pipeline.run(spark, "/root/testdata/sf0.001")
    assert got.columns == ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]
    assert got.groupBy("sequence_id").sum("length").agg({"sum(length)": "max"}).first()[0] <= 4096
