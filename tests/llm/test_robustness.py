"""Every operator and stage on nulls, empty and very long texts, ties, repeated rows, empty tables, other id types and clashing column names."""

import datetime
import re
from collections import Counter

import numpy as np
from nested_boxes import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from nested_boxes.llm import decontaminate, language, licenses, minhash, packing, pseudonyms, quality, suffix_dedup, token_counts
from nested_boxes.llm.textcore import word_list

BPE = _tokenizer_assets.path("word_bpe_49k.json")
PIECES = _tokenizer_assets.path("piece_bpe_32k.model")
KEY = b"k" * 32
PHRASES = [("7", "alpha beta gamma delta one two three four five six seven"), (None, "tiny item")]
LONG = "lorem ipsum dolor sit amet " * 60_000  # 1.6 MB
TEXTS = [None, "", " \n", "!!!", "a", "plain words here", "plain words here", "mail bob.smith@mail.example.org now", "cc by", PHRASES[0][1], LONG]
CLASHES = ["__d", "__h", "__t", "__k", "__g", "__kept", "__n", "__row", "__lang", "__score", "__kinds", "kinds", "score", "predicted", "node", "n", "salt", "ah", "lo", "hi", "key", "length", "pid", "rank", "a.b", "hits", "evidence"]

OPERATORS = {
    "minhash": lambda d: minhash.near_duplicates(d),
    "licenses": lambda d: licenses.scan_licenses(d),
    "pseudonyms": lambda d: pseudonyms.digest(pseudonyms.hide_private(d, KEY)),
    "language": lambda d: language.identify(d, language.learn(d.withColumn("lang", F.lit("x")))).select("doc_id", F.col("__lang").alias("found"), F.col("__score").alias("cosine")),
    "suffix_dedup": lambda d: suffix_dedup.digest(suffix_dedup.remove_repeats(d)),
    "packing": lambda d: packing.pack(d, BPE).groupBy("doc_id").agg(F.sum("length").alias("tokens"), F.count("*").alias("n_pieces")),
    "decontaminate": lambda d: decontaminate.digest(decontaminate.find_leaks(d, decontaminate.PhraseSet(PHRASES))),
    "token_counts": lambda d: token_counts.count_tokens(d, PIECES),
    "quality": lambda d: quality.classify(d.withColumn("host", F.lit("h")).withColumn("path", F.lit("h/p")), d.sparkSession.createDataFrame([(1, 1, 0)], "doc_id long, quality int, toxic int").withColumn("doc_id", F.col("doc_id").cast(d.schema["doc_id"].dataType))),
}
KEEPERS = {
    "minhash": lambda d: minhash.keep_one(d),
    "language": lambda d: corpus_pipeline.known_language(d.sparkSession, d, "/root/testdata/sf0.001"),
    "decontaminate": lambda d: corpus_pipeline.without_benchmark(d.sparkSession, d, "/root/testdata/sf0.001"),
    "private_data": lambda d: corpus_pipeline.private_data(d.sparkSession, d, "/root/testdata/sf0.001"),
}


def docs(spark, texts):
    return spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")


def clashing(frame):
    return frame.withColumns({c: F.concat(F.lit(c), F.col("doc_id").cast("string")) for c in CLASHES})


def rows(frame):
    return sorted((tuple(str(v) for v in r) for r in frame.select(*sorted(frame.columns)).collect()), key=str)


@pytest.mark.parametrize("name", OPERATORS)
def test_operator(spark, name):
    run, plain = OPERATORS[name], docs(spark, TEXTS)
    want = rows(run(plain))
    assert len({r.doc_id for r in run(plain).select("doc_id").collect()}) == len(TEXTS)
    assert rows(run(clashing(plain))) == want  # other columns have no say
    empty = run(plain.limit(0))
    assert empty.count() == 0
    assert empty.columns == run(plain).columns
    ids = run(plain.withColumn("doc_id", F.format_string("d%02d", "doc_id"))).select("doc_id").collect()
    assert {r.doc_id for r in ids} == {f"d{i:02d}" for i in range(len(TEXTS))}
    twice = run(plain.unionByName(plain).unionByName(plain.withColumn("doc_id", F.lit(None).cast("long"))))
    assert twice.select("doc_id").where("doc_id IS NULL").count() >= 1
    if name != "packing":
        assert twice.count() == 3 * len(TEXTS)


@pytest.mark.parametrize("name", KEEPERS)
def test_stage_keeps_columns(spark, name):
    plain = docs(spark, TEXTS).withColumn("lang", F.lit("en")).withColumn("source", F.lit("s")).withColumn("n_chars", F.length("text").cast("long"))
    run, extra = KEEPERS[name], clashing(plain)
    got = run(extra)
    assert got.columns == extra.columns
    assert got.schema.simpleString() == extra.schema.simpleString()
    kept = {r.doc_id: r for r in got.collect()}
    assert sorted(kept) == sorted(r.doc_id for r in run(plain).collect())
    assert all(r["a.b"] == f"a.b{i}" and r["__h"] == f"__h{i}" for i, r in kept.items())
    assert 5 in kept
    assert run(extra.limit(0)).count() == 0


def test_defined_results_of_edge_texts(spark):
    plain = docs(spark, TEXTS)
    classes = {r.doc_id: (r.class_id, r.class_size, r.n_links) for r in minhash.near_duplicates(plain).collect()}
    assert [classes[i] for i in range(7)] == [(0, 1, 0), (1, 1, 0), (2, 1, 0), (3, 1, 0), (4, 1, 0), (5, 2, 1), (5, 2, 1)]
    found = {r.doc_id: r for r in OPERATORS["language"](plain).collect()}
    assert [found[i].found for i in range(4)] == ["und"] * 4
    packed = {r.doc_id: r for r in OPERATORS["packing"](plain).collect()}
    assert [packed[i].tokens for i in (0, 1)] == [1, 1]
    assert packed[10].n_pieces == -(-packed[10].tokens // 4096) > 50
    repeats = {r.doc_id: r for r in OPERATORS["suffix_dedup"](plain).collect()}
    assert (repeats[0].n_bytes, repeats[10].n_removed) == (0, len(LONG))
    counts = {r.doc_id: r for r in OPERATORS["token_counts"](plain).collect()}
    assert (counts[0].n_tokens, counts[1].n_tokens, counts[10].n_chars) == (0, 0, len(LONG))
    assert {r.doc_id for r in OPERATORS["decontaminate"](plain).where("contaminated").collect()} == {9}


def test_license_base_columns_against_brute_force(spark):
    import random

    rng = random.Random(8)
    alphabet = ["cc", "by", "CC-BY", "General", "public", "license", "all", "rights", "Reserved", "x", "é", "reserved."]
    texts = [None, "", *(rng.choice([" ", ", ", "\n"]).join(rng.choice(alphabet) for _ in range(rng.randint(1, 60))) for _ in range(300))]
    phrases = {("cc", "by"): "cc-by", ("general", "public", "license"): "gpl", ("all", "rights", "reserved"): "reserved"}
    got = {r.doc_id: r for r in licenses.scan_licenses(docs(spark, texts)).collect()}
    for i, t in enumerate(texts):
        w = re.findall("[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or ""))
        places = [(a, label) for a in range(len(w)) for phrase, label in phrases.items() if tuple(w[a : a + len(phrase)]) == phrase]
        starts = [a for a, _ in places]
        base = sorted({x for _, x in places})
        assert (got[i].n_words, got[i].n_base, got[i].first_word, got[i].last_word, got[i].base_labels) == (len(w), len(places), min(starts, default=None), max(starts, default=None), ",".join(base))
        assert set(base) <= set(got[i].labels.split(",")) | {""}
        assert got[i].labels == ",".join(sorted(set(got[i].labels.split(",")) - {""}))
        assert 0 <= got[i].score <= 1
        assert (got[i].score == 1.0) or not base


def test_license_notices_with_changes(spark):
    """A notice is found with a few words changed, dropped or put in, and not from a third of its words."""
    for phrase, label in licenses.NOTICES:
        w = phrase.split()
        texts = [phrase, f"so {phrase.upper()} there", " ".join(w[: max(1, len(w) // 4)])]
        if len(w) >= 20:
            texts.append(" ".join([*w[:7], "our", *w[7:]]))
        got = {r.doc_id: r.labels.split(",") for r in licenses.scan_licenses(docs(spark, texts)).collect()}
        assert all(label in got[i] for i in (0, 1, *range(3, len(texts)))), (label, got)
        assert len(w) < 12 or label not in got[2]


def test_pseudonyms_against_brute_force(spark):
    """Of planted values every one changes, keeps its format and check digits, and equal ones stay equal, different ones different."""
    import random

    rng = random.Random(9)
    digits = lambda n: "".join(rng.choice("0123456789") for _ in range(n))

    def card():
        body = "4" + digits(14)
        return body + str(next(c for c in range(10) if pseudonyms.luhn(body + str(c)) == 0))

    def day():
        return (datetime.date(1950, 1, 1) + datetime.timedelta(days=rng.randrange(20_000))).isoformat()

    makers = {"card": card, "date": day, "ssn": lambda: f"{rng.randint(100, 600)}-{rng.randint(10, 99)}-{rng.randint(1000, 9999)}", "ip": lambda: ".".join(str(rng.randint(0, 255)) for _ in range(4)), "phone": lambda: f"({digits(3)}) {digits(3)}-{digits(4)}", "email": lambda: f"{'x' * rng.choice([3, 90])}{digits(4)}@mail{digits(2)}.example.org"}
    values = [(kind, make()) for kind, make in makers.items() for _ in range(60)]
    values += values[:30]
    texts = [f"see {v}, please" for _, v in values]
    hidden = {r.doc_id: r for r in pseudonyms.digest(pseudonyms.hide_private(docs(spark, texts), KEY)).collect()}
    pairs = {}
    for i, (kind, v) in enumerate(values):
        new = hidden[i].text.removeprefix("see ").removesuffix(", please")
        assert hidden[i].kinds == kind
        assert re.sub("[0-9]", "9", re.sub("[a-z]", "a", new)) == re.sub("[0-9]", "9", re.sub("[a-z]", "a", v)) or kind == "ip"
        assert pairs.setdefault((kind, v), new) == new
        if kind == "card":
            assert pseudonyms.luhn(new) == 0
        if kind == "date":
            datetime.date.fromisoformat(new)
        if kind == "ip":
            assert all(int(x) <= 255 for x in new.split("."))
    assert len(set(pairs.values())) == len(pairs)
    assert sum(new == v for (_, v), new in pairs.items()) <= 2
    clean = ["the year 2024 saw 1234567 items", "see 2021-02-30 and 4111111111111112", "version 1.2.3", None, ""]
    assert [r.text for r in pseudonyms.hide_private(docs(spark, clean), KEY).orderBy("doc_id").collect()] == clean


def test_language_against_brute_force_and_held_out(spark):
    """Scores equal cosines of vectors built one trigram at a time; the held-out fold of the given table is told apart; held-out labels have no say."""
    import zlib

    frame = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", "lang")
    train = frame.where(~language.held_out())
    assert {r.doc_id for r in frame.where(language.held_out()).collect()} == {r.doc_id for r in frame.collect() if zlib.crc32(str(r.doc_id).encode()) % 5 == 0}
    profiles = language.learn(train)
    assert profiles.languages == sorted({r.lang for r in train.select("lang").distinct().collect()} - {None})
    given = {r.doc_id: r for r in frame.collect()}
    found = {r.doc_id: r for r in language.identify(frame, profiles).collect()}
    vectors, by_hand = language.gram_vectors(), {}
    for r in train.where("lang IS NOT NULL AND text IS NOT NULL").collect():
        times = Counter(language.trigrams(r.text).tolist())
        own = by_hand.setdefault(r.lang, np.zeros(language.DIMENSIONS))
        own += np.array(list(times.values()), float) @ vectors[list(times)].astype(float) if times else 0
    names = sorted(by_hand)
    prototypes = np.stack([by_hand[x] / np.linalg.norm(by_hand[x]) for x in names])
    mean = prototypes.mean(axis=0) * 0.8
    prototypes -= mean
    for d in sorted(found)[::25]:
        grams = language.trigrams(given[d].text or "")
        if len(grams):
            v = sum(vectors[g].astype(float) for g in grams.tolist())
            v = v / np.linalg.norm(v) - mean
            scores = prototypes @ v / np.linalg.norm(prototypes, axis=1) / np.linalg.norm(v)
            assert found[d]["__lang"] == names[int(scores.argmax())]
            assert abs(found[d]["__score"] - scores.max()) < 1e-4
    judged = [(found[d]["__lang"], r.lang) for d, r in given.items() if zlib.crc32(str(d).encode()) % 5 == 0 and r.lang and re.search("[^\\W\\d_]", r.text or "")]
    assert len(judged) > 100
    assert np.mean([a == b for a, b in judged]) >= 0.95


def test_quality_on_held_out_labels(spark):
    """Area under the curve on labels that had no part in training, and posteriors against sums by hand."""
    documents = spark.read.parquet("/root/testdata/sf0.1/documents.parquet").select("doc_id", "text", F.col("source").alias("host"), F.concat_ws("/", "source", "lang").alias("path"))
    labels = spark.read.parquet("/root/testdata/sf0.1/labels.parquet")
    given = {r.doc_id: r for r in labels.collect()}
    found = {r.doc_id: r for r in quality.classify(documents, labels.where("doc_id % 5 <> 0")).collect()}

    def area(score, truth):
        yes, no = [found[d][score] for d, r in given.items() if d % 5 == 0 and r[truth] == 1], [found[d][score] for d, r in given.items() if d % 5 == 0 and r[truth] == 0]
        return np.mean([(a > b) + 0.5 * (a == b) for a in yes for b in no])

    assert area("score", "quality") >= 0.9
    assert area("toxic_score", "toxic") >= 0.9
    site = {r.doc_id: (r.host, r.path) for r in documents.collect()}
    trained = [(site[d], r.quality) for d, r in given.items() if d % 5 and d in site and r.quality is not None]
    rate = {h: np.mean([q for (x, _), q in trained if x == h]) for h in {x for (x, _), _ in trained}}
    whole = np.mean([q for _, q in trained])
    for d in list(found)[:200]:
        h = site[d][0]
        if h in rate:  # a posterior lies between the host's own rate and the global one
            low, high = sorted((rate[h], whole))
            assert low - 0.02 <= found[d].host_rate <= high + 0.02


def test_topk_empty(spark):
    from nested_boxes.llm import topk

    none = spark.createDataFrame([], "vec_id long, embedding array<double>")
    assert topk.top_k(none, F.col("vec_id") % 20 == 0).columns == ["query_id", "rank", "vec_id", "score"]
    assert topk.top_k(none, F.col("vec_id") % 20 == 0).count() == 0
