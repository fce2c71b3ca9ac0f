"""License scan by diagonal voting.

All rolling word k-grams of all texts meet the k-grams of license templates in a Spark join (a gram that no template has
would drop out there and is left behind in the scan already). Each meeting is a vote for a template at an offset diagonal
(word in text less word in template); votes are summed by diagonal as sets of template positions, so repeated rows vote
once; neighbouring diagonals of one template are merged (a word left out or put in moves the rest by one) and the merged
span is verified: the share of the template's words inside voted grams must reach `least_cover`.

Defined results: null and empty texts have no words, no labels and score 0; base phrases count at every place, overlaps
included; a base phrase has to be complete, on one diagonal.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textcore import Words, as_bytes, cut, mix, pieces, prepare, text_buffer, word_keys, word_list

LEAST_COVER = 0.75
MERGE_DRIFT = 3

# Base phrases with their labels.
BASE = [
    ("cc by", "cc-by"),
    ("general public license", "gpl"),
    ("all rights reserved", "reserved"),
]

# Customary wordings of public licenses, with labels.
NOTICES = [
    ("licensed under the apache license version 2.0", "apache-2.0"),
    ("you may obtain a copy of the license at http www apache org licenses license 2.0", "apache-2.0"),
    ("released under the mit license", "mit"),
    ("permission is hereby granted free of charge to any person obtaining a copy of this software", "mit"),
    ("redistribution and use in source and binary forms with or without modification are permitted", "bsd"),
    ("licensed under the gnu general public license version 3", "gpl"),
    ("under the terms of the gnu lesser general public license", "lgpl"),
    ("licensed under cc by nc 4.0", "cc-by-nc"),
    ("licensed under cc by sa 4.0", "cc-by-sa"),
    ("licensed under a creative commons attribution 4.0 international license", "cc-by"),
    ("subject to the terms of the mozilla public license", "mpl"),
    ("this is free and unencumbered software released into the public domain", "public-domain"),
]


def _grams(keys: np.ndarray, k: int) -> np.ndarray:
    """Keys of all runs of k words, by the rule of Words.grams."""
    total = np.zeros(max(0, len(keys) - k + 1), np.uint64)
    for j in range(k):
        total = total * np.uint64(0x9E3779B97F4A7C15 | 1) + keys[j : j + len(total)]
    return mix(total) ^ np.uint64(k)


class Templates:
    """Base phrases (2-grams) and notices (3-grams): lengths, labels and gram positions."""

    def __init__(self, base: list[tuple[str, str]] = BASE, notices: list[tuple[str, str]] = NOTICES):
        self.labels, self.sizes, self.gram, self.is_base = [], [], [], []
        self.positions: list[tuple[int, int, int]] = []
        for k, rows in ((2, base), (3, notices)):
            for phrase, label in rows:
                keys = word_keys(word_list(phrase))
                for p, g in enumerate(_grams(keys, k).view(np.int64).tolist()):
                    self.positions.append((g, len(self.labels), p))
                self.labels.append(label)
                self.sizes.append(len(keys))
                self.gram.append(k)
                self.is_base.append(k == 2)
        self.known = np.unique(np.array([g for g, _, _ in self.positions], np.int64).view(np.uint64))


def conclude(templates: Templates, votes: list[dict], least_cover: float = LEAST_COVER) -> tuple[int, int | None, int | None, list[str], list[str], float]:
    """(n_base, first_word, last_word, base labels, all labels, score) from the votes of one text."""
    places, base, labels, score = [], set(), set(), 0.0
    by_template: dict[int, list[tuple[int, list[int]]]] = {}
    for v in votes:
        by_template.setdefault(v["template"], []).append((v["diagonal"], v["positions"]))
    for t, rows in by_template.items():
        size, k = templates.sizes[t], templates.gram[t]
        if templates.is_base[t]:
            for diagonal, positions in rows:
                if len(positions) == size - k + 1:
                    places.append(diagonal)
                    base.add(templates.labels[t])
                    score = 1.0
            continue
        rows.sort()
        i = 0
        while i < len(rows):
            j, words = i, set()
            while j < len(rows) and rows[j][0] - rows[i][0] <= MERGE_DRIFT:
                words.update(p + s for p in rows[j][1] for s in range(k))
                j += 1
            cover = len(words) / size
            if cover >= least_cover:
                labels.add(templates.labels[t])
                score = max(score, cover)
            i = j
    return len(places), min(places, default=None), max(places, default=None), sorted(base), sorted(base | labels), score


def scan_licenses(docs: DataFrame, templates: Templates | None = None, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score) of every row."""
    spark = docs.sparkSession
    prepare(spark)
    templates = templates or Templates()

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = templates.known
        for part in pieces(batches, "__t"):
            words = Words(*text_buffer(part.column(1)))
            rows_at, rows_gram = [], []
            for k in (2, 3):
                first, key = words.grams(k)
                key = key ^ np.uint64(k)
                place = np.minimum(np.searchsorted(known, key), len(known) - 1)
                hit = known[place] == key
                rows_at.append(first[hit])
                rows_gram.append(key[hit].view(np.int64))
            at, gram = np.concatenate(rows_at), np.concatenate(rows_gram)
            order = np.argsort(at, kind="stable")
            at, gram = at[order], gram[order]
            doc = np.searchsorted(words.at, at, side="right") - 1
            cuts = np.searchsorted(at, words.at)
            hits = pa.ListArray.from_arrays(pa.array(cuts, pa.int32()), pa.StructArray.from_arrays([pa.array(at - words.at[doc], pa.int64()), pa.array(gram, pa.int64())], ["at", "gram"]))
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(2), pa.array(np.diff(words.at), pa.int64()), hits], ["doc_id", "__h", "n_words", "hits"])

    kind = docs.schema[doc_id].dataType.simpleString()
    rows = cut(docs.select(F.col(doc_id).alias("doc_id"), as_bytes(text).alias("__t"), F.xxhash64(doc_id, text).alias("__h")).mapInArrow(read, f"doc_id {kind}, __h long, n_words long, hits array<struct<at:long,gram:long>>"))
    positions = F.broadcast(spark.createDataFrame(templates.positions, "gram long, template int, position int"))  # a fixed table
    votes = rows.select("__h", F.explode("hits").alias("hit")).select("__h", "hit.*").join(positions, "gram")
    diagonals = votes.groupBy("__h", "template", (F.col("at") - F.col("position")).alias("diagonal")).agg(F.collect_set("position").alias("positions"))
    of_text = diagonals.groupBy("__h").agg(F.collect_list(F.struct("template", "diagonal", "positions")).alias("votes"))

    def end(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [conclude(templates, v or []) for v in batch.column(2).to_pylist()]
            cols = list(zip(*found, strict=True)) if found else [[]] * 6
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *(pa.array(c, pa.int64()) for c in cols[:3]), *(pa.array([",".join(x) for x in c], pa.string()) for c in cols[3:5]), pa.array(cols[5], pa.float64())], ["doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score"])

    return rows.select("doc_id", "__h", "n_words").join(of_text.hint("merge"), "__h", "left").select("doc_id", "n_words", "votes").mapInArrow(end, f"doc_id {kind}, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double")
