"""Language identification with hyperdimensional profiles.

Every letter owns a random +-1 vector; a trigram's vector is the product of its letters' vectors, the first permuted (rolled)
twice and the second once; a text's vector is the sum over its trigrams, and a language's prototype is the bundle (sum) over its
training texts, which by linearity is its trigram counts times the trigram vectors. Texts are compared by cosine, after the
mean prototype direction shared by all languages is weighed down in both (`common`).

Trigrams run over lower-cased letters with one gap symbol for any run of other characters. Training counts are
summed by language and trigram over all training texts; the driver gets one language's counts at a time (at most N_GRAMS
numbers) and keeps a vector of DIMENSIONS for each.

Defined results: null or letter-free texts are `und` with score 0; a language needs a non-null label in training; equal
cosines go to the label first in order; an untrained model calls everything `und`; a null id counts as empty
text in `held_out`; repeated rows are treated alike; other columns are returned as they are, but for those named like results.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StringType, StructField, StructType

from .textcore import named, pieces, prepare, unpacked, with_rest

SYMBOLS = 40  # the gap, a-z, and 13 classes of other letters
N_GRAMS = SYMBOLS**3
DIMENSIONS = 512
SEED = 20
#: Languages that a task counts at once before it hands its counts on.
HELD_LANGUAGES = 64

_cache: dict[str, np.ndarray] = {}


def symbol_table() -> np.ndarray:
    """Symbol of every character of the basic plane."""
    if "symbols" not in _cache:
        table = np.zeros(65536, np.uint8)
        for c in range(65536):
            if chr(c).isalpha():
                table[c] = c - 96 if 97 <= c <= 122 else 27 + c % 13
        _cache["symbols"] = table
    return _cache["symbols"]


def gram_vectors() -> np.ndarray:
    """N_GRAMS x DIMENSIONS of +-1."""
    if "grams" not in _cache:
        letters = np.random.default_rng(SEED).choice(np.array([-1, 1], np.int8), (SYMBOLS, DIMENSIONS))
        first, second = np.roll(letters, 2, axis=1), np.roll(letters, 1, axis=1)
        _cache["grams"] = (first[:, None, None, :] * second[None, :, None, :] * letters[None, None, :, :]).reshape(N_GRAMS, DIMENSIONS)
    return _cache["grams"]


def trigrams(text: str) -> np.ndarray:
    """Trigram numbers of one text."""
    codes = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    table = symbol_table()
    if len(codes) and codes.max() > 65535:
        symbols = table[np.minimum(codes, 65535)]
        for i in np.flatnonzero(codes > 65535).tolist():
            symbols[i] = 27 + int(codes[i]) % 13 if chr(int(codes[i])).isalpha() else 0
    else:
        symbols = table[codes]
    symbols = np.concatenate([[0], symbols, [0]])
    gap = symbols == 0
    symbols = symbols[~(gap & np.concatenate([[False], gap[:-1]]))].astype(np.int64)
    if len(symbols) < 3:
        return np.zeros(0, np.int64)
    return (symbols[:-2] * SYMBOLS + symbols[1:-1]) * SYMBOLS + symbols[2:]


class Profiles:
    """Prototypes by language."""

    def __init__(self, counts: Iterable[tuple[str, np.ndarray]], common: float = 0.8):
        own: dict[str, np.ndarray] = {}
        for language, times in counts:  # one language's counts at a time
            kinds = np.flatnonzero(times)
            vector = np.zeros(DIMENSIONS)
            for i in range(0, len(kinds), 4000):
                vector += times[kinds[i : i + 4000]] @ gram_vectors()[kinds[i : i + 4000]].astype(np.float64)
            own[language] = vector / max(1e-300, float(np.linalg.norm(vector)))
        self.languages = sorted(own)
        if not self.languages:
            return
        vectors = np.stack([own[x] for x in self.languages])
        self.mean = vectors.mean(axis=0) * common
        vectors -= self.mean
        self.prototypes = vectors / np.maximum(1e-300, np.linalg.norm(vectors, axis=1, keepdims=True))

    def compare(self, text: str | None) -> tuple[str, float]:
        grams = trigrams(text) if text and self.languages else ()
        if not len(grams):
            return "und", 0.0
        times = np.bincount(grams)
        kinds = np.flatnonzero(times)
        vector = times[kinds].astype(np.float32) @ gram_vectors()[kinds].astype(np.float32)
        vector = vector / max(1e-30, float(np.linalg.norm(vector))) - self.mean
        scores = self.prototypes @ vector / max(1e-30, float(np.linalg.norm(vector)))
        best = int(np.round(scores, 12).argmax())
        return self.languages[best], float(scores[best])


def held_out(doc_id: str = "doc_id") -> Column:
    return F.crc32(F.coalesce(named(doc_id).cast("string"), F.lit("")).cast("binary")) % 5 == 0


def learn(docs: DataFrame, lang: str = "lang", text: str = "text") -> Profiles:
    """Profiles from all rows with a label and a text."""
    prepare(docs.sparkSession)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}

        def counted() -> Iterator[pa.RecordBatch]:
            for language, own in sums.items():
                kinds = np.flatnonzero(own)
                yield pa.RecordBatch.from_arrays([pa.array([language] * len(kinds), pa.string()), pa.array(kinds, pa.int32()), pa.array(own[kinds])], ["lang", "gram", "n"])
            sums.clear()

        for part in pieces(batches, "__t"):
            for language, t in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                if language not in sums:
                    if len(sums) >= HELD_LANGUAGES:
                        yield from counted()
                    sums[language] = np.zeros(N_GRAMS, np.int64)
                sums[language] += np.bincount(trigrams(t), minlength=N_GRAMS)
        yield from counted()

    rows = docs.where(named(lang).isNotNull() & named(text).isNotNull()).select(named(lang).alias("__l"), named(text).alias("__t")).mapInArrow(count, "lang string, gram int, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    by_language = rows.groupBy("lang").agg(F.collect_list("gram").alias("grams"), F.collect_list("n").alias("times"))  # at most N_GRAMS a language

    def dense() -> Iterator[tuple[str, np.ndarray]]:
        for r in by_language.toLocalIterator():
            own = np.zeros(N_GRAMS, np.int64)
            own[np.array(r.grams, np.int64)] = r.times
            yield r.lang, own

    return Profiles(dense())


def identify(docs: DataFrame, profiles: Profiles, text: str = "text", names: tuple[str, str] = ("__lang", "__score")) -> DataFrame:
    """All columns, plus language and score under the names given (columns that have those names already are replaced)."""
    prepare(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(profiles)
    both = with_rest(docs, text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in pieces(batches, "text"):
            found = [shared.value.compare(t) for t in part.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([*part.columns, pa.array([f[0] for f in found], pa.string()), pa.array([f[1] for f in found], pa.float64())], ["text", "rest", "lang", "score"])

    found = both.mapInArrow(run, StructType([*both.schema.fields, StructField("lang", StringType()), StructField("score", DoubleType())]))
    lower = {n.lower() for n in names}
    return found.select(*(c for c, name in zip(unpacked(docs, text), docs.columns, strict=True) if name.lower() not in lower), F.col("lang").alias(names[0]), F.col("score").alias(names[1]))
