"""Token counts of a unigram tokenizer, by count-only Viterbi.

An Aho-Corasick automaton over the vocabulary enumerates every piece that ends at each character; dynamic programming
keeps the best score and, with it, the number of pieces of that segmentation, never the segmentation. Ties follow the unigram
tokenizer exactly: a later candidate must be strictly better, candidates come by ascending start; a character without a
piece of its own is unknown at the least score less 10; neighbouring unknowns are one piece. Words (white space turned into the
word mark, every mark beginning a new word) are segmented once and kept.

The vocabulary is the piece file's, scored by its integers, so sums are exact whatever their order.

Defined results: null and empty texts have 0 tokens; repeated rows are counted each.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textcore import pieces, prepare

MARK = "▁"
UNKNOWN_PENALTY = 10.0
CACHE_WORDS = 400_000

_counters: dict[str, UnigramCounter] = {}


def read_vocabulary(path: str) -> list[tuple[str, float]]:
    """The unknown piece, then the file's ordinary pieces with their scores."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    ordinary = [i for i in range(model.get_piece_size()) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i) or model.is_unused(i))]
    return [("<unk>", 0.0), *((model.id_to_piece(i), float(round(model.get_score(i)))) for i in ordinary)]


class UnigramCounter:
    def __init__(self, vocabulary: list[tuple[str, float]]):
        import ahocorasick

        self.automaton = ahocorasick.Automaton()
        for n, (piece, score) in enumerate(vocabulary):
            self.automaton.add_word(piece, (len(piece), score, n == 0))
        self.automaton.make_automaton()
        self.unknown = min(s for _, s in vocabulary) - UNKNOWN_PENALTY
        self.known: dict[str, int] = {}

    def count(self, word: str) -> int:
        """Pieces of the best segmentation of one marked word."""
        n = len(word)
        best, pieces_, unknown = [0.0] * (n + 1), [0] * (n + 1), [False] * (n + 1)
        matches = self.automaton.iter(word)  # by end, the longest first
        end, match = next(matches, (n, None))
        for here in range(1, n + 1):
            top, times, is_unknown, single = float("-inf"), 0, False, False
            while end == here - 1:
                size, score, special = match
                start = here - size
                value = best[start] + score
                if value > top:
                    top, is_unknown = value, special
                    times = pieces_[start] + (0 if special and unknown[start] else 1)
                if size == 1:
                    single = True
                end, match = next(matches, (n, None))
            if not single:
                value = best[here - 1] + self.unknown
                if value > top:
                    top, is_unknown, times = value, True, pieces_[here - 1] + (0 if unknown[here - 1] else 1)
            best[here], pieces_[here], unknown[here] = top, times, is_unknown
        return pieces_[n]

    def total(self, text: str | None) -> int:
        if not text:
            return 0
        words = text.replace(MARK, " ").split(" ")
        if words[0] == "":  # a leading mark is not doubled
            words = words[1:]
        known = self.known
        out = 0
        for w in words:
            n = known.get(w)
            if n is None:
                if len(known) > CACHE_WORDS:
                    known.clear()
                n = known[w] = self.count(MARK + w)
            out += n
        return out


def counter(path: str) -> UnigramCounter:
    if path not in _counters:
        _counters[path] = UnigramCounter(read_vocabulary(path))
    return _counters[path]


def count_tokens(docs: DataFrame, path: str, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, n_chars, n_tokens) of every row."""
    prepare(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = counter(path)
        for part in pieces(batches, "__t", tidy=False):
            texts = part.column(1).to_pylist()
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(t or "") for t in texts], pa.int64()), pa.array([own.total(t) for t in texts], pa.int64())], ["doc_id", "n_chars", "n_tokens"])

    kind = docs.schema[doc_id].dataType.simpleString()
    return docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("__t")).mapInArrow(run, f"doc_id {kind}, n_chars long, n_tokens long")
