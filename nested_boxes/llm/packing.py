"""Best-fit packing through the configuration linear program over the length histogram.

A configuration is a multiset of lengths that fits one sequence. The program (cover every length's count with as few
configurations as possible) is solved by multiplicative weights: prices on lengths, a knapsack dynamic program that finds
the most valuable configuration among pieces drawn from what is uncovered, prices lowered where it covers. Its solution is
rounded to whole configurations that never exceed the counts; the program is solved again on what is left, and the last pieces
go best-fit into open room. No more sequences are used than best-fit alone would need.
Only the histogram (at most `capacity` lengths) and the configurations reach the driver; the pieces get their ranks inside
their length from counts by partition, and their places from the broadcast plan.

Defined results: null is an empty text, whose only token is the end id; repeated rows are packed each; an empty table gives
no rows; a document longer than the capacity is cut every `capacity` tokens, and only such a document is cut.
"""

from __future__ import annotations

import os
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textcore import as_bytes, cut, pieces, prepare

CACHE_WORDS = 1_000_000
#: Texts whose characters all lie here are split by the rule below; others go to the tokenizer as a whole.
_PLAIN = re.compile("[\t\n\r -~¡-įı-ɏ]*")
_coders: dict[str, WordCoder] = {}


#: A full stop or comma next to another mark, with which it would be one part.
_STUCK = re.compile("[.,](?:(?![\\s0-9a-zÀ-ÖØ-öø-ɏ]|$)|(?<![\\s0-9a-zÀ-ÖØ-öø-ɏ][.,]))")


class _Known(dict):
    """Ids by part; what is asked for and not known is noted."""

    def __init__(self):
        self.missed: list[str] = []

    def __missing__(self, token: str) -> None:
        self.missed.append(token)


class WordCoder:
    """Ids of whole texts for a tokenizer whose merges never cross white space or the parts of its split pattern.

    Parts are encoded once and kept; the tokenizer itself encodes them, so ids are its own.
    """

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        import json

        import regex
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        split = spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"]
        self.specials = tuple(t["content"] for t in spec["added_tokens"])
        self.split = regex.compile(split)
        suffix = spec["model"]["end_of_word_suffix"]  # the last piece of a part, and no other, ends so
        self.ends = np.zeros(self.tokenizer.get_vocab_size(), bool)
        self.ends[[i for piece, i in self.tokenizer.get_vocab(with_added_tokens=False).items() if piece.endswith(suffix)]] = True
        self.known = _Known()

    def _learn(self, tokens: set[str]) -> None:
        known = self.known
        split = {t: [t] if t.isalpha() else self.split.findall(t) for t in tokens}
        fresh = list({p for ps in split.values() for p in ps if p not in known})
        for i in range(0, len(fresh), 5000):
            some = fresh[i : i + 5000]
            coded = self.tokenizer.encode_batch_fast([" ".join(some)], add_special_tokens=False)[0]
            ids = np.array(coded.ids, dtype="<u4")
            at = (np.flatnonzero(self.ends[ids]) * 4 + 4).tolist()
            raw = ids.tobytes()
            known.update(zip(some, [raw[a:b] for a, b in zip([0, *at], at, strict=False)], strict=True))
        for t, ps in split.items():
            if len(ps) != 1:
                known[t] = b"".join([known[p] for p in ps])

    def encode(self, texts: list[str | None]) -> list[bytes]:
        """The ids of each text, as little-endian 32-bit numbers."""
        out = [b""] * len(texts)
        plain: list[tuple[int, list[bytes | None]]] = []
        known = self.known
        if len(known) > CACHE_WORDS:
            known.clear()
        get = known.__getitem__
        for i, text in enumerate(texts):
            if not text:
                continue
            if _PLAIN.fullmatch(text) and not any(s in text for s in self.specials):
                text = text.lower()
                if not _STUCK.search(text):
                    text = text.replace(".", " . ").replace(",", " , ")
                plain.append((i, list(map(get, text.split()))))
            else:
                out[i] = np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, dtype="<u4").tobytes()
        self._learn(set(known.missed))
        missed = iter(known.missed)
        for i, ids in plain:
            at = -1
            for _ in range(ids.count(None)):
                at = ids.index(None, at + 1)
                ids[at] = get(next(missed))
            out[i] = b"".join(ids)
        known.missed.clear()
        return out


def coder(path: str) -> WordCoder:
    if path not in _coders:
        _coders[path] = WordCoder(path)
    return _coders[path]


def cut_documents(docs: DataFrame, path: str, end_id: int = 1, capacity: int = 4096, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32) of every piece."""
    prepare(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        code, end = coder(path), np.array([end_id], dtype="<u4").tobytes()
        for part in pieces(batches, "__text", tidy=False):
            rows: list[tuple[int, int, int, int, int]] = []
            texts = [t.decode() if t else None for t in part.column(1).to_pylist()]
            for d, ids in enumerate(code.encode(texts)):
                ids += end
                for k, a in enumerate(range(0, len(ids), 4 * capacity)):
                    own = ids[a : a + 4 * capacity]
                    rows.append((d, k, a // 4, len(own) // 4, zlib.crc32(own)))
            cols = list(zip(*rows, strict=True))
            yield pa.RecordBatch.from_arrays([part.column(0).take(pa.array(cols[0])), pa.array(cols[1], pa.int32()), *(pa.array(c, pa.int64()) for c in cols[2:])], ["doc_id", "piece", "start", "length", "ids_crc32"])

    kind = docs.schema[doc_id].dataType.simpleString()
    return docs.select(F.col(doc_id).alias("doc_id"), as_bytes(text).alias("__text")).mapInArrow(run, f"doc_id {kind}, piece int, start long, length long, ids_crc32 long")


def fullest(prices: np.ndarray, lengths: np.ndarray, capacity: int) -> list[int]:
    """The most valuable of the given pieces that fit one sequence together (knapsack by dynamic programming)."""
    worth, took = np.zeros(capacity + 1), np.zeros((len(lengths), capacity + 1), bool)
    for i, (n, p) in enumerate(zip(lengths.tolist(), prices.tolist(), strict=True)):
        more = worth[: capacity + 1 - n] + p
        np.greater(more, worth[n:], out=took[i, n:])
        np.maximum(worth[n:], more, out=worth[n:])
    out, room = [], capacity
    for i in range(len(lengths) - 1, -1, -1):
        if took[i, room]:
            out.append(i)
            room -= int(lengths[i])
    return out


def solve(counts: np.ndarray, lengths: np.ndarray, capacity: int, rng: np.random.Generator, pool: int = 40, speed: float = 0.3, share: float = 0.5) -> dict[tuple, float]:
    """Multiplicative weights for the covering program: configurations ((length numbers, times)) and how often, that cover the counts about once.

    A length's price is its size, lowered exponentially as it gets covered. Each pricing problem draws `pool` pieces from what
    is not covered yet, so that mixes follow the histogram; a configuration covers a `share` of its scarcest length at once.
    Ends when 2 % of the volume are uncovered, or after a number of problems set by the lengths and the volume.
    """
    covered, used, volume = np.zeros(len(counts)), {}, float(counts @ lengths)
    for _ in range((4 * len(counts) + int(4 * volume / capacity)) // 32 + 1):
        bare = np.maximum(counts - covered, 0)
        if bare @ lengths <= 0.02 * volume:
            break
        edge = np.cumsum(bare)
        for _ in range(32):  # draws follow what was bare a moment ago
            drawn = np.minimum(np.searchsorted(edge, rng.random(pool) * edge[-1], side="right"), len(counts) - 1)
            prices = lengths[drawn] * np.exp(-speed * covered[drawn] / counts[drawn])
            own, times = np.unique(drawn[fullest(prices, lengths[drawn], capacity)], return_counts=True)
            step = share * max((np.maximum(counts[own] - covered[own], 0) / times).min(), min(1.0, (counts[own] / times).min()))
            covered[own] += step * times
            key = (tuple(own.tolist()), tuple(times.tolist()))
            used[key] = used.get(key, 0.0) + step
    return used


def planned(histogram: dict[int, int], capacity: int = 4096, rounds: int = 6, seed: int = 0) -> tuple[list[tuple[tuple[int, ...], int]], int]:
    """(plan, sequences of it that the program placed): (lengths of a sequence, number of such sequences) that hold the histogram exactly.

    A round solves the program on what is left and rounds it: full configurations first, the most used before others, each as
    often as its rounded number and the counts allow. What is left goes best-fit. The rounds are those with the fewest
    sequences in all, the most rounds if equal.
    """
    left, rng = {n: c for n, c in histogram.items() if c}, np.random.default_rng(seed)
    placed: list[tuple[tuple[int, ...], int]] = []
    rest = best_fit(left, capacity)
    best = (sum(m for _, m in rest), 0, rest)
    for number in range(rounds):
        lengths = np.array(sorted(left), np.int64)
        if not len(lengths):
            break
        counts = np.array([left[n] for n in lengths.tolist()], np.int64)
        columns = []
        for (own, times), x in solve(counts.astype(np.float64), lengths, capacity, rng).items():
            at, many = np.array(own), np.array(times)
            columns.append((capacity - int(lengths[at] @ many), -x, at, many))
        columns.sort(key=lambda c: c[:2])
        before = len(placed)
        for waste, x, at, many in columns:
            if waste > (number == rounds - 1):
                break
            whole = min(max(1, round(-x)), int((counts[at] // many).min()))
            if whole > 0:
                counts[at] -= whole * many
                placed.append((tuple(np.repeat(lengths[at], many).tolist()), whole))
        if len(placed) == before:
            break
        left = {int(n): int(c) for n, c in zip(lengths, counts, strict=True) if c}
        rest = best_fit(left, capacity)
        total = sum(m for _, m in placed) + sum(m for _, m in rest)
        if total <= best[0]:
            best = (total, len(placed), rest)
    own = placed[: best[1]]
    return own + best[2], sum(m for _, m in own)


def plan(histogram: dict[int, int], capacity: int = 4096) -> list[tuple[tuple[int, ...], int]]:
    return planned(histogram, capacity)[0]


def best_fit(histogram: dict[int, int], capacity: int) -> list[tuple[tuple[int, ...], int]]:
    """Best-fit decreasing on counts: equal open sequences are held as one entry with a number."""
    room: dict[int, list[list]] = {}
    have = np.zeros(capacity + 1, bool)
    for n in sorted(histogram, reverse=True):
        count = histogram[n]
        while count:
            fit = np.flatnonzero(have[n:])
            if len(fit):
                r = n + int(fit[0])
                row, many = room[r].pop()
                take = min(many, count)
                if many > take:
                    room[r].append([row, many - take])
                if not room[r]:
                    have[r] = False
                placed, r = [(row + (n,), take)], r - n
            else:
                each = min(capacity // n, count)
                full, rest = divmod(count, each)
                take, r = full * each, capacity - n * each
                placed = [((n,) * each, full)]
            for row, many in placed:
                room.setdefault(r, []).append([row, many])
                have[r] = True
            count -= take
    return [(row, many) for rows in room.values() for row, many in rows]


class Dealer:
    """Places of (length, rank) under a plan."""

    def __init__(self, plan_: list[tuple[tuple[int, ...], int]]):
        taken: dict[int, int] = {}
        rows: list[tuple[int, int, int, int, list[int]]] = []
        sequence = 0
        for row, many in plan_:
            at, offsets = 0, {}
            for n in row:
                offsets.setdefault(n, []).append(at)
                at += n
            for n, own in offsets.items():
                rows.append((n, taken.get(n, 0), sequence, len(own), own))
                taken[n] = taken.get(n, 0) + len(own) * many
            sequence += many
        rows.sort(key=lambda x: x[:2])
        self.key = np.array([(n << 44) + base for n, base, *_ in rows], dtype=np.int64)
        self.base = np.array([r[1] for r in rows], dtype=np.int64)
        self.sequence = np.array([r[2] for r in rows], dtype=np.int64)
        self.times = np.array([r[3] for r in rows], dtype=np.int64)
        self.first = np.concatenate([[0], np.cumsum(self.times)])[:-1].astype(np.int64)
        self.offsets = np.array([o for r in rows for o in r[4]], dtype=np.int64)

    def place(self, length: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = np.searchsorted(self.key, (length << 44) + rank, side="right") - 1
        own = rank - self.base[at]
        return self.sequence[at] + own // self.times[at], self.offsets[self.first[at] + own % self.times[at]]


def pack(docs: DataFrame, path: str, end_id: int = 1, capacity: int = 4096, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32, sequence_id, offset) of every piece."""
    parts = cut(cut_documents(docs, path, end_id, capacity, doc_id, text))
    counts = parts.groupBy(F.spark_partition_id().alias("pid"), "length").agg(F.count("*").alias("n"))
    from pyspark.sql import Window

    before = counts.withColumn("before", F.sum("n").over(Window.partitionBy("length").orderBy("pid").rowsBetween(Window.unboundedPreceding, -1)))
    histogram = {r.length: r.n for r in parts.groupBy("length").agg(F.count("*").alias("n")).collect()}  # at most `capacity` rows
    shared = docs.sparkSession.sparkContext.broadcast(Dealer(plan(histogram, capacity)))

    def number(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rank of each row among the rows of its length in this partition."""
        seen = np.zeros(capacity + 1, np.int64)
        pid = TaskContext.get().partitionId()
        for batch in batches:
            n = batch.column(3).to_numpy()
            order = np.argsort(n, kind="stable")
            own = n[order]
            first = np.maximum.accumulate(np.where(np.concatenate([[True], own[1:] != own[:-1]]), np.arange(len(own)), 0)) if len(own) else own
            rank = np.empty(len(n), np.int64)
            rank[order] = np.arange(len(own)) - first + seen[own]
            np.add.at(seen, n, 1)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(np.full(len(n), pid), pa.int32()), pa.array(rank)], [*batch.schema.names, "pid", "rank"])

    kind = parts.schema["doc_id"].dataType.simpleString()
    fields = f"doc_id {kind}, piece int, start long, length long, ids_crc32 long"
    ranked = parts.mapInArrow(number, f"{fields}, pid int, rank long").join(before.select("pid", "length", F.coalesce("before", F.lit(0)).alias("before")), ["pid", "length"])

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sequence, offset = shared.value.place(batch.column(3).to_numpy(), batch.column(5).to_numpy())
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array(sequence), pa.array(offset)], [*batch.schema.names[:5], "sequence_id", "offset"])

    return ranked.select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("before") + F.col("rank")).alias("rank")).mapInArrow(deal, f"{fields}, sequence_id long, offset long")
