"""Benchmark decontamination with an FM-index per shard of training text.

Each shard (a bounded slice of texts) is reduced to segments: runs of words that the test phrases use, long enough
to hold a phrase; other words can't be part of an occurrence. The segments are one multi-string text: a
Burrows-Wheeler transform in a wavelet matrix, sampled suffix positions, batch backward search of all phrases,
location by walking back to a sample, and removal spans merged from all occurrences.

Defined results: null, empty or word-free texts have no words and no hits; word-free items have no windows; repeated
rows are judged one by one; an item counts once for a document however often it occurs; equal windows of several items
count for each of them. Items without an id are searched like others; all of them are one item (null, first in items)
that counts in n_items and gives no name to items_sha256. The phrase set must fit `max_windows` (checked), as every task holds it.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textcore import Words, as_bytes, named, pieces, prepare, text_buffer, unpacked, with_rest, word_keys, word_list

SAMPLE_EVERY = 16
SHARD_BYTES = 1 << 20


def sort_segments(text: np.ndarray, n_symbols: int) -> np.ndarray:
    """Suffix order of the non-zero positions and the zeros of `text`; zeros end segments and are ordered by position, so equal suffixes of segments are too."""
    n = len(text)
    if n == 0:
        return np.zeros(0, np.int64)
    bits = max(1, int(n_symbols).bit_length())
    width = max(1, 62 // bits)
    key, alive = np.zeros(n, np.int64), np.ones(n, bool)
    padded = np.concatenate([text.astype(np.int64), np.zeros(width, np.int64)])
    for j in range(width):
        here = np.where(alive, padded[j : j + n], 0)
        alive &= here > 0
        key = (key << bits) | here
    order = np.argsort(key, kind="stable")
    rank = np.empty(n + 1, np.int64)
    rank[n] = -1
    head = np.concatenate([[True], key[order][1:] != key[order][:-1]])
    final = ~alive[order]  # its end lies inside the key: position decides, and the sort is stable
    first = np.maximum.accumulate(np.where(head, np.arange(n), 0))
    rank[order] = np.where(final, np.arange(n), first)
    size = np.bincount(np.cumsum(head) - 1)[np.cumsum(head) - 1]
    open_rows = np.flatnonzero(~final & (size > 1))
    step = width
    while len(open_rows):
        where = order[open_rows]
        pair = rank[where] * (n + 1) + rank[np.minimum(where + step, n)] + 1
        by = np.argsort(pair, kind="stable")
        where, pair = where[by], pair[by]
        order[open_rows] = where
        new = np.concatenate([[True], pair[1:] != pair[:-1]])
        group = np.cumsum(new) - 1
        rank[where] = open_rows[np.maximum.accumulate(np.where(new, np.arange(len(where)), 0))]
        open_rows = open_rows[np.bincount(group)[group] > 1]
        step *= 2
    return order


class WaveletMatrix:
    """Ranks and access for a sequence of small integers, for arrays of arguments at once."""

    def __init__(self, values: np.ndarray, n_symbols: int):
        self.bits = max(1, int(n_symbols).bit_length())
        self.ones, self.zeros = [], []
        for b in range(self.bits - 1, -1, -1):
            bit = (values >> b) & 1
            self.ones.append(np.concatenate([[0], np.cumsum(bit)]))
            self.zeros.append(len(values) - int(self.ones[-1][-1]))
            values = np.concatenate([values[bit == 0], values[bit == 1]])

    def rank(self, symbol: np.ndarray, upto: np.ndarray) -> np.ndarray:
        low, high = np.zeros_like(upto), upto
        for level, (ones, zeros) in enumerate(zip(self.ones, self.zeros, strict=True)):
            one = ((symbol >> (self.bits - 1 - level)) & 1).astype(bool)
            low = np.where(one, zeros + ones[low], low - ones[low])
            high = np.where(one, zeros + ones[high], high - ones[high])
        return high - low

    def access_rank(self, row: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The symbol of each row, and how often it occurs before."""
        symbol, low, at = np.zeros_like(row), np.zeros_like(row), row
        for ones, zeros in zip(self.ones, self.zeros, strict=True):
            one = (ones[at + 1] - ones[at]).astype(bool)
            symbol = symbol * 2 + one
            low = np.where(one, zeros + ones[low], low - ones[low])
            at = np.where(one, zeros + ones[at], at - ones[at])
        return symbol, at - low


class FMIndex:
    """Index of zero-separated segments over symbols 1..n_symbols."""

    def __init__(self, text: np.ndarray, n_symbols: int):
        order = sort_segments(text, n_symbols)
        before = np.where(order > 0, text[order - 1], 0).astype(np.int64)
        self.tree = WaveletMatrix(before, n_symbols)
        self.first = np.concatenate([[0], np.cumsum(np.bincount(text, minlength=n_symbols + 1))])
        self.sampled = (before == 0) | (order % SAMPLE_EVERY == 0)
        self.sample_at = np.cumsum(self.sampled) - 1
        self.samples = order[self.sampled]

    def search(self, phrases: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Row ranges of phrases (one per matrix row, equal length), by backward search."""
        low = self.first[phrases[:, -1]].astype(np.int64)
        high = self.first[phrases[:, -1] + 1].astype(np.int64)
        for j in range(phrases.shape[1] - 2, -1, -1):
            live = np.flatnonzero(low < high)
            if not len(live):
                break
            symbol = phrases[live, j]
            low[live], high[live] = self.first[symbol] + self.tree.rank(symbol, low[live]), self.first[symbol] + self.tree.rank(symbol, high[live])
        return low, np.maximum(low, high)

    def locate(self, rows: np.ndarray) -> np.ndarray:
        """Text positions of rows: walk back until a sampled row."""
        out, steps, todo, at = np.zeros(len(rows), np.int64), 0, np.arange(len(rows)), rows.astype(np.int64)
        while len(todo):
            done = self.sampled[at]
            out[todo[done]] = self.samples[self.sample_at[at[done]]] + steps
            todo, at = todo[~done], at[~done]
            if len(todo):
                symbol, before = self.tree.access_rank(at)
                at = self.first[symbol] + before
            steps += 1
        return out


def in_order(items: set[str | None]) -> list[str | None]:
    """Sorted, null first."""
    return sorted(items, key=lambda i: (i is not None, i or ""))


class PhraseSet:
    """Windows of test items over their own alphabet."""

    def __init__(self, items: list[tuple[object | None, str | None]], width: int = 10):
        texts = [(None if i is None else str(i), word_list(t)) for i, t in items if t]
        keys = [(i, word_keys(w)) for i, w in texts if w]
        self.vocabulary = np.unique(np.concatenate([k for _, k in keys])) if keys else np.zeros(0, np.uint64)
        self.shortest = min((min(width, len(k)) for _, k in keys), default=0)
        owners: dict[tuple[int, ...], set[str | None]] = {}
        for item, key in keys:
            symbols = (np.searchsorted(self.vocabulary, key) + 1).tolist()
            w = min(width, len(symbols))
            for s in range(len(symbols) - w + 1):
                owners.setdefault(tuple(symbols[s : s + w]), set()).add(item)
        by_length: dict[int, list[tuple[int, ...]]] = {}
        for window in owners:
            by_length.setdefault(len(window), []).append(window)
        self.windows = {n: np.array(sorted(ws), dtype=np.int64) for n, ws in by_length.items()}
        self.owners = {n: [in_order(owners[tuple(w)]) for w in ws.tolist()] for n, ws in self.windows.items()}


def scan(phrases: PhraseSet, data: np.ndarray, at: np.ndarray) -> tuple[Words, np.ndarray, list[set[str | None]]]:
    """The words of a shard, which of them are hit, and the items found in each document."""
    words = Words(data, at)
    hit, found = np.zeros(len(words.key), bool), [set() for _ in range(words.n_docs)]
    if not len(phrases.vocabulary) or not len(words.key):
        return words, hit, found
    place = np.minimum(np.searchsorted(phrases.vocabulary, words.key), len(phrases.vocabulary) - 1)
    known = phrases.vocabulary[place] == words.key
    doc_of = words.docs()
    starts = np.flatnonzero(known & np.concatenate([[True], ~known[:-1] | (doc_of[1:] != doc_of[:-1])]))
    ends = np.flatnonzero(known & np.concatenate([~known[1:] | (doc_of[1:] != doc_of[:-1]), [True]])) + 1
    long_enough = ends - starts >= phrases.shortest
    starts, ends = starts[long_enough], ends[long_enough]
    if not len(starts):
        return words, hit, found
    sizes = ends - starts + 1  # with its separator
    base = np.concatenate([[0], np.cumsum(sizes)])
    source = np.repeat(starts - base[:-1], sizes) + np.arange(base[-1])
    text = place[np.minimum(source, len(place) - 1)] + 1
    text[base[1:] - 1] = 0
    index = FMIndex(text, len(phrases.vocabulary))
    change = np.zeros(len(words.key) + 1, np.int64)
    for width, windows in phrases.windows.items():
        low, high = index.search(windows)
        many = high - low
        if not many.sum():
            continue
        which = np.repeat(np.arange(len(windows)), many)
        rows = np.repeat(low - np.concatenate([[0], np.cumsum(many)[:-1]]), many) + np.arange(many.sum())
        first = source[index.locate(rows)]
        np.add.at(change, first, 1)
        np.add.at(change, first + width, -1)
        for d, w in set(zip(doc_of[first].tolist(), which.tolist(), strict=True)):
            found[d].update(phrases.owners[width][w])
    return words, np.cumsum(change[:-1]) > 0, found


def phrase_sets(benchmark: DataFrame, item_id: str = "item_id", text: str = "text", width: int = 10, block_words: int = 1_000_000) -> list[PhraseSet]:
    """The items in sets of about `block_words` words, read one after the other; a set is what one broadcast and one scan hold."""
    sets, block, words = [], [], 0
    for r in benchmark.select(named(item_id).cast("string").alias("i"), named(text).alias("t")).toLocalIterator():
        n = len(word_list(r.t)) if r.t else 0
        if block and words + n > block_words:
            sets.append(PhraseSet(block, width))
            block, words = [], 0
        block.append((r.i, r.t))
        words += n
    return [*sets, PhraseSet(block, width)]


def _runs(words: Words, hit: np.ndarray, d: int, at: np.ndarray) -> list[dict]:
    """Maximal runs of hit words of a document: first and last word, and byte range."""
    own = np.flatnonzero(hit[words.at[d] : words.at[d + 1]])
    if not len(own):
        return []
    edge = np.flatnonzero(np.diff(own) > 1)
    first, last = own[np.concatenate([[0], edge + 1])], own[np.concatenate([edge, [len(own) - 1]])]
    base = words.at[d]
    return [{"first": int(a), "last": int(b), "start": int(words.start[base + a] - at[d]), "end": int(words.end[base + b] - at[d])} for a, b in zip(first, last, strict=True)]


def joined_runs(runs: list[dict]) -> list[dict]:
    """Runs that meet or touch, as one."""
    out: list[dict] = []
    for r in sorted(runs, key=lambda r: (r["first"], r["last"])):
        if out and r["first"] <= out[-1]["last"] + 1:
            if r["last"] > out[-1]["last"]:
                out[-1] = out[-1] | {"last": r["last"], "end": r["end"]}
        else:
            out.append(r)
    return out


RUN = "array<struct<first:int,last:int,start:long,end:long>>"
RUN_KIND = pa.list_(pa.struct([("first", pa.int32()), ("last", pa.int32()), ("start", pa.int64()), ("end", pa.int64())]))


def _hits_of_many(texts: DataFrame, sets: list[PhraseSet]) -> DataFrame:
    """(__a, __b, runs, items) of texts (__t, and two hashes __a and __b of it) with a hit: each set scans on its own, a text's hits are put together."""
    share, out = texts.sparkSession.sparkContext.broadcast, None

    def scanned(shared: Broadcast) -> DataFrame:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for part in pieces(batches, "__t", SHARD_BYTES):
                data, at = text_buffer(part.column(0))
                words, hit, found = scan(shared.value, data, at)
                some = [d for d in range(words.n_docs) if hit[words.at[d] : words.at[d + 1]].any()]
                take = pa.array(some, pa.int64())
                yield pa.RecordBatch.from_arrays([part.column(1).take(take), part.column(2).take(take), pa.array([_runs(words, hit, d, at) for d in some], RUN_KIND), pa.array([in_order(found[d]) for d in some], pa.list_(pa.string()))], ["__a", "__b", "runs", "items"])

        return texts.mapInArrow(run, f"__a long, __b long, runs {RUN}, items array<string>")

    for own in sets:
        part = scanned(share(own))
        out = part if out is None else out.unionByName(part)
    return out.groupBy("__a", "__b").agg(F.flatten(F.collect_set("runs")).alias("runs"), F.array_distinct(F.flatten(F.collect_set("items"))).alias("items"))


def _with_hits(docs: DataFrame, sets: list[PhraseSet]) -> DataFrame:
    """docs (with __t) and the runs and items of each row."""
    keyed = docs.withColumns({"__a": F.xxhash64("__t"), "__b": F.xxhash64(F.lit(1), "__t")})
    return keyed.join(_hits_of_many(keyed.select("__t", "__a", "__b"), sets).hint("merge"), ["__a", "__b"], "left")


def find_leaks(docs: DataFrame, phrases: PhraseSet | list[PhraseSet], doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, n_words, n_hit, n_items, items array, spans array of byte ranges) of every document."""
    prepare(docs.sparkSession)
    sets = phrases if isinstance(phrases, list) else [phrases]
    kind = docs.schema[doc_id].dataType.simpleString()
    schema = f"doc_id {kind}, n_words long, n_hit long, n_items long, items array<string>, spans array<struct<start:long,end:long>>"
    names, span_kind = ["doc_id", "n_words", "n_hit", "n_items", "items", "spans"], pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
    rows = docs.select(named(doc_id).alias("doc_id"), as_bytes(named(text)).alias("__t"))

    def told(part: pa.RecordBatch, words: Words, runs: list[list[dict]], items: list[list]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([part.column(0), pa.array(np.diff(words.at), pa.int64()), pa.array([sum(r["last"] - r["first"] + 1 for r in own) for own in runs], pa.int64()), pa.array([len(x) for x in items], pa.int64()), pa.array(items, pa.list_(pa.string())), pa.array([[{"start": r["start"], "end": r["end"]} for r in own] for own in runs], span_kind)], names)

    if len(sets) > 1:
        def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for part in pieces(batches, "__t", SHARD_BYTES):
                words = Words(*text_buffer(part.column(1)))
                yield told(part, words, [joined_runs(r or []) for r in part.column(2).to_pylist()], [in_order(set(i or [])) for i in part.column(3).to_pylist()])

        return _with_hits(rows, sets).select("doc_id", "__t", "runs", "items").mapInArrow(merge, schema)
    shared = docs.sparkSession.sparkContext.broadcast(sets[0])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in pieces(batches, "__t", SHARD_BYTES):
            data, at = text_buffer(part.column(1))
            words, hit, found = scan(shared.value, data, at)
            total = np.concatenate([[0], np.cumsum(hit)])
            any_hit = total[words.at[1:]] > total[words.at[:-1]]
            yield told(part, words, [_runs(words, hit, d, at) if any_hit[d] else [] for d in range(words.n_docs)], [in_order(x) for x in found])

    return rows.mapInArrow(run, schema)


def digest(leaks: DataFrame) -> DataFrame:
    return leaks.select("doc_id", "n_words", "n_hit", "n_items", F.sha2(F.concat_ws(",", "items"), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"))


def remove_leaks(docs: DataFrame, phrases: PhraseSet | list[PhraseSet], text: str = "text") -> DataFrame:
    """The rows with their hit spans cut from the text; a text that keeps no word after a cut goes."""
    prepare(docs.sparkSession)
    sets = phrases if isinstance(phrases, list) else [phrases]
    both = with_rest(docs, text)

    def without(data: bytes, runs: list[dict]) -> str:
        left, kept = 0, []
        for r in runs:
            kept.append(data[left : r["start"]])
            left = r["end"]
        return b"".join([*kept, data[left:]]).decode()

    def cleaned(part: pa.RecordBatch, words: Words, runs: list[list[dict]]) -> pa.RecordBatch:
        if not any(runs):
            return part
        out, n = part.column(0).to_pylist(), np.diff(words.at)
        keep = [sum(r["last"] - r["first"] + 1 for r in own) < max(1, m) for own, m in zip(runs, n.tolist(), strict=True)]
        for d, own in enumerate(runs):
            if own:
                out[d] = without(out[d].encode(), own)
        return part.set_column(0, part.schema.field(0), pa.array(out, part.schema.field(0).type)).filter(pa.array(keep))

    if len(sets) > 1:
        def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for part in pieces(batches, "text", SHARD_BYTES):
                two = pa.RecordBatch.from_arrays(part.columns[:2], ["text", "rest"])
                yield cleaned(two, Words(*text_buffer(part.column(0))), [joined_runs(r or []) for r in part.column(2).to_pylist()])

        found = _with_hits(both.withColumn("__t", as_bytes("text")), sets).select("text", "rest", "runs")
        return found.mapInArrow(merge, both.schema).select(*unpacked(docs, text))
    shared = docs.sparkSession.sparkContext.broadcast(sets[0])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in pieces(batches, "text", SHARD_BYTES):
            data, at = text_buffer(part.column(0))
            words, hit, _ = scan(shared.value, data, at)
            total = np.concatenate([[0], np.cumsum(hit)])
            any_hit = total[words.at[1:]] > total[words.at[:-1]]
            yield cleaned(part, words, [_runs(words, hit, d, at) if any_hit[d] else [] for d in range(words.n_docs)])

    return both.mapInArrow(run, both.schema).select(*unpacked(docs, text))
