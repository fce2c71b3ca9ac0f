"""Exact removal of repeated byte strings, by suffix arrays built with linear Lyndon grouping.

Every string of `length` bytes holds a content-chosen anchor: the k-gram with the least hash among the k-grams
inside it. Two equal strings choose the same anchor at the same place, so only occurrences of one anchor can share a
string, and only inside the anchor's context (all strings that hold the anchor). Contexts are grouped by anchor; equal
contexts form classes, counted with map-side partial sums. A class of two or more is repeated as a whole. Classes that
meet others of their anchor are cut at every column where any two of them part ways; these pieces are symbols, and a
bucket's suffix array over its symbol strings (with longest common prefixes) gives the longest repeated stretch from
each column. In groups of more than `small` classes nearly every column is such a cut, so there strings are counted column
by column instead; groups of more than `big` classes (a frequent passage between ever different neighbours) are not
brought into one task: their strings are counted by key, ranges of start places first, single places where undecided.

Beside what is removed, passages of `report` bytes or more that start elsewhere too are counted: a passage of 51 words has
some 290 bytes, so most such passages are below a removal length of 400. Anchors are chosen for `report`-byte strings, which every
removable string holds, so one pass over the anchors serves both lengths.

Defined results: null is empty; texts shorter than `length` lose nothing; matches never cross documents; repeated rows
are copies of each other, so both lose all shared strings; overlaps inside one document count; ids may be of any type and
may repeat or be null; other columns, whatever their names, are not read.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import keyfilter
from .textcore import PrefixHash, cut, mix, named, pieces, prepare, text_buffer

GRAM = 100
#: Shortest repeated passage that is reported, in bytes.
REPORT = 256
SMALL_GROUP = 48
BIG_GROUP = 20_000
RANGE = 38
#: Parts into which the rows of a frequent passage are dealt in joins.
SALTS = 16
BUCKET_SYMBOLS = 60_000


def lyndon_suffix_array(text: list[int]) -> list[int]:
    """Suffix array by grouping suffixes under their Lyndon prefixes.

    Groups hold suffixes with equal Lyndon prefix as known so far, in order. They are settled from the highest down:
    each settled suffix is handed to its previous smaller suffix, whose prefix grows by it and which moves, with all that
    got the same settled group equally often, into a group just above its old one. Then every suffix goes to the next
    place in its group when the suffix behind its Lyndon prefix has got its own place. Both passes are linear.
    """
    n = len(text)
    if n == 0:
        return []
    symbols = sorted(set(text))
    number = {c: g for g, c in enumerate(symbols)}
    group = [number[c] for c in text]
    members: list[set[int]] = [set() for _ in symbols]
    for i, g in enumerate(group):
        members[g].add(i)
    below = list(range(-1, len(symbols) - 1))  # the next lower group
    above = [*range(1, len(symbols)), -1]
    smaller, skip, length, settled = [-1] * n, list(range(n)), [1] * n, bytearray(n)
    current, ascending = len(symbols) - 1, []
    while current >= 0:
        own = members[current]
        for i in own:
            settled[i] = 1
        gains: dict[int, int] = {}
        for i in own:
            j = i - 1
            path = []
            while j >= 0 and settled[j]:
                path.append(j)
                j = skip[j] if skip[j] != j else j - 1
            for x in path:
                skip[x] = j if j >= 0 else -1
            smaller[i] = j
            if j >= 0:
                gains[j] = gains.get(j, 0) + 1
                length[j] += length[i]
        moves: dict[tuple[int, int], list[int]] = {}
        for j, times in gains.items():
            moves.setdefault((group[j], times), []).append(j)
        for old, times in sorted(moves, key=lambda x: -x[1]):  # the most often fed lands highest: later ones go below it
            moved, fresh = moves[old, times], len(members)
            members.append(set(moved))
            members[old].difference_update(moved)
            for j in moved:
                group[j] = fresh
            up = above[old]
            below.append(old)
            above.append(up)
            above[old] = fresh
            if up >= 0:
                below[up] = fresh
        ascending.append(current)
        current = below[current]
        while current >= 0 and not members[current]:
            current = below[current]
    place, at = {}, 0
    for g in reversed(ascending):
        place[g] = at
        at += len(members[g])
    order = [-1] * n

    def give(behind: int) -> None:
        j = behind - 1
        while j >= 0 and j + length[j] == behind:
            g = group[j]
            order[place[g]] = j
            place[g] += 1
            j = smaller[j]

    give(n)
    for row in range(n):
        give(order[row])
    return order


def common_prefixes(text: list[int], order: list[int]) -> list[int]:
    """For each row of the suffix array, the symbols shared with the row before."""
    n = len(text)
    row, shared, out = [0] * n, 0, [0] * n
    for r, i in enumerate(order):
        row[i] = r
    for i in range(n):
        if row[i]:
            j = order[row[i] - 1]
            while i + shared < n and j + shared < n and text[i + shared] == text[j + shared]:
                shared += 1
            out[row[i]] = shared
            shared = max(0, shared - 1)
        else:
            shared = 0
    return out


def _shared(a: bytes, b: bytes) -> int:
    n = min(len(a), len(b))
    if a[:n] == b[:n]:
        return n
    low, high = 0, n
    while high - low > 1:
        middle = (low + high) // 2
        if a[low:middle] == b[low:middle]:
            low = middle
        else:
            high = middle
    return low


def _extents(parts: list[bytes]) -> tuple[list[int], list[int]]:
    """(every length at which two of the strings part ways or one ends; for each string the most bytes it shares with another from the start)."""
    order = sorted(range(len(parts)), key=parts.__getitem__)
    cuts, most = set(), [0] * len(parts)
    for i, j in zip(order, order[1:], strict=False):
        n = _shared(parts[i], parts[j])
        cuts.add(n)
        most[i], most[j] = max(most[i], n), n
    return sorted(cuts - {0}), most


def meeting(contexts: list[tuple[object, bytes, bytes]], least: int) -> tuple[list[tuple[object, bytes, bytes]], list[int]]:
    """The contexts that may share `least` bytes around the anchor with another, and the columns where any two part ways."""
    lefts, left_most = _extents([left[::-1] for _, left, _ in contexts])
    rights, right_most = _extents([right for _, _, right in contexts])
    own = [c for c, a, b in zip(contexts, left_most, right_most, strict=True) if a + b >= least]
    return own, [-c for c in reversed(lefts)] + [0] + rights


class Bucket:
    """Collects anchor groups and resolves them with one suffix array."""

    def __init__(self, least: int):
        self.least, self.text, self.bytes, self.owner, self.column, self.who = least, [], [], [], [], []
        self.codes: dict = {}

    def add(self, anchor: int, contexts: list[tuple[object, bytes, bytes]], cuts: list[int]) -> None:
        for who, left, right in contexts:
            both, zero, end = left + right, len(left), len(right)
            edges = [-zero, *cuts[bisect_right(cuts, -zero) : bisect_left(cuts, end)], end]
            code = self.codes.setdefault
            self.text += [code((anchor, a, both[zero + a : zero + b]), len(self.codes)) for a, b in zip(edges, edges[1:], strict=False)]
            self.text.append(-1)  # an end, made unique in resolve()
            self.column += edges
            self.owner += [len(self.who)] * (len(edges) - 1)
            self.owner.append(-1)
            self.who.append(who)

    def resolve(self) -> Iterator[tuple[object, int, int]]:
        """(who, first column, end column) of repeated stretches that hold the anchor and lie in no longer one."""
        code, column, owner = np.array(self.text), np.array(self.column), np.array(self.owner)
        code = np.where(code < 0, np.cumsum(code < 0) - 1, code + len(code)).tolist()
        order = lyndon_suffix_array(code)
        shared = np.array([*common_prefixes(code, order), 0])
        most = np.zeros(len(code), np.int64)
        most[order] = np.maximum(shared[:-1], shared[1:])
        end = column[np.minimum(np.arange(len(code)) + most, len(code) - 1)]  # ends are symbols of their own, so no stretch passes one
        before = np.concatenate([[-1], owner[:-1]])
        inner = (before == owner) & (np.concatenate([[0], end[:-1]]) >= end)
        for i in np.flatnonzero((owner >= 0) & (column <= 0) & (end - column >= self.least) & ~inner).tolist():
            yield self.who[owner[i]], int(column[i]), int(end[i])
        self.__init__(self.least)


def aligned_repeats(contexts: list[tuple[object, bytes, bytes]], lengths: list[int], gram: int, cells: int = 1 << 19) -> Iterator[tuple[object, int, int, int]]:
    """(who, first column, end column, length) for a larger group: strings are counted column by column, by their hashes."""
    sizes = np.array([len(left) + len(right) for _, left, right in contexts])
    zero = np.array([len(left) for _, left, _ in contexts])
    at = np.concatenate([[0], np.cumsum(sizes)])
    hashes = PrefixHash(np.frombuffer(b"".join(x for _, left, right in contexts for x in (left, right)), np.uint8))
    for length in lengths:
        columns = np.arange(gram - length, 1)
        repeated = np.zeros((len(contexts), len(columns)), bool)
        for i in range(0, len(columns), max(1, cells // len(contexts))):
            some = columns[None, i : i + max(1, cells // len(contexts))]
            inside = (some >= -zero[:, None]) & (some + length <= (sizes - zero)[:, None])
            start = np.where(inside, (at[:-1] + zero)[:, None] + some, 0)
            none = mix(np.arange(inside.size, dtype=np.uint64) + np.uint64(1 << 40)).reshape(inside.shape)
            key = np.where(inside, hashes.spans(start, np.minimum(start + length, at[-1])), none)
            order = np.argsort(key, axis=0)
            ordered = np.take_along_axis(key, order, axis=0)
            equal = ordered[1:] == ordered[:-1]
            twice = np.zeros(key.shape, bool)
            twice[1:] = equal
            twice[:-1] |= equal
            np.put_along_axis(repeated[:, i : i + some.shape[1]], order, twice, axis=0)
        edge = np.zeros((len(contexts), 1), bool)
        line = np.concatenate([edge, repeated, edge], axis=1)
        row, turn = np.nonzero(line[:, 1:] != line[:, :-1])
        for r, a, b in zip(row[::2].tolist(), turn[::2].tolist(), turn[1::2].tolist(), strict=True):
            yield contexts[r][0], a + gram - length, b - 1 + gram, length


def anchors(data: np.ndarray, at: np.ndarray, length: int, gram: int, hashes: PrefixHash) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(document, place, key) of the anchors of all strings of `length` bytes."""
    none = np.zeros(0, np.int64)
    n = len(data) - gram + 1
    w = length - gram + 1
    if n < w:
        return none, none, np.zeros(0, np.uint64)
    raw = (hashes.sums[gram:] - hashes.sums[:-gram]) * hashes.inv[:n]
    key = mix(raw)
    bits = max(8, int(n).bit_length())
    value = (key >> np.uint64(bits) << np.uint64(bits)) | np.arange(n, dtype=np.uint64)
    size, least = 1, value
    while size * 2 <= w:
        least = np.minimum(least[: len(least) - size], least[size:])
        size *= 2
    if size < w:
        least = np.minimum(least[: n - w + 1], least[w - size : w - size + n - w + 1])
    starts = np.arange(len(least))
    doc = np.repeat(np.arange(len(at) - 1), np.diff(at))[: len(least)]
    inside = starts + length <= at[1:][doc]
    place = (least[inside] & np.uint64((1 << bits) - 1)).astype(np.int64)
    doc = doc[inside]
    new = np.ones(len(place), bool)
    new[1:] = (place[1:] != place[:-1]) | (doc[1:] != doc[:-1])
    place, doc = place[new], doc[new]
    return doc, place, key[place]


ROW_KEY = ["__d", "__h"]
RANGE_NAMES = [*ROW_KEY, "lo", "hi", "full"]
RANGE_KINDS = [pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.bool_()]
RANGE_SCHEMA = "__d long, __h long, lo int, hi int, full boolean"


def _keyed(docs: DataFrame, doc_id: str, text: str) -> DataFrame:
    """The id, the text, and two hashes of both (so that rows need no unique id)."""
    own = docs.select(named(doc_id).alias("doc_id"), F.coalesce(named(text).cast("binary"), F.lit(b"")).alias("__t"))
    return own.withColumns({"__d": F.xxhash64(F.lit(1), "doc_id", "__t"), "__h": F.xxhash64("doc_id", "__t")})


def _range_rows(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], kind) for i, kind in enumerate(RANGE_KINDS)], RANGE_NAMES)


def covered_ranges(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", length: int = 400, gram: int = GRAM, small: int = SMALL_GROUP, big: int = BIG_GROUP, report: int = REPORT) -> DataFrame:
    """(__d, __h, lo, hi, full): byte ranges, overlapping at will; the union of the full ones is covered by repeated strings of
    `length` bytes, the union of all by repeated strings of `report` bytes."""
    prepare(docs.sparkSession)
    report = min(report, length)
    gram = min(gram, report)
    keyed = _keyed(docs, doc_id, text)

    def keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in pieces(batches, "__t"):
            data, at = text_buffer(part.column(0))
            key, times = np.unique(anchors(data, at, report, gram, PrefixHash(data))[2], return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), pa.array(times.astype(np.int64))], ["ah", "times"])

    frequent = keyed.select("__t").mapInArrow(keys, "ah long, times long").groupBy("ah").agg(F.sum("times").alias("n")).where("n > 1")
    bits = docs.sparkSession.sparkContext.broadcast(keyfilter.build(frequent, "ah"))

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Anchors that may be met twice, with a hash of their contexts, and place and text size in one number."""
        for part in pieces(batches, "__t"):
            data, at = text_buffer(part.column(0))
            hashes = PrefixHash(data)
            doc, p, key = anchors(data, at, report, gram, hashes)
            own = keyfilter.may_hold(bits.value, key)
            doc, p, key = doc[own], p[own], key[own]
            lo, hi = np.maximum(at[doc], p + gram - length), np.minimum(at[doc + 1], p + length)
            same = mix(hashes.spans(lo, hi) ^ mix((p - lo).astype(np.uint64) + np.uint64(7)))
            take = pa.array(doc)
            yield pa.RecordBatch.from_arrays([part.column(1).take(take), part.column(2).take(take), pa.array(key.view(np.int64)), pa.array(same.view(np.int64)), pa.array((p - at[doc]) << 32 | (at[doc + 1] - at[doc]))], ["__d", "__h", "ah", "ch", "pn"])

    found = cut(keyed.select("__t", *ROW_KEY).mapInArrow(find, "__d long, __h long, ah long, ch long, pn long"))
    place, size = F.shiftright("pn", 32), F.col("pn").bitwiseAND(F.lit(0xFFFFFFFF))
    lo, hi = F.greatest(F.lit(0), place + gram - length).cast("int").alias("lo"), F.least(size, place + length).cast("int").alias("hi")
    classes = cut(found.groupBy("ah", "ch").agg(F.count("*").alias("n"), F.min(F.struct(*ROW_KEY, "pn")).alias("one")))
    repeated = classes.where("n > 1").select("ah", "ch")
    whole = keyfilter.passing(found, "ch", keyfilter.build(repeated, "ch")).join(repeated.hint("merge"), ["ah", "ch"]).select(*ROW_KEY, lo, hi)
    whole = whole.where(F.col("hi") - F.col("lo") >= report).withColumn("full", F.col("hi") - F.col("lo") >= length)
    # classes that meet others of their anchor; those of two or more rows are there as partners only
    groups = classes.groupBy("ah").agg(F.count("*").alias("d"), F.max((F.col("n") == 1).cast("int")).alias("any")).where("d > 1 AND any = 1").select("ah", "d")
    open_classes = cut(_salted(classes, groups, "ah", by=["ch"]).select("ah", "d", (F.col("n") == 1).alias("open"), "one.*").withColumn("p", place.cast("int")).select("ah", "d", "open", *ROW_KEY, "p", lo, hi))
    kind = "ah long, open boolean, __d long, __h long, p int, left binary, right binary"

    def contexts(chosen: DataFrame) -> DataFrame:
        """The bytes around the chosen anchors, before and from the anchor on."""
        spots = chosen.groupBy(*ROW_KEY).agg(F.collect_list(F.struct("ah", "open", "p", "lo", "hi")).alias("spots"))
        texts = keyfilter.passing(keyed.select("__t", *ROW_KEY), "__h", keyfilter.build(chosen, "__h"))
        fetched = texts.join(spots.hint("merge"), ROW_KEY).select(*ROW_KEY, "__t", "spots")

        def fetch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            last = None
            for part in pieces(batches, "__t"):
                rows: list[tuple] = []
                for d, h, t, spots_ in zip(*(part.column(i).to_pylist() for i in range(4)), strict=True):
                    if (d, h) == last:  # a repeated row
                        continue
                    last = (d, h)
                    for s in spots_:
                        rows.append((s["ah"], s["open"], d, h, s["p"], t[s["lo"] : s["p"]], t[s["p"] : s["hi"]]))
                for i in range(0, len(rows), 2000):
                    yield pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(zip(*rows[i : i + 2000], strict=True), [pa.int64(), pa.bool_(), pa.int64(), pa.int64(), pa.int32(), pa.binary(), pa.binary()], strict=True)], ["ah", "open", "__d", "__h", "p", "left", "right"])

        return fetched.mapInArrow(fetch, kind)

    def sort_buckets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bucket, group, last = Bucket(report), [], None

        def settle() -> Iterator[pa.RecordBatch]:
            nonlocal group
            own, group = group, []
            own, cuts = meeting(own, report)
            if len(own) <= small:
                bucket.add(last, own, cuts)
                yield from flush(False)
            else:
                yield _range_rows([(w[0], w[1], w[2] + a, w[2] + b, n == length) for w, a, b, n in aligned_repeats(own, sorted({report, length}), gram) if w[3]])

        def flush(final: bool) -> Iterator[pa.RecordBatch]:
            if len(bucket.text) >= BUCKET_SYMBOLS or final and bucket.text:
                yield _range_rows([(w[0], w[1], w[2] + a, w[2] + b, b - a >= length) for w, a, b in bucket.resolve() if w[3]])

        for batch in batches:
            for ah, is_open, d, h, p, left, right in zip(*(batch.column(i).to_pylist() for i in range(7)), strict=True):
                if ah != last and group:
                    yield from settle()
                last = ah
                group.append(((d, h, p, is_open), left, right))
        if group:
            yield from settle()
        yield from flush(True)

    result = whole.unionByName(contexts(open_classes.where(F.col("d") <= big)).repartition("ah").sortWithinPartitions("ah").mapInArrow(sort_buckets, RANGE_SCHEMA))
    huge = open_classes.where(F.col("d") > big)
    if huge.limit(1).count():
        around = cut(contexts(huge))
        for least in sorted({report, length}):
            result = result.unionByName(_count_ranges(around, least, gram).withColumn("full", F.lit(least == length)))
    return result


def _salted(many: DataFrame, few: DataFrame, key: str, how: str = "inner", by: list[str] = ROW_KEY) -> DataFrame:
    """A join in which the rows of a frequent key are dealt to SALTS parts, by other columns; `few` has one row a key."""
    salts = F.explode(F.array(*(F.lit(i) for i in range(SALTS))))
    dealt = many.withColumn("salt", F.pmod(F.xxhash64(*by), F.lit(SALTS)).cast("int"))
    return dealt.join(few.withColumn("salt", salts).hint("merge"), [key, "salt"], how).drop("salt")


class Spans:
    """The contexts of a batch around column 0, which is `length` - `gram` bytes before the anchor; at most what `length` needs.

    A range is RANGE neighbouring start columns. Its core is what all its strings share, its whole what they cover.
    """

    def __init__(self, batch: pa.RecordBatch, length: int, gram: int):
        (left, left_at), (right, right_at) = text_buffer(batch.column(5)), text_buffer(batch.column(6))
        before, after = np.minimum(np.diff(left_at), length - gram), np.minimum(np.diff(right_at), length)
        parts = np.stack([left_at[1:] - before, right_at[:-1] + len(left)], axis=1).reshape(-1)
        sizes = np.stack([before, after], axis=1).reshape(-1)
        at = np.concatenate([[0], np.cumsum(sizes)])
        self.hashes = PrefixHash(np.concatenate([left, right])[np.repeat(parts - at[:-1], sizes) + np.arange(at[-1])])
        self.anchor, self.place = batch.column(0).to_numpy(), batch.column(4).to_numpy().astype(np.int64)
        skip = length - gram - before  # columns lost to the document's start
        end = skip + before + after - length + 1
        self.base, self.zero, self.length = at[0:-1:2] - skip, self.place - (length - gram), length
        r = np.arange(-(-(length - gram + 1) // RANGE))
        first, last = np.maximum(r[None] * RANGE, skip[:, None]), np.minimum((r[None] + 1) * RANGE, end[:, None])
        self.row, self.r = np.nonzero(first < last)
        self.first, self.last = first[self.row, self.r], last[self.row, self.r]

    def _key(self, row: np.ndarray, a: np.ndarray, b: np.ndarray, kind: np.ndarray) -> np.ndarray:
        own = self.hashes.spans(self.base[row] + a, self.base[row] + b)
        return mix(own ^ mix(self.anchor[row].astype(np.uint64) ^ mix(kind.astype(np.uint64))))

    def cores(self) -> np.ndarray:
        return self._key(self.row, (self.r + 1) * RANGE - 1, self.r * RANGE + self.length, 4 * self.r)

    def wholes(self) -> np.ndarray:
        return self._key(self.row, self.first, self.last - 1 + self.length, (self.first << 20 | self.last) * 4 + 1)

    def singles(self, row: np.ndarray, first: np.ndarray, last: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(context, column, key) of the strings that start in the given columns of contexts."""
        a = first[:, None] + np.arange(RANGE)
        own = a < last[:, None]
        row, a = np.repeat(row, own.sum(axis=1)), a[own]
        return row, a, self._key(row, a, a + self.length, 4 * a + 2)


def _counted(keys: np.ndarray) -> pa.RecordBatch:
    key, times = np.unique(keys, return_counts=True)
    return pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), pa.array(times.astype(np.int64))], ["key", "times"])


def _twice(partial: DataFrame) -> DataFrame:
    return cut(partial.groupBy("key").agg(F.sum("times").alias("n")).where("n > 1").select("key"))


def _count_ranges(contexts: DataFrame, length: int, gram: int) -> DataFrame:
    """(__d, __h, lo, hi) of groups that no single task should hold, by counts of keys.

    A range whose whole is met twice is repeated. Where only its core is, its single strings are counted; a core met once
    rules out all of them. Filters of fixed size only spare rows.
    """
    share = contexts.sparkSession.sparkContext.broadcast

    def ranges(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            own = Spans(batch, length, gram)
            yield _counted(np.concatenate([own.cores(), own.wholes()]))

    twice = _twice(contexts.mapInArrow(ranges, "key long, times long"))
    bits = share(keyfilter.build(twice, "key"))

    def candidates(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Ranges of open contexts whose core may be met twice."""
        for batch in batches:
            own = Spans(batch, length, gram)
            take = keyfilter.may_hold(bits.value, own.cores()) & batch.column(1).to_numpy(zero_copy_only=False)[own.row]
            row, at = own.row[take], pa.array(own.row[take])
            yield pa.RecordBatch.from_arrays([pa.array(own.wholes()[take].view(np.int64)), *(batch.column(i).take(at) for i in (0, 2, 3, 4)), pa.array(own.zero[row], pa.int64()), pa.array(own.first[take], pa.int32()), pa.array(own.last[take], pa.int32())], ["key", "ah", "__d", "__h", "p", "zero", "first", "last"])

    judged = cut(_salted(contexts.mapInArrow(candidates, "key long, ah long, __d long, __h long, p int, zero long, first int, last int"), twice.withColumn("met", F.lit(True)), "key", "left"))
    lo, hi = (F.col("zero") + F.col("first")).cast("int").alias("lo"), (F.col("zero") + F.col("last") - 1 + length).cast("int").alias("hi")
    decided = judged.where("met").select(*ROW_KEY, lo, hi)
    context = ["ah", *ROW_KEY, "p"]
    late = judged.where("met IS NULL").groupBy(*context).agg(F.collect_list(F.struct("first", "last")).alias("ranges"))
    open_contexts = keyfilter.passing(contexts, "__h", keyfilter.build(late, "__h")).join(late.hint("merge"), context).select(*contexts.columns, "ranges")

    def strings(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            own, listed = Spans(batch, length, gram), batch.column(7)
            flat = listed.flatten()
            row, a, key = own.singles(np.repeat(np.arange(batch.num_rows), listed.value_lengths().to_numpy()), *(flat.field(i).to_numpy().astype(np.int64) for i in (0, 1)))
            at = pa.array(row)
            yield pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), batch.column(2).take(at), batch.column(3).take(at), pa.array((own.zero[row] + a).astype(np.int32))], ["key", "__d", "__h", "lo"])

    undecided = cut(open_contexts.mapInArrow(strings, "key long, __d long, __h long, lo int"))
    wanted = share(keyfilter.build(undecided, "key"))

    def counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Strings that undecided ones may equal; those have the same core."""
        for batch in batches:
            own = Spans(batch, length, gram)
            take = keyfilter.may_hold(bits.value, own.cores())
            key = own.singles(own.row[take], own.first[take], own.last[take])[2]
            yield _counted(key[keyfilter.may_hold(wanted.value, key)])

    found = _salted(undecided, _twice(contexts.mapInArrow(counts, "key long, times long")), "key")
    return decided.unionByName(found.select(*ROW_KEY, "lo", (F.col("lo") + length).alias("hi")))


def merge_ranges(ranges: list[int]) -> list[tuple[int, int]]:
    """Maximal runs of packed (lo << 32 | hi) ranges."""
    out: list[list[int]] = []
    for x in sorted(ranges):
        lo, hi = x >> 32, x & 0xFFFFFFFF
        if out and lo <= out[-1][1]:
            out[-1][1] = max(out[-1][1], hi)
        else:
            out.append([lo, hi])
    return [(a, b) for a, b in out]


def remove_repeats(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", length: int = 400, gram: int = GRAM, small: int = SMALL_GROUP, big: int = BIG_GROUP, report: int = REPORT) -> DataFrame:
    """(doc_id, n_bytes, spans array, kept binary, n_repeated) of every row; n_repeated: bytes in repeated passages of `report` bytes or more."""
    found = covered_ranges(docs, doc_id, text, length, gram, small, big, report)
    packed = F.shiftleft(F.col("lo").cast("long"), 32).bitwiseOR(F.col("hi").cast("long"))
    cover = cut(found.groupBy(*ROW_KEY).agg(F.collect_set(F.when(F.col("full"), packed)).alias("ranges"), F.collect_set(packed).alias("passages")))
    keyed = _keyed(docs, doc_id, text)
    bits = keyfilter.build(cover, "__h")
    joined = keyfilter.passing(keyed, "__h", bits).join(cover.hint("merge"), ROW_KEY, "left").select("doc_id", "__t", "ranges", "passages")
    none = F.lit(None).cast("array<long>")
    clean = keyfilter.passing(keyed, "__h", bits, False).select("doc_id", "__t", none.alias("ranges"), none.alias("passages"))
    kind = docs.schema[doc_id].dataType.simpleString()

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in pieces(batches, "__t"):
            texts, ranges, passages = (part.column(i).to_pylist() for i in (1, 2, 3))
            spans, kept, repeated = [], [], []
            for t, r, all_ in zip(texts, ranges, passages, strict=True):
                own, left, rest = merge_ranges(r or []), 0, []
                for a, b in own:
                    rest.append(t[left:a])
                    left = b
                spans.append([{"start": a, "end": b} for a, b in own])
                kept.append(b"".join([*rest, t[left:]]))
                repeated.append(sum(b - a for a, b in merge_ranges(all_ or [])))
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(t) for t in texts], pa.int64()), pa.array(spans, pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))), pa.array(kept, pa.binary()), pa.array(repeated, pa.int64())], ["doc_id", "n_bytes", "spans", "kept", "n_repeated"])

    return joined.unionByName(clean).mapInArrow(apply, f"doc_id {kind}, n_bytes long, spans array<struct<start:long,end:long>>, kept binary, n_repeated long")


def digest(removed: DataFrame) -> DataFrame:
    return removed.select("doc_id", "n_bytes", (F.col("n_bytes") - F.length("kept")).cast("long").alias("n_removed"), F.size("spans").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"), "n_repeated")
