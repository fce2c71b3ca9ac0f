"""Near-duplicate classes by DartMinHash signatures, banded joins and exact checks.

A text is the multiset of its five-word shingles (one shingle of all words if it has fewer); similarity is weighted
Jaccard, the sum of least counts over the sum of greatest. Darts: each shingle owns weight regions [0,1), [1,2), [2,4) ...;
in each, hashed exponential gaps give the ranks of its darts, thrown until the document's rank limit (expected number of
darts over total weight); a dart counts if its hashed weight lies under the shingle's count. Each dart falls on one of
`size` coordinates and the earliest stays; documents with an empty coordinate are thrown again with a doubled limit. The
work is one hash per shingle plus the darts, not shingles times coordinates.

Texts with the same words are one node. All pairs of nodes that share a band are judged, each once. Pairs that meet in small
buckets only are rows: estimates far from the threshold decide, others are counted exactly. Large buckets are dealt into
blocks by hash, and each pair of blocks is one group whose pairs are all counted exactly; of a group leave only each
node's number of links and links that span its components. Classes are connected components.

Defined results: texts without a word (null, empty) are alone in their class; repeated rows are in one class; the class id
is the least document id of the class (a null id counts as the least); ids may be of any type that has an order; other columns,
whatever their names, are not read and, by `keep_one`, returned as they are; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import keyfilter
from .graph import components
from .textcore import Words, as_bytes, cut, everything, mix, named, pieces, prepare, text_buffer, trim

SHINGLE = 5
SIZE = 128
BANDS, ROWS = 25, 5
THRESHOLD = 0.8
#: Estimates outside are decided without counting: over three standard deviations (0.035) from the threshold.
SURE_NO, SURE_YES = 0.66, 0.93
#: Buckets of more nodes are compared block against block; a block has about so many nodes and words at most.
LARGE, BLOCK_NODES, BLOCK_WORDS = 16, 768, 500_000
#: Shingles in at least this share of a block's nodes are counted by a dense product, so many at a time; others by their lists.
DENSE_SHARE, DENSE_COLUMNS, LISTED = 1 / 16, 4096, 1 << 22


def shingles(words: Words, width: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """(document, key) of all shingles, in document order."""
    first, key = words.grams(width)
    doc = words.docs()[first] if len(first) else first
    short = np.flatnonzero((np.diff(words.at) < width) & (np.diff(words.at) > 0))
    if len(short):
        extra = np.zeros(len(short), np.uint64)
        for j in range(width - 1):
            has = words.at[short] + j < words.at[short + 1]
            extra[has] = mix(extra[has] * np.uint64(31) + words.key[words.at[short[has]] + j])
        doc, key = np.concatenate([doc, short]), np.concatenate([key, extra])
        order = np.argsort(doc, kind="stable")
        doc, key = doc[order], key[order]
    return doc, key


def counted(doc: np.ndarray, key: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct (document, key) with counts, sorted."""
    order = np.lexsort((key, doc))
    doc, key = doc[order], key[order]
    new = np.ones(len(doc), bool)
    new[1:] = (doc[1:] != doc[:-1]) | (key[1:] != key[:-1])
    at = np.flatnonzero(new)
    return doc[at], key[at], np.diff(np.concatenate([at, [len(doc)]]))


def dart_signatures(doc: np.ndarray, key: np.ndarray, weight: np.ndarray, n_docs: int, size: int = SIZE) -> np.ndarray:
    """n_docs x size earliest darts (32-bit fingerprints); rows of documents without weight are zero."""
    best = np.full(n_docs * size, np.uint64(0xFFFFFFFFFFFFFFFF))
    total = np.bincount(doc, weights=weight, minlength=n_docs)
    limit = np.where(total > 0, size * (np.log(size) + 2.0) / np.maximum(total, 1e-300), 0.0)
    todo = total > 0
    shift = np.uint64(64 - int(size).bit_length() + 1)
    while todo.any():
        own = todo[doc]
        d0, k0, w0 = doc[own], key[own], weight[own]
        low, level = 0.0, 0
        while len(d0):
            span = 1.0 if level == 0 else low
            d, k, w, r, turn = d0, mix(k0 ^ np.uint64(0xA24BAED4963EE407 + level)), w0, np.zeros(len(d0)), 0
            while len(d):
                turn += 1
                h = mix(k + np.uint64((turn * 0x9FB21C651E98DF25) & 0xFFFFFFFFFFFFFFFF))
                r = r - np.log(((h >> np.uint64(11)).astype(np.float64) + 0.5) * 2.0**-53) / span
                keep = r <= limit[d]
                d, k, w, r, h = d[keep], k[keep], w[keep], r[keep], mix(h[keep] + np.uint64(0x589965CC75374CC3))
                under = low + span * (h & np.uint64(0xFFFFF)).astype(np.float64) * 2.0**-20 < w
                packed = (r[under].astype(np.float32).view(np.uint32).astype(np.uint64) << np.uint64(32)) | ((h[under] >> np.uint64(20)) & np.uint64(0xFFFFFFFF))
                np.minimum.at(best, d[under] * size + (h[under] >> shift).astype(np.int64), packed)
            low, level = low + span, level + 1
            more = w0 > low
            d0, k0, w0 = d0[more], k0[more], w0[more]
        todo &= (best.reshape(n_docs, size) == np.uint64(0xFFFFFFFFFFFFFFFF)).any(axis=1)
        limit = np.where(todo, limit * 2, limit)
    return (best.reshape(n_docs, size) & np.uint64(0xFFFFFFFF)).astype(np.uint32) * (total > 0)[:, None].astype(np.uint32)


def node_keys(words: Words) -> np.ndarray:
    """One key for each document's sequence of words."""
    place = np.arange(len(words.key)) - np.repeat(words.at[:-1], np.diff(words.at))
    total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(mix(words.key ^ mix(place.astype(np.uint64) + np.uint64(1))))])
    return mix(total[words.at[1:]] - total[words.at[:-1]] + np.diff(words.at).astype(np.uint64))


def _row_hash(doc_id: str, text: str) -> Column:
    return F.xxhash64(named(doc_id), named(text)).alias("__h")


def sketch(docs: DataFrame, doc_id: str, text: str) -> DataFrame:
    """(__d, __h, node, n_words, sig binary) of every row; __h is a hash of id and text, as ids need not be unique."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in pieces(batches, "__t"):
            words = Words(*text_buffer(part.column(1)))
            doc, key, weight = counted(*shingles(words))
            sig = dart_signatures(doc, key, weight.astype(np.float64), words.n_docs)
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(2), pa.array(node_keys(words).view(np.int64)), pa.array(np.diff(words.at), pa.int64()), pa.array([s.tobytes() for s in sig], pa.binary())], ["__d", "__h", "node", "n_words", "sig"])

    kind = docs.schema[doc_id].dataType.simpleString()
    return docs.select(named(doc_id).alias("__d"), as_bytes(named(text)).alias("__t"), _row_hash(doc_id, text)).mapInArrow(run, f"__d {kind}, __h long, node long, n_words long, sig binary")


def band_keys(sig: np.ndarray) -> np.ndarray:
    """n x BANDS keys of signatures."""
    rows = sig[:, : BANDS * ROWS].reshape(len(sig), BANDS, ROWS).astype(np.uint64)
    key = np.tile(np.arange(1, BANDS + 1, dtype=np.uint64), (len(sig), 1))
    for j in range(ROWS):
        key = mix(key * np.uint64(0x9E3779B97F4A7C15) + rows[:, :, j])
    return key


def signatures(column: pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.uint32).reshape(-1, SIZE)


def bands(nodes: DataFrame) -> DataFrame:
    """(node, n_words, place, band) of every node: the key of each of its bands."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n = batch.num_rows
            key, own = band_keys(signatures(batch.column(2))), pa.array(np.repeat(np.arange(n), BANDS))
            yield pa.RecordBatch.from_arrays([batch.column(0).take(own), batch.column(1).take(own), pa.array(np.tile(np.arange(BANDS, dtype=np.int32), n)), pa.array(key.reshape(-1).view(np.int64))], ["node", "n_words", "place", "band"])

    return nodes.select("node", "n_words", "sig").mapInArrow(run, "node long, n_words long, place int, band long")


def judge(pairs: DataFrame, nodes: DataFrame, large: DataFrame) -> DataFrame:
    """(a, b, estimate) of pairs of nodes that share no large bucket; large has the bits of each node's bands in one."""
    sig = nodes.select("node", "sig").join(large.hint("merge"), "node", "left").withColumn("large", F.coalesce("large", F.lit(0)))
    both = pairs.join(sig.select(F.col("node").alias("a"), F.col("sig").alias("sa"), "large").hint("merge"), "a").join(sig.select(F.col("node").alias("b"), F.col("sig").alias("sb")).hint("merge"), "b")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            same = signatures(batch.column(2)) == signatures(batch.column(3))
            bits = (batch.column(4).to_numpy()[:, None] >> np.arange(BANDS)) & 1 == 1
            own = ~(same[:, : BANDS * ROWS].reshape(-1, BANDS, ROWS).all(axis=2) & bits).any(axis=1)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(same.mean(axis=1), pa.float64())], ["a", "b", "estimate"]).filter(pa.array(own))

    return both.select("a", "b", "sa", "sb", "large").mapInArrow(run, "a long, b long, estimate double")


def bags_of(wanted: DataFrame, docs: DataFrame, nodes: DataFrame, doc_id: str, text: str) -> DataFrame:
    """(node, bag of keys and counts) of wanted nodes, from the shingles of one text of each."""
    who = cut(nodes.select("node", "one").join(wanted.hint("merge"), "node").select("node", F.col("one.__d").alias("__r"), F.col("one.__h").alias("__g")))
    keyed = docs.select(named(doc_id).alias("__d"), _row_hash(doc_id, text), as_bytes(named(text)).alias("__t"))
    # only these texts are shuffled, apart from the filter's few false positives
    few = keyfilter.passing(keyed, "__h", keyfilter.build(who, "__g"))
    texts = few.join(who.hint("merge"), F.col("__d").eqNullSafe(F.col("__r")) & (F.col("__h") == F.col("__g"))).select("node", "__t")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in pieces(batches, "__t"):
            words = Words(*text_buffer(part.column(1)))
            node = part.column(0).to_numpy()
            right = node_keys(words).view(np.int64) == node  # row hashes could meet by chance
            doc, key, weight = counted(*shingles(words))
            at = np.searchsorted(doc, np.arange(words.n_docs + 1))
            raw = [(key[a:b].tobytes(), weight[a:b].astype(np.uint32).tobytes()) if ok else None for a, b, ok in zip(at[:-1], at[1:], right, strict=True)]
            rows = [i for i, x in enumerate(raw) if x]
            yield pa.RecordBatch.from_arrays([pa.array(node[rows]), pa.array([raw[i][0] for i in rows], pa.binary()), pa.array([raw[i][1] for i in rows], pa.binary())], ["node", "keys", "counts"])

    return texts.mapInArrow(run, "node long, keys binary, counts binary").groupBy("node").agg(F.min(F.struct("keys", "counts")).alias("bag"))


def count_exactly(pairs: DataFrame, bags: DataFrame) -> DataFrame:
    """(a, b, similarity) of pairs."""
    both = pairs.join(bags.select(F.col("node").alias("a"), F.col("bag").alias("x")).hint("merge"), "a").join(bags.select(F.col("node").alias("b"), F.col("bag").alias("y")).hint("merge"), "b")

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for xk, xc, yk, yc in zip(*(batch.column(i).to_pylist() for i in range(2, 6)), strict=True):
                a, b = np.frombuffer(xk, np.uint64), np.frombuffer(yk, np.uint64)
                na, nb = np.frombuffer(xc, np.uint32).astype(np.int64), np.frombuffer(yc, np.uint32).astype(np.int64)
                _, i, j = np.intersect1d(a, b, assume_unique=True, return_indices=True)
                least = int(np.minimum(na[i], nb[j]).sum())
                out.append(least / max(1, int(na.sum() + nb.sum()) - least))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(out, pa.float64())], ["a", "b", "similarity"])

    return both.select("a", "b", "x.keys", "x.counts", F.col("y.keys").alias("k2"), F.col("y.counts").alias("c2")).mapInArrow(compare, "a long, b long, similarity double")


def least_sums(left: list[tuple[np.ndarray, np.ndarray]], right: list[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
    """The sum of least counts of every bag (keys, counts) on the left with every one on the right."""
    both = left + right
    size = np.array([int(c.sum()) for _, c in both], np.int64)
    count = np.concatenate([c for _, c in both])
    # a shingle that occurs c times is c elements, so that a sum of least counts is a number of shared elements
    turn = np.arange(size.sum()) - np.repeat(np.cumsum(count) - count, count)
    element = np.unique(mix(np.repeat(np.concatenate([k for k, _ in both]), count) + mix(turn.astype(np.uint64))), return_inverse=True)[1]
    row, cut_at, n = np.repeat(np.arange(len(both)), size), int(size[: len(left)].sum()), len(right)
    ea, ra, eb, rb = element[:cut_at], row[:cut_at], element[cut_at:], row[cut_at:] - len(left)
    often = np.bincount(eb, minlength=len(element) + 1)
    out = np.zeros((len(left), n))
    dense = np.flatnonzero(often >= max(2, DENSE_SHARE * n))
    place = np.full(len(often), -1)
    place[dense] = np.arange(len(dense))
    for first in range(0, len(dense), DENSE_COLUMNS):
        width = min(DENSE_COLUMNS, len(dense) - first)
        x, y = np.zeros((len(left), width), np.float32), np.zeros((n, width), np.float32)
        for m, e, r in ((x, ea, ra), (y, eb, rb)):
            own = (place[e] >= first) & (place[e] < first + width)
            m[r[own], place[e[own]] - first] = 1
        out += x @ y.T
    rare = place[ea] < 0
    ea, ra, rb = ea[rare], ra[rare], rb[np.argsort(eb, kind="stable")]
    start, many = (np.cumsum(often) - often)[ea], often[ea]
    total = np.concatenate([[0], np.cumsum(many)])
    i = 0
    while i < len(ea):
        j = max(i + 1, int(np.searchsorted(total, total[i] + LISTED, side="right")) - 1)
        at = np.repeat(start[i:j] - (total[i:j] - total[i]), many[i:j]) + np.arange(total[j] - total[i])
        out += np.bincount(np.repeat(ra[i:j], many[i:j]) * n + rb[at], minlength=out.size).reshape(out.shape)
        i = j
    return out


def block_links(part: pa.Table, threshold: float) -> pa.Table:
    """Links between two blocks of a bucket (or inside one), without pairs that an earlier large bucket has.

    Rows (node, null, number of documents linked), and (a, b, 0) of links that span the components.
    """
    alone = part["low"][0].as_py() == part["high"][0].as_py()
    node, place, side = part["node"].to_numpy(), part["place"][0].as_py(), part["side"].to_numpy()
    key = np.frombuffer(b"".join(part["bands"].to_pylist()), np.uint64).reshape(-1, BANDS)
    large = (part["large"].to_numpy()[:, None] >> np.arange(BANDS)) & 1 == 1
    a = np.arange(len(node)) if alone else np.flatnonzero(side == 0)
    b = a if alone else np.flatnonzero(side == 1)
    new = np.triu(np.ones((len(a), len(b)), bool), 1) if alone else np.ones((len(a), len(b)), bool)
    for t in range(place):
        i, j = np.flatnonzero(large[a, t]), np.flatnonzero(large[b, t])
        new[np.ix_(i, j)] &= key[a[i], t][:, None] != key[b[j], t][None, :]
    rows, columns = np.flatnonzero(new.any(axis=1)), np.flatnonzero(new.any(axis=0))
    none = pa.table({"a": pa.array([], pa.int64()), "b": pa.array([], pa.int64()), "n": pa.array([], pa.int64())})
    if not len(rows):
        return none
    a, b, new = a[rows], b[columns], new[np.ix_(rows, columns)]
    keys, counts = part["keys"], part["counts"]
    left, right = ([(np.frombuffer(keys[i].as_py(), np.uint64), np.frombuffer(counts[i].as_py(), np.uint32).astype(np.int64)) for i in x.tolist()] for x in (a, b))
    least = least_sums(left, right)
    total = np.array([c.sum() for _, c in left])[:, None] + np.array([c.sum() for _, c in right])[None, :]
    linked = new & (least / np.maximum(1, total - least) >= threshold)
    degree, copies = np.zeros(len(node), np.int64), part["copies"].to_numpy()
    degree[a] += (linked * copies[b][None, :]).sum(axis=1)
    degree[b] += (linked * copies[a][:, None]).sum(axis=0)
    label, spans = np.arange(len(node)), []
    for i in np.flatnonzero(linked.any(axis=1)).tolist():
        mates = b[linked[i]]
        other, at = np.unique(label[mates], return_index=True)
        at, other = at[other != label[a[i]]], other[other != label[a[i]]]
        if len(at):
            spans.extend((node[a[i]], node[m]) for m in mates[at].tolist())
            label[np.isin(label, other)] = label[a[i]]
    has = np.flatnonzero(degree)
    first, second = np.array([x for x, _ in spans], np.int64), np.array([y for _, y in spans], np.int64)
    return pa.table({"a": pa.array(np.concatenate([node[has], first]), pa.int64()), "b": pa.concat_arrays([pa.nulls(len(has), pa.int64()), pa.array(second, pa.int64())]), "n": pa.array(np.concatenate([degree[has], np.zeros(len(first), np.int64)]), pa.int64())})


def large_links(mates: DataFrame, nodes: DataFrame, large: DataFrame, bags: DataFrame, threshold: float) -> DataFrame:
    """What block_links gives for all pairs of blocks of all large buckets."""

    def keyed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.set_column(1, "bands", pa.array([k.tobytes() for k in band_keys(signatures(batch.column(1)))], pa.binary()))

    def linked(part: pa.Table) -> pa.Table:
        found = block_links(part, threshold)
        trim()
        return found

    own = nodes.select("node", "sig", F.col("n").alias("copies")).join(large.hint("merge"), "node").mapInArrow(keyed, "node long, bands binary, copies long, large long").join(bags.hint("merge"), "node").select("node", "bands", "copies", "large", "bag.keys", "bag.counts")
    blocks = F.greatest(F.ceil(F.col("n") / BLOCK_NODES), F.ceil(F.col("words") / BLOCK_WORDS)).cast("int")
    dealt = mates.where(F.col("n") > LARGE).withColumn("blocks", blocks).withColumn("block", F.pmod(F.xxhash64("node", "band"), "blocks").cast("int"))
    met = dealt.select("node", "band", "place", "block", F.explode(F.expr("sequence(0, blocks - 1)")).alias("other"))
    pairs = met.select("node", "band", "place", F.least("block", "other").alias("low"), F.greatest("block", "other").alias("high"), (F.col("block") > F.col("other")).cast("int").alias("side"))
    return pairs.join(own.hint("merge"), "node").groupBy("band", "low", "high").applyInArrow(linked, "a long, b long, n long")


def links_of(docs: DataFrame, nodes: DataFrame, doc_id: str, text: str, threshold: float = THRESHOLD) -> tuple[DataFrame, DataFrame]:
    """Links of nodes that share a band: (a, b) of those that share small buckets only, and large_links of the others."""
    keys = bands(nodes)
    buckets = keys.groupBy("band").agg(F.count("*").alias("n"), F.sum("n_words").alias("words")).where("n > 1")
    mates = cut(keys.select("node", "place", "band").join(buckets.hint("merge"), "band"))
    large = cut(mates.where(F.col("n") > LARGE).groupBy("node").agg(F.sum(F.expr("shiftleft(1L, place)")).alias("large")))
    small = mates.where(F.col("n") <= LARGE)
    pairs = small.select("band", F.col("node").alias("a")).join(small.select("band", F.col("node").alias("b")).hint("merge"), "band").where("a < b").select("a", "b").distinct()
    judged = cut(judge(pairs, nodes, large))
    sure = judged.where(F.col("estimate") >= SURE_YES).select("a", "b")
    unsure = judged.where((F.col("estimate") < SURE_YES) & (F.col("estimate") >= SURE_NO)).select("a", "b")
    wanted = unsure.select(F.col("a").alias("node")).union(unsure.select(F.col("b").alias("node"))).union(large.select("node")).distinct()
    bags = cut(bags_of(wanted, docs, nodes, doc_id, text))
    exact = count_exactly(unsure, bags).where(F.col("similarity") >= threshold).select("a", "b")
    return cut(sure.unionByName(exact)), cut(large_links(mates, nodes, large, bags, threshold))


def near_duplicates(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """(doc_id, class_id, class_size, n_links, is_kept, row_hash) of every row.

    class_id is the least document id of the class, n_links the number of other rows that the row is linked to (rows with the
    same words are linked, and a link of two texts is one of each of their rows). is_kept marks one
    (id, text) of each class: rows that repeat both are all marked.
    """
    prepare(docs.sparkSession)
    rows = cut(sketch(docs, doc_id, text))
    worded = rows.where("n_words > 0")
    nodes = cut(worded.groupBy("node").agg(F.min(F.struct("__d", "__h")).alias("one"), F.count("*").alias("n"), F.min("n_words").alias("n_words"), F.min("sig").alias("sig")))
    links, blocks = links_of(docs, nodes, doc_id, text, threshold)
    roots = components(links.unionByName(blocks.where("b IS NOT NULL").select("a", "b")))
    copies = nodes.select(F.col("node").alias("mate"), "n")
    ends = links.select(F.explode(F.array(F.struct(F.col("a").alias("node"), F.col("b").alias("mate")), F.struct(F.col("b").alias("node"), F.col("a").alias("mate")))).alias("e")).select("e.*").join(copies.hint("merge"), "mate").select("node", "n")
    degree = ends.unionByName(blocks.where("b IS NULL").select(F.col("a").alias("node"), "n")).groupBy("node").agg(F.sum("n").alias("n_links"))
    named = nodes.select("node", "one", "n").join(roots.hint("merge"), "node", "left").withColumn("root", F.coalesce("root", "node")).join(degree.hint("merge"), "node", "left")
    classes = named.groupBy("root").agg(F.min("one").alias("first"), F.sum("n").alias("class_size"))
    of_node = named.join(classes.hint("merge"), "root").select("node", "first", "class_size", (F.coalesce("n_links", F.lit(0)) + F.col("n") - 1).alias("n_links"))
    kept = F.col("__d").eqNullSafe(F.col("first.__d")) & (F.col("__h") == F.col("first.__h"))
    found = worded.select("__d", "__h", "node").join(of_node.hint("merge"), "node").select(F.col("__d").alias("doc_id"), F.col("first.__d").alias("class_id"), "class_size", "n_links", kept.alias("is_kept"), F.col("__h").alias("row_hash"))
    alone = rows.where("n_words = 0").select(F.col("__d").alias("doc_id"), F.col("__d").alias("class_id"), F.lit(1).cast("long").alias("class_size"), F.lit(0).cast("long").alias("n_links"), F.lit(True).alias("is_kept"), F.col("__h").alias("row_hash"))
    return found.unionByName(alone)


def keep_one(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row of each class, unchanged; rows without a word stay, one for each (id, text)."""
    verdicts = near_duplicates(docs, doc_id, text).groupBy(F.col("doc_id").alias("__k"), F.col("row_hash").alias("__g")).agg(F.first("is_kept").alias("__kept"), F.count("*").alias("__n"))
    touched = cut(verdicts.where("NOT __kept OR __n > 1"))  # rows that go, and rows that repeat an id and a text
    keyed = docs.select(named(doc_id).alias("__d"), _row_hash(doc_id, text), F.struct(*everything(docs)).alias("__row"))
    bits = keyfilter.build(touched, "__g")
    joined = keyfilter.passing(keyed, "__h", bits).join(touched.hint("merge"), [F.col("__d").eqNullSafe(F.col("__k")), F.col("__h") == F.col("__g")], "left")
    untouched = joined.where("__n IS NULL").select("__row.*")
    repeats = joined.where("__kept").dropDuplicates(["__d", "__h"]).select("__row.*")
    return keyfilter.passing(keyed, "__h", bits, False).select("__row.*").unionByName(untouched).unionByName(repeats)
