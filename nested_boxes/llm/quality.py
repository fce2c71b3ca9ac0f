"""Quality classifier: document evidence combined with host and path posteriors by hierarchical empirical Bayes.

Document evidence is a log-likelihood ratio from features (hashed words that differ significantly between the classes and
binned shape measures): feature weights are counted on one half of at most `sample` labelled rows chosen by a hash of
their id, and a logistic regression on the other half combines word evidence and shape measures. Host and path rates
are posteriors of a beta-binomial hierarchy over all labelled rows: a host's rate shrinks toward the global rate, a path's
toward its host's, each with a strength fitted by moments from the spread between groups, so sparse sites stay near their
prior. All counts are grouped aggregations. A document's probability adds its evidence to the log-odds of its path.

The same model is fitted for the second label (toxic); a document is kept if it is likely good and not likely toxic.

Defined results: null text has no features, so its path decides; null hosts and paths are groups of their own; a host without
labels gets the global rate; without any labels every rate is 1/2; several labels of one id count each.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textcore import Words, as_bytes, cut, pieces, prepare, text_buffer

SAMPLE = 30_000
WORD_BITS = 20
BINS = 8
SHAPES = 6
N_FEATURES = (1 << WORD_BITS) + SHAPES * BINS
LEAST_Z = 4.5
LEAST_ROWS = 5
LEAST_SHARE = 0.002
TARGETS = ("quality", "toxic")


def shape_bins(data: np.ndarray, at: np.ndarray, words: Words) -> np.ndarray:
    """For each document and measure a bin number: shares of marks, capitals, digits and bars, mean word size, distinct words."""
    size = np.maximum(1, np.diff(at))

    def share(mask: np.ndarray) -> np.ndarray:
        total = np.concatenate([[0], np.cumsum(mask)])
        return (total[at[1:]] - total[at[:-1]]) / size

    n = np.diff(words.at)
    length = np.concatenate([[0], np.cumsum(words.end - words.start)])
    mean = (length[words.at[1:]] - length[words.at[:-1]]) / np.maximum(1, n)
    doc = words.docs()
    order = np.lexsort((words.key, doc))
    new = np.ones(len(doc), bool)
    new[1:] = (doc[order][1:] != doc[order][:-1]) | (words.key[order][1:] != words.key[order][:-1])
    distinct = np.bincount(doc[order][new], minlength=words.n_docs) / np.maximum(1, n)
    marks = ((data >= 33) & (data <= 47)) | ((data >= 58) & (data <= 64)) | ((data >= 91) & (data <= 96)) | ((data >= 123) & (data <= 126))
    capitals, digits, bars = (data >= 65) & (data <= 90), (data >= 48) & (data <= 57), data == 124
    # Bin edges of the measures.
    edges = [
        [0.02, 0.04, 0.06, 0.09, 0.13, 0.2, 0.3],
        [0.005, 0.02, 0.04, 0.08, 0.15, 0.3, 0.6],
        [0.002, 0.01, 0.02, 0.04, 0.08, 0.15, 0.3],
        [0.0005, 0.002, 0.005, 0.01, 0.02, 0.05, 0.1],
        [2.5, 3.5, 4.0, 4.5, 5.0, 6.0, 8.0],
        [0.1, 0.25, 0.4, 0.5, 0.6, 0.75, 0.9],
    ]
    values = [share(marks), share(capitals), share(digits), share(bars), mean, distinct]
    return np.stack([np.searchsorted(e, v, side="right") for e, v in zip(edges, values, strict=True)], axis=1)


def features(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(document, feature) pairs without repeats; empty texts have none."""
    words = Words(data, at)
    doc, word = words.docs(), (words.key >> np.uint64(64 - WORD_BITS)).astype(np.int64)
    bins = shape_bins(data, at, words)
    full = np.flatnonzero(np.diff(at) > 0)
    shape_doc = np.repeat(full, SHAPES)
    shape = ((1 << WORD_BITS) + np.arange(SHAPES)[None, :] * BINS + bins[full]).reshape(-1)
    both = np.unique(np.concatenate([doc, shape_doc]) * N_FEATURES + np.concatenate([word, shape]))
    return both // N_FEATURES, both % N_FEATURES


class Evidence:
    """For each target: weights of features, and how word evidence and each shape measure's evidence are combined."""

    def __init__(self, weights: np.ndarray, mixing: np.ndarray):
        self.weights, self.mixing = weights.astype(np.float32), mixing

    def parts(self, data: np.ndarray, at: np.ndarray) -> np.ndarray:
        """targets x documents x (1, word evidence, shape evidence...)."""
        doc, feature = features(data, at)
        n, words = len(at) - 1, feature < (1 << WORD_BITS)
        out = np.zeros((len(self.weights), n, 2 + SHAPES))
        out[:, :, 0] = 1.0
        for t, w in enumerate(self.weights):
            out[t, :, 1] = np.bincount(doc[words], weights=w[feature[words]], minlength=n)
            measure = (feature[~words] - (1 << WORD_BITS)) // BINS
            out[t, doc[~words], 2 + measure] = w[feature[~words]]
        out[:, np.diff(at) == 0] = 0.0
        return out

    def judge(self, data: np.ndarray, at: np.ndarray) -> np.ndarray:
        """targets x documents: log-likelihood ratios."""
        return np.einsum("tdp,tp->td", self.parts(data, at), self.mixing)


def logistic_fit(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, steps: int = 25) -> np.ndarray:
    """Newton steps for a ridge-penalised logistic regression; the first column is the intercept."""
    b = np.zeros(x.shape[1])
    penalty = np.full(x.shape[1], ridge)
    penalty[0] = 1e-6
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(x @ b, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + np.diag(penalty), x.T @ (y - p) - penalty * b)
        b = b + step
        if np.abs(step).max() < 1e-8:
            break
    return b


def fit_evidence(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, doc_id: str = "doc_id", text: str = "text") -> Evidence:
    """Feature weights from one half of the sample, their combination from the other."""
    chosen = labels.where(F.col(doc_id).isNotNull()).select(F.col(doc_id).alias("__k"), *(F.col(t).cast("int").alias(t) for t in TARGETS)).orderBy(F.xxhash64("__k"), *TARGETS).limit(sample)
    chosen = chosen.withColumn("half", F.pmod(F.xxhash64("__k", F.lit(1)), F.lit(2)))
    rows = docs.join(F.broadcast(chosen), F.col(doc_id) == F.col("__k")).select(as_bytes(text).alias("__t"), *TARGETS, "half")  # at most `sample` short rows

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums, totals = np.zeros((4, N_FEATURES), np.int32), np.zeros(4, np.int64)
        for part in pieces(batches, "__t"):
            doc, feature = features(*text_buffer(part.column(0)))
            for t in range(2):
                y = part.column(1 + t).fill_null(-1).to_numpy(zero_copy_only=False)
                for value in (0, 1):
                    np.add.at(sums[2 * t + value], feature[y[doc] == value], 1)
                    totals[2 * t + value] += int((y == value).sum())
        kinds = np.flatnonzero(sums.any(axis=0))
        at = np.concatenate([kinds, [N_FEATURES]])
        yield pa.RecordBatch.from_arrays([pa.array(at, pa.int32()), *(pa.array(np.concatenate([sums[i, kinds], [totals[i]]]), pa.int64()) for i in range(4))], ["f", "q0", "q1", "t0", "t1"])

    table = cut(rows.where("half = 0").select("__t", *TARGETS).mapInArrow(count, "f int, q0 long, q1 long, t0 long, t1 long").groupBy("f").agg(*(F.sum(c).alias(c) for c in ("q0", "q1", "t0", "t1"))))
    total = table.where(F.col("f") == N_FEATURES).first()
    weights = np.zeros((2, N_FEATURES))
    for t, (no, yes) in enumerate((("q0", "q1"), ("t0", "t1"))):
        n0, n1 = (total[no], total[yes]) if total else (0, 0)
        if n0 and n1:
            p0, p1 = (F.col(no) + 1) / (n0 + 2), (F.col(yes) + 1) / (n1 + 2)
            pooled = (F.col(no) + F.col(yes) + 1) / (n0 + n1 + 2)
            z = (p1 - p0) / F.sqrt(pooled * (1 - pooled) * (1 / n0 + 1 / n1))
            enough = F.col(no) + F.col(yes) >= max(LEAST_ROWS, LEAST_SHARE * (n0 + n1))
            # a feature that clears the test lies in a share of the sample's rows, so these are few
            for f, w in table.where((F.col("f") < N_FEATURES) & enough & ((F.abs(z) >= LEAST_Z) | (F.col("f") >= (1 << WORD_BITS)))).select("f", F.log(p1 / p0)).collect():
                weights[t, f] = w
    model = Evidence(weights, np.zeros((2, 2 + SHAPES)))
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in pieces(batches, "__t"):
            x = shared.value.parts(*text_buffer(part.column(0)))
            yield pa.RecordBatch.from_arrays([part.column(1), part.column(2), pa.array(x.transpose(1, 0, 2).reshape(part.num_rows, -1).tolist(), pa.list_(pa.float64()))], [*TARGETS, "x"])

    found = rows.where("half = 1").select("__t", *TARGETS).mapInArrow(measure, "quality int, toxic int, x array<double>").collect()  # at most `sample` short rows
    if found:
        x = np.array([r.x for r in found]).reshape(len(found), 2, 2 + SHAPES)
        for t, name in enumerate(TARGETS):
            y = np.array([-1 if r[name] is None else r[name] for r in found])
            own = y >= 0
            if own.any() and 0 < y[own].mean() < 1:
                rate = y[own].mean()
                model.mixing[t] = logistic_fit(x[own, t], y[own].astype(np.float64))
                model.mixing[t, 0] -= np.log(rate / (1 - rate))
    return model


def strength(mean: float, groups: float, n: float, n_squared: float, spread: float) -> float:
    """Prior strength of a beta-binomial by moments: the spread of group rates beyond binomial noise."""
    if groups < 2 or n <= 0 or not 0 < mean < 1:
        return 1e6
    scale = n - n_squared / n
    between = (spread - (groups - 1) * mean * (1 - mean)) / max(scale, 1e-9)
    return float(min(1e6, max(1.0, mean * (1 - mean) / between - 1))) if between > 0 else 1e6


def posteriors(sites: DataFrame, target: str) -> DataFrame:
    """(host, path, <target>_host, <target>_rate) of every site, from rows (host, path, labels, times): shrunk rates."""
    rate = f"{target}_rate"
    known = F.when(F.col(target).isNotNull(), F.col("times")).otherwise(0)
    paths = sites.groupBy("host", "path").agg(F.sum(known).alias("n"), F.sum(F.coalesce(F.col(target), F.lit(0)) * F.col("times")).alias("y"))
    hosts = paths.groupBy("host").agg(F.sum("n").alias("hn"), F.sum("y").alias("hy"))
    whole = hosts.agg(F.sum("hn").alias("n"), F.sum("hy").alias("y")).first()
    n, y = float(whole.n or 0), float(whole.y or 0)
    mean = (y + 1) / (n + 2)
    square = F.when(F.col("hn") > 0, F.col("hn") * F.pow(F.col("hy") / F.greatest("hn", F.lit(1)) - mean, 2)).otherwise(0.0)
    m = hosts.agg(F.sum((F.col("hn") > 0).cast("int")).alias("g"), F.sum(F.col("hn") * F.col("hn").cast("double")).alias("n2"), F.sum(square).alias("s")).first()
    host_strength = strength(mean, float(m.g or 0), n, float(m.n2 or 0), float(m.s or 0))
    hosts = hosts.withColumn(f"{target}_host", (F.col("hy") + mean * host_strength) / (F.col("hn") + host_strength))
    both = paths.join(hosts.select(F.col("host").alias("__host"), f"{target}_host"), F.col("host").eqNullSafe(F.col("__host"))).select("host", "path", "n", "y", f"{target}_host")
    own = F.when(F.col("n") > 0, F.col("n") * F.pow(F.col("y") / F.greatest("n", F.lit(1)) - F.col(f"{target}_host"), 2)).otherwise(0.0)
    p = both.agg(F.sum((F.col("n") > 0).cast("int")).alias("g"), F.sum(F.col("n") * F.col("n").cast("double")).alias("n2"), F.sum(own).alias("s")).first()
    path_strength = strength(mean, float(p.g or 0), n, float(p.n2 or 0), float(p.s or 0))
    return both.select("host", "path", f"{target}_host", ((F.col("y") + F.col(f"{target}_host") * path_strength) / (F.col("n") + path_strength)).alias(rate))


def classify(docs: DataFrame, labels: DataFrame, host: str = "host", path: str = "path", doc_id: str = "doc_id", text: str = "text", sample: int = SAMPLE) -> DataFrame:
    """(doc_id, evidence, host_rate, path_rate, score, toxic_evidence, toxic_score, keep) of every row."""
    prepare(docs.sparkSession)
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.col(host).cast("string").alias("host"), F.col(path).cast("string").alias("path"), F.col(text).alias("text"))
    own = labels.select(F.col(doc_id).alias("doc_id"), *(F.col(t).cast("int").alias(t) for t in TARGETS))
    model = docs.sparkSession.sparkContext.broadcast(fit_evidence(rows, own, sample))

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in pieces(batches, "__t"):
            found = model.value.judge(*text_buffer(part.column(3)))
            yield pa.RecordBatch.from_arrays([*part.columns[:3], *(pa.array(x) for x in found)], ["doc_id", "host", "path", "evidence", "toxic_evidence"])

    kind = rows.schema["doc_id"].dataType.simpleString()
    scored = rows.select("doc_id", "host", "path", as_bytes("text").alias("__t")).mapInArrow(read, f"doc_id {kind}, host string, path string, evidence double, toxic_evidence double")
    sites = cut(rows.select("doc_id", "host", "path").join(own.hint("merge"), "doc_id", "left").groupBy("host", "path", *TARGETS).agg(F.count("*").alias("times")))
    out = scored
    for t in TARGETS:
        rates = posteriors(sites, t)
        out = out.join(rates.withColumnsRenamed({"host": "__host", "path": "__path"}), F.col("host").eqNullSafe(F.col("__host")) & F.col("path").eqNullSafe(F.col("__path"))).drop("__host", "__path")

    def logistic(evidence: str, rate: str):  # noqa: ANN202
        x = F.col(evidence) + F.log(F.col(rate) / (1 - F.col(rate)))
        return 1 / (1 + F.exp(-F.greatest(F.lit(-500.0), F.least(F.lit(500.0), x))))

    out = out.withColumn("score", logistic("evidence", "quality_rate")).withColumn("toxic_score", logistic("toxic_evidence", "toxic_rate"))
    return out.select("doc_id", "evidence", F.col("quality_host").alias("host_rate"), F.col("quality_rate").alias("path_rate"), "score", "toxic_evidence", "toxic_score", ((F.col("score") >= 0.5) & (F.col("toxic_score") < 0.5)).alias("keep"))
