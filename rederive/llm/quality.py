"""A quality classifier: regularised quadratic discriminant analysis of document statistics.

Each class has a mean and a covariance of its own, of transformed statistics of the whole text.  The covariance is
shrunk towards the pooled one and that towards a multiple of the identity; its Cholesky factor is kept, so that a
score costs one triangular product.  A score is the posterior of label 1: the logistic function of the difference of
the log-densities (from Mahalanobis distances and log-determinants) plus the log of the classes' odds.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rederive.llm import common as c

#: Labelled rows used for the fit; of more, those with the least hashes of their ids.
MAX_LABELLED = 200_000
#: A text of so many words has its statistics drawn half-way to the corpus mean: few words tell little.
FEW_WORDS = 6
#: Shares of the pooled covariance and of the identity in a class's covariance.
POOLED, RIDGE = 0.2, 0.02

NAMES = ["words", "word_length", "word_length_sd", "upper", "digits", "exclaim", "symbols", "commas_stops", "pipes", "non_ascii", "distinct_words", "distinct_pairs", "top_word", "capital_words", "odd_ends", "line_words", "distinct_lines", "long_words"]

_KIND = np.zeros(256, np.uint8)
_KIND[65:91] = 1
_KIND[48:58] = 2
_KIND[[33, 63]] = 3
_KIND[[*map(ord, "#$%&*+/<=>@\\^_`~{}[]\"")]] = 4
_KIND[[44, 46, 58, 59]] = 5
_KIND[124] = 6
_KIND[128:] = 7
_END = np.zeros(256, bool)
_END[[*range(33, 44), 47, *range(60, 63), 64, *range(91, 97), *range(123, 127)]] = True


def _per_doc(values: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Sums of values between consecutive indices of first."""
    total = np.concatenate([[0.0], np.cumsum(values, dtype=np.float64)])
    return total[first[1:]] - total[first[:-1]]


def _distinct(h: np.ndarray, doc: np.ndarray, docs: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values of h in each document, and the count of the most frequent one."""
    if not len(h):
        return np.zeros(docs), np.zeros(docs)
    order = np.lexsort((h, doc))
    h, doc = h[order], doc[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])
    at = np.flatnonzero(new)
    top = np.zeros(docs)
    np.maximum.at(top, doc[at], np.diff(np.append(at, len(h))))
    return np.bincount(doc[at], minlength=docs).astype(float), top


def statistics(texts) -> np.ndarray:
    """A row of transformed statistics for each text; empty and null texts have those of no words."""
    h, s, e, first, data = c.doc_words(texts)
    docs = len(first) - 1
    _, offsets = c.text_bytes(texts)
    size = (np.diff(offsets) - 1).astype(float)
    n = np.diff(first).astype(float)
    one = np.maximum(n, 1)
    width = (e - s).astype(float)
    mean = _per_doc(width, first) / one
    sd = np.sqrt(np.maximum(_per_doc(width**2, first) / one - mean**2, 0))
    kind = _KIND[data]
    share = [_per_doc(kind == k, offsets) / np.maximum(size, 1) for k in range(1, 8)]
    doc = np.repeat(np.arange(docs), np.diff(first))
    distinct, top = _distinct(h, doc, docs)
    pair, pair_doc = c.rolling(h, 2), doc[:-1]
    inside = doc[1:] == doc[:-1]
    pairs, _ = _distinct(pair[inside], pair_doc[inside], docs)
    capital = _per_doc((_KIND[data[s]] == 1) if len(s) else s, first) / one
    odd = _per_doc(_END[data[e - 1]] if len(e) else e, first) / one
    line = np.flatnonzero(data == 10)
    line_doc = np.searchsorted(offsets, line, "right") - 1
    before = np.searchsorted(s, line)
    start = np.concatenate([[0], before[:-1]]) if len(before) else before
    total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(h, dtype=np.uint64)])
    words_of_line = before - start
    some = words_of_line > 0
    lines = np.bincount(line_doc[some], minlength=docs).astype(float)
    unlike, _ = _distinct((total[before] - total[start])[some], line_doc[some], docs)
    long_ = _per_doc(width > 15, first) / one
    log = lambda x: np.log(x + 0.01)
    out = [np.log1p(n), np.log1p(mean), np.log1p(sd), *map(log, share), log(distinct / one), log(pairs / np.maximum(n - 1, 1)), log(top / one), log(capital), log(odd), np.log1p(n / np.maximum(lines, 1)), log(unlike / np.maximum(lines, 1)), log(long_)]
    return np.stack(out, 1)


class Discriminant:
    """Class means, Cholesky factors of the inverse covariances, log-determinants and log-odds."""

    def __init__(self, x: np.ndarray, y: np.ndarray, pooled: float = POOLED, ridge: float = RIDGE) -> None:
        self.centre, self.scale = (x.mean(0), np.maximum(x.std(0), 1e-3)) if len(x) else (0.0, 1.0)
        z = self.standard(x)
        self.classes = []
        parts = [z[y == k] for k in (0, 1)]
        self.prior = (len(parts[1]) + 0.5) / (len(x) + 1)
        if min(map(len, parts)) < 2:
            return  # a class without rows: the prior is all there is to say
        own = [np.cov(p.T, bias=True) for p in parts]
        both = sum(len(p) * s for p, s in zip(parts, own, strict=True)) / len(x)
        for p, s in zip(parts, own, strict=True):
            s = (1 - pooled) * s + pooled * both
            s = (1 - ridge) * s + ridge * np.trace(s) / len(s) * np.eye(len(s))
            low = np.linalg.cholesky(s)
            self.classes.append((p.mean(0), np.linalg.inv(low), 2 * np.log(np.diag(low)).sum()))

    def standard(self, x: np.ndarray) -> np.ndarray:
        """Standardised statistics without the number of words, by which they are drawn to the mean."""
        n = np.expm1(x[:, :1])
        return (np.clip((x - self.centre) / self.scale, -6, 6) * n / (n + FEW_WORDS))[:, 1:]

    def scores(self, x: np.ndarray) -> np.ndarray:
        z = self.standard(x)
        odds = np.full(len(z), np.log(self.prior / (1 - self.prior)))
        for sign, (mean, factor, det) in zip((-1, 1), self.classes, strict=False):
            odds += sign * -0.5 * ((((z - mean) @ factor.T) ** 2).sum(1) + det)
        return 1 / (1 + np.exp(-np.clip(odds, -500, 500)))


def with_statistics(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id and an array of statistics for each row."""
    schema = pa.schema([("doc_id", pa.int64()), ("x", pa.list_(pa.float64()))])

    def run(batches):
        for b in batches:
            for some in c.slices([b], "text"):
                x = statistics(some.column(1))
                flat = pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1, dtype=np.int32) * x.shape[1]), pa.array(x.ravel()))
                yield pa.RecordBatch.from_arrays([some.column(0), flat], schema=schema)

    return df.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "doc_id long, x array<double>")


def fit(stats: DataFrame, labels: DataFrame, label: str = "quality", max_labelled: int = MAX_LABELLED) -> Discriminant:
    """Fit on the statistics of labelled documents (labels: doc_id and the label, 0 or 1; other values and nulls are left
    out; of rows that repeat a doc_id each counts)."""
    rows = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("y")).where("doc_id is not null and y in (0, 1)")
    n = rows.count()
    if n > max_labelled:
        rows = rows.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < int((1 << 30) * max_labelled / n))
    got = stats.join(rows, "doc_id").select("doc_id", "x", "y").toPandas().sort_values(["doc_id", "y"])
    x = np.array(got["x"].tolist()).reshape(-1, len(NAMES))
    return Discriminant(x, got["y"].to_numpy())


def score(stats: DataFrame, model: Discriminant, threshold: float = 0.3) -> DataFrame:
    """doc_id, score (0 to 1) and predicted (1 from the threshold on) of each row of statistics."""
    schema = pa.schema([("doc_id", pa.int64()), ("score", pa.float64()), ("predicted", pa.int32())])

    def run(batches):
        for b in batches:
            p = model.scores(b.column(1).values.to_numpy().reshape(-1, len(NAMES))[: b.num_rows]) if b.num_rows else np.zeros(0)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(p), pa.array((p >= threshold).astype(np.int32))], schema=schema)

    return stats.select("doc_id", "x").mapInArrow(run, "doc_id long, score double, predicted int")
