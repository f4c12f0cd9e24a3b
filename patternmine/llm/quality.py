"""Quality classifier: regularised quadratic discriminant over document statistics.

Each class has a Gaussian over transformed statistics.  Its covariance is
shrunk towards the pooled one and a multiple of the identity; the score is the
logistic of the difference of log densities, computed with Cholesky factors
that are made once.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patternmine.llm.flat import Flat, pieces
from patternmine.llm.util import cut

FEATURES = (
    "log_words", "word_length", "word_spread", "upper", "digits", "punctuation", "symbols", "exclamation", "bars", "lines",
    "distinct", "non_ascii", "ends_marked", "short_words", "shouted_words", "repeats", "line_length", "spaces",
)
POOLED, IDENTITY = 0.3, 0.05
TEMPERATURE = 4.0


def _per_doc(mask: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    total = np.concatenate([np.zeros(1), np.cumsum(mask, dtype=np.float64)])
    return total[offsets[1:]] - total[offsets[:-1]]


_CLASS = np.zeros((7, 256), bool)
_CLASS[0, 65:91] = True
_CLASS[1, 48:58] = True
_CLASS[2, [ord(c) for c in ".,;:?'\"()-"]] = True
_CLASS[3, [ord(c) for c in "#$%&*@^~<>=+_/\\{}[]`"]] = True
_CLASS[4, ord("!")] = True
_CLASS[5, ord("|")] = True
_CLASS[6, 97:123] = True


def statistics(texts: pa.Array) -> np.ndarray:
    """(documents, features); empty texts get the statistics of no words."""
    f = Flat(texts)
    f.find_words()
    b, o = f.bytes, f.offsets
    n = np.maximum(np.diff(o).astype(np.float64), 1)
    words = np.diff(f.first).astype(np.float64)
    w = np.maximum(words, 1)
    upper, digit, punct, symbol, bang, bar, lower = (_per_doc(_CLASS[k][b], o) for k in range(7))
    high = _per_doc(b >= 128, o)
    line_feeds = _per_doc(b == 10, o)
    length = (f.ends - f.starts).astype(np.float64)
    mean = _per_doc(length, f.first) / w
    spread = np.sqrt(np.maximum(_per_doc(length**2, f.first) / w - mean**2, 0))
    last = b[f.ends - 1] if len(f.ends) else np.zeros(0, np.uint8)
    alnum = _CLASS[0] | _CLASS[1] | _CLASS[6]
    alnum[128:] = True
    marked = _per_doc(~alnum[last], f.first) / w
    short = _per_doc(length <= 3, f.first) / w
    ups = np.concatenate([np.zeros(1), np.cumsum(_CLASS[0][b])])
    shouted = _per_doc((ups[f.ends] - ups[f.starts] >= 2) if len(f.ends) else np.zeros(0), f.first) / w
    doc = f.doc_of_word()
    hashes = f.word_hashes()
    order = np.lexsort((hashes, doc))
    same = np.zeros(len(hashes), bool)
    same[1:] = (hashes[order][1:] == hashes[order][:-1]) & (doc[order][1:] == doc[order][:-1])
    repeated = np.bincount(doc[order][same], minlength=f.docs).astype(np.float64) if len(hashes) else np.zeros(f.docs)
    follows = np.zeros(len(hashes), bool)
    follows[1:] = (hashes[1:] == hashes[:-1]) & (doc[1:] == doc[:-1])
    root = np.sqrt
    return np.column_stack([
        np.log1p(words), mean, np.log1p(spread), root(upper / n), root(digit / n), root(punct / n), root(symbol / n), root(bang / n), root(bar / n), root(line_feeds / n),
        np.log((w - repeated + 1) / (w + 1)) / np.log(w + 2), root(high / n), marked, short, root(shouted), root(_per_doc(follows, f.first) / w),
        np.log1p(words / (line_feeds + 1)), root(np.maximum(n - words * mean, 0) / n),
    ])


def feature_table(docs: DataFrame) -> DataFrame:
    """(doc_id, x): one row per document, whole texts."""

    def run(batches):
        for batch in batches:
            for part in pieces(batch, "text"):
                x = statistics(part.column(1))
                lists = pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1) * x.shape[1], pa.int32()), pa.array(x.ravel()))
                yield pa.RecordBatch.from_arrays([part.column(0).cast(pa.int64()), lists], names=["doc_id", "x"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, x array<double>")


@dataclass
class Discriminant:
    """Standardised means, inverse Cholesky factors and log determinants of two classes."""

    center: np.ndarray
    scale: np.ndarray
    means: np.ndarray
    factors: np.ndarray
    offsets: np.ndarray
    temperature: float = TEMPERATURE

    @classmethod
    def fit(cls, n: np.ndarray, sums: np.ndarray, squares: np.ndarray, pooled: float = POOLED, identity: float = IDENTITY, temperature: float = TEMPERATURE) -> Discriminant:
        """From counts (2), sums (2, d) and sums of products (2, d, d).

        A class without rows is taken as a wide copy of the other; without any
        rows every score is one half.
        """
        d = sums.shape[1]
        total = n.sum()
        if total < 2:
            return cls(np.zeros(d), np.ones(d), np.zeros((2, d)), np.stack([np.eye(d)] * 2), np.zeros(2), temperature)
        center = sums.sum(0) / total
        scale = np.sqrt(np.maximum(np.diag(squares.sum(0)) / total - center**2, 1e-12))
        scale[scale < 1e-5] = 1.0
        means, covs = np.zeros((2, d)), np.zeros((2, d, d))
        for k in (0, 1):
            if n[k]:
                m = sums[k] / n[k]
                means[k] = (m - center) / scale
                covs[k] = (squares[k] / n[k] - np.outer(m, m)) / np.outer(scale, scale)
            else:
                covs[k] = np.eye(d)
        within = (n[:, None, None] * covs).sum(0) / total
        factors, offsets = np.zeros((2, d, d)), np.zeros(2)
        for k in (0, 1):
            # few rows: lean more on the pooled covariance
            lean = max(pooled, d / (d + n[k]))
            c = (1 - lean) * covs[k] + lean * within
            c = (1 - identity) * c + identity * np.eye(d) * max(np.trace(c) / d, 1e-3)
            low = np.linalg.cholesky(c)
            factors[k] = np.linalg.inv(low)
            offsets[k] = np.log((n[k] + 1) / (total + 2)) * temperature - np.log(np.diag(low)).sum()
        return cls(center, scale, means, factors, offsets, temperature)

    def score(self, x: np.ndarray) -> np.ndarray:
        """Chance of class 1."""
        z = np.clip((x - self.center) / self.scale, -12, 12)
        logs = [self.offsets[k] - 0.5 * (((z - self.means[k]) @ self.factors[k].T) ** 2).sum(1) for k in (0, 1)]
        return 1 / (1 + np.exp(-np.clip((logs[1] - logs[0]) / self.temperature, -60, 60)))


def fit(features: DataFrame, labels: DataFrame, **how) -> Discriminant:
    """Moments of the labelled rows, summed by Spark: a bounded number of sums whatever the data."""
    d = len(FEATURES)

    def moments(batches):
        n, sums, squares = np.zeros(2), np.zeros((2, d)), np.zeros((2, d, d))
        for batch in batches:
            x = np.array(batch.column(0).flatten()).reshape(-1, d)
            y = np.array(batch.column(1))
            for k in (0, 1):
                own = x[y == k]
                n[k] += len(own)
                sums[k] += own.sum(0)
                squares[k] += own.T @ own
        values = np.concatenate([n, sums.ravel(), squares.ravel()])
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(values)), pa.int32()), pa.array(values)], names=["i", "v"])

    marks = labels.filter(F.col("quality").isin(0, 1)).groupBy("doc_id").agg(F.max("quality").cast("int").alias("y"))
    rows = features.join(marks, "doc_id").select("x", "y").mapInArrow(moments, "i int, v double")
    values = np.zeros(2 + 2 * d + 2 * d * d)
    for r in rows.groupBy("i").agg(F.sum("v").alias("v")).collect():
        values[r["i"]] = r["v"]
    return Discriminant.fit(values[:2], values[2 : 2 + 2 * d].reshape(2, d), values[2 + 2 * d :].reshape(2, d, d), **how)


def held_out(doc_id, parts: int = 3, part: int = 1):
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(parts)) == part, F.lit(False))


def quality_scores(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """(doc_id, held_out, score, predicted), one row per document.

    Labels of held-out ids are not read.  Null text is empty; repeated rows are
    scored each; rows without id are scored and not learnt from; a doc_id with
    several labels counts as its highest; extra columns are ignored.
    """
    features = cut(feature_table(docs))
    seen = labels.select("doc_id", "quality").filter(~held_out(F.col("doc_id")))
    model = fit(features, seen)

    def run(batches):
        for batch in batches:
            x = np.array(batch.column(1).flatten()).reshape(-1, len(FEATURES))
            s = model.score(x)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(s), pa.array((s >= 0.5).astype(np.int32))], names=["doc_id", "score", "predicted"])

    return features.mapInArrow(run, "doc_id long, score double, predicted int").select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", "predicted")
