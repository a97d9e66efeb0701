"""Quality classifier: regularised quadratic discriminant over transformed document statistics.

Each whole text becomes a vector of statistics. The class means and covariances are sums over all labelled training rows, added
up by Spark; the driver sees one number per class and matrix cell. A class covariance is shrunk to the pooled one and to a scaled
identity, and its Cholesky factor is kept with the model, so that a score costs two triangular products: the difference of
the classes' Mahalanobis log densities, plus the log odds of the classes, through a logistic curve whose slope is a parameter.

Defined cases: null or empty text has all-zero statistics and still gets a score; training rows with null label or no document are
left out; a document labelled more than once counts by its lowest label; without rows of both classes every score is the
share of label 1 (0.5 without any); repeated rows are scored each; texts are measured whole, however long; further columns are left aside.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fairshare.llm.common import saved

STATISTICS = ("log_bytes", "log_words", "symbols", "punctuation", "digits", "upper", "space", "newlines", "high_bytes", "byte_entropy", "word_length", "word_spread", "longest_word", "distinct_words", "top_word", "distinct_triples", "dup_lines", "symbol_words", "line_length")
_SYMBOLS = np.zeros(256, bool)
_SYMBOLS[list(b"#*$%&|<>")] = True
_KINDS = {
    "symbols": _SYMBOLS,
    "punctuation": np.array([chr(i) in "!\"'()+,-./:;=?@[\\]^_`{}~" for i in range(256)]),
    "digits": np.array([48 <= i <= 57 for i in range(256)]),
    "upper": np.array([65 <= i <= 90 for i in range(256)]),
    "space": np.array([i in (9, 10, 11, 12, 13, 32) for i in range(256)]),
    "newlines": np.array([i == 10 for i in range(256)]),
    "high_bytes": np.array([i >= 128 for i in range(256)]),
}
_SPLIT = re.compile(rb"[\x20\x09-\x0D]+")


def statistics(text: str | None) -> np.ndarray:
    """The transformed statistics of one whole text: logarithms of sizes, square roots of shares."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    out = dict.fromkeys(STATISTICS, 0.0)
    if not raw:
        return np.zeros(len(STATISTICS))
    counts = np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
    n = len(raw)
    out["log_bytes"] = np.log1p(n)
    for name, kind in _KINDS.items():
        out[name] = np.sqrt(counts[kind].sum() / n)
    shares = counts[counts > 0] / n
    out["byte_entropy"] = float(-(shares * np.log(shares)).sum())
    words = [w for w in _SPLIT.split(raw) if w]
    if words:
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        seen: dict[bytes, int] = {}
        for w in words:
            seen[w] = seen.get(w, 0) + 1
        ids = np.fromiter(map(hash, words), np.int64, len(words)).astype(np.uint64)
        triples = ids[:-2] * np.uint64(0x9E3779B97F4A7C15) ^ ids[1:-1] * np.uint64(0xC2B2AE3D27D4EB4F) ^ ids[2:]
        lines = [x for x in raw.split(b"\n") if x.strip()]
        out |= {
            "log_words": np.log1p(len(words)),
            "word_length": np.log(sizes.mean()),
            "word_spread": np.log1p(sizes.std()),
            "longest_word": np.log(sizes.max()),
            "distinct_words": np.log(len(seen)) - np.log(len(words)),
            "top_word": np.sqrt(max(seen.values()) / len(words)),
            "distinct_triples": np.sqrt(1 - len(np.unique(triples)) / len(triples)) if len(triples) else 0.0,
            "dup_lines": np.sqrt(1 - len(set(lines)) / len(lines)) if lines else 0.0,
            "symbol_words": np.sqrt(sum(1 for w in words if w.translate(None, b"#*$%&|<>") != w) / len(words)) if counts[_SYMBOLS].any() else 0.0,
            "line_length": np.log1p(n / max(1, len(lines))),
        }
    return np.array([out[k] for k in STATISTICS])


@dataclass(frozen=True)
class Discriminant:
    """Class means, inverse Cholesky factors and log determinants, with the log odds and the curve's slope."""

    means: np.ndarray
    factors: np.ndarray
    log_dets: np.ndarray
    log_odds: float
    slope: float
    constant: float | None = None

    @staticmethod
    def fit(counts: np.ndarray, sums: np.ndarray, products: np.ndarray, pooled: float, ridge: float, slope: float) -> Discriminant:
        """From each class's count, sum of vectors and sum of outer products."""
        d = sums.shape[1]
        if min(counts) < 2:
            return Discriminant(np.zeros((2, d)), np.zeros((2, d, d)), np.zeros(2), 0.0, slope, float(counts[1] / sum(counts)) if sum(counts) else 0.5)
        means = sums / counts[:, None]
        own = products / counts[:, None, None] - np.einsum("ci,cj->cij", means, means)
        shared = np.einsum("c,cij->ij", counts / counts.sum(), own)
        factors, log_dets = [], []
        scale = np.diag(np.maximum(np.diag(shared), 1e-6))
        for c in range(2):
            cov = (1 - ridge) * ((1 - pooled) * own[c] + pooled * shared) + ridge * scale
            low = np.linalg.cholesky(cov)
            factors.append(np.linalg.inv(low))
            log_dets.append(2 * np.log(np.diag(low)).sum())
        return Discriminant(means, np.array(factors), np.array(log_dets), float(np.log(counts[1] / counts[0])), slope)

    def score(self, x: np.ndarray) -> np.ndarray:
        if self.constant is not None:
            return np.full(len(x), self.constant)
        density = [-0.5 * (((x - self.means[c]) @ self.factors[c].T) ** 2).sum(1) - 0.5 * self.log_dets[c] for c in range(2)]
        z = np.clip(self.slope * (density[1] - density[0] + self.log_odds), -40, 40)
        return 1 / (1 + np.exp(-z))


def measured(docs: DataFrame) -> DataFrame:
    """doc_id and the vector of statistics of every document."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 1024):
                part = batch.slice(at, 1024)
                x = [statistics(t.as_py()) for t in part.column(1)]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(x, pa.list_(pa.float64()))], names=["doc_id", "x"])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, x array<double>")


def fit(vectors: DataFrame, label: str, pooled: float = 0.5, ridge: float = 0.05, slope: float = 0.5) -> Discriminant:
    """Fits on all rows of ``vectors`` (x, label 0 or 1); tasks send up one sum per class and cell."""
    d = len(STATISTICS)

    def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((2, 1 + d + d * d))
        for batch in batches:
            x = batch.column(0).flatten().to_numpy(zero_copy_only=False).reshape(-1, d)
            y = batch.column(1).to_numpy(zero_copy_only=False)
            for c in range(2):
                own = x[y == c]
                total[c] += np.concatenate([[len(own)], own.sum(0), (own.T @ own).ravel()])
        k = total.shape[1]
        yield pa.RecordBatch.from_arrays([pa.array(np.repeat([0, 1], k), pa.int32()), pa.array(np.tile(np.arange(k), 2), pa.int32()), pa.array(total.ravel())], names=["c", "k", "v"])

    cells = vectors.select("x", F.col(label).cast("int").alias("y")).mapInArrow(sums, "c int, k int, v double").groupBy("c", "k").agg(F.sum("v").alias("v")).collect()
    total = np.zeros((2, 1 + d + d * d))
    for r in cells:
        total[r["c"], r["k"]] = r["v"]
    return Discriminant.fit(total[:, 0], total[:, 1 : 1 + d], total[:, 1 + d :].reshape(2, d, d), pooled, ridge, slope)


def scored(vectors: DataFrame, model: Discriminant) -> DataFrame:
    kind = vectors.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = batch.column(1).flatten().to_numpy(zero_copy_only=False).reshape(-1, len(STATISTICS))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(model.score(x))], names=["doc_id", "score"])

    return vectors.select("doc_id", "x").mapInArrow(run, f"doc_id {kind}, score double")


def quality_scores(docs: DataFrame, labels: DataFrame, folds: int = 5, cutoff: float = 0.3, **options) -> DataFrame:
    """doc_id, held_out, score, predicted; the fold is the crc32 of the id's text, and fold 0 is never learnt from."""
    fold = F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))) % folds
    vectors = saved(measured(docs), "vectors")
    marked = labels.where(F.col("doc_id").isNotNull() & F.col("quality").isin(0, 1)).groupBy("doc_id").agg(F.min("quality").alias("_y"))
    training = vectors.where(fold != 0).join(marked, "doc_id")
    out = scored(vectors, fit(training, "_y", **options))
    return out.select("doc_id", (fold == 0).alias("held_out"), "score", (F.col("score") >= cutoff).cast("int").alias("predicted"))
