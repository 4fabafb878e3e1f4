"""Quality scores by a regularised quadratic discriminant over document statistics.

Each text is turned into a vector of transformed counts and shares. For either
class the mean and covariance of the labelled training rows are gathered in one
aggregate; covariances are shrunk to the pooled one and to its diagonal, and their
Cholesky factors are computed once and broadcast. The score is the posterior of
class 1 from the difference of the two log densities, each a Mahalanobis distance
and a log determinant.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import crc_of_id, slices, stage, table

SLICE_BYTES, PART = 4 << 20, 1 << 21
STATISTICS = (
    "log length", "log mean word length", "marks", "capitals", "digits", "repeated words", "sentence ends per word", "bars",
    "short words", "commonest word", "repeated lines", "log lines", "words with a mark at the end", "empty",
)
#: Classes of characters: letter, capital, digit, mark, sentence end, bar.
LETTER, CAPITAL, DIGIT, MARKS, STOP, BAR = (1 << i for i in range(6))

_CLASS: dict[str, np.ndarray] = {}


def class_table() -> np.ndarray:
    """Bits of the classes of each code point; made once per worker."""
    if "t" not in _CLASS:
        out = np.zeros(0x110000, np.uint8)
        for c in range(0x110000):
            s = chr(c)
            if s.isalpha():
                out[c] = LETTER | (CAPITAL if s.isupper() else 0)
            elif s.isdigit():
                out[c] = DIGIT
            elif not s.isspace() and s not in ".,;:?'\"()-":
                out[c] = MARKS
        for s in ".?!":
            out[ord(s)] |= STOP
        out[ord("|")] |= BAR
        _CLASS["t"] = out
    return _CLASS["t"]


def _counts(text: str) -> np.ndarray:
    """How many characters have each set of class bits; a long text is counted in parts."""
    total = np.zeros(256, np.int64)
    for i in range(0, len(text), PART):
        total += np.bincount(class_table()[np.frombuffer(text[i : i + PART].encode("utf-32-le", "surrogatepass"), np.uint32)], minlength=256)
    return total


def statistics(text: str | None) -> list[float]:
    """The transformed statistics of one whole text; null counts as empty."""
    text = text or ""
    by = _counts(text)
    bits = np.arange(256)
    letters, capitals, digits, marks, stops, bars = (int(by[(bits & b) != 0].sum()) for b in (LETTER, CAPITAL, DIGIT, MARKS, STOP, BAR))
    words = text.split()
    n, chars = len(words), max(1, len(text))
    seen = Counter(words)
    lines = [x for x in text.split("\n") if x.strip()]
    odd_end = sum(c for w, c in seen.items() if not w[-1].isalnum() and w[-1] not in ".,;:?'\")")
    short = sum(c for w, c in seen.items() if len(w) <= 3)
    # a few words more than there are, so that shares of very short texts stay near those of long ones
    per = n + 8
    root = lambda x: float(np.sqrt(x))
    return [
        float(np.log1p(len(text))),
        float(np.log1p(sum(len(w) * c for w, c in seen.items()) / max(1, n))),
        root(marks / (chars + 40)), root(capitals / (letters + 40)), root(digits / (chars + 40)), (n - len(seen)) / per, root(stops / per), root(bars / per),
        short / per, root(max(seen.values(), default=0) / per), (len(lines) - len(set(lines))) / (len(lines) + 2), float(np.log1p(len(lines))), root(odd_end / per), float(n == 0),
    ]


def features(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id and x array<double> for every row; no shuffle."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "text", SLICE_BYTES):
                x = np.array([statistics(t) for t in batch.column("text").to_pylist()], np.float64)
                lists = pa.ListArray.from_arrays(pa.array(np.arange(0, x.size + 1, len(STATISTICS), dtype=np.int32)), pa.array(x.ravel()))
                yield pa.RecordBatch.from_arrays([batch.column("id"), lists], ["id", "x"])

    kind = df.schema[id_col].dataType.simpleString()
    return df.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(work, f"id {kind}, x array<double>")


@dataclass
class Discriminant:
    """Per class: prior, mean, lower Cholesky factor of the covariance, log determinant."""

    priors: np.ndarray
    means: np.ndarray
    factors: np.ndarray
    logdets: np.ndarray

    def score(self, x: np.ndarray) -> np.ndarray:
        """Posterior of class 1 for each row."""
        logs = []
        for k in (0, 1):
            z = np.linalg.solve(self.factors[k], (x - self.means[k]).T)
            logs.append(np.log(self.priors[k]) - 0.5 * (np.einsum("ij,ij->j", z, z) + self.logdets[k]))
        return 1 / (1 + np.exp(np.clip(logs[0] - logs[1], -700, 700)))


def fit(n: np.ndarray, sums: np.ndarray, squares: np.ndarray, pool: float = 0.1, diagonal: float = 0.1, floor: float = 1e-4) -> Discriminant:
    """From counts (2), sums (2, d) and sums of products (2, d, d) of the classes.

    ``pool`` shrinks each covariance to the pooled one, ``diagonal`` towards its own
    diagonal, ``floor`` is added to it. A class with no rows takes the other's
    moments, so the score is the prior; priors count one row more than seen.
    """
    d = sums.shape[1]
    total = max(1.0, n.sum())
    means = np.array([sums[k] / n[k] if n[k] else sums.sum(axis=0) / total for k in (0, 1)])
    cov = np.array([squares[k] / n[k] - np.outer(means[k], means[k]) if n[k] else np.zeros((d, d)) for k in (0, 1)])
    pooled = (cov * n[:, None, None]).sum(axis=0) / total
    factors, logdets = [], []
    for k in (0, 1):
        own = (1 - pool) * cov[k] + pool * pooled if n[k] else pooled
        own = (1 - diagonal) * own + diagonal * np.diag(np.diag(own)) + floor * np.eye(d)
        lower = np.linalg.cholesky((own + own.T) / 2)
        factors.append(lower)
        logdets.append(2 * np.log(np.diag(lower)).sum())
    return Discriminant((n + 1) / (n.sum() + 2), means, np.array(factors), np.array(logdets))


def train_quality(labelled: DataFrame) -> Discriminant:
    """From rows (x, y): one aggregate of each task's moments; only 2 * (1 + d + d * d) sums reach the driver.

    All labelled rows count; null labels and labels other than 0 and 1 are left out.
    """
    d = len(STATISTICS)

    def moments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((2, 1 + d + d * d))
        for batch in batches:
            x = np.array(batch.column("x").flatten()).reshape(-1, d)
            y = np.array(batch.column("y"))
            for k in (0, 1):
                part = x[y == k]
                total[k] += np.concatenate([[len(part)], part.sum(axis=0), (part.T @ part).ravel()])
        at = np.arange(total.size)
        yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(total.ravel())], ["at", "v"])

    rows = labelled.where("y in (0, 1)").select("x", F.col("y").cast("int").alias("y")).mapInArrow(moments, "at int, v double")
    total = np.zeros(2 * (1 + d + d * d))
    for r in rows.groupBy("at").agg(F.sum("v").alias("v")).collect():
        total[r["at"]] = r["v"]
    total = total.reshape(2, -1)
    return fit(total[:, 0], total[:, 1 : 1 + d], total[:, 1 + d :].reshape(2, d, d))


def apply_quality(feats: DataFrame, model: Discriminant, threshold: float = 0.3) -> DataFrame:
    """id, score and predicted for rows of features()."""
    held = feats.sparkSession.sparkContext.broadcast((model.priors, model.means, model.factors, model.logdets))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = Discriminant(*held.value)
        for batch in batches:
            s = m.score(np.array(batch.column("x").flatten()).reshape(-1, len(STATISTICS))) if batch.num_rows else np.zeros(0)
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array(s), pa.array((s >= threshold).astype(np.int32))], ["id", "score", "predicted"])

    kind = feats.schema["id"].dataType.simpleString()
    return feats.mapInArrow(work, f"id {kind}, score double, predicted int")


def held_out(col: str = "doc_id") -> Column:
    return crc_of_id(col) % 5 == 0


def score_documents(docs: DataFrame, labels: DataFrame, threshold: float = 0.3) -> DataFrame:
    """doc_id, held_out, score and predicted for every row of docs, in any order.

    Labels of the hold-out fold are never looked at. Of several labels of one
    document the greatest counts; labels without a document are unused. Repeated
    rows of docs get one result each. Null and empty texts are scored by their
    statistics like any other. Without labels the score is 0.5 everywhere.
    """
    feats = stage(features(docs), "features")
    known = labels.where(F.col("quality").isNotNull() & F.col("doc_id").isNotNull() & ~held_out()).groupBy("doc_id").agg(F.max("quality").alias("y"))
    model = train_quality(feats.join(known, feats["id"] == known["doc_id"]).select("x", "y"))
    out = apply_quality(feats, model, threshold)
    return out.select(F.col("id").alias("doc_id"), held_out("id").alias("held_out"), "score", "predicted")


def op10_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A quality score of every document, learnt outside the hold-out fold; empty and null texts are scored too."""
    return score_documents(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
