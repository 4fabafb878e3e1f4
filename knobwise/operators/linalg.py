"""Sufficient statistics of a matrix that stays in Spark: one pass, one small block."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F



@dataclass
class Moments:
    """Number of rows, means, and centred cross products of columns; mergeable."""

    names: list[str]
    n: float
    mean: np.ndarray
    cross: np.ndarray

    def merge(self, other: Moments) -> Moments:
        n = self.n + other.n
        if not n:
            return self
        d = other.mean - self.mean
        return Moments(self.names, n, self.mean + d * other.n / n, self.cross + other.cross + np.outer(d, d) * self.n * other.n / n)

    def correlation(self) -> np.ndarray:
        """Correlations; a constant column has 0 with all others."""
        sd = np.sqrt(np.maximum(np.diag(self.cross), 0))
        ok = sd > 1e-12 * np.maximum(1, np.abs(self.mean) * np.sqrt(max(self.n, 1)))
        inv = np.where(ok, 1 / np.where(ok, sd, 1), 0)
        out = self.cross * inv[:, None] * inv
        np.fill_diagonal(out, 1)
        return out

    def sd(self) -> np.ndarray:
        return np.sqrt(np.maximum(np.diag(self.cross), 0) / max(self.n, 1))

    def regression(self, targets: list[str]) -> tuple[np.ndarray, np.ndarray, list[str]]:
        """X'X / n and X'Y / n of the standardized other columns and targets, and the features' names; constants become 0."""
        r = self.correlation()
        sd = self.sd()
        at = [self.names.index(t) for t in targets]
        rest = [i for i in range(len(self.names)) if i not in at]
        live = sd > 1e-12
        r = r * live[:, None] * live
        return r[np.ix_(rest, rest)], r[np.ix_(rest, at)], [self.names[i] for i in rest]


def moments(df: DataFrame, cols: list[str], expand: Callable[[np.ndarray], np.ndarray] | None = None, names: list[str] | None = None) -> Moments:
    """Moments of columns of df, or of what ``expand`` makes of a batch of them (``names`` are its columns).

    Each task folds its batches to a count, means and cross products around its own
    means, so nothing is lost by cancellation, and sends one such triple; the triples
    are merged by FAN tasks, and then on the driver, which sees FAN of them however
    many rows there are. Rows with a null in any column are left out.
    """
    names = names or cols
    p = len(names)

    def fold(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = Moments(names, 0.0, np.zeros(p), np.zeros((p, p)))
        for batch in batches:
            x = np.column_stack([c.to_numpy(zero_copy_only=False).astype(np.float64) for c in batch.columns]) if batch.num_rows else np.zeros((0, len(cols)))
            x = x[~np.isnan(x).any(axis=1)]
            if not len(x):
                continue
            x = expand(x) if expand else x
            m = x.mean(axis=0)
            total = total.merge(Moments(names, float(len(x)), m, (x - m).T @ (x - m)))
        yield pa.RecordBatch.from_arrays([pa.array([total.n]), pa.array([total.mean.tobytes()], pa.binary()), pa.array([total.cross.tobytes()], pa.binary())], ["n", "mean", "cross"])

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = Moments(names, 0.0, np.zeros(p), np.zeros((p, p)))
        for batch in batches:
            for n, m, c in zip(*[col.to_pylist() for col in batch.columns], strict=True):
                total = total.merge(Moments(names, n, np.frombuffer(m), np.frombuffer(c).reshape(p, p)))
        yield pa.RecordBatch.from_arrays([pa.array([total.n]), pa.array([total.mean.tobytes()], pa.binary()), pa.array([total.cross.tobytes()], pa.binary())], ["n", "mean", "cross"])

    kind = "n double, mean binary, cross binary"
    parts = df.select(*[F.col(f"`{c}`").cast("double").alias(f"c{i}") for i, c in enumerate(cols)]).mapInArrow(fold, kind)
    # merged in a tree: a level of few tasks first, so that the driver sees at most FAN triples
    rows = parts.repartition(FAN).mapInArrow(join, kind).collect()
    total = Moments(names, 0.0, np.zeros(p), np.zeros((p, p)))
    for r in rows:
        total = total.merge(Moments(names, r["n"], np.frombuffer(r["mean"]), np.frombuffer(r["cross"]).reshape(p, p)))
    return total


#: Triples that reach the driver.
FAN = 8


def ols(xx: np.ndarray, xy: np.ndarray, n: float) -> tuple[np.ndarray, np.ndarray]:
    """Weights and t statistics of least squares from standardized moments; the pseudo-inverse bears collinear columns."""
    inv = np.linalg.pinv(xx, rcond=1e-10)
    w = inv @ xy
    rank = np.linalg.matrix_rank(xx, tol=1e-8)
    residual = max(0.0, 1 - float(xy @ w)) * n / max(1.0, n - rank - 1)
    se = np.sqrt(np.maximum(np.diag(inv) * residual / n, 1e-300))
    return w, w / se


def ridge(xx: np.ndarray, xy: np.ndarray, penalty: float) -> np.ndarray:
    return np.linalg.solve(xx + penalty * np.eye(len(xx)), xy)
