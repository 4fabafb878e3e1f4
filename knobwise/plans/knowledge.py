"""What past workloads teach a session: which metrics tell workloads apart, which knobs matter, and whom a target is like.

The repository's part for one target system is a few matrices per workload: metrics
are pruned and knobs ranked once, mapping is done anew each period.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from ..operators.encode import poly2_matrix, poly2_names
from ..operators.factor import factor_analysis, pick_factors
from ..operators.gp import Posterior
from ..operators.kmeans import choose_k, fit_kmeans
from ..operators.lasso import lasso_path


@dataclass
class PastWorkload:
    """Trials of one workload: configurations in the unit box, internal metrics, target metric."""

    name: str
    x: np.ndarray
    metrics: np.ndarray
    y: np.ndarray


def kept_metrics(values: np.ndarray) -> list[int]:
    """One metric of each group of metrics that move together: factor analysis, k-means on the loadings, the member nearest to each centre."""
    live = np.flatnonzero(values.std(axis=0) > 1e-12 * np.maximum(1, np.abs(values.mean(axis=0))))
    if len(live) < 3:
        return live.tolist()
    corr = np.corrcoef(values[:, live].T)
    load, _ = factor_analysis(corr, pick_factors(corr), "pc")
    centres, label, _ = fit_kmeans(load, choose_k(load, min(15, max(2, len(live) // 2 + 1))))
    gap = np.linalg.norm(load - centres[label], axis=1)
    return sorted(int(live[min(np.flatnonzero(label == c), key=lambda i: (round(gap[i], 9), i))]) for c in np.unique(label))


def knob_order(past: list[PastWorkload], names: list[str], steps: int = 20) -> list[int]:
    """Knobs by their entry into the Lasso path over second-degree features; targets are standardized within their workload."""
    def standard(a: np.ndarray) -> np.ndarray:
        return (a - a.mean(axis=0)) / np.maximum(a.std(axis=0), 1e-12)

    y = np.concatenate([standard(w.y) for w in past])
    f, labels = standard(poly2_matrix(np.vstack([w.x for w in past]), names)), poly2_names(names)
    _, path = lasso_path(f.T @ f / len(y), f.T @ y / len(y), steps)
    entry = np.where((path != 0).any(axis=0), (path != 0).argmax(axis=0), steps)
    size = np.abs(path[-1])
    parts = [set(label.replace("^2", "").replace("*", ":").split(":")) for label in labels]
    key = {k: min(((int(e), -float(s)) for e, s, p in zip(entry, size, parts, strict=True) if k in p), default=(steps, 0.0)) for k in names}
    return sorted(range(len(names)), key=lambda i: (key[names[i]], i))


class Knowledge:
    """Past workloads with their pruned metrics, decile edges, knob order, and a process per workload that fills in configurations it never ran."""

    def __init__(self, past: list[PastWorkload], names: list[str]):
        self.past = sorted(past, key=lambda w: w.name)
        everything = np.vstack([w.metrics for w in self.past])
        self.kept = kept_metrics(everything)
        self.edges = np.quantile(everything[:, self.kept], np.arange(1, 10) / 10, axis=0)
        self.order = knob_order(self.past, names)
        self.models = []
        for w in self.past:
            m = w.metrics[:, self.kept]
            mean, sd = m.mean(axis=0), np.maximum(m.std(axis=0), 1e-12)
            self.models.append((Posterior(w.x, (m - mean) / sd, np.full(len(w.x), 0.01), 0.7), mean, sd))

    def bins(self, values: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(self.edges[:, i], values[:, i], side="right") for i in range(values.shape[1])], axis=1) + 1

    def scores(self, x: np.ndarray, metrics: np.ndarray) -> np.ndarray:
        """Per past workload the mean over metrics of the distances of binned values at the session's configurations."""
        own, out = self.bins(metrics[:, self.kept]), []
        for model, mean, sd in self.models:
            there = self.bins(model.predict(x)[0] * sd + mean)
            out.append(np.sqrt(((own - there) ** 2).sum(axis=0)).mean())
        return np.array(out)

    def match(self, x: np.ndarray, metrics: np.ndarray) -> PastWorkload:
        """The most similar past workload; before the first trial, and among equals, the first by name."""
        return self.past[int(self.scores(x, metrics).round(9).argmin())] if len(x) else self.past[0]
