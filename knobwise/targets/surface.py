"""A planted response surface with a known optimum: what a session tunes when no database is at hand."""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np


def _u(*parts: object) -> float:
    return int(hashlib.md5("|".join(map(str, parts)).encode()).hexdigest()[:8], 16) / 2**32


#: What a target reports of itself in each period.
METRICS = ("pages_read", "bytes_read", "read_wait", "log_flush", "log_wait", "rows_sorted", "cpu_ms", "net_bytes", "junk", "const_m")


@dataclass
class Surface:
    """Latency over knobs from [0, 1]: mem, log, disc, tax, flush, then idle or, in ``many``, lightly active ones.

    The best mem is the workload's optimum o, log follows mem, disc and flush want to
    be least; above 0.85 of mem there is a cliff. ``tight`` narrows all ranges.
    """

    o: float
    knobs: int = 5
    kind: str = "few"
    noise: float = 0.2
    seed: int = 0
    load: float = 1.0

    @property
    def names(self) -> list[str]:
        return ["mem", "log", "disc", "tax", "flush", *[f"k{i}" for i in range(self.knobs - 5)]]

    def centre(self, i: int) -> float:
        return _u("centre", i)

    def clean(self, x: np.ndarray) -> float:
        lo, hi = (0.35, 0.65) if self.kind == "tight" else (0.0, 1.0)
        v = lo + (hi - lo) * np.asarray(x, float)
        mem, log, disc = v[0], v[1], v[2]
        flush = 1 + round(4 * v[4]) if len(v) > 4 else 1
        out = 1 + 8 * (mem - self.o) ** 2 + 4 * (mem - log) ** 2 + 20 * max(mem - 0.85, 0) + 0.6 * disc + 0.15 * flush
        if self.kind == "many":
            out += sum(1.5 * (v[i] - self.centre(i)) ** 2 for i in range(5, len(v)))
        return float(out)

    def run(self, x: np.ndarray, period: int) -> float:
        """One observation, with the noise of its period."""
        scale = self.noise * (5 if self.kind == "noisy" else 1)
        return self.clean(x) + scale * (_u(self.seed, period, *np.round(x, 6).tolist()) - 0.5)

    def metrics(self, x: np.ndarray, period: int) -> np.ndarray:
        """Internal metrics of one observation, in the order of METRICS: three groups that move together, traffic, noise and a constant."""
        lo, hi = (0.35, 0.65) if self.kind == "tight" else (0.0, 1.0)
        mem, log, disc, tax = (lo + (hi - lo) * np.asarray(x, float))[:4]
        u = [_u(self.seed, period, i, *np.round(x, 6).tolist()) - 0.5 for i in range(9)]
        io, wal, cpu = self.load * (0.2 + max(self.o - mem, 0)), 0.1 + abs(mem - log), self.load * (0.3 + disc)
        return np.array([
            1000 * io * (1 + 0.02 * u[0]), 16384e3 * io * (1 + 0.02 * u[1]), 950 * io * (1 + 0.1 * u[2]), 400 * wal * (1 + 0.02 * u[3]), 8 * wal * (1 + 0.1 * u[4]),
            70 * cpu * (1 + 0.02 * u[5]), 3 * cpu * (1 + 0.1 * u[6]), 50 * tax + 1 + u[7], u[8], 7.0,
        ])

    def optimum(self) -> float:
        """Least clean latency, from a grid over mem and log (the rest is known)."""
        grid = np.arange(0, 101) / 100
        rest = [0.0, 0.0, 0.0, *[self.centre(i) for i in range(5, self.knobs)]]
        return min(self.clean(np.array([m, min(1, max(0, m + e)), *rest])) for m in grid for e in (-0.02, -0.01, 0, 0.01, 0.02))

    @property
    def default(self) -> np.ndarray:
        return np.array([0.1, 0.1, 1.0, 0.0, 1.0, *[0.0] * (self.knobs - 5)])
