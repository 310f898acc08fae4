"""Bands and rows for similarity thresholds, the slice grid, and its cost."""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def collision_prob(s: Column, b: int, r: int) -> Column:
    """Probability that two sketches of similarity s share at least one of b bands of r rows."""
    return 1 - F.pow(1 - F.pow(s, r), b)


@lru_cache(maxsize=4096)
def choose_bands(k: int, delta: float, w_fp: float = 0.5, w_fn: float = 0.5, rows: str = "any") -> tuple[int, int]:
    """rows: `any`, `divisors` of k, or `fours` (multiples of four, for slices four times as wide).

    (bands, rows), bands x rows at most k, that minimise the weighted areas of false positives and negatives at delta.

    Both are free: fewer bands than fit can cost less. Equal costs go to fewer rows, then to fewer bands.
    """
    low, high = (np.arange(200) + 0.5) / 200 * delta, delta + (np.arange(200) + 0.5) / 200 * (1 - delta)
    best = (math.inf, (1, 1))
    for r in range(1, k + 1):
        if rows == "divisors" and k % r or rows == "fours" and r % 4:
            continue
        b = np.arange(1, k // r + 1 if delta > 0 else 2)
        fp = (1 - (1 - low**r) ** b[:, None]).mean(1) * delta
        fn = ((1 - high**r) ** b[:, None]).mean(1) * (1 - delta)
        cost = w_fp * fp + w_fn * fn
        at = int(np.flatnonzero(cost <= cost.min() + 1e-12)[0])
        if cost[at] < best[0] - 1e-12:
            best = (float(cost[at]), (int(b[at]), r))
    return best[1]


def thresholds(step: float) -> list[float]:
    """step, 2 step, ... up to and with 1."""
    n = max(1, round(1 / step))
    return [min(1.0, round((i + 1) * step, 10)) for i in range(n)]


@dataclass(frozen=True)
class Grid:
    """Bands and rows of each threshold, and the slices that all of them are made of."""

    k: int
    step: float
    deltas: tuple[float, ...]
    bands: tuple[tuple[int, int], ...]  # (b, r) of each threshold
    g: int  # slice width: the greatest common divisor of all r

    @property
    def n_slices(self) -> int:
        """Slices that some band uses."""
        return max(b * (r // self.g) for b, r in self.bands)

    def n_slices_from(self, least: float) -> int:
        """Slices that some band of a threshold from `least` up uses."""
        return max(b * (r // self.g) for d, (b, r) in zip(self.deltas, self.bands) if d >= least - 1e-9)

    @property
    def stack_tables(self) -> int:
        """Hash tables of one index per threshold."""
        return sum(b for b, _ in self.bands)

    def masks(self, least: float = 0.0) -> list[tuple[float, list[int]]]:
        """(threshold, bit masks of its bands over slice positions), highest threshold first."""
        out = []
        for d, (b, r) in reversed(list(zip(self.deltas, self.bands))):
            w = r // self.g
            if d >= least - 1e-9:
                out.append((d, [((1 << w) - 1) << (j * w) for j in range(b)]))
        return out

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(d, b, r) for d, (b, r) in zip(self.deltas, self.bands)], "delta double, b int, r int")


@lru_cache(maxsize=256)
def make_grid(k: int = 64, step: float = 0.05, rows: str = "any", deltas: tuple[float, ...] | None = None) -> Grid:
    ds = tuple(deltas or thresholds(step))
    bands = tuple(choose_bands(k, d, rows=rows) for d in ds)
    return Grid(k, step, ds, bands, math.gcd(*(r for _, r in bands)))


def index_cost(spark: SparkSession, settings: list[tuple[int, float, str]]) -> DataFrame:
    """Hash tables a set needs: one index per threshold against slices, and their ratio."""
    rows = []
    for k, step, kind in settings:
        g = make_grid(k, step, kind)
        rows.append((k, step, kind, g.g, g.stack_tables, -(-k // g.g), g.stack_tables / -(-k // g.g)))
    return spark.createDataFrame(rows, "k int, step double, rows_from string, slice_width int, stack_tables int, slice_tables int, ratio double")
