"""Trend tests of many trails at once, as array work over Arrow batches: what is quadratic in a trail's length and sorts.

The same numbers as the column expressions of :mod:`.trend`, in the same order of summation.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ..runtime import ship_code
from ..settings import z_critical

#: Numbers of one work array.
CELLS = 1 << 20


def _sum(a: np.ndarray) -> np.ndarray:
    """Row sums from left to right."""
    out = np.zeros(len(a))
    for k in range(a.shape[1]):
        out = out + a[:, k]
    return out


def median_slopes(d: np.ndarray) -> np.ndarray:
    """Theil-Sen slope per entry of trails (rows); 0 below two entries."""
    i, j = np.triu_indices(d.shape[1], 1)
    if not len(i):
        return np.zeros(len(d))
    s = np.sort((d[:, j] - d[:, i]) / (j - i), axis=1)
    return (s[:, (len(i) - 1) // 2] + s[:, len(i) // 2]) / 2


def factors(rest: np.ndarray, alpha: float = 0.05) -> np.ndarray:
    """Variance factors of detrended trails."""
    n = rest.shape[1]
    out = np.ones(len(rest))
    if n < 3:
        return out
    below = (rest[:, None, :] < rest[:, :, None]).sum(2)
    equal = (rest[:, None, :] == rest[:, :, None]).sum(2)
    dev = below + (equal + 1) / 2 - (n + 1) / 2
    total = _sum(dev * dev)
    some = total > 0
    whole = np.zeros(len(rest))
    for k in range(1, n):
        rho = _sum(dev[:, : n - k] * dev[:, k:]) / np.where(some, total, 1.0)
        whole = whole + np.where(np.abs(rho) > z_critical(alpha) / np.sqrt(n), (n - k) * (n - k - 1) * (n - k - 2) * rho, 0.0)
    f = 1 + 2 * whole / (n * (n - 1.0) * (n - 2))
    return np.where(some & (f > 0), f, out)


def whitened(rest: np.ndarray, slope: np.ndarray) -> np.ndarray:
    """Detrended trails without their lag-1 correlation, with the trend put back."""
    n = rest.shape[1]
    dev = rest - (_sum(rest) / n)[:, None]
    den = _sum(dev * dev)
    r = np.where(den > 0, _sum(dev[:, :-1] * dev[:, 1:]) / np.where(den > 0, den, 1.0), 0.0)
    return rest[:, 1:] - r[:, None] * rest[:, :-1] + slope[:, None] * np.arange(1, n)


def scores(s: np.ndarray, var: np.ndarray) -> np.ndarray:
    """Normal scores with continuity correction."""
    flat = (s == 0) | (var <= 0)
    return np.where(flat, 0.0, (s - np.sign(s)) / np.sqrt(np.where(flat, 1.0, var)))


def tested(d: np.ndarray) -> np.ndarray:
    """Scores of trails (rows) without gap points."""
    n = d.shape[1]
    i, j = np.triu_indices(n, 1)
    s = np.sign(d[:, j] - d[:, i]).sum(1)
    t = (d[:, None, :] == d[:, :, None]).sum(2)
    return scores(s, (n * (n - 1) * (2 * n + 5) - ((t - 1) * (2 * t + 5)).sum(1)) / 18.0)


def variants(rows: DataFrame) -> DataFrame:
    """probe_id, sid, z, and the scores with the variance factor and after trend-free prewhitening, of rows with d, s, var and z."""
    ship_code(rows.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column("d")
            first, values = lists.offsets.to_numpy().astype(np.int64), lists.values.to_numpy(zero_copy_only=False).astype(np.float64)
            sizes = np.diff(first)
            factor, white = np.ones(len(sizes)), np.zeros(len(sizes))
            for n in np.unique(sizes[sizes > 0]).tolist():
                every, step = np.flatnonzero(sizes == n), max(1, CELLS // (n * n))
                for at in range(0, len(every), step):
                    some = every[at : at + step]
                    d = values[first[some][:, None] + np.arange(n)]
                    slope = median_slopes(d)
                    rest = d - slope[:, None] * np.arange(n)
                    factor[some], white[some] = factors(rest), tested(whitened(rest, slope))
            s, var = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("s", "var"))
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("probe_id", "sid", "z")), pa.array(scores(s, var * factor)), pa.array(white)], ["probe_id", "sid", "z", "z_autocorr", "z_prewhitened"])

    return rows.select("probe_id", "sid", "z", "s", "var", "d").mapInArrow(run, "probe_id bigint, sid bigint, z double, z_autocorr double, z_prewhitened double")
