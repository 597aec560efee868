"""Rotation to principal axes, fitted on both inputs together, and the common scale to the unit cube."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from gridknn.arrow import matrix


@dataclass(frozen=True)
class Rotation:
    mean: np.ndarray
    axes: np.ndarray  # columns, by falling variance
    variances: np.ndarray
    kind: str

    def apply(self, x: np.ndarray) -> np.ndarray:
        return (x - self.mean) @ self.axes


@dataclass(frozen=True)
class AxisScale:
    """One factor for all axes, and a shift and extent for each: (x - shift) * factor lies in [0, extent], extents at most 1."""

    shift: np.ndarray
    factor: float
    extent: np.ndarray

    def apply(self, x: np.ndarray) -> np.ndarray:
        return (x - self.shift) * self.factor


def moments(df: DataFrame, d: int) -> tuple[int, np.ndarray, np.ndarray]:
    """Rows, mean and scatter matrix; partial sums per task about the task's own mean are merged pairwise, 16 of them on the driver."""

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        state = (0, np.zeros(d), np.zeros((d, d)))
        for batch in batches:
            x = matrix(batch.column(batch.schema.get_field_index("vec")), d)
            if len(x):
                m = x.mean(0)
                state = _merge(state, (len(x), m, (x - m).T @ (x - m)))
        yield _moment_row(state)

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        state = (0, np.zeros(d), np.zeros((d, d)))
        for batch in batches:
            for r in batch.to_pylist():
                state = _merge(state, _moment_state(r, d))
        yield _moment_row(state)

    schema = "n bigint, mean binary, scatter binary"
    state = (0, np.zeros(d), np.zeros((d, d)))
    for r in df.select("vec").mapInArrow(partial, schema).coalesce(16).mapInArrow(merge, schema).collect():
        state = _merge(state, _moment_state(r.asDict(), d))
    return state


def _merge(a, b):
    n = a[0] + b[0]
    if not n or not a[0] or not b[0]:
        return a if a[0] else b
    gap = b[1] - a[1]
    return n, a[1] + gap * (b[0] / n), a[2] + b[2] + np.outer(gap, gap) * (a[0] * b[0] / n)


def _moment_row(s) -> pa.RecordBatch:
    return pa.RecordBatch.from_pydict({"n": [s[0]], "mean": [s[1].tobytes()], "scatter": [s[2].tobytes()]}, schema=pa.schema([("n", pa.int64()), ("mean", pa.binary()), ("scatter", pa.binary())]))


def _moment_state(r: dict, d: int):
    return r["n"], np.frombuffer(bytes(r["mean"])), np.frombuffer(bytes(r["scatter"])).reshape(d, d)


def fit_rotation(df: DataFrame, d: int, kind: str = "pca", sample: float | None = None) -> Rotation:
    """Principal axes of a point set (the union of both inputs).  "variance_order" only permutes axes, which keeps every L_p distance."""
    if kind == "none":
        return Rotation(np.zeros(d), np.eye(d), np.ones(d), kind)
    n, mean, scatter = moments(df.sample(sample, seed=7) if sample else df, d)
    cov = scatter / max(1, n)
    if kind == "variance_order":
        order = np.argsort(-np.diag(cov), kind="stable")
        return Rotation(np.zeros(d), np.eye(d)[:, order], np.diag(cov)[order], kind)
    values, axes = np.linalg.eigh(cov)
    axes = axes[:, ::-1]
    largest = np.abs(axes).argmax(0)
    axes = axes * np.where(axes[largest, np.arange(d)] < 0, -1.0, 1.0)
    return Rotation(mean, axes, values[::-1], kind)


def fit_scale(df: DataFrame, rotation: Rotation, d: int) -> AxisScale:
    """Smallest and largest coordinate per rotated axis, one row a task."""

    def ends(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lo, hi = np.full(d, np.inf), np.full(d, -np.inf)
        for batch in batches:
            x = rotation.apply(matrix(batch.column(0), d))
            if len(x):
                lo, hi = np.minimum(lo, x.min(0)), np.maximum(hi, x.max(0))
        yield pa.RecordBatch.from_pydict({"lo": [lo.tobytes()], "hi": [hi.tobytes()]}, schema=pa.schema([("lo", pa.binary()), ("hi", pa.binary())]))

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lo, hi = np.full(d, np.inf), np.full(d, -np.inf)
        for batch in batches:
            for r in batch.to_pylist():
                lo, hi = np.minimum(lo, np.frombuffer(r["lo"])), np.maximum(hi, np.frombuffer(r["hi"]))
        yield pa.RecordBatch.from_pydict({"lo": [lo.tobytes()], "hi": [hi.tobytes()]}, schema=pa.schema([("lo", pa.binary()), ("hi", pa.binary())]))

    schema = "lo binary, hi binary"
    rows = df.select("vec").mapInArrow(ends, schema).coalesce(16).mapInArrow(merge, schema).collect()
    lo = np.min([np.frombuffer(bytes(r.lo)) for r in rows], axis=0, initial=np.inf) if rows else np.zeros(d)
    hi = np.max([np.frombuffer(bytes(r.hi)) for r in rows], axis=0, initial=-np.inf) if rows else np.zeros(d)
    lo, hi = np.where(np.isfinite(lo), lo, 0.0), np.where(np.isfinite(hi), hi, 0.0)
    widest = float((hi - lo).max(initial=0.0))
    factor = 1.0 / widest if widest > 0 else 1.0
    return AxisScale(lo, factor, (hi - lo) * factor)
