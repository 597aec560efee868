"""Grids over the rotated, scaled space: cut points, cells, sort keys, and boxes of runs of rows in grid order."""

from __future__ import annotations

import json
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridknn.arrow import lists, matrix
from gridknn.rotation import AxisScale, Rotation


@dataclass(frozen=True)
class GridSpec:
    """Segment edges per axis; the outermost edges are the extent of the data (or 0 and 1)."""

    edges: tuple[np.ndarray, ...]

    @property
    def wide(self) -> bool:
        return max(len(e) for e in self.edges) > 257

    def cells(self, x: np.ndarray) -> np.ndarray:
        """0-based segment numbers.  The same edges give cells and boxes, so no row falls outside its box."""
        out = np.zeros(x.shape, dtype=np.int32)
        for k, e in enumerate(self.edges):
            out[:, k] = np.searchsorted(e[1:-1], x[:, k], side="right")
        return out

    def key(self, cells: np.ndarray, axes: int | None = None) -> list[bytes]:
        width = 2 if self.wide else 1
        packed = np.ascontiguousarray(cells[:, :axes].astype(">u2" if self.wide else "u1"))
        raw, step = packed.tobytes(), width * packed.shape[1]
        return [raw[i : i + step] for i in range(0, len(raw), step)] if step else [b""] * len(cells)

    def to_json(self) -> str:
        return json.dumps([e.tolist() for e in self.edges])


def equal_grid(extent: np.ndarray, segments: int = 32, unit: bool = False) -> GridSpec:
    """``segments`` equal steps of the unit cube on every axis; unless ``unit``, the outer edges shrink to the data's extent."""
    edges = []
    for top in extent:
        e = np.linspace(0.0, 1.0, segments + 1)
        if not unit:
            e = np.minimum(e, top)
        edges.append(e)
    return GridSpec(tuple(edges))


def equidepth_grid(df: DataFrame, rotation: Rotation, scale: AxisScale, segments: int, bins: int = 1024, source: str = "histogram") -> GridSpec:
    """Cuts at equal counts, from an equi-width histogram per axis (interpolated) or from approximate percentiles or a quantile sketch; equal cuts fall together."""
    d = len(scale.extent)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((d, bins), np.int64)
        for batch in batches:
            x = scale.apply(rotation.apply(matrix(batch.column(0), d)))
            at = np.clip((x / np.where(scale.extent > 0, scale.extent, 1) * bins).astype(np.int64), 0, bins - 1)
            for k in range(d):
                total[k] += np.bincount(at[:, k], minlength=bins)
        axis, cell = np.nonzero(total)
        yield pa.RecordBatch.from_pydict({"axis": axis.astype(np.int32), "bin": cell.astype(np.int32), "n": total[axis, cell]}, schema=pa.schema([("axis", pa.int32()), ("bin", pa.int32()), ("n", pa.int64())]))

    shares = np.arange(1, segments) / segments
    edges = []
    if source in ("percentile", "kll"):
        def turn(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                yield pa.RecordBatch.from_arrays([lists(scale.apply(rotation.apply(matrix(batch.column(0), d))))], names=["vec"])

        turned = df.select("vec").mapInArrow(turn, "vec array<double>")
        cut_of = {
            "percentile": lambda x: F.percentile_approx(x, shares.tolist(), 10_000),
            "kll": lambda x: F.kll_sketch_get_quantile_double(F.kll_sketch_agg_double(x, F.lit(1024)), F.array(*map(F.lit, shares.tolist()))),
        }[source]
        row = turned.agg(*[cut_of(F.col("vec")[k]).alias(f"a{k}") for k in range(d)]).first()
        inner = [np.array(row[k] or [], dtype=float) for k in range(d)]
    else:
        counts = np.zeros((d, bins))
        for r in df.select("vec").mapInArrow(count, "axis int, bin int, n bigint").groupBy("axis", "bin").agg(F.sum("n").alias("n")).collect():
            counts[r.axis, r.bin] = r.n
        inner = []
        for k in range(d):
            upto = np.concatenate(([0.0], np.cumsum(counts[k])))
            inner.append(np.interp(shares * upto[-1], upto, np.linspace(0.0, scale.extent[k], bins + 1)) if upto[-1] else np.zeros(0))
    for k in range(d):
        cuts = np.unique(inner[k])
        cuts = cuts[(cuts > 0) & (cuts < scale.extent[k])]
        edges.append(np.concatenate(([0.0], cuts, [scale.extent[k]])))
    return GridSpec(tuple(edges))


def compare(a: np.ndarray, b: np.ndarray) -> int:
    """Grid order of two cells: -1, 0 or 1 by the first axis on which they differ."""
    differ = np.flatnonzero(np.asarray(a) != np.asarray(b))
    return 0 if not len(differ) else (-1 if a[differ[0]] < b[differ[0]] else 1)


def active_dimension(first: np.ndarray, last: np.ndarray) -> int:
    """1-based first axis on which two cells differ; the number of axes if they are one cell."""
    differ = np.flatnonzero(np.asarray(first) != np.asarray(last))
    return int(differ[0]) + 1 if len(differ) else len(first)


def box_from_ends(first: np.ndarray, last: np.ndarray, grid: GridSpec) -> tuple[np.ndarray, np.ndarray, int]:
    """Box of a run of rows in grid order, known from its first and last cell alone: one cell before the active axis, a range on it, everything after."""
    alpha = active_dimension(first, last)
    lo, hi = np.array([e[0] for e in grid.edges]), np.array([e[-1] for e in grid.edges])
    for k in range(alpha):
        lo[k], hi[k] = grid.edges[k][first[k]], grid.edges[k][last[k] + 1]
    return lo, hi, alpha


def min_gaps(lo_a, hi_a, lo_b, hi_b) -> np.ndarray:
    """Per-axis gap between boxes, 0 where they overlap (broadcasts)."""
    return np.maximum(0.0, np.maximum(lo_a - hi_b, lo_b - hi_a))


def max_gaps(lo_a, hi_a, lo_b, hi_b) -> np.ndarray:
    return np.maximum(np.abs(hi_a - lo_b), np.abs(hi_b - lo_a))


def box_min_dist(a, b, metric, prefix: int | None = None) -> float:
    """MinDist of boxes (lo, hi); with ``prefix``, on the leading axes only (equal, if later axes are unbounded)."""
    s = slice(0, prefix)
    return float(metric.total(metric.terms(min_gaps(a[0][s], a[1][s], b[0][s], b[1][s]))))


def box_max_dist(a, b, metric, prefix: int | None = None, extent: np.ndarray | None = None) -> float:
    """MaxDist of boxes (lo, hi); with ``prefix``, the leading axes plus the full extent of the others (1 each in the unit cube)."""
    s = slice(0, prefix)
    head = metric.total(metric.terms(max_gaps(a[0][s], a[1][s], b[0][s], b[1][s])))
    if prefix is None:
        return float(head)
    rest = np.ones(len(a[0]) - prefix) if extent is None else extent[prefix:]
    return float(metric.join(head, metric.total(metric.terms(rest))))


def point_box_min_dist(p: np.ndarray, lo: np.ndarray, hi: np.ndarray, metric) -> np.ndarray:
    """MinDist of points (rows) to boxes (broadcasts over the last axis)."""
    return metric.total(metric.terms(np.maximum(0.0, np.maximum(lo - p, p - hi))))


def head_bound(a, b, alpha: int, metric) -> float:
    """MinDist on the axes before ``alpha``: what each of them contributes at least to a pair's distance."""
    return box_min_dist(a, b, metric, alpha - 1)
