"""Which blocks of S each block of R meets, and in which order: nearest first by MinDist, then MaxDist."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from gridknn.arrow import matrix
from gridknn.functions.metric import Metric, box_max_dist_col, box_min_dist_col
from gridknn.grid import max_gaps, min_gaps
from gridknn.kernel import ABS, REL
from gridknn.ordering import PreparedSet

PAIRS = "r_block bigint, s_block bigint, seq int, min_dist double, s_rows bigint"
FANOUT_BITS = 8
#: Bytes of boxes that are gathered and sent to every task, at most.
BOX_BYTES = 64 << 20


def static_theta(near_rows: np.ndarray, far: np.ndarray, k: int) -> float:
    """Cap on every pruning distance of an R block: the MaxDist within which S blocks hold K rows (infinite if there are fewer)."""
    order = np.argsort(far, kind="stable")
    upto = np.cumsum(near_rows[order])
    at = np.searchsorted(upto, k)
    return float(far[order[at]]) if at < len(order) else np.inf


def runs_of(r: PreparedSet, blocks: int) -> DataFrame:
    """Boxes of runs of so many consecutive blocks, each run with the number that :func:`run_of` gives its blocks."""
    return r.boxes if blocks <= 1 else _merged(r.boxes.withColumn("block_id", run_of(F.col("block_id"), blocks)), "block_id", r.layout.d, r.group)


def run_of(block: Column, blocks: int) -> Column:
    """Runs never reach beyond a partition, whose number stands in the upper half."""
    part = F.shiftleft(F.shiftright(block, 32), 32)
    return block if blocks <= 1 else part + F.floor((block - part) / blocks)


def _merged(boxes: DataFrame, key: str, d: int, group: list[str]) -> DataFrame:
    found = boxes.groupBy(key, *group).agg(F.sum("n").alias("n"), *[F.min(F.col("lo")[i]).alias(f"lo{i}") for i in range(d)], *[F.max(F.col("hi")[i]).alias(f"hi{i}") for i in range(d)])
    return found.select(key, "n", F.array(*[f"lo{i}" for i in range(d)]).alias("lo"), F.array(*[f"hi{i}" for i in range(d)]).alias("hi"), *group)


class Directory:
    """Boxes gathered on the driver, of a checked number and size, by group."""

    def __init__(self, boxes: DataFrame, key: str, d: int, group: list[str], places: bool = False):
        """``places``: with the files of the blocks' bodies."""
        table = boxes.select(key, "n", "lo", "hi", *(["file", "at", "sizes"] if places else []), *group).toArrow().combine_chunks()
        self.ids, self.sizes = (table.column(c).to_numpy().astype(np.int64) for c in (key, "n"))
        self.lo, self.hi = (matrix(table.column(c).combine_chunks() if table.num_rows else table.column(c), d) for c in ("lo", "hi"))
        members: dict[tuple, list[int]] = {}
        keys = zip(*(table.column(g).to_pylist() for g in group), strict=True) if group else [()] * table.num_rows
        for i, g in enumerate(keys):
            members.setdefault(tuple(g), []).append(i)
        self.members = {g: np.array(v) for g, v in members.items()}
        if places:
            self.file = table.column("file").combine_chunks().dictionary_encode().to_pylist() if table.num_rows else []
            self.at = table.column("at").to_numpy().astype(np.int64)
            self.parts = np.array(table.column("sizes").to_pylist(), np.int64).reshape(-1, 4)


def fits_directory(s: PreparedSet, max_boxes: int) -> bool:
    """Whether the boxes of S may be gathered and sent to every task."""
    return s.n_blocks <= max_boxes and s.n_blocks * (16 * s.layout.d + 16) <= BOX_BYTES


def block_pairs(r: DataFrame, s: PreparedSet, k: int, metric: Metric, schedule: bool = True, use_static: bool = False, cap: float = np.inf, max_boxes: int = 100_000, self_extra: int = 0, nearest_only: bool = True) -> DataFrame:
    """(r_block, s_block, seq, min_dist, s_rows) of all pairs of boxes of R and blocks of S that the static bounds leave.

    The boxes of S are gathered only while there are at most ``max_boxes`` of them, of ``BOX_BYTES`` in all; beyond, boxes of runs of blocks are
    pruned first and only the surviving runs are expanded, by an equi-join.  ``cap`` limits MinDist (rotated scale).  The bound from
    MaxDist and counts holds for the K nearest only; a join that wants other pairs too sets ``nearest_only`` to False.
    """
    d, group = s.layout.d, s.group
    if not fits_directory(s, max_boxes):
        return _pyramid(r, s, k + self_extra, metric, cap, schedule, nearest_only)
    shared = s.blocks.sparkSession.sparkContext.broadcast(Directory(s.boxes, "block_id", d, group))

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at = shared.value
        for block, g, r_lo, r_hi in _boxes_in(batches, d, group):
            of = at.members.get(g)
            if of is None:
                continue
            near = metric.total(metric.terms(min_gaps(r_lo, r_hi, at.lo[of], at.hi[of])))
            top, order = cap, np.arange(len(of))
            if schedule or use_static:
                far = metric.total(metric.terms(max_gaps(r_lo, r_hi, at.lo[of], at.hi[of])))
                order = np.lexsort((at.ids[of], far, near)) if schedule else order
                if use_static:
                    top = min(top, static_theta(at.sizes[of], far, k + self_extra))
            order = order[near[order] <= top * (1 + REL) + ABS]
            n = len(order)
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.full(n, block)), pa.array(at.ids[of][order]), pa.array(np.arange(n, dtype=np.int32)), pa.array(near[order]), pa.array(at.sizes[of][order])],
                names=["r_block", "s_block", "seq", "min_dist", "s_rows"],
            )

    return r.select("block_id", "lo", "hi", *group).mapInArrow(meet, PAIRS)


def _boxes_in(batches: Iterator[pa.RecordBatch], d: int, group: list[str]) -> Iterator[tuple]:
    for batch in batches:
        lo, hi = (matrix(batch.column(c), d) for c in ("lo", "hi"))
        keys = [*zip(*(batch.column(g).to_pylist() for g in group), strict=True)] if group else [()] * batch.num_rows
        yield from zip(batch.column("block_id").to_pylist(), keys, lo, hi, strict=True)


def _pyramid(r: DataFrame, s: PreparedSet, k: int, metric: Metric, cap: float, schedule: bool, nearest_only: bool) -> DataFrame:
    """Runs of S blocks that the bounds leave for each R block, expanded to blocks."""
    d, group = s.layout.d, s.group
    bits = max(FANOUT_BITS, min(31, math.ceil(math.log2(max(1, s.n_blocks * (16 * d + 16) / BOX_BYTES)))))
    shared = s.blocks.sparkSession.sparkContext.broadcast(Directory(_merged(s.boxes.withColumn("run", F.shiftright("block_id", bits)), "run", d, group), "run", d, group))

    def coarse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at = shared.value
        for block, g, r_lo, r_hi in _boxes_in(batches, d, group):
            of = at.members.get(g)
            if of is None:
                continue
            near = metric.total(metric.terms(min_gaps(r_lo, r_hi, at.lo[of], at.hi[of])))
            far = metric.total(metric.terms(max_gaps(r_lo, r_hi, at.lo[of], at.hi[of])))
            top = min(cap, static_theta(at.sizes[of], far, k)) if nearest_only else cap
            keep = near <= top * (1 + REL) + ABS
            yield pa.RecordBatch.from_arrays([pa.array(np.full(int(keep.sum()), block)), pa.array(at.ids[of][keep])], names=["r_block", "run"])

    found = r.select("block_id", "lo", "hi", *group).mapInArrow(coarse, "r_block bigint, run bigint")
    fine = found.join(r.select(F.col("block_id").alias("r_block"), F.col("lo").alias("lo_r"), F.col("hi").alias("hi_r"), *[F.col(g).alias(f"_{g}") for g in group]), "r_block")
    fine = fine.join(s.boxes.withColumn("run", F.shiftright("block_id", bits)), "run")
    for g in group:
        fine = fine.where(F.col(g).eqNullSafe(F.col(f"_{g}")))
    args = (F.col("lo_r"), F.col("hi_r"), F.col("lo"), F.col("hi"), metric.p)
    fine = fine.withColumn("min_dist", box_min_dist_col(*args)).withColumn("far", box_max_dist_col(*args))
    if np.isfinite(cap):
        fine = fine.where(F.col("min_dist") <= cap * (1 + REL) + ABS)
    seq = F.row_number().over(Window.partitionBy("r_block").orderBy(*(["min_dist", "far"] if schedule else []), "block_id")) - 1
    return fine.select("r_block", F.col("block_id").alias("s_block"), seq.cast("int").alias("seq"), "min_dist", F.col("n").alias("s_rows"))
