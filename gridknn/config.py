"""Settings of the joins."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class GridConfig:
    """Grid-ordered join.  Every switch changes the work done, never the result."""

    segments: int = 32
    grid: str = "equal"  # or "equidepth"
    cut_source: str = "histogram"  # of equi-depth cuts: "histogram" or "percentile"
    histogram_bins: int = 1024
    rotation: str = "auto"  # "pca" (Euclidean only), "variance_order" (any metric), "none"; auto: the first that fits
    sample: float | None = None  # share of rows the rotation is fitted on
    key_axes: int | None = None  # leading axes in the sort key
    rows_per_block: int = 1024
    sub_block: int = 32
    order: str = "grid"  # or "natural": rows in hash order, boxes from their extremes
    schedule: bool = True
    rule1: bool = True
    rule1_form: str = "box"  # or "point": each point's own distance to the sub-box
    rule2: bool = True
    reduced: bool = True
    static_theta: bool = False
    box: str = "ends"  # or "mbr"
    unit_boxes: bool = False  # unbounded edges at 0 and 1 instead of the data's extent
    chunk: int = 8  # axes per early-abandon test
    seed_blocks: int = 2
    waves: int = 2  # the first meets the seed blocks, each further one eight times as many, the last all that are left
    r_rows: int | None = None  # rows of R that a task holds against the stream of S, whole blocks; planned if None
    blocks_per_task: int = 64  # longer lists of S blocks are split over tasks and merged
    max_boxes: int = 100_000  # so many S boxes at most are gathered; beyond, super-boxes are pruned first
    max_pairs: float | None = None  # refuse to start if more block pairs than this remain
    max_bytes: float | None = 2.0**50  # refuse to start if more bytes of S than this would be sent

    def but(self, **changes) -> GridConfig:
        return replace(self, **changes)


@dataclass(frozen=True)
class PagedIndexConfig:
    """Paged index: large pages for reading, small boxes inside them for computing."""

    page_rows: int = 1024
    bucket_rows: int = 32
    packing: str = "longest_axis"  # or "str"
    sample_rows: int = 20_000
    blocks_per_task: int = 64


#: Bytes of R (rows, rotated rows and candidates) that a task holds, at most.
TASK_BYTES = 64 << 20


def r_blocks_per_task(n_r: int, d: int, k: int, rows_per_block: int, parallelism: int, r_rows: int | None = None) -> int:
    """Consecutive blocks of R that meet the stream of S together.  S is sent once a run of R, so runs are as long as memory allows and the parallelism
    leaves them: four a task, since some runs prune less than others."""
    fits = max(1, TASK_BYTES // (16 * d + 16 * k))
    rows = r_rows if r_rows is not None else max(1, n_r // (4 * parallelism))
    return max(1, min(rows, fits) // max(1, rows_per_block))


@dataclass(frozen=True)
class BufferPlan:
    r_pages: int
    s_pages: int
    rows_per_page: int

    @property
    def r_rows(self) -> int:
        return self.r_pages * self.rows_per_page

    @property
    def s_rows(self) -> int:
        return self.s_pages * self.rows_per_page


def plan_buffers(bytes_r: int, bytes_s: int, buffer_frac: float = 0.10, r_frac: float = 0.20, page: int = 8192, row_bytes: int = 520, r_pages: int | None = None) -> BufferPlan:
    """Pages of the buffer for R and for S: a share of both inputs, of which R gets ``r_frac`` (or a fixed number of pages)."""
    total = max(2, int((bytes_r + bytes_s) * buffer_frac / page))
    r = max(1, min(total - 1, r_pages if r_pages is not None else int(total * r_frac)))
    return BufferPlan(r, total - r, max(1, page // row_bytes))
