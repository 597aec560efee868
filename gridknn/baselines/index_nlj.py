"""Index nested loop: one K-nearest-neighbour search per point of R over a directory of pages and buckets of S."""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridknn.arrow import matrix
from gridknn.config import PagedIndexConfig
from gridknn.functions.metric import Metric
from gridknn.grid import point_box_min_dist
from gridknn.kernel import ABS, REL, Block, Candidates
from gridknn.ordering import Layout, prepare, unpack
from gridknn.packing import build_tree
from gridknn.report import RunReport
from gridknn.rotation import AxisScale, Rotation


def search(p: np.ndarray, own: int, pages: list[Block], lo: np.ndarray, hi: np.ndarray, k: int, m: Metric, eps: float, exclude_self: bool, traversal: str) -> Candidates:
    """The K nearest rows of one point.  Best first: one queue over pages and buckets by MinDist.  Depth first: pages in MinDist order, all of a page's buckets before the next."""
    state = Candidates(1, k, eps)

    def leaf(page: int, bucket: int) -> None:
        b = pages[page]
        rows = slice(b.starts[bucket], b.starts[bucket + 1])
        ids, dist = b.ids[rows], m.exact(np.broadcast_to(p, b.vec[rows].shape), b.vec[rows])
        keep = ids != own if exclude_self else slice(None)
        ids, dist = ids[keep], dist[keep]
        state.offer(np.zeros(len(ids), int), dist, ids)

    top = lambda: state.theta[0] * (1 + REL) + ABS
    near = point_box_min_dist(p, lo, hi, m)
    if traversal == "depth_first":
        for page in np.argsort(near, kind="stable"):
            if near[page] > top():
                break
            inner = point_box_min_dist(p, pages[page].lo, pages[page].hi, m)
            for bucket in np.argsort(inner, kind="stable"):
                if inner[bucket] > top():
                    break
                leaf(page, bucket)
        return state
    queue = [(float(x), i, -1) for i, x in enumerate(near)]
    heapq.heapify(queue)
    while queue and queue[0][0] <= top():
        _, page, bucket = heapq.heappop(queue)
        if bucket >= 0:
            leaf(page, bucket)
        else:
            for j, x in enumerate(point_box_min_dist(p, pages[page].lo, pages[page].hi, m)):
                heapq.heappush(queue, (float(x), page, j))
    return state


def index_nlj(pr: DataFrame, ps: DataFrame, n_s: int, k: int, m: Metric, exclude_self: bool, eps: float, d: int, c: PagedIndexConfig, traversal: str, report: RunReport) -> DataFrame:
    """S, whose size the caller has checked, is indexed and sent to every task."""
    with report.phase("index"):
        sample = np.array([x.vec for x in ps.select("vec").limit(c.sample_rows).collect()], float).reshape(-1, d)
        still = Rotation(np.zeros(d), np.eye(d), np.ones(d), "none")
        layout = Layout("packed", d, still, AxisScale(np.zeros(d), 1.0, np.zeros(d)), c.page_rows, c.bucket_rows, tree=build_tree(sample, max(1, -(-n_s // c.page_rows)), c.packing), packing=c.packing)
        rows = prepare(ps.select("id", "vec"), n_s, layout).blocks.select("lo", "hi", "ids", "vec", "starts", "sub").collect()
        pages = [unpack({x: bytes(r[x]) for x in ("ids", "vec", "starts", "sub")}, layout) for r in rows]
        shared = pr.sparkSession.sparkContext.broadcast((pages, np.array([r.lo for r in rows]), np.array([r.hi for r in rows])))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from gridknn.operators.join import _emit

        pages, lo, hi = shared.value
        for batch in batches:
            ids, x = batch.column(0).to_numpy(), matrix(batch.column(1), d)
            for i in range(len(ids)):
                yield from _emit(ids[i : i + 1], search(x[i], int(ids[i]), pages, lo, hi, k, m, eps, exclude_self, traversal))

    parts = int(pr.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return pr.select("id", "vec").repartition(parts, F.col("id")).mapInArrow(run, "r_id bigint, s_id bigint, dist double, rank int")
