"""The engine in SQL: distance and top-K functions, and table functions that probe a small S given in the call or a saved set."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridknn.functions.metric import Metric
from gridknn.kernel import Candidates
from gridknn.plans.materialise import checkpointed

#: Rows of R that meet the blocks of a saved set together.
PROBE_ROWS = 4096


def register(spark: SparkSession) -> None:
    """gk_distance(a, b, p), gk_topk(id, dist, k), gk_knn(TABLE, rows, k) and gk_knn_saved(TABLE, path, k)."""
    gaps, total = "zip_with(a, b, (x, y) -> {})", "aggregate({}, 0D, (t, x) -> t + x)"
    by_power = {p: total.format(gaps.format(t)) for p, t in (("1", "abs(x - y)"), ("2", "(x - y) * (x - y)"), ("p", "power(abs(x - y), p)"))}
    spark.sql(f"""
        CREATE OR REPLACE TEMPORARY FUNCTION gk_distance(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>, p DOUBLE) RETURNS DOUBLE RETURN
        CASE WHEN p = double('infinity') THEN coalesce(array_max({gaps.format("abs(x - y)")}), 0D)
             WHEN p = 1 THEN {by_power["1"]} WHEN p = 2 THEN sqrt({by_power["2"]}) ELSE power({by_power["p"]}, 1 / p) END""")

    @F.pandas_udf("array<bigint>")
    def gk_topk(ids: pd.Series, dist: pd.Series, k: pd.Series) -> list:
        return [int(i) for _, i in sorted(zip(dist, ids, strict=True))[: int(k.iloc[0])]] if len(k) else []

    spark.udf.register("gk_topk", gk_topk)

    @F.udtf(returnType="r_id bigint, s_id bigint, dist double, rank int")
    class GkKnn:
        """gk_knn(TABLE(r), s => array of (id, vec), k): the K nearest of a small S given in the call, all of it compared, by squared Euclidean distance."""

        def eval(self, row, s, k):
            p = np.asarray(row["vec"], float)
            near = sorted((float(((p - np.asarray(x["vec"], float)) ** 2).sum()), x["id"]) for x in s)[:k]
            for i, (dist, sid) in enumerate(near):
                yield row["id"], sid, dist, i + 1

    @F.udtf(returnType="r_id bigint, s_id bigint, dist double, rank int")
    class GkKnnSaved:
        """gk_knn_saved(TABLE(r), path, k): the K nearest of a set saved by ``PreparedSet.save`` in a folder that the workers can read, by squared Euclidean distance."""

        def __init__(self):
            self.ids, self.rows, self.args = [], [], None

        def eval(self, row, path, k):
            self.args = path, k
            self.ids.append(row["id"])
            self.rows.append(row["vec"])
            if len(self.ids) == PROBE_ROWS:
                yield from self.terminate()

        def terminate(self):
            if self.ids:
                yield from probe_saved(np.array(self.ids), np.array(self.rows, float), *self.args)
                self.ids, self.rows = [], []

    spark.udtf.register("gk_knn", GkKnn)
    spark.udtf.register("gk_knn_saved", GkKnnSaved)


def probe_saved(ids: np.ndarray, rows: np.ndarray, path: str, k: int) -> Iterator[tuple]:
    """The K nearest rows of a saved set, read block by block; a block is compared only with the rows that its box may still improve."""
    import pyarrow.dataset as ds
    from pyarrow import fs

    from gridknn.kernel import offer_nearest, sums
    from gridknn.ordering import layout_from, unpack

    files, base = fs.FileSystem.from_uri(path) if "://" in path else (fs.LocalFileSystem(), path.removeprefix("file:"))
    parts = [f.path for f in files.get_file_info(fs.FileSelector(f"{base}/meta")) if f.base_name.startswith("part-")]
    layout = layout_from("".join(files.open_input_file(f).read().decode() for f in parts))
    best, turned, metric = Candidates(len(ids), int(k)), layout.turn(rows), Metric(2)
    blocks = ds.dataset(f"{base}/blocks", format="parquet", filesystem=files)
    body = ["ids", "vec", "starts", "sub"]
    boxes = lambda batch: zip(*(batch.column(c).to_pylist() for c in ("lo", "hi")), strict=True)

    def bound(lo: list, hi: list) -> np.ndarray:
        return (np.maximum(0, np.maximum(np.array(lo) - turned, turned - np.array(hi))) ** 2).sum(1)

    # Boxes first: each row's nearest block, which it meets before all others, so that its pruning distance is small from then on.
    nearest, place, n = np.full(len(ids), np.inf), np.full(len(ids), -1), 0
    for batch in blocks.to_batches(columns=["lo", "hi"]):
        for lo, hi in boxes(batch):
            here = bound(lo, hi)
            closer = here < nearest
            nearest[closer], place[closer] = here[closer], n
            n += 1
    for own in (True, False):
        n = 0
        for batch in blocks.to_batches(columns=["lo", "hi", *body], batch_size=16):
            for x, (lo, hi) in enumerate(boxes(batch)):
                if own:
                    open_ = np.flatnonzero(place == n)
                else:
                    # Boxes are of rotated and scaled rows: a little slack for their rounding.
                    open_ = np.flatnonzero((place != n) & (bound(lo, hi) <= metric.scaled(best.theta, layout.scale.factor) * (1 + 1e-9) + 1e-12))
                n += 1
                if not len(open_):
                    continue
                found = unpack({c: batch.column(c)[x].as_py() for c in body}, layout)
                step = max(1, (1 << 18) // max(1, len(found.ids)))
                for i in range(0, len(open_), step):
                    p = open_[i : i + step]
                    offer_nearest(sums(rows[p], found.vec, 0, rows.shape[1], metric), p, found, np.arange(len(found.ids)), best)
    for i, r_id in enumerate(ids):
        for j in np.flatnonzero(np.isfinite(best.dist[i])):
            yield int(r_id), int(best.ids[i, j]), float(best.dist[i, j]), int(j) + 1


def lateral_knn(r: DataFrame, s: DataFrame, k: int) -> DataFrame:
    """The same join as a correlated lateral subquery: a second, independent statement of the result.

    ``cap`` is a distance within which K rows of S lie for certain, so that few pairs are ranked; short vectors' squares are written out and compiled.
    """
    from gridknn.operators.join import SQL_CAP_K, capped

    spark = r.sparkSession
    n_s, d = s.agg(F.count(F.lit(1)), F.max(F.size("vec"))).first()
    # Where a distance can be null or not a number, or is of vectors of unequal lengths, no cap holds.
    bad = f"id IS NULL OR vec IS NULL OR size(vec) <> {int(d or 0)} OR exists(vec, x -> x IS NULL OR isnan(x) OR abs(x) = double('infinity'))"
    use = k <= SQL_CAP_K and 0 < (d or 0) <= 32 and s.where(bad).isEmpty() and r.where(bad).isEmpty()
    left = r.select("id", "vec")
    if use:
        left = checkpointed(capped(left.withColumnRenamed("vec", "r_vec"), s, n_s, k, 2).withColumnRenamed("r_vec", "vec"))
        dist = " + ".join(["0D", *(f"(r.vec[{i}] - s.vec[{i}]) * (r.vec[{i}] - s.vec[{i}])" for i in range(d))])
    else:
        dist = "aggregate(zip_with(r.vec, s.vec, (x, y) -> (x - y) * (x - y)), 0D, (a, t) -> a + t)"
    left.createOrReplaceTempView("gk_r")
    s.createOrReplaceTempView("gk_s")
    where = f"WHERE {dist} <= r.cap" if use else ""
    return spark.sql(f"""
        SELECT r.id AS r_id, n.s_id, n.dist FROM gk_r r, LATERAL (
          SELECT s.id AS s_id, {dist} AS dist FROM gk_s s {where} ORDER BY dist, s_id LIMIT {int(k)}) n""")
