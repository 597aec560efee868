"""Similarity joins with a distance threshold, their semi and anti forms, and the closest pairs of two sets."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridknn.config import GridConfig
from gridknn.functions.metric import Metric, lp_distance
from gridknn.kernel import limit, within
from gridknn.operators.join import _sides, knn_join, prepare_pair, rules_for
from gridknn.ordering import unpack
from gridknn.plans.schedule import block_pairs
from gridknn.points import points
from gridknn.report import RunReport


def range_join(r: DataFrame, s: DataFrame, eps: float, *, metric: float = 2, method: str = "grid", exclude_self: bool = False, root: bool = False, on_invalid: str = "error", config: GridConfig | None = None) -> DataFrame:
    """(r_id, s_id, dist) of all pairs within ``eps`` (a power distance, as ``dist``, unless ``root``)."""
    m = Metric(metric)
    top = float(eps) ** m.p if root and m.p != 1 and not m.is_max else float(eps)
    (pr, n_r, d), (ps, n_s, _) = points(r, on_invalid=on_invalid), points(s, on_invalid=on_invalid)
    if method == "brute" or not n_r or not n_s:
        a, b, _ = _sides(pr, ps, [])
        found = a.crossJoin(b).select("r_id", "s_id", lp_distance(F.col("r_vec"), F.col("s_vec"), m.p, root=False).alias("dist"))
        found = found.where(F.col("dist") <= top)
        found = found.where("r_id <> s_id") if exclude_self else found
    else:
        a, b = prepare_pair(pr, ps, n_r, n_s, d, m, "grid", config, r is s, [], RunReport())
        rules = rules_for("grid", config, a.layout, exclude_self)
        c = config or GridConfig()
        pairs = block_pairs(a.boxes, b, 1, m, schedule=False, cap=float(limit(np.array([top]), rules, m)[0]), max_boxes=c.max_boxes, nearest_only=False)
        body = ["ids", "vec", "starts", "sub"]
        joined = pairs.select("r_block", "s_block").join(a.blocks.select(F.col("block_id").alias("r_block"), *[F.col(c).alias(f"r_{c}") for c in body]), "r_block")
        joined = joined.join(b.blocks.select(F.col("block_id").alias("s_block"), *[F.col(c).alias(f"s_{c}") for c in body]), "s_block")

        layout = a.layout

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for i in range(batch.num_rows):
                    row = {n: batch.column(j)[i].as_py() for j, n in enumerate(batch.schema.names)}
                    x, y = (unpack({c: row[f"{side}_{c}"] for c in body}, layout) for side in "rs")
                    p, q, dist = within(x, y, top, rules, m)
                    yield pa.RecordBatch.from_arrays([pa.array(x.ids[p]), pa.array(y.ids[q]), pa.array(dist)], names=["r_id", "s_id", "dist"])

        found = joined.mapInArrow(run, "r_id bigint, s_id bigint, dist double")
    return found.withColumn("dist", F.pow("dist", F.lit(1.0 / m.p))) if root and m.p != 1 and not m.is_max else found


def with_neighbour(r: DataFrame, s: DataFrame, eps: float, **options) -> DataFrame:
    """Rows of R that have a row of S within ``eps``."""
    near = range_join(r, s, eps, **options).select(F.col("r_id").alias("id")).distinct()
    return r.join(near, "id", "left_semi")


def without_neighbour(r: DataFrame, s: DataFrame, eps: float, **options) -> DataFrame:
    near = range_join(r, s, eps, **options).select(F.col("r_id").alias("id")).distinct()
    return r.join(near, "id", "left_anti")


def closest_pairs(r: DataFrame, s: DataFrame, n: int, **options) -> DataFrame:
    """The n closest pairs of two sets, ties by (r_id, s_id); each lies among the n nearest of its R row."""
    return knn_join(r, s, n, **options).orderBy("dist", "r_id", "s_id").limit(n).select("r_id", "s_id", "dist")


def knn_query(s: DataFrame, vec: list[float], k: int, metric: float = 2) -> DataFrame:
    """The K nearest rows of S to one vector, by one scan: (s_id, dist)."""
    q = F.array(*[F.lit(float(x)) for x in vec])
    return s.select(F.col("id").alias("s_id"), lp_distance(F.col("vec").cast("array<double>"), q, metric, root=False).alias("dist")).orderBy("dist", "s_id").limit(k)


def knn_queries(s: DataFrame, queries: dict[int, list[float]], k: int, metric: float = 2) -> DataFrame:
    """The point-at-a-time baseline: one scan of S for each query point given, (r_id, s_id, dist)."""
    found = [knn_query(s, vec, k, metric).select(F.lit(q).cast("bigint").alias("r_id"), "s_id", "dist") for q, vec in queries.items()]
    return reduce(DataFrame.unionByName, found)
