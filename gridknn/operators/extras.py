"""Smaller operators around the join."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridknn.functions.metric import lp_distance
from gridknn.operators.join import knn_join
from gridknn.plans.materialise import checkpointed


def projection_fidelity(pairs: DataFrame, ks: list[int]) -> DataFrame:
    """One row: for each k, the mean ratio of the distance on the first k axes to the full one, over pairs of vectors (a, b); equal pairs are left out."""
    full = lp_distance(F.col("a"), F.col("b"), 2, root=False)
    part = lambda k: lp_distance(F.slice("a", 1, k), F.slice("b", 1, k), 2, root=False)
    with_full = pairs.withColumn("_full", full)
    return with_full.agg(*[F.round(F.avg(F.when(F.col("_full") > 0, F.sqrt(part(k) / F.col("_full")))), 6).alias(f"ratio_{k}") for k in ks])


def band_pairs(r: DataFrame, s: DataFrame, width: float, axis: int = 0) -> DataFrame:
    """(r_id, s_id, gap) of pairs whose coordinates on one axis differ by at most ``width``: an equi-join on bins of that width, not a theta join."""
    at = lambda: F.col("vec")[axis].cast("double")
    a = r.select(F.col("id").alias("r_id"), at().alias("x"), F.floor(at() / width).alias("bin"))
    b = s.select(F.col("id").alias("s_id"), at().alias("y"), F.explode(F.array(*[F.floor(at() / width) + i for i in (-1, 0, 1)])).alias("bin"))
    return a.join(b, "bin").withColumn("gap", F.abs(F.col("x") - F.col("y"))).where(F.col("gap") <= width).select("r_id", "s_id", "gap")


GROUP_ROWS = 50_000


def group_knn(r: DataFrame, s: DataFrame, by: str, k: int, group_rows: int = GROUP_ROWS) -> DataFrame:
    """K nearest within equal ``by``, each group of both sides in one task: for many small groups.

    Groups of more than ``group_rows`` rows on either side go to knn_join(within=...), which splits them.  Rows without a group have no neighbours.
    """

    def run(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        if not len(a) or not len(b):
            return pd.DataFrame({"r_id": [], "s_id": [], "dist": [], "rank": []})
        x, y, ids = np.stack(a["vec"]).astype(float), np.stack(b["vec"]).astype(float), b["id"].to_numpy()
        order = np.argsort(ids, kind="stable")
        y, ids, top = y[order], ids[order], min(k, len(b))
        step = max(1, (1 << 21) // y.size)
        best, far = np.empty((len(x), top), np.int64), np.empty((len(x), top))
        for i in range(0, len(x), step):
            dist = ((x[i : i + step, None] - y[None]) ** 2).sum(-1)
            best[i : i + step] = np.argsort(dist, axis=1, kind="stable")[:, :top]
            far[i : i + step] = np.take_along_axis(dist, best[i : i + step], 1)
        return pd.DataFrame({"r_id": np.repeat(a["id"].to_numpy(), top), "s_id": ids[best.ravel()], "dist": far.ravel(), "rank": np.tile(np.arange(1, top + 1), len(x))})

    own = lambda df: df.select(*[F.col(c).alias(c) for c in ("id", "vec", by)])  # noqa: E731  columns of its own, so that a set can meet itself
    r, s = (own(df).where(F.col(by).isNotNull()) for df in (r, s))
    sizes = r.select(by, F.lit(1).alias("_r"), F.lit(0).alias("_s")).unionByName(s.select(by, F.lit(0).alias("_r"), F.lit(1).alias("_s"))).groupBy(by)
    large = checkpointed(sizes.agg(F.sum("_r").alias("_r"), F.sum("_s").alias("_s")).where(F.greatest("_r", "_s") > group_rows).select(by))
    some = not large.isEmpty()
    small = [own(df.join(large, by, "left_anti")) if some else df for df in (r, s)]
    found = small[0].groupBy(by).cogroup(small[1].groupBy(by)).applyInPandas(run, "r_id bigint, s_id bigint, dist double, rank int")
    if not some:
        return found
    return found.unionByName(knn_join(*[own(df.join(large, by, "left_semi")) for df in (r, s)], k, within=[by]).select("r_id", "s_id", "dist", "rank"))


def approx_hubness(found: DataFrame) -> DataFrame:
    """(id, in_degree) with an approximate count of distinct points."""
    return found.groupBy(F.col("s_id").alias("id")).agg(F.approx_count_distinct("r_id").alias("in_degree"))


def stale_points(found: DataFrame, changed: DataFrame) -> DataFrame:
    """Points of R whose neighbours include a changed or removed row of S: those to join again."""
    return found.join(changed.select(F.col("id").alias("s_id")), "s_id", "left_semi").select(F.col("r_id").alias("id")).distinct()


def join_labels(results: DataFrame, labels: DataFrame, delay: str = "10 minutes") -> DataFrame:
    """Stream of results with a stream of labels of the same ids that arrive within ``delay`` of them (columns at, r_id and at, id)."""
    a, b = results.withWatermark("at", delay).alias("a"), labels.withWatermark("at", delay).alias("b")
    span = F.expr(f"INTERVAL {delay}")
    return a.join(b, (F.col("a.r_id") == F.col("b.id")) & (F.col("b.at") >= F.col("a.at") - span) & (F.col("b.at") <= F.col("a.at") + span))
