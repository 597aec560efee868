"""Joins on one ordered axis: the nearest row in time, before or on either side, and rows in an interval."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T


def asof_nearest(left: DataFrame, right: DataFrame, on: str, by: list[str], left_id: str, right_id: str, direction: str = "backward") -> DataFrame:
    """For each left row, the id and time of the right row with equal ``by`` nearest in ``on``: the last not after it, or (nearest) the closer of both sides.

    Both inputs are merged and scanned in order; among right rows at one time the largest id counts, and of two equally near the earlier.
    The scan of one ``by`` is cut at quantiles of ``on`` over all rows, so that no task holds a frequent key whole: each slice starts with the last
    right row of the slices before it (and, for nearest, ends with the first of those after it).  Right rows without ``on`` count nowhere; left rows without it get null.
    """
    kind = left.schema[on].dataType
    timed = isinstance(kind, (T.TimestampType, T.TimestampNTZType, T.DateType))
    at = F.unix_micros(F.col(on).cast("timestamp")) if timed else F.col(on).cast("double")
    none = lambda df, c: F.lit(None).cast(df.schema[c].dataType)
    both = left.select(*by, on, at.alias("_x"), F.col(left_id).alias("_l"), none(right, right_id).alias("_r"), F.lit(1).alias("_side")).unionByName(
        right.where(F.col(on).isNotNull()).select(*by, on, at.alias("_x"), none(left, left_id).alias("_l"), F.col(right_id).alias("_r"), F.lit(0).alias("_side"))
    )
    slices = int(left.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    cuts = sorted(set(both.agg(F.percentile_approx("_x", [i / slices for i in range(1, slices)], 100 * slices)).first()[0] or [])) if slices > 1 else []
    both = both.withColumn("_slice", F.size(F.filter(F.array(*map(F.lit, cuts)), lambda c: c <= F.col("_x"))) if cuts else F.lit(0))
    hit = lambda sign: F.when(F.col("_side") == 0, F.struct((F.col("_x") * sign).alias("x"), F.col("_r").alias("r"), F.col(on).alias("t")))

    own = Window.partitionBy(*by, "_slice").rowsBetween(Window.unboundedPreceding, 0)
    order = Window.partitionBy(*by).orderBy("_slice")
    ends = both.groupBy(*by, "_slice").agg(F.max(hit(1)).alias("_last"), F.max(hit(-1)).alias("_first"))
    ends = ends.select(*[F.col(c).alias(f"_by{i}") for i, c in enumerate(by)], F.col("_slice").alias("_of"),
                       F.last("_last", ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, -1)).alias("_before"),
                       F.first("_first", ignorenulls=True).over(order.rowsBetween(1, Window.unboundedFollowing)).alias("_after"))
    same = reduce(lambda a, b: a & b, [F.col(c).eqNullSafe(F.col(f"_by{i}")) for i, c in enumerate(by)], F.col("_slice") == F.col("_of"))
    out = both.join(ends, same).withColumn("_b", F.coalesce(F.last(hit(1), ignorenulls=True).over(own.orderBy("_x", "_side", "_r")), "_before"))
    if direction == "nearest":
        out = out.withColumn("_a", F.coalesce(F.last(hit(-1), ignorenulls=True).over(own.orderBy(F.col("_x").desc(), "_side", "_r")), "_after"))
        closer = F.col("_b").isNull() | (-F.col("_a")["x"] - F.col("_x") < F.col("_x") - F.col("_b")["x"])
        pick = lambda c: F.when(closer, F.coalesce(F.col("_a")[c], F.col("_b")[c])).otherwise(F.col("_b")[c])
    else:
        pick = lambda c: F.col("_b")[c]
    known = lambda c: F.when(F.col("_x").isNotNull(), pick(c))
    return out.where("_side = 1").select(*by, F.col("_l").alias(left_id), known("r").alias("nearest_id"), known("t").alias("nearest_at"))


def interval_join(left: DataFrame, right: DataFrame, on: str, by: list[str], seconds: int, left_id: str, right_id: str) -> DataFrame:
    """Pairs with equal ``by`` whose times differ by at most ``seconds``: an equi-join on time bins, each right row in its own and both neighbouring bins."""
    bin_of = lambda c: F.floor(F.unix_seconds(c.cast("timestamp")) / max(1, seconds))
    a = left.select(*by, F.col(left_id).alias("l"), F.col(on).alias("tl"), bin_of(F.col(on)).alias("bin"))
    b = right.select(*by, F.col(right_id).alias("r"), F.col(on).alias("tr"), F.explode(F.array(*[bin_of(F.col(on)) + i for i in (-1, 0, 1)])).alias("bin"))
    gap = F.abs(F.unix_micros(F.col("tl").cast("timestamp")) - F.unix_micros(F.col("tr").cast("timestamp")))
    return a.join(b, [*by, "bin"]).where(gap <= seconds * 1_000_000).select(*by, F.col("l").alias("left_id"), F.col("r").alias("right_id"))


def global_rank(df: DataFrame, order: list[str], name: str = "rank") -> DataFrame:
    """0-based position of each row in a total order, without a window over all rows: key ranges, a count for each, and a rank within."""
    from gridknn.plans.materialise import stored

    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged = stored(df.repartitionByRange(parts, *order).withColumn("_part", F.spark_partition_id()))
    counts = ranged.groupBy("_part").count()
    before = F.coalesce(F.sum("count").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))  # one row a range
    starts = counts.select("_part", before.alias("_start"))
    within = F.row_number().over(Window.partitionBy("_part").orderBy(*order)) - 1
    return ranged.withColumn("_i", within).join(F.broadcast(starts), "_part").withColumn(name, F.col("_start") + F.col("_i")).drop("_part", "_start", "_i")
