"""Uses of the KNN join: clustering, outliers, graphs, classification."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gridknn.operators.join import knn_join, self_knn_join
from gridknn.plans.materialise import checkpointed


def assign_nearest(df: DataFrame, centroids: DataFrame) -> DataFrame:
    """(id, cluster, dist): the nearest centroid of each point, ties to the smaller id."""
    return knn_join(df, centroids, 1, method="broadcast").select(F.col("r_id").alias("id"), F.col("s_id").alias("cluster"), "dist")


def kmeans(df: DataFrame, k: int, max_iter: int = 20, centroids: DataFrame | None = None) -> tuple[DataFrame, DataFrame, int]:
    """(assignment, centroids, rounds).  Starts from the K lowest ids; an empty cluster keeps its centroid; ends when no point moves."""
    d = df.select(F.size("vec")).first()[0]
    centroids = centroids or df.orderBy("id").limit(k).select((F.row_number().over(Window.orderBy("id")) - 1).cast("bigint").alias("id"), F.col("vec").cast("array<double>").alias("vec"))
    assigned, rounds = None, 0
    for rounds in range(1, max_iter + 1):  # noqa: B007
        new = checkpointed(assign_nearest(df, centroids))
        if assigned is not None and new.join(assigned.withColumnRenamed("cluster", "old"), "id").where("cluster <> old").isEmpty():
            assigned = new
            break
        assigned = new
        means = new.join(df.select("id", F.col("vec").cast("array<double>").alias("vec")), "id").groupBy("cluster").agg(F.array(*[F.avg(F.col("vec")[i]) for i in range(d)]).alias("mean"))
        centroids = checkpointed(centroids.join(means, centroids["id"] == means["cluster"], "left").select("id", F.coalesce("mean", "vec").alias("vec")))
    return assigned, centroids, rounds


def lof(df: DataFrame, k: int, **options) -> DataFrame:
    """(id, k_distance, lrd, lof) from the K nearest others; among more than K equal points the density is infinite, and inf / inf counts 1."""
    near = checkpointed(self_knn_join(df, k, exclude_self=True, root=True, **options))
    reach_of = near.groupBy("r_id").agg(F.max("dist").alias("k_distance"), F.count(F.lit(1)).alias("n"))
    other = reach_of.select(F.col("r_id").alias("s_id"), F.col("k_distance").alias("other"))
    reach = near.join(other, "s_id").groupBy("r_id").agg(F.sum(F.greatest("dist", "other")).alias("reach"))
    inf = F.lit(float("inf"))
    density = reach_of.join(reach, "r_id").withColumn("lrd", F.when(F.col("reach") > 0, F.col("n") / F.col("reach")).otherwise(inf))
    around = near.join(density.select(F.col("r_id").alias("s_id"), F.col("lrd").alias("other")), "s_id").join(density.select("r_id", "lrd"), "r_id")
    ratio = F.when(F.col("lrd") == inf, F.when(F.col("other") == inf, 1.0).otherwise(0.0)).otherwise(F.col("other") / F.col("lrd"))
    factors = around.groupBy("r_id").agg(F.avg(ratio).alias("lof"))
    return density.join(factors, "r_id").select(F.col("r_id").alias("id"), "k_distance", "lrd", "lof")


def knn_graph(df: DataFrame, k: int, mutual: bool = False, undirected: bool = False, **options) -> DataFrame:
    """(src, dst, weight); ``mutual`` keeps edges present both ways, ``undirected`` gives each pair once, smaller id first."""
    edges = self_knn_join(df, k, exclude_self=True, **options).select(F.col("r_id").alias("src"), F.col("s_id").alias("dst"), F.col("dist").alias("weight"))
    if mutual:
        edges = checkpointed(edges)
        edges = edges.join(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")), ["src", "dst"], "left_semi")
    if undirected:
        edges = edges.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "weight").distinct()
    return edges


def knn_classify(train: DataFrame, test: DataFrame, k: int, label: str = "label", **options) -> DataFrame:
    """(id, predicted, votes): the label with most votes among the K nearest, then the nearest, then the smaller label."""
    votes = knn_join(test, train, k, **options).join(train.select(F.col("id").alias("s_id"), F.col(label).alias("predicted")), "s_id")
    per = votes.groupBy("r_id", "predicted").agg(F.count(F.lit(1)).alias("votes"), F.min("dist").alias("nearest"))
    w = Window.partitionBy("r_id").orderBy(F.col("votes").desc(), "nearest", "predicted")
    return per.withColumn("n", F.row_number().over(w)).where("n = 1").select(F.col("r_id").alias("id"), "predicted", "votes")


def knn_outliers(df: DataFrame, k: int, n: int, **options) -> DataFrame:
    """The n points farthest from their K-th nearest other: (id, k_distance)."""
    far = self_knn_join(df, k, exclude_self=True, **options).groupBy(F.col("r_id").alias("id")).agg(F.max("dist").alias("k_distance"))
    return far.orderBy(F.col("k_distance").desc(), "id").limit(n)


def hubness(df: DataFrame, k: int, **options) -> DataFrame:
    """(id, in_degree): how many points count a point among their K nearest."""
    near = self_knn_join(df, k, exclude_self=True, **options).groupBy(F.col("s_id").alias("id")).agg(F.countDistinct("r_id").alias("in_degree"))
    return df.select(F.col("id").cast("bigint").alias("id")).join(near, "id", "left").select("id", F.coalesce("in_degree", F.lit(0)).cast("bigint").alias("in_degree"))


def check_cardinality(found: DataFrame, n_r: int, n_s: int, k: int) -> bool:
    """Whether every one of n_r points has exactly min(K, n_s) neighbours."""
    per = found.groupBy("r_id").count()
    return per.count() == n_r and per.where(F.col("count") != min(k, n_s)).isEmpty()


def asymmetric_pairs(forward: DataFrame, backward: DataFrame) -> DataFrame:
    """Pairs of a join of R with S that the join of S with R lacks."""
    return forward.select("r_id", "s_id").exceptAll(backward.select(F.col("s_id").alias("r_id"), F.col("r_id").alias("s_id")))


def compare_exact(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: recall, largest difference of distances at equal rank, and whether the order is equal throughout."""
    a, b = found.select("r_id", "rank", F.col("s_id").alias("got"), F.col("dist").alias("d")), truth.select("r_id", "rank", "s_id", "dist")
    both = a.join(b, ["r_id", "rank"], "full")
    hits = found.join(truth.select("r_id", "s_id"), ["r_id", "s_id"], "left_semi").count()
    return both.agg(
        (F.lit(float(hits)) / F.greatest(F.count("s_id"), F.lit(1))).alias("recall"), F.max(F.abs(F.col("d") - F.col("dist"))).alias("max_error"),
        F.coalesce(F.min(F.coalesce(F.col("got") == F.col("s_id"), F.lit(False)).cast("int")), F.lit(1)).alias("same_order"),
    )
