"""Registered queries of the KNN join engine and the SQL they are checked against."""

from __future__ import annotations

import math
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridknn import apps, cost
from gridknn.baselines.range_join import closest_pairs, range_join, with_neighbour, without_neighbour
from gridknn.config import GridConfig, PagedIndexConfig
from gridknn.functions.metric import box_max_dist_col, box_min_dist_col, cell_vector_col, pack_key
from gridknn.operators.asof import asof_nearest, global_rank
from gridknn.operators.extras import band_pairs, group_knn, projection_fidelity
from gridknn.operators.join import knn_join
from gridknn.plans.materialise import checkpointed
from gridknn.grid import GridSpec, box_from_ends, equidepth_grid
from gridknn.plans.schedule import static_theta
from gridknn.points import points
from gridknn.rotation import fit_rotation, fit_scale, moments
from gridknn.workloads import experiments, surroundings
from gridknn.workloads.features import CUST, EVENT_TYPES, EVT, ORD7, ORD_PART, PART, SUPP, PointSet, clustered, distance_sql, doc, emb, knn_sql, star4

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

FINE = GridConfig(rows_per_block=256, sub_block=32)
PAGES = PagedIndexConfig(page_rows=256, bucket_rows=32)


def _whole(found: DataFrame) -> DataFrame:
    """Distances of integer sets as integers."""
    return found.withColumn("dist", F.col("dist").cast("bigint"))


def _join(name: str, r: PointSet, s: PointSet, k: int, sql: dict | None = None, oracle: bool = True, **options) -> None:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        left = r.frame(spark, sf_dir)
        return _whole(knn_join(left, left if r is s else s.frame(spark, sf_dir), k, **options))

    QUERIES[name] = query
    if oracle:
        ORACLES[name] = knn_sql(r, s, k, options.get("metric", 2), options.get("exclude_self", False), **(sql or {}))


def _add(name: str, oracle: str | None = None):
    def register(f: Query) -> Query:
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return register


for _name, _options in {
    "brute": {"method": "brute"}, "grid": {"config": FINE}, "gridsql": {"method": "grid_sql"}, "equidepth": {"config": FINE.but(grid="equidepth")}, "blocknlj": {"method": "block_nlj", "config": FINE},
    "paged": {"method": "paged_index", "config": PAGES}, "paged_str": {"method": "paged_index", "config": PagedIndexConfig(256, 32, "str")}, "rtree": {"method": "rtree", "config": PAGES},
    "indexnlj_bestfirst": {"method": "index_nlj", "config": PAGES}, "indexnlj_depthfirst": {"method": "index_nlj", "traversal": "depth_first", "config": PAGES}, "broadcast": {"method": "broadcast"},
}.items():
    _join(f"knn_{_name}_part_supp", PART, SUPP, 10, **_options)

_join("knn_grid_cust_part_l1", CUST, PART, 5, metric=1)
_join("knn_grid_cust_part_linf", CUST, PART, 5, metric=math.inf)
_join("knn_grid_cust_part_p3", CUST, PART, 5, metric=3)
_join("knn_grid_k1", CUST, SUPP, 1)
_join("knn_grid_k_gt_s", PART, SUPP, 2000)
_join("knn_grid_maxdist", CUST, SUPP, 10, sql={"max_dist": 250_000}, max_dist=250_000)
_join("knn_grid_within_nation", CUST, SUPP, 3, sql={"where": "a.nation = b.nation"}, within=["nation"])
_join("selfknn_emb64", EMB64 := emb(64), EMB64, 10)
_join("selfknn_emb16", EMB16 := emb(16), EMB16, 10)
_join("selfknn_emb8", EMB8 := emb(8), EMB8, 10)
_join("selfknn_doc16", DOC16 := doc(16), DOC16, 10)
_join("selfknn_doc64", DOC64 := doc(64), DOC64, 10)
_join("selfknn_excl_self_emb64", EMB64, EMB64, 10, exclude_self=True)
_join("knn_ord_part", ORD_PART, PART, 5)
_join("selfknn_ord7", ORD7, ORD7, 5, config=GridConfig(rows_per_block=512, sub_block=64))


@_add("selfknn_star4")
def _selfknn_star4(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All lines with themselves; the SQL of ``STAR4`` compares every pair of them, so tests check it on few lines."""
    df = star4(spark, sf_dir)
    return _whole(knn_join(df, df, 10, config=GridConfig(rows_per_block=2048, sub_block=64)))


_join("knn_clu16", CLU16 := clustered(16), CLU16, 10, config=GridConfig(rows_per_block=512, sub_block=64))
for _name, _change in {
    "norotation": {"rotation": "none"}, "nosort": {"order": "natural"}, "noschedule": {"schedule": False}, "norule1": {"rule1": False}, "norule2": {"rule2": False}, "nosub": {"sub_block": 1 << 20},
    "noreduced": {"reduced": False}, "mbr": {"box": "mbr", "static_theta": True}, "keyaxes": {"key_axes": 4}, "pointrule": {"rule1_form": "point"},
}.items():
    _join(f"knn_{_name}", DOC16, DOC16, 5, config=FINE.but(**_change))


@_add("knn_grid_cust_part_l2root", knn_sql(CUST, PART, 5).replace("::BIGINT AS dist", "::BIGINT AS power").replace("SELECT r_id, (packed", "SELECT r_id, round(sqrt((packed // 1000000000)::DOUBLE), 6) AS dist, (packed").replace(", (packed // 1000000000)::BIGINT AS power", ""))
def _l2root(spark, sf_dir):
    found = knn_join(CUST.frame(spark, sf_dir), PART.frame(spark, sf_dir), 5, root=True)
    return found.withColumn("dist", F.round("dist", 6))


@_add("knn_grid_nested", f"SELECT r_id, string_agg(s_id || ':' || dist, ',' ORDER BY rank) AS neighbours FROM ({knn_sql(CUST, SUPP, 3)}) GROUP BY r_id")
def _nested(spark, sf_dir):
    found = knn_join(CUST.frame(spark, sf_dir), SUPP.frame(spark, sf_dir), 3, nest=True)
    return found.select("r_id", F.array_join(F.transform("neighbours", lambda x: F.concat_ws(":", x["s_id"].cast("string"), x["dist"].cast("bigint").cast("string"))), ",").alias("neighbours"))


_PAIR = "WITH r AS ({r}), s AS ({s}) SELECT a.id AS r_id, b.id AS s_id, ({d})::BIGINT AS dist FROM r a JOIN s b ON ({d}) <= {eps}"
_EPS = _PAIR.format(r=CUST.sql(), s=PART.sql(), d=distance_sql(2), eps=40_000)


@_add("range_join_eps", _EPS)
def _range(spark, sf_dir):
    return _whole(range_join(CUST.frame(spark, sf_dir), PART.frame(spark, sf_dir), 40_000))


@_add("range_join_semi", f"SELECT c_custkey AS id FROM customer WHERE c_custkey IN (SELECT r_id FROM ({_EPS}))")
def _semi(spark, sf_dir):
    return with_neighbour(CUST.frame(spark, sf_dir), PART.frame(spark, sf_dir), 40_000).select("id")


@_add("range_join_anti", f"SELECT c_custkey AS id FROM customer WHERE c_custkey NOT IN (SELECT r_id FROM ({_EPS}))")
def _anti(spark, sf_dir):
    return without_neighbour(CUST.frame(spark, sf_dir), PART.frame(spark, sf_dir), 40_000).select("id")


@_add("closest_pairs", f"WITH r AS ({CUST.sql()}), s AS ({PART.sql()}) SELECT a.id AS r_id, b.id AS s_id, ({distance_sql(2)})::BIGINT AS dist FROM r a CROSS JOIN s b ORDER BY dist, r_id, s_id LIMIT 20")
def _closest(spark, sf_dir):
    return _whole(closest_pairs(CUST.frame(spark, sf_dir), PART.frame(spark, sf_dir), 20))


@_add("asof_nearest_event", """
SELECT a.event_id, coalesce((SELECT b.event_id FROM events b WHERE b.user_id = a.user_id AND b.event_type = 'purchase' AND b.ts <= a.ts ORDER BY b.ts DESC, b.event_id DESC LIMIT 1), -1) AS nearest_id
FROM events a WHERE a.event_type = 'view'""")
def _asof(spark, sf_dir):
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    return asof_nearest(events.where("event_type = 'view'"), events.where("event_type = 'purchase'"), "ts", ["user_id"], "event_id", "event_id").select("event_id", F.coalesce("nearest_id", F.lit(-1)).alias("nearest_id"))


_FORWARD, _BACKWARD = knn_sql(SUPP, CUST, 3), knn_sql(CUST, SUPP, 3)


@_add("knn_asymmetry", f"SELECT r_id, s_id FROM ({_FORWARD}) EXCEPT ALL SELECT s_id AS r_id, r_id AS s_id FROM ({_BACKWARD})")
def _asymmetry(spark, sf_dir):
    cust, supp = CUST.frame(spark, sf_dir), SUPP.frame(spark, sf_dir)
    return apps.asymmetric_pairs(knn_join(supp, cust, 3), knn_join(cust, supp, 3))


@_add("knn_cardinality", f"SELECT n, count(*) AS points FROM (SELECT r_id, count(*) AS n FROM ({_BACKWARD}) GROUP BY r_id) GROUP BY n")
def _cardinality(spark, sf_dir):
    per = knn_join(CUST.frame(spark, sf_dir), SUPP.frame(spark, sf_dir), 3).groupBy("r_id").agg(F.count(F.lit(1)).alias("n"))
    return per.groupBy("n").agg(F.count(F.lit(1)).alias("points"))


_SELF16 = knn_sql(EMB16, EMB16, 8, exclude_self=True)


@_add("hubness", f"SELECT e.vec_id AS id, count(s_id)::BIGINT AS in_degree FROM embeddings e LEFT JOIN ({_SELF16}) n ON n.s_id = e.vec_id GROUP BY e.vec_id")
def _hubness(spark, sf_dir):
    return apps.hubness(EMB16.frame(spark, sf_dir), 8)


@_add("knn_graph", f"SELECT r_id AS src, s_id AS dst, dist AS weight FROM ({_SELF16})")
def _graph(spark, sf_dir):
    return apps.knn_graph(EMB16.frame(spark, sf_dir), 8).withColumn("weight", F.col("weight").cast("bigint"))


@_add("knn_graph_mutual", f"WITH n AS ({_SELF16}) SELECT a.r_id AS src, a.s_id AS dst, a.dist AS weight FROM n a JOIN n b ON a.r_id = b.s_id AND a.s_id = b.r_id")
def _mutual(spark, sf_dir):
    return apps.knn_graph(EMB16.frame(spark, sf_dir), 8, mutual=True).withColumn("weight", F.col("weight").cast("bigint"))


@_add("knn_outliers", f"SELECT r_id AS id, max(dist) AS k_distance FROM ({_SELF16}) GROUP BY r_id ORDER BY k_distance DESC, id LIMIT 25")
def _outliers(spark, sf_dir):
    return apps.knn_outliers(EMB16.frame(spark, sf_dir), 8, 25).withColumn("k_distance", F.col("k_distance").cast("bigint"))


@_add("lof", f"""
WITH n AS (SELECT r_id, s_id, sqrt(dist::DOUBLE) AS dist FROM ({_SELF16})),
kd AS (SELECT r_id, max(dist) AS kd, count(*) AS n FROM n GROUP BY r_id),
lrd AS (SELECT n.r_id, any_value(k.kd) AS kd, CASE WHEN sum(greatest(n.dist, o.kd)) > 0 THEN any_value(k.n) / sum(greatest(n.dist, o.kd)) ELSE 'inf'::DOUBLE END AS lrd
        FROM n JOIN kd o ON o.r_id = n.s_id JOIN kd k ON k.r_id = n.r_id GROUP BY n.r_id)
SELECT a.r_id AS id, round(any_value(a.kd), 3) AS k_distance, round(avg(CASE WHEN isinf(a.lrd) THEN CASE WHEN isinf(b.lrd) THEN 1.0 ELSE 0.0 END ELSE b.lrd / a.lrd END), 6) AS lof
FROM n JOIN lrd a ON a.r_id = n.r_id JOIN lrd b ON b.r_id = n.s_id GROUP BY a.r_id""")
def _lof(spark, sf_dir):
    return apps.lof(EMB16.frame(spark, sf_dir), 8).select("id", F.round("k_distance", 3).alias("k_distance"), F.round("lof", 6).alias("lof"))


@_add("knn_classify", f"""
WITH n AS ({knn_sql(EMB16, EMB16, 9, exclude_self=True)}),
v AS (SELECT r_id, label, count(*) AS votes, min(dist) AS nearest FROM n JOIN embeddings e ON e.vec_id = n.s_id GROUP BY r_id, label)
SELECT r_id AS id, label AS predicted, votes FROM v QUALIFY row_number() OVER (PARTITION BY r_id ORDER BY votes DESC, nearest, label) = 1""")
def _classify(spark, sf_dir):
    df = EMB16.frame(spark, sf_dir)
    return apps.knn_classify(df, df, 9, exclude_self=True)


_CENTRES = f"SELECT row_number() OVER (ORDER BY id) - 1 AS c, * FROM ({EMB8.sql()}) ORDER BY id LIMIT 7"


@_add("kmeans_assign", f"""
WITH p AS ({EMB8.sql()}), c AS ({_CENTRES}), pairs AS (SELECT p.id, c.c AS cluster, ({distance_sql(8, a="p", b="c")})::BIGINT AS dist FROM p CROSS JOIN c)
SELECT id, cluster, dist FROM pairs QUALIFY row_number() OVER (PARTITION BY id ORDER BY dist, cluster) = 1""")
def _assign(spark, sf_dir):
    df = EMB8.frame(spark, sf_dir)
    first = df.orderBy("id").limit(7).select((F.row_number().over(Window.orderBy("id")) - 1).cast("bigint").alias("id"), "vec")
    return apps.assign_nearest(df, first).withColumn("dist", F.col("dist").cast("bigint"))


def _kmeans_sql(rounds: int) -> str:
    steps = [f"p AS ({EMB8.sql()})", f"c0 AS ({_CENTRES})"]
    axes = range(8)
    for i in range(rounds):
        steps.append(f"a{i} AS (SELECT p.id, c.c FROM p CROSS JOIN c{i} c QUALIFY row_number() OVER (PARTITION BY p.id ORDER BY {distance_sql(8, a='p', b='c')}, c.c) = 1)")
        steps.append(f"c{i + 1} AS (SELECT o.c, {', '.join(f'coalesce(avg(p.v{j}), any_value(o.v{j})) AS v{j}' for j in axes)} FROM c{i} o LEFT JOIN a{i} a ON a.c = o.c LEFT JOIN p ON p.id = a.id GROUP BY o.c)")
    return f"WITH {', '.join(steps)} SELECT id, c AS cluster FROM a{rounds - 1}"


@_add("kmeans_3iter", _kmeans_sql(3))
def _kmeans(spark, sf_dir):
    return apps.kmeans(EMB8.frame(spark, sf_dir), 7, max_iter=3)[0].select("id", "cluster")


@_add("axis_moments", "SELECT count(*) AS n, round(avg(v0), 4) AS mean0, round(avg(v1), 4) AS mean1, round(var_pop(v0), 1) AS var0, round(var_pop(v1), 1) AS var1, round(covar_pop(v0, v1), 1) AS cov FROM (" + PART.sql() + ")")
def _moments(spark, sf_dir):
    pts, _, d = points(PART.frame(spark, sf_dir))
    n, mean, scatter = moments(pts, d)
    c = scatter / max(1, n)
    return spark.createDataFrame([(n, round(float(mean[0]), 4), round(float(mean[1]), 4), round(float(c[0, 0]), 1), round(float(c[1, 1]), 1), round(float(c[0, 1]), 1))], "n bigint, mean0 double, mean1 double, var0 double, var1 double, cov double")


_SEGMENTS = 16
_CELLS = f"SELECT id, v0, v1, least({_SEGMENTS - 1}, (v0 - l0) * {_SEGMENTS} // (h0 - l0)) + 1 AS c0, least({_SEGMENTS - 1}, (v1 - l1) * {_SEGMENTS} // (h1 - l1)) + 1 AS c1 FROM ({PART.sql()}), (SELECT min(v0) AS l0, max(v0) AS h0, min(v1) AS l1, max(v1) AS h1 FROM ({PART.sql()}))"


def _cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The parts with their cells in a grid of whole-numbered edges."""
    df = PART.frame(spark, sf_dir)
    ends = df.agg(*[f(F.col("vec")[i]) for i in range(2) for f in (F.min, F.max)]).first()
    edges = [[lo + -(-s * (hi - lo) // _SEGMENTS) for s in range(_SEGMENTS + 1)] for lo, hi in ((ends[0], ends[1]), (ends[2], ends[3]))]
    return df.withColumn("cell", cell_vector_col(F.col("vec").cast("array<double>"), edges))


@_add("grid_cells", f"SELECT id, c0::INTEGER AS c0, c1::INTEGER AS c1 FROM ({_CELLS})")
def _grid_cells(spark, sf_dir):
    return _cells(spark, sf_dir).select("id", F.col("cell")[0].alias("c0"), F.col("cell")[1].alias("c1"))


_RANKED = f"SELECT *, row_number() OVER (ORDER BY c0, c1, id) - 1 AS position FROM ({_CELLS})"


def _positions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return global_rank(_cells(spark, sf_dir).withColumn("key", pack_key(F.col("cell"))), ["key", "id"], "position")


@_add("grid_order_rank", f"SELECT id, position FROM ({_RANKED})")
def _rank(spark, sf_dir):
    return _positions(spark, sf_dir).select("id", F.col("position").cast("bigint").alias("position"))


_BLOCK_ROWS = 50
_BOXES = f"SELECT position // {_BLOCK_ROWS} AS block, count(*) AS n, min(v0) AS lo0, max(v0) AS hi0, min(v1) AS lo1, max(v1) AS hi1 FROM ({_RANKED}) GROUP BY 1"


def _boxes(spark: SparkSession, sf_dir: str) -> DataFrame:
    ends = [f(F.col("vec")[i]).alias(f"{n}{i}") for i in range(2) for n, f in (("lo", F.min), ("hi", F.max))]
    return _positions(spark, sf_dir).groupBy(F.floor(F.col("position") / _BLOCK_ROWS).alias("block")).agg(F.count(F.lit(1)).alias("n"), *ends)


@_add("block_mbrs", _BOXES)
def _block_mbrs(spark, sf_dir):
    return _boxes(spark, sf_dir)


_ENDS = f"""
SELECT block, n, CASE WHEN a0 <> b0 THEN 1 ELSE 2 END AS alpha, a0 - 1 AS lo0, b0 AS hi0, CASE WHEN a0 <> b0 THEN 0 ELSE a1 - 1 END AS lo1, CASE WHEN a0 <> b0 THEN {_SEGMENTS} ELSE b1 END AS hi1
FROM (SELECT position // {_BLOCK_ROWS} AS block, count(*) AS n, arg_min(c0, position) AS a0, arg_min(c1, position) AS a1, arg_max(c0, position) AS b0, arg_max(c1, position) AS b1 FROM ({_RANKED}) GROUP BY 1)"""


@_add("block_boxes", _ENDS)
def _block_boxes(spark, sf_dir):
    """Boxes of runs in grid order from their first and last cells alone, by the grid's own function, in units of cells."""
    ends = _positions(spark, sf_dir).groupBy(F.floor(F.col("position") / _BLOCK_ROWS).alias("block")).agg(
        F.count(F.lit(1)).alias("n"), F.min_by("cell", "position").alias("first"), F.max_by("cell", "position").alias("last")
    )
    grid = GridSpec(tuple(np.arange(_SEGMENTS + 1.0) for _ in range(2)))

    @F.pandas_udf("struct<alpha int, lo0 bigint, hi0 bigint, lo1 bigint, hi1 bigint>")
    def box(first: pd.Series, last: pd.Series) -> pd.DataFrame:
        found = [box_from_ends(np.asarray(a) - 1, np.asarray(b) - 1, grid) for a, b in zip(first, last, strict=True)]
        return pd.DataFrame([(alpha, lo[0], hi[0], lo[1], hi[1]) for lo, hi, alpha in found], columns=["alpha", "lo0", "hi0", "lo1", "hi1"]).astype("int64")

    return ends.select("block", "n", box("first", "last").alias("b")).select("block", "n", "b.*")


_GAP = "(greatest(0, a.lo{i} - b.hi{i}, b.lo{i} - a.hi{i}))"
_SPAN = "(greatest(abs(a.hi{i} - b.lo{i}), abs(b.hi{i} - a.lo{i})))"
_SQ = lambda t: " + ".join(f"{t.format(i=i)} * {t.format(i=i)}" for i in range(2))
_BOUNDS = f"WITH x AS ({_BOXES}) SELECT a.block AS block_a, b.block AS block_b, b.n, ({_SQ(_GAP)})::BIGINT AS min_dist, ({_SQ(_SPAN)})::BIGINT AS max_dist FROM x a CROSS JOIN x b"


def _bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All pairs of blocks; the box table has one row for each 50 parts."""
    x = checkpointed(_boxes(spark, sf_dir).select("block", "n", F.array("lo0", "lo1").cast("array<double>").alias("lo"), F.array("hi0", "hi1").cast("array<double>").alias("hi")))
    a, b = x.select(F.col("block").alias("block_a"), F.col("lo").alias("lo_a"), F.col("hi").alias("hi_a")), x.select(F.col("block").alias("block_b"), "n", "lo", "hi")
    args = (F.col("lo_a"), F.col("hi_a"), F.col("lo"), F.col("hi"))
    return a.crossJoin(b).select("block_a", "block_b", "n", box_min_dist_col(*args).cast("bigint").alias("min_dist"), box_max_dist_col(*args).cast("bigint").alias("max_dist"))


@_add("box_min_max_dist", _BOUNDS)
def _box_bounds(spark, sf_dir):
    return _bounds(spark, sf_dir)


@_add("static_theta", f"""
SELECT block_a, min(max_dist) AS theta FROM (SELECT *, sum(n) OVER (PARTITION BY block_a ORDER BY max_dist, block_b ROWS UNBOUNDED PRECEDING) AS upto FROM ({_BOUNDS})) WHERE upto >= 120 GROUP BY block_a""")
def _theta(spark, sf_dir):
    """Each block's cap, by the schedule's own function over the bounds of its pairs."""

    def caps(pairs: pd.DataFrame) -> pd.DataFrame:
        top = static_theta(pairs["n"].to_numpy(), pairs["max_dist"].to_numpy(), 120)
        return pd.DataFrame({"block_a": pairs["block_a"].iloc[:1], "theta": [int(top)]}) if np.isfinite(top) else pd.DataFrame({"block_a": [], "theta": []})

    return _bounds(spark, sf_dir).groupBy("block_a").applyInPandas(caps, "block_a bigint, theta bigint")


_QUARTERS = ", ".join(f"quantile_disc(v{i}, {q}) AS q{i}_{n}" for i in range(2) for n, q in enumerate((0.25, 0.5, 0.75)))


@_add("equidepth_cuts", "SELECT " + ", ".join(f"TRUE AS near{i}_{n}" for i in range(2) for n in range(3)) + f" FROM (SELECT {_QUARTERS} FROM ({PART.sql()}))")
def _cuts(spark, sf_dir):
    """Whether the cuts of the equi-depth grid, from its histograms, percentiles and quantile sketch, part the rows in quarters (a fortieth of the rows, ties apart)."""
    pts, n, d = points(PART.frame(spark, sf_dir))
    still = fit_rotation(pts, d, "none")
    scale = fit_scale(pts, still, d)
    near = {}
    for i in range(d):
        for c in range(3):
            shares = []
            for source in ("histogram", "percentile", "kll"):
                cut = equidepth_grid(pts, still, scale, 4, source=source).edges[i][1 + c] / scale.factor + scale.shift[i]
                below, at = pts.agg(F.sum((F.col("vec")[i] < cut - 1e-6).cast("int")), F.sum((F.abs(F.col("vec")[i] - cut) <= scale.extent[i] / scale.factor / 1024).cast("int"))).first()
                shares.append(below / n - 0.025 <= (c + 1) / 4 <= (below + at) / n + 0.025)
            near[f"near{i}_{c}"] = all(shares)
    return spark.createDataFrame([tuple(near.values())], ", ".join(f"{c} boolean" for c in near))


#: Axes, K, rows a block, and the column whose known values are the points.
_COST_CASES = ((1, 10, 10, "part", "p_retailprice"), (2, 10, 1, "customer", "c_acctbal"), (2, 10, 30, "orders", "o_totalprice"), (10, 10, 30, "lineitem", "l_extendedprice"), (16, 10, 512, "events", "value"))


def _cost_sql(d: int, k: int, block: int, table: str, column: str) -> str:
    """The volume of a cube of twice a block's side grown by a ball that holds K points."""
    ball = lambda n, r: f"exp({n} / 2.0 * ln(pi()) - lgamma({n} / 2.0 + 1)) * pow({r}, {n})" if n else "1.0"
    volume = " + ".join(f"{math.comb(d, j)} * pow(2 * pow({block} / points, 1.0 / {d}), {j}) * {ball(d - j, 'reach')}" for j in range(d + 1))
    reach = f"exp((ln({k} / points) + lgamma({d} / 2.0 + 1) - {d} / 2.0 * ln(pi())) / {d})"
    return f"SELECT '{table}' AS source, {d} AS d, {k} AS k, points::BIGINT AS points, {block} AS block, round({volume}, 6) AS gamma FROM (SELECT *, {reach} AS reach FROM (SELECT count({column})::DOUBLE AS points FROM {table}))"


@_add("cost_model_table", " UNION ALL ".join(_cost_sql(*c) for c in _COST_CASES))
def _cost(spark, sf_dir):
    rows = []
    for d, k, block, table, column in _COST_CASES:
        n = spark.read.parquet(f"{sf_dir}/{table}.parquet").agg(F.count(column)).first()[0]
        rows.append((table, d, k, n, block, round(cost.gamma_cube(d, k, n, n, block, block), 6)))
    return spark.createDataFrame(rows, "source string, d int, k int, points bigint, block int, gamma double")


@_add("stream_window_features", "SELECT user_id, date_trunc('day', ts) AS start, " + ", ".join(f"count(CASE WHEN event_type = '{t}' THEN 1 END) AS n{i}" for i, t in enumerate(EVENT_TYPES)) + ", sum(floor(value * 100 + 0.5))::BIGINT AS cents FROM events GROUP BY 1, 2")
def _window_features(spark, sf_dir):
    return experiments.replay_window_features(spark, sf_dir)


@_add("stream_knn_events", knn_sql(CUST, SUPP, 3))
def _stream_knn(spark, sf_dir):
    return _whole(experiments.replay_stream_knn(spark, sf_dir, CUST, SUPP, 3))


@_add("knn_lateral_part_supp", "SELECT r_id, s_id, dist FROM (" + knn_sql(PART, SUPP, 3) + ")")
def _lateral(spark, sf_dir):
    from gridknn.sqlapi import lateral_knn

    asd = lambda p: p.frame(spark, sf_dir).select("id", F.col("vec").cast("array<double>").alias("vec"))
    return lateral_knn(asd(PART), asd(SUPP), 3).select("r_id", "s_id", F.col("dist").cast("bigint").alias("dist"))


@_add("knn_payload_rollup", f"""
SELECT r.r_name AS region, n.n_name AS nation, count(*) AS pairs, count(DISTINCT k.s_id) AS suppliers, max(k.dist) AS farthest
FROM ({_BACKWARD}) k JOIN customer c ON c.c_custkey = k.r_id JOIN nation n ON n.n_nationkey = c.c_nationkey JOIN region r ON r.r_regionkey = n.n_regionkey GROUP BY ROLLUP (r.r_name, n.n_name)""")
def _rollup(spark, sf_dir):
    t = lambda n: spark.read.parquet(f"{sf_dir}/{n}.parquet")
    found = _whole(knn_join(CUST.frame(spark, sf_dir), SUPP.frame(spark, sf_dir), 3))
    places = t("nation").join(t("region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", F.col("n_name").alias("nation"), F.col("r_name").alias("region"))
    rows = found.join(t("customer").select(F.col("c_custkey").alias("r_id"), "c_nationkey"), "r_id").join(places, F.col("c_nationkey") == F.col("n_nationkey"))
    return rows.rollup("region", "nation").agg(F.count(F.lit(1)).alias("pairs"), F.countDistinct("s_id").alias("suppliers"), F.max("dist").alias("farthest"))


@_add("knn_group_pandas", knn_sql(CUST, SUPP, 3, where="a.nation = b.nation"))
def _group_pandas(spark, sf_dir):
    return _whole(group_knn(CUST.frame(spark, sf_dir), SUPP.frame(spark, sf_dir), "nation", 3))


@_add("band_pairs", _PAIR.format(r=CUST.sql(), s=SUPP.sql(), d="(a.v0 - b.v0) * (a.v0 - b.v0)", eps=160_000).replace("(" + "(a.v0 - b.v0) * (a.v0 - b.v0)" + ")::BIGINT AS dist", "abs(a.v0 - b.v0) AS gap"))
def _band(spark, sf_dir):
    return band_pairs(CUST.frame(spark, sf_dir), SUPP.frame(spark, sf_dir), 400).withColumn("gap", F.col("gap").cast("bigint"))


@_add("projection_fidelity", "WITH x AS (" + EMB8.sql() + "), p AS (SELECT a.*, b.* FROM x a JOIN x b ON b.id = a.id + 1) SELECT " + ", ".join(
    "round(avg(CASE WHEN full_ > 0 THEN sqrt((" + " + ".join(f"(a{i} - b{i}) * (a{i} - b{i})" for i in range(k)) + f")::DOUBLE / full_::DOUBLE) END), 6) AS ratio_{k}" for k in (2, 4, 8)
) + " FROM (SELECT " + ", ".join(f"a.v{i} AS a{i}, b.v{i} AS b{i}" for i in range(8)) + ", " + distance_sql(8) + " AS full_ FROM x a JOIN x b ON b.id = a.id + 1)")
def _fidelity(spark, sf_dir):
    df = EMB8.frame(spark, sf_dir).select("id", F.col("vec").cast("array<double>").alias("vec"))
    pairs = df.select("id", F.col("vec").alias("a")).join(df.select((F.col("id") - 1).alias("id"), F.col("vec").alias("b")), "id")
    return projection_fidelity(pairs, [2, 4, 8])


_join("selfknn_evt", EVT, EVT, 5)
QUERIES |= surroundings.QUERIES
ORACLES |= surroundings.ORACLES
QUERIES["selectivity_report"] = experiments.selectivity_report
QUERIES["work_ablation"] = experiments.work_ablation
QUERIES |= {name: experiments.sure(f) for name, f in experiments.WORKLOADS.items()}
ORACLES |= {name: experiments.sure_sql(name[:3].upper()) for name in experiments.WORKLOADS}


def queries() -> dict[str, Query]:
    return dict(QUERIES)


def oracles() -> dict[str, str]:
    return dict(ORACLES)

