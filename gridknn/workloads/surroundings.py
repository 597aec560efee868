"""Registered queries of what stands around the join: streams, joins in time, sources, features, reports and SQL functions."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridknn.baselines.range_join import knn_queries
from gridknn.functions.metric import Metric
from gridknn.operators.asof import asof_nearest, interval_join
from gridknn.operators.extras import approx_hubness, join_labels, stale_points
from gridknn.operators.join import knn_join, prepare_pair
from gridknn.plans.materialise import checkpointed, shared_folder
from gridknn.points import assemble, from_json, from_map, one_hot, points
from gridknn.report import RunReport
from gridknn.sources import read_points, table_points, write_result
from gridknn.streaming import distinct_events
from gridknn.workloads import experiments
from gridknn.workloads.features import CUST, EVENT_TYPES, EVT, PART, SUPP, distance_sql, knn_sql

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def _add(name: str, oracle: str):
    def register(f: Query) -> Query:
        QUERIES[name], ORACLES[name] = f, oracle
        return f

    return register


def _whole(found: DataFrame) -> DataFrame:
    return found.withColumn("dist", F.col("dist").cast("bigint"))


def _doubles(df: DataFrame) -> DataFrame:
    return df.select("id", F.col("vec").cast("array<double>").alias("vec"))


def _near(spark: SparkSession, sf_dir: str, k: int = 3) -> DataFrame:
    """The customers' nearest suppliers."""
    return _whole(knn_join(CUST.frame(spark, sf_dir), SUPP.frame(spark, sf_dir), k))


def _split(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    return events.where("event_type = 'view'"), events.where("event_type = 'purchase'")


# Joins in time.


@_add("asof_nearest_either_side", """
SELECT a.event_id, coalesce((SELECT b.event_id FROM events b WHERE b.user_id = a.user_id AND b.event_type = 'purchase' ORDER BY abs(epoch_us(b.ts) - epoch_us(a.ts)), b.ts, b.event_id DESC LIMIT 1), -1) AS nearest_id
FROM events a WHERE a.event_type = 'view'""")
def _asof_either(spark, sf_dir):
    found = asof_nearest(*_split(spark, sf_dir), "ts", ["user_id"], "event_id", "event_id", "nearest")
    return found.select("event_id", F.coalesce("nearest_id", F.lit(-1)).alias("nearest_id"))


@_add("interval_join_events", """
SELECT a.user_id, a.event_id AS left_id, b.event_id AS right_id FROM events a JOIN events b ON a.user_id = b.user_id AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 3600000000
WHERE a.event_type = 'view' AND b.event_type = 'purchase'""")
def _interval(spark, sf_dir):
    return interval_join(*_split(spark, sf_dir), "ts", ["user_id"], 3600, "event_id", "event_id")


# Streams.

_COUNTS = ", ".join(f"count(CASE WHEN event_type = '{t}' THEN 1 END) AS n{i}" for i, t in enumerate(EVENT_TYPES)) + ", sum(floor(value * 100 + 0.5))::BIGINT AS cents"


@_add("stream_sliding_features", f"SELECT user_id, unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY])::TIMESTAMP AS start, event_type, value FROM events".join(
    (f"SELECT user_id, start, {_COUNTS} FROM (", ") GROUP BY 1, 2")))
def _sliding(spark, sf_dir):
    return experiments.replay_window_features(spark, sf_dir, length="2 days", slide="1 day")


@_add("stream_session_features", f"""
WITH gaps AS (SELECT *, coalesce((ts - lag(ts) OVER w > INTERVAL 6 HOUR)::INTEGER, 1) AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
marked AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts RANGE UNBOUNDED PRECEDING) AS session FROM gaps)
SELECT user_id, min(ts) AS start, {_COUNTS} FROM marked GROUP BY user_id, session""")
def _session(spark, sf_dir):
    return experiments.replay_window_features(spark, sf_dir, gap="6 hours")


@_add("stream_distinct_events", "SELECT event_id, event_type FROM events")
def _distinct(spark, sf_dir):
    """Every event sent twice, each kept once."""
    return experiments.replay_events(spark, sf_dir, lambda s: distinct_events(s).select("event_id", "event_type"), copies=2).where("event_id IS NOT NULL")


@_add("stream_label_join", """
SELECT a.event_id AS s_id, b.event_id AS label_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts - INTERVAL 10 MINUTE AND a.ts + INTERVAL 10 MINUTE
WHERE a.event_type = 'view' AND b.event_type = 'purchase'""")
def _labels(spark, sf_dir):
    def both(stream: DataFrame) -> DataFrame:
        views = stream.where("event_type = 'view'").select(F.col("ts").alias("at"), F.col("user_id").alias("r_id"), F.col("event_id").alias("s_id"))
        bought = stream.where("event_type = 'purchase'").select(F.col("ts").alias("at"), F.col("user_id").alias("id"), F.col("event_id").alias("label_id"))
        return join_labels(views, bought).select("s_id", "label_id")

    return experiments.replay_events(spark, sf_dir, both)


@_add("stream_features_knn", knn_sql(EVT, EVT, 5, exclude_self=True))
def _features_knn(spark, sf_dir):
    """The streamed daily features added up a user, joined with themselves."""
    wide = experiments.replay_window_features(spark, sf_dir, length="1 day")
    names = ("n0", "n1", "n2", "n3", "n4", "cents")
    df = checkpointed(wide.groupBy(F.col("user_id").alias("id")).agg(F.array(*[F.sum(c).cast("double") for c in names]).alias("vec")))
    return _whole(knn_join(df, df, 5, exclude_self=True))


# Filters, single queries and sets to join again.

_EVEN = "b.nation % 2 = 0"


@_add("knn_filter_before_and_after", f"""
WITH pre AS ({knn_sql(CUST, SUPP, 3, where=_EVEN)}), post AS (SELECT n.* FROM ({knn_sql(CUST, SUPP, 3)}) n JOIN supplier ON s_suppkey = s_id WHERE s_nationkey % 2 = 0)
SELECT coalesce(pre.r_id, post.r_id) AS r_id, coalesce(pre.s_id, post.s_id) AS s_id, pre.r_id IS NOT NULL AS in_pre, post.r_id IS NOT NULL AS in_post
FROM pre FULL JOIN post ON pre.r_id = post.r_id AND pre.s_id = post.s_id""")
def _filters(spark, sf_dir):
    """A filter of S before the join gives other rows than the same filter after it: the first has K rows a point, the second what is left of K."""
    cust, supp = CUST.frame(spark, sf_dir), SUPP.frame(spark, sf_dir)
    pre = knn_join(cust, supp.where("nation % 2 = 0"), 3).select("r_id", "s_id", F.lit(True).alias("a"))
    post = knn_join(cust, supp, 3).join(supp.where("nation % 2 = 0").select(F.col("id").alias("s_id")), "s_id", "left_semi").select("r_id", "s_id", F.lit(True).alias("b"))
    return pre.join(post, ["r_id", "s_id"], "full").select("r_id", "s_id", F.coalesce("a", F.lit(False)).alias("in_pre"), F.coalesce("b", F.lit(False)).alias("in_post"))


_POINTS = {1: [0.0, 0.0], 2: [4000.0, 1000.0], 3: [9600.0, 9999.0], 4: [2000.0, -500.0]}


@_add("knn_single_queries", f"""
WITH s AS ({PART.sql()}), r(id, v0, v1) AS (VALUES {", ".join(f"({i}, {int(v[0])}, {int(v[1])})" for i, v in _POINTS.items())}),
pairs AS (SELECT a.id::BIGINT AS r_id, b.id AS s_id, ({distance_sql(2)})::BIGINT AS dist FROM r a CROSS JOIN s b)
SELECT * FROM pairs QUALIFY row_number() OVER (PARTITION BY r_id ORDER BY dist, s_id) <= 10""")
def _single(spark, sf_dir):
    return _whole(knn_queries(PART.frame(spark, sf_dir), _POINTS, 10))


@_add("knn_stale_points", f"SELECT DISTINCT r_id AS id FROM ({knn_sql(CUST, SUPP, 3)}) JOIN supplier ON s_suppkey = s_id WHERE s_nationkey = 7")
def _stale(spark, sf_dir):
    return stale_points(_near(spark, sf_dir), SUPP.frame(spark, sf_dir).where("nation = 7"))


# Sources, sinks and features.

_FORMATS = {"parquet": {}, "orc": {}, "json": {}, "csv": {"header": "true"}}


@_add("points_by_format", " UNION ALL ".join(
    f"SELECT '{f}' AS format, count(*) AS n, sum(c_custkey)::BIGINT AS ids, sum(c_nationkey)::BIGINT AS axis0, sum(floor(c_acctbal + 0.5))::BIGINT AS axis1 FROM customer" for f in (*_FORMATS, "table")))
def _formats(spark, sf_dir):
    """The customers written and read in each format, and from a view."""
    place = f"{shared_folder(spark)}/formats-{uuid.uuid4().hex}"
    rows = spark.read.parquet(f"{sf_dir}/customer.parquet").select("c_custkey", "c_nationkey", F.floor(F.col("c_acctbal") + 0.5).alias("balance"), "c_name")
    axes, schema = ["c_nationkey", "balance"], "c_custkey bigint, c_nationkey int, balance bigint, c_name string"
    for name, options in _FORMATS.items():
        rows.write.format(name).options(**options).save(f"{place}/{name}")
    view = f"gk_customers_{uuid.uuid4().hex}"
    rows.createOrReplaceTempView(view)
    found = {f: read_points(spark, f"{place}/{f}", "c_custkey", axes, f, schema, **options) for f, options in _FORMATS.items()} | {"table": table_points(spark, view, "c_custkey", axes)}
    sums = [df.agg(F.lit(f).alias("format"), F.count(F.lit(1)).alias("n"), F.sum("id").alias("ids"), *[F.sum(F.col("vec")[i]).cast("bigint").alias(f"axis{i}") for i in range(2)]) for f, df in found.items()]
    out = sums[0]
    for df in sums[1:]:
        out = out.unionByName(df)
    return out


@_add("knn_written_result", knn_sql(CUST, SUPP, 3))
def _written(spark, sf_dir):
    place = f"{shared_folder(spark)}/result-{uuid.uuid4().hex}"
    write_result(_near(spark, sf_dir), place, ranges=4)
    return spark.read.parquet(place)


_SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")


@_add("features_one_hot", "SELECT c_custkey AS id, " + ", ".join(f"coalesce((c_mktsegment = '{v}')::INTEGER, 0) * 100 AS v{i}" for i, v in enumerate(_SEGMENTS)) + ", c_nationkey::INTEGER AS v5 FROM customer")
def _one_hot(spark, sf_dir):
    df = assemble(spark.read.parquet(f"{sf_dir}/customer.parquet"), "c_custkey", [one_hot("c_mktsegment", list(_SEGMENTS), 100.0), "c_nationkey"])
    return df.select("id", *[F.col("vec")[i].cast("int").alias(f"v{i}") for i in range(6)])


@_add("features_json", "SELECT event_id AS id, coalesce((props::JSON ->> 'k')::BIGINT, 0) AS k, 0::BIGINT AS absent, floor(value * 100 + 0.5)::BIGINT AS cents FROM events")
def _json(spark, sf_dir):
    events = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("cents", F.floor(F.col("value") * 100 + 0.5))
    df = assemble(events, "event_id", [from_json("props", ["k", "no_such_field"]), "cents"])
    return df.select("id", *[F.col("vec")[i].cast("bigint").alias(n) for i, n in enumerate(("k", "absent", "cents"))])


@_add("features_sparse_map", "SELECT user_id AS id, " + ", ".join(f"count(CASE WHEN event_type = '{t}' THEN 1 END) AS n{i}" for i, t in enumerate(EVENT_TYPES)) + " FROM events GROUP BY user_id")
def _map(spark, sf_dir):
    per = spark.read.parquet(f"{sf_dir}/events.parquet").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).cast("double").alias("n"))
    sparse = per.groupBy(F.col("user_id").alias("id")).agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))  # one entry a type
    return sparse.withColumn("vec", from_map("m", list(EVENT_TYPES))).select("id", *[F.col("vec")[i].cast("bigint").alias(f"n{i}") for i in range(len(EVENT_TYPES))])


@_add("label_sample", "SELECT label, count(*) AS n FROM embeddings WHERE label % 2 = 0 GROUP BY label")
def _sample(spark, sf_dir):
    """A sample by label: even labels whole, the others not at all."""
    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("label")
    labels = [x[0] for x in rows.distinct().collect()]
    return rows.sampleBy("label", {x: float(x % 2 == 0) for x in labels}, 1).groupBy("label").agg(F.count(F.lit(1)).alias("n"))


# Reports on results.

_FOUND = f"({knn_sql(CUST, SUPP, 3)}) k JOIN customer c ON c.c_custkey = k.r_id"


def _with_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _near(spark, sf_dir).join(spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").alias("r_id"), F.col("c_nationkey").alias("nation")), "r_id")


@_add("knn_report_cube", f"SELECT coalesce(c_nationkey, -1) AS nation, coalesce(rank, -1) AS rank, count(*) AS pairs, max(dist) AS farthest, sum(dist)::BIGINT AS total FROM {_FOUND} GROUP BY CUBE (c_nationkey, rank)")
def _cube(spark, sf_dir):
    rows = _with_nation(spark, sf_dir).cube("nation", "rank").agg(F.count(F.lit(1)).alias("pairs"), F.max("dist").alias("farthest"), F.sum("dist").alias("total"))
    return rows.withColumns({c: F.coalesce(c, F.lit(-1)) for c in ("nation", "rank")})


@_add("knn_report_grouping_sets", f"SELECT coalesce(c_nationkey, -1) AS nation, coalesce(rank, -1) AS rank, count(*) AS pairs FROM {_FOUND} GROUP BY GROUPING SETS ((c_nationkey), (rank), ())")
def _grouping_sets(spark, sf_dir):
    rows = _with_nation(spark, sf_dir).groupingSets([["nation"], ["rank"], []], "nation", "rank").agg(F.count(F.lit(1)).alias("pairs"))
    return rows.withColumns({c: F.coalesce(c, F.lit(-1)) for c in ("nation", "rank")})


@_add("knn_report_pivot", "SELECT c_nationkey AS nation, " + ", ".join(f"max(CASE WHEN rank = {i} THEN dist END) AS rank_{i}" for i in (1, 2, 3)) + f" FROM {_FOUND} GROUP BY c_nationkey")
def _pivot(spark, sf_dir):
    wide = _with_nation(spark, sf_dir).groupBy("nation").pivot("rank", [1, 2, 3]).agg(F.max("dist"))
    return wide.select("nation", *[F.col(str(i)).alias(f"rank_{i}") for i in (1, 2, 3)])


@_add("knn_rank_windows", f"""
SELECT r_id, s_id, dist - lag(dist, 1, dist) OVER w AS gap, sum(dist) OVER (w ROWS UNBOUNDED PRECEDING)::BIGINT AS upto, dense_rank() OVER (PARTITION BY r_id ORDER BY dist) AS level, ntile(2) OVER w AS half,
       round(percent_rank() OVER w, 6) AS share FROM ({knn_sql(CUST, SUPP, 5)}) WINDOW w AS (PARTITION BY r_id ORDER BY rank)""")
def _windows(spark, sf_dir):
    w = Window.partitionBy("r_id").orderBy("rank")
    return _near(spark, sf_dir, 5).select(
        "r_id", "s_id", (F.col("dist") - F.lag("dist", 1).over(w)).alias("gap"), F.sum("dist").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("upto"),
        F.dense_rank().over(Window.partitionBy("r_id").orderBy("dist")).alias("level"), F.ntile(2).over(w).alias("half"), F.round(F.percent_rank().over(w), 6).alias("share"),
    ).withColumn("gap", F.coalesce("gap", F.lit(0)))


@_add("hubness_approx", f"SELECT s_id AS id, TRUE AS near FROM ({knn_sql(CUST, SUPP, 3)}) GROUP BY s_id")
def _approx(spark, sf_dir):
    """Whether the approximate in-degree lies within a fifth (or two) of the exact one."""
    found = checkpointed(_near(spark, sf_dir))
    exact = found.groupBy(F.col("s_id").alias("id")).agg(F.countDistinct("r_id").alias("n"))
    gap = F.abs(F.col("in_degree") - F.col("n"))
    return approx_hubness(found).join(exact, "id").select("id", (gap <= F.greatest(F.lit(2.0), F.col("n") * 0.2)).alias("near"))


# The SQL surface.


@_add("sql_distance_functions", f"""
WITH c AS ({CUST.sql()}) SELECT a.id, a.nation, abs(a.v1 - b.v1)::BIGINT + abs(a.v0 - b.v0)::BIGINT AS city, round(sqrt(({distance_sql(2)})::DOUBLE), 6) AS straight, ({distance_sql(2, float("inf"))})::BIGINT AS widest
FROM c a JOIN c b ON b.id = a.id + 1""")
def _sql_distance(spark, sf_dir):
    from gridknn.sqlapi import register

    register(spark)
    c = CUST.frame(spark, sf_dir).select("id", "nation", F.col("vec").cast("array<double>").alias("vec"))
    return spark.sql("""
        SELECT a.id, a.nation, bigint(gk_distance(a.vec, b.vec, 1D)) AS city, round(gk_distance(a.vec, b.vec, 2D), 6) AS straight, bigint(gk_distance(a.vec, b.vec, double('infinity'))) AS widest
        FROM {c} a JOIN {c} b ON b.id = a.id + 1""", c=c)


@_add("sql_topk", f"SELECT c_nationkey AS nation, list_aggregate(min((dist::HUGEINT * 1000000000 + r_id), 4), 'string_agg', ',') AS nearest FROM {_FOUND} WHERE rank = 1 GROUP BY c_nationkey")
def _sql_topk(spark, sf_dir):
    from gridknn.sqlapi import register

    register(spark)
    rows = _with_nation(spark, sf_dir).where("rank = 1").withColumn("packed", F.col("dist") * F.lit(1_000_000_000) + F.col("r_id"))
    return spark.sql("SELECT nation, array_join(transform(gk_topk(packed, packed, 4), x -> string(x)), ',') AS nearest FROM {rows} GROUP BY nation", rows=rows)


@_add("sql_knn_saved_set", knn_sql(CUST, SUPP, 3))
def _sql_saved(spark, sf_dir):
    """A set saved once and probed by its path from SQL."""
    from gridknn.sqlapi import register

    register(spark)
    place = f"{shared_folder(spark)}/saved-{uuid.uuid4().hex}"
    ps, n, d = points(SUPP.frame(spark, sf_dir))
    prepared, _ = prepare_pair(ps, ps, n, n, d, Metric(2), "grid", None, True, [], RunReport())
    prepared.save(place)
    # Rows that lie near one another are probed together, and in as many tasks as there is room for.
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 4 * spark.sparkContext.defaultParallelism)
    axes = [F.col("vec")[i] for i in range(d)]
    r = _doubles(CUST.frame(spark, sf_dir)).repartitionByRange(parts, *axes).sortWithinPartitions(*axes)
    return _whole(spark.sql("SELECT * FROM gk_knn_saved(TABLE(SELECT * FROM {r}), :place, 3)", args={"place": place}, r=r))
