"""The experiment workloads on the given tables: each runs its sweep and returns one row a run."""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridknn import cost
from gridknn.config import GridConfig, PagedIndexConfig, plan_buffers
from gridknn.operators.join import knn_join
from gridknn.plans.materialise import released, shared_folder, stored
from gridknn.report import RunReport, relative_change, speedup
from gridknn.workloads.features import PointSet, clustered, clustered_lines, doc, emb, star10

METHODS = ("grid", "paged_index", "block_nlj")
KS = (5, 10, 20, 30, 40, 50)
#: What a run returns whatever the machine; the registered queries show these, the reports everything.
SURE = ("workload", "points", "method", "parameter", "rows_r", "rows_s", "k", "pairs", "agree")


def measure(r: DataFrame, s: DataFrame, k: int, method: str, config, points: str, parameter: float, **labels) -> dict:
    report = RunReport()
    with released():
        found = knn_join(r, s, k, method=method, config=config, report=report)
        with report.phase("emit"):
            # Added up as decimals, so that the sum does not depend on the order of the rows.
            pairs, total = found.agg(F.count(F.lit(1)), F.sum(F.col("dist").cast("decimal(28,4)"))).first()
    row = report.row(points=points, parameter=float(parameter), k=k, rows_r=report.rows_r, rows_s=report.rows_s, pairs=pairs, dist_sum=float(total or 0), **labels)
    return {k: float(v) if isinstance(v, float) else v for k, v in row.items()}


def _table(spark: SparkSession, rows: list[dict]) -> DataFrame:
    """A workload's runs, with two measures of their times: ``factor``, how much longer the paged index took for the same (in units of the run's own
    time), and ``change`` from the first parameter of the same method.  ``agree``: all runs of one join gave the same distances."""
    same = lambda a, b, *keys: all(a.get(c) == b.get(c) for c in keys)
    for row in rows:
        paged = [x for x in rows if x.get("method") == "paged_index" and same(x, row, "points", "parameter", "k", "rows_s")]
        first = next(x for x in rows if same(x, row, "points", "method", "grid"))
        row["factor"] = speedup(paged[0]["elapsed_s"], row["elapsed_s"]) if paged else None
        row["change"] = relative_change(first["elapsed_s"], row["elapsed_s"])
        row["agree"] = all(x["dist_sum"] == row["dist_sum"] and x["pairs"] == row["pairs"] for x in rows if same(x, row, "points", "k", "rows_r", "rows_s", "d"))
    fields = {c: "double" if any(isinstance(r.get(c), float) for r in rows) or c == "factor" else "boolean" if c == "agree" else "string" if isinstance(rows[0][c], str) else "bigint" for c in rows[0]}
    return spark.createDataFrame([tuple(r[c] for c in fields) for r in rows], ", ".join(f"`{c}` {t}" for c, t in fields.items()))


def _config(method: str, rows: int, sub: int = 32, **changes):
    if method in ("paged_index", "rtree"):
        return PagedIndexConfig(page_rows=rows, bucket_rows=sub, **changes)
    return GridConfig(rows_per_block=rows, sub_block=sub, **changes)


def _points(spark: SparkSession, sf_dir: str, p: PointSet) -> DataFrame:
    return stored(p.frame(spark, sf_dir).select("id", F.col("vec").cast("array<double>").alias("vec")))


def _lines(df: DataFrame) -> DataFrame:
    return stored(df.select("id", F.col("vec").cast("array<double>").alias("vec")))


def w01_grid_granularity(spark: SparkSession, sf_dir: str, segments=(8, 16, 32, 64, 128)) -> DataFrame:
    rows = []
    for p in (doc(64), emb(64)):
        df = _points(spark, sf_dir, p)
        rows += [measure(df, df, 10, "grid", GridConfig(rows_per_block=512, segments=s, grid=g), p.name, s, workload="W01", grid=g) for g in ("equal", "equidepth") for s in segments]
    return _table(spark, rows)


def w02_sub_block(spark: SparkSession, sf_dir: str, sizes=(6, 15, 30, 60, 120, 240, 480)) -> DataFrame:
    df = _points(spark, sf_dir, doc(64))
    return _table(spark, [measure(df, df, 10, "grid", GridConfig(rows_per_block=512, sub_block=n), "doc64", n, workload="W02") for n in sizes])


def w03_buffer_share(spark: SparkSession, sf_dir: str, shares=(0.9, 0.7, 0.5, 0.3, 0.1)) -> DataFrame:
    """R's share of a buffer of a tenth of both inputs: rows of R that a task holds, and the rest for each block of S."""
    df = _points(spark, sf_dir, doc(64))
    size = df.count() * 520
    rows = []
    for share in shares:
        plan = plan_buffers(size, size, 0.10, share)
        block = max(32, plan.s_rows // 4)
        rows.append(measure(df, df, 10, "grid", GridConfig(rows_per_block=block, r_rows=max(block, plan.r_rows), sub_block=30), "doc64", share, workload="W03"))
    return _table(spark, rows)


def w04_k_images(spark: SparkSession, sf_dir: str, ks=KS, methods=METHODS, points: tuple[PointSet, ...] | None = None) -> DataFrame:
    rows = []
    for p in points or (doc(64), emb(64)):
        df = _points(spark, sf_dir, p)
        rows += [measure(df, df, k, m, _config(m, 512), p.name, k, workload="W04") for m in methods for k in ks]
    return _table(spark, rows)


def w05_k_star(spark: SparkSession, sf_dir: str, ks=KS, methods=("grid", "paged_index")) -> DataFrame:
    df = _lines(star10(spark, sf_dir))
    return _table(spark, [measure(df, df, k, m, _config(m, 2048, 64), "star10", k, workload="W05") for m in methods for k in ks])


def w06_buffer(spark: SparkSession, sf_dir: str, shares=(0.4, 0.3, 0.2, 0.1), methods=("grid", "paged_index"), r_pages: int = 25) -> DataFrame:
    """Buffer as a share of both inputs, with a fixed number of pages for R."""
    df = _lines(star10(spark, sf_dir))
    size = df.count() * 88
    rows = []
    for m in methods:
        for share in shares:
            plan = plan_buffers(size, size, share, row_bytes=88, r_pages=r_pages)
            config = _config(m, min(4096, max(64, plan.s_rows // 8)), 64)
            rows.append(measure(df, df, 10, m, config.but(r_rows=plan.r_rows) if m == "grid" else config, "star10", share, workload="W06"))
    return _table(spark, rows)


def w07_dimension(spark: SparkSession, sf_dir: str, dims=(8, 16, 32, 64), methods=("grid", "paged_index")) -> DataFrame:
    """Clusters, and the embeddings as a set on which nothing can be pruned."""
    rows = []
    for name, of in (("clusters", clustered), ("embeddings", emb)):
        for d in dims:
            df = _points(spark, sf_dir, of(d))
            rows += [measure(df, df, 10, m, _config(m, 1024, 64), name, d, workload="W07", d=d) for m in methods]
    return _table(spark, rows)


def sizes(spark: SparkSession, sf_dir: str) -> list[DataFrame]:
    """The clusters on tables of five sizes, from suppliers to lines."""
    few = [clustered(16, t, k) for t, k in (("supplier", "s_suppkey"), ("customer", "c_custkey"), ("events", "event_id"), ("orders", "o_orderkey"))]
    return [*(_points(spark, sf_dir, p) for p in few), _lines(clustered_lines(spark, sf_dir, 16))]


def w08_size(spark: SparkSession, sf_dir: str, methods=("grid", "paged_index")) -> DataFrame:
    rows = []
    for df in sizes(spark, sf_dir):
        n = df.count()
        rows += [measure(df, df, 10, m, _config(m, 1024, 64), "clusters", n, workload="W08") for m in methods]
    return _table(spark, rows)


def w09_ratio(spark: SparkSession, sf_dir: str, methods=("grid", "paged_index")) -> DataFrame:
    """The events against sets S from a hundredth of their number to six times as many."""
    r = _points(spark, sf_dir, clustered(16))
    rows = []
    for df in sizes(spark, sf_dir):
        n = df.count()
        rows += [measure(r, df, 10, m, _config(m, 1024, 64), "clusters", n, workload="W09") for m in methods]
    return _table(spark, rows)


def w10_cost_model(spark: SparkSession, sf_dir: str, dims=(2, 4, 8, 16), block=512, sub=32) -> DataFrame:
    rows = []
    for d in dims:
        df = _points(spark, sf_dir, clustered(d, "customer", "c_custkey"))
        n = df.count()
        got = measure(df, df, 10, "grid", GridConfig(rows_per_block=block, sub_block=sub, r_rows=block), "clusters", d, workload="W10", d=d)
        raw1, raw2 = cost.gamma_cube(d, 10, n, n, block, block), cost.gamma_cube(d, 10, n, n, sub, sub)
        rows.append(got | {
            "gamma1_raw": raw1, "gamma1": min(1.0, raw1), "gamma2_raw": raw2, "gamma2": min(1.0, raw2), "predicted_distances": float(cost.predicted_distances(n, n, min(1.0, raw2))),
        })
    return _table(spark, rows)


def w11_density(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Share of distances computed as the same clusters get denser, and whether it falls from the smallest to the largest set."""
    found = w08_size(spark, sf_dir, ("grid",)).withColumn("workload", F.lit("W11"))
    ends = found.agg(F.min_by("dist_selectivity", "parameter").alias("first"), F.max_by("dist_selectivity", "parameter").alias("last"))
    return found.crossJoin(F.broadcast(ends)).withColumn("falls", F.col("last") < F.col("first")).drop("first", "last")  # one row of two numbers


_TABLES = {"doc64": "documents", "emb64": "embeddings", "star10": "lineitem", "embeddings": "embeddings"}
_SIZES = ("supplier", "customer", "events", "orders", "lineitem")


def sure_sql(name: str) -> str:
    """What the runs of a workload return, from the sizes of its tables alone: every row of R has the K nearest or all of S, whatever the method and its parameters."""
    two = ("grid", "paged_index")
    runs = {
        "W01": [(p, "grid", s, 10) for p in ("doc64", "emb64") for _ in range(2) for s in (8, 16, 32, 64, 128)],
        "W02": [("doc64", "grid", n, 10) for n in (6, 15, 30, 60, 120, 240, 480)],
        "W03": [("doc64", "grid", x, 10) for x in (0.9, 0.7, 0.5, 0.3, 0.1)],
        "W04": [(p, m, k, k) for p in ("doc64", "emb64") for m in METHODS for k in KS],
        "W05": [("star10", m, k, k) for m in two for k in KS],
        "W06": [("star10", m, x, 10) for m in two for x in (0.4, 0.3, 0.2, 0.1)],
        "W07": [(p, m, d, 10) for p in ("clusters", "embeddings") for m in two for d in (8, 16, 32, 64)],
        "W10": [("clusters", "grid", d, 10) for d in (2, 4, 8, 16)],
    }
    count = lambda t: f"(SELECT count(*) AS n FROM {t})"
    row = "SELECT '{w}' AS workload, '{p}' AS points, '{m}' AS method, {x}::DOUBLE AS parameter, r.n AS rows_r, s.n AS rows_s, {k}::BIGINT AS k, r.n * least({k}, s.n) AS pairs, TRUE AS agree FROM {r} r, {s} s"
    if name in runs:
        of = {"W07": "events", "W10": "customer"}.get(name)
        found = [row.format(w=name, p=p, m=m, x=x, k=k, r=count(_TABLES.get(p, of)), s=count(_TABLES.get(p, of))) for p, m, x, k in runs[name]]
    else:
        found = [
            row.format(w=name, p="clusters", m=m, x="s.n", k=10, r=count("events" if name == "W09" else t), s=count(t))
            for m in (two if name != "W11" else ("grid",)) for t in _SIZES
        ]
    return " UNION ALL ".join(found)


def selectivity_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Methods side by side, rolled up by method and point set, as a cube of means."""
    rows = []
    for p in (emb(16), doc(16)):
        df = _points(spark, sf_dir, p)
        rows += [measure(df, df, 10, m, _config(m, 256), p.name, 0, workload="report") for m in METHODS]
    return _table(spark, rows).rollup("points", "method").agg(F.avg("dist_selectivity").alias("dist_selectivity"), F.avg("block_selectivity").alias("block_selectivity"), F.sum("elapsed_s").alias("elapsed_s"))


def work_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What each part of the grid join saves: counters with one switch off at a time."""
    df, base = _points(spark, sf_dir, doc(16)), GridConfig(rows_per_block=256)
    switches = {
        "all": base, "rotation off": base.but(rotation="none"), "sort off": base.but(order="natural"), "schedule off": base.but(schedule=False), "rule 1 off": base.but(rule1=False),
        "rule 2 off": base.but(rule2=False), "sub-blocks off": base.but(sub_block=1 << 20), "reduced distance off": base.but(reduced=False), "tight boxes": base.but(box="mbr"),
    }
    return _table(spark, [measure(df, df, 10, "grid", c, "doc16", 0, workload="ablation", switch=name) for name, c in switches.items()])


def method_matrix(report: DataFrame) -> DataFrame:
    """Elapsed seconds of a workload's runs: parameters down, methods across."""
    return report.groupBy("parameter").pivot("method").agg(F.round(F.first("elapsed_s"), 3)).orderBy("parameter")


def _folder(spark: SparkSession) -> str:
    return f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"


def replay_events(spark: SparkSession, sf_dir: str, transform, copies: int = 1) -> DataFrame:
    """``transform`` of the events read as a stream, its rows appended to files; a row far in the future lets the watermark pass every event."""
    place, events = _folder(spark), spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    end = events.agg(*[(F.max("ts") + F.expr("INTERVAL 30 DAYS") if c == "ts" else F.lit(None).cast(t)).alias(c) for c, t in events.dtypes])
    reduce(DataFrame.unionByName, [events] * copies + [end]).write.parquet(f"{place}/in")
    out = transform(spark.readStream.schema(events.schema).parquet(f"{place}/in"))
    query = out.writeStream.format("parquet").option("path", f"{place}/out").outputMode("append").option("checkpointLocation", f"{place}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(out.schema).parquet(f"{place}/out")


def replay_window_features(spark: SparkSession, sf_dir: str, **windows) -> DataFrame:
    """The events read as a stream into features per user and window."""
    from gridknn.streaming import window_features

    kept = replay_events(spark, sf_dir, lambda stream: window_features(stream, **windows)).where("user_id IS NOT NULL")
    return kept.select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), *[F.col("vec")[i].cast("bigint").alias(n) for i, n in enumerate(("n0", "n1", "n2", "n3", "n4", "cents"))])


def replay_stream_knn(spark: SparkSession, sf_dir: str, r: PointSet, s: PointSet, k: int) -> DataFrame:
    """R read as a stream of files against a prepared S."""
    from gridknn.functions.metric import Metric
    from gridknn.operators.join import prepare_pair
    from gridknn.points import points
    from gridknn.streaming import stream_knn

    place = _folder(spark)
    arriving = r.frame(spark, sf_dir).select("id", F.col("vec").cast("array<double>").alias("vec"))
    arriving.repartition(3).write.parquet(f"{place}/in")
    ps, n, d = points(s.frame(spark, sf_dir))
    prepared, _ = prepare_pair(ps, ps, n, n, d, Metric(2), "grid", None, True, [], RunReport())
    stream = spark.readStream.schema(arriving.schema).option("maxFilesPerTrigger", 2).parquet(f"{place}/in")
    stream_knn(stream, prepared, k, f"{place}/out", f"{place}/state").awaitTermination()
    return spark.read.parquet(f"{place}/out").drop("batch")


WORKLOADS = {
    "w01_grid_granularity": w01_grid_granularity, "w02_sub_block": w02_sub_block, "w03_buffer_share": w03_buffer_share, "w04_k_images": w04_k_images,
    "w05_k_star": w05_k_star, "w06_buffer": w06_buffer, "w07_dimension": w07_dimension, "w08_size": w08_size, "w09_ratio": w09_ratio, "w10_cost_model": w10_cost_model, "w11_density": w11_density,
}


def sure(workload):
    """The workload as a query: every run is made and compared, and what does not depend on the machine is returned."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        return workload(spark, sf_dir).select(*SURE)

    return query


def main(name: str, sf_dir: str) -> None:
    """Print a workload's whole report: times, factors over the paged index, changes along the sweep, selectivities, counters."""
    spark = SparkSession.builder.getOrCreate()
    globals()[name](spark, sf_dir).show(200, truncate=False)


if __name__ == "__main__":
    import sys

    main(*sys.argv[1:3])
