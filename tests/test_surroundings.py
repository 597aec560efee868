"""Joins in time, per-group joins, features, the SQL surface: small cases against plain loops."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from gridknn.operators.asof import asof_nearest
from gridknn.operators.extras import group_knn
from gridknn.points import assemble, from_json, one_hot


@pytest.mark.parametrize("direction", ["backward", "nearest"])
def test_asof_over_slices_of_one_frequent_key(spark, direction):
    rng = random.Random(4)
    row = lambda i: (rng.choice(["hot", "hot", "hot", "b", None]), rng.choice([None, *range(60)]), i)
    left, right = [row(i) for i in range(150)], [row(1000 + i) for i in range(40)]
    found = asof_nearest(spark.createDataFrame(left, "g string, t int, i int"), spark.createDataFrame(right, "g string, t int, j int"), "t", ["g"], "i", "j", direction)
    got = {r.i: (r.nearest_id, r.nearest_at) for r in found.collect()}
    assert len(got) == len(left)
    for g, t, i in left:
        near = [(abs(t - u), u, -j) for h, u, j in right if h == g and u is not None and (u <= t or direction == "nearest")] if t is not None else []
        assert got[i] == ((-min(near)[2], min(near)[1]) if near else (None, None))


def test_group_knn_splits_large_groups(spark):
    rng = np.random.default_rng(1)
    rows = [(int(i), [float(a) for a in rng.integers(0, 9, 2)], "large" if i % 3 else "small") for i in range(90)] + [(900, [0.0, 0.0], None)]
    df = spark.createDataFrame(rows, "id bigint, vec array<double>, g string")
    whole = {tuple(r) for r in group_knn(df, df, "g", 4).collect()}
    split = {tuple(r) for r in group_knn(df, df, "g", 4, group_rows=40).collect()}
    assert whole == split and len(whole) == 360
    for i, vec, g in rows[:5]:
        want = sorted((sum((a - b) ** 2 for a, b in zip(vec, v, strict=True)), j) for j, v, h in rows if h == g)[:4]
        assert [(d, s) for r, s, d, _ in sorted(whole, key=lambda x: x[3]) if r == i] == want


def test_assembled_axes(spark):
    df = spark.createDataFrame([(1, "a", '{"x": 2, "y": 3.5}', True), (2, None, "no object", False), (3, "z", None, None)], "id int, c string, j string, b boolean")
    got = {r.id: r.vec for r in assemble(df, "id", [one_hot("c", ["a", "b"], 10.0), from_json("j", ["x", "y"], -1.0), "b"]).collect()}
    assert got == {1: [10.0, 0.0, 2.0, 3.5, 1.0], 2: [0.0, 0.0, -1.0, -1.0, 0.0], 3: [0.0, 0.0, -1.0, -1.0, None]}


def test_saved_set_from_sql(spark, tmp_path):
    from gridknn.functions.metric import Metric
    from gridknn.operators.join import knn_join, prepare_pair
    from gridknn.points import points
    from gridknn.report import RunReport
    from gridknn.sqlapi import register

    rng = np.random.default_rng(2)
    df = spark.createDataFrame([(i, [float(a) for a in rng.normal(0, [5, 1, 1])]) for i in range(300)], "id bigint, vec array<double>")
    ps, n, d = points(df)
    prepared, _ = prepare_pair(ps, ps, n, n, d, Metric(2), "grid", None, True, [], RunReport())
    prepared.save(str(tmp_path / "s"))
    register(spark)
    found = spark.sql("SELECT * FROM gk_knn_saved(TABLE(SELECT * FROM {r}), :place, 7)", args={"place": str(tmp_path / "s")}, r=df)
    key = ["r_id", "s_id", "rank"]
    assert {tuple(r) for r in found.select(key).collect()} == {tuple(r) for r in knn_join(df, df, 7).select(key).collect()}
    assert spark.sql("SELECT gk_distance(array(1D), array(3D), 3D)").first()[0] == pytest.approx(2.0)


def test_stream_windows_leave_no_row_out(spark, tmp_path):
    from gridknn.workloads.experiments import replay_window_features

    rows = [(i, i % 3, "2024-01-0" + str(1 + i % 5), ["click", "view"][i % 2], 1.0) for i in range(60)]
    events = spark.createDataFrame(rows, "event_id bigint, user_id bigint, t string, event_type string, value double").withColumn("ts", F.col("t").cast("timestamp")).drop("t")
    events.write.parquet(str(tmp_path / "events.parquet"))
    got = replay_window_features(spark, str(tmp_path), length="1 day").collect()
    assert len(got) == 15 and sum(r.n1 + r.n3 for r in got) == 60 and sum(r.cents for r in got) == 6000


def test_saved_set_rows_meet_their_nearest_block_first(spark, tmp_path, monkeypatch):
    from gridknn import kernel, sqlapi
    from gridknn.config import GridConfig
    from gridknn.functions.metric import Metric
    from gridknn.operators.join import prepare_pair
    from gridknn.points import points
    from gridknn.report import RunReport

    rng = np.random.default_rng(3)
    vec = np.floor(rng.random((3000, 2)) * 5000)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(vec)], "id bigint, vec array<double>")
    ps, n, d = points(df)
    prepared, _ = prepare_pair(ps, ps, n, n, d, Metric(2), "grid", GridConfig(rows_per_block=50), True, [], RunReport())
    prepared.save(str(tmp_path / "s"))
    met, sums = [], kernel.sums
    monkeypatch.setattr(kernel, "sums", lambda p, q, *rest: met.append(len(p) * len(q)) or sums(p, q, *rest))
    got = [(a, b, r) for a, b, _, r in sqlapi.probe_saved(np.arange(3000), vec, str(tmp_path / "s"), 4)]
    dist = ((vec[:, None] - vec[None]) ** 2).sum(2)
    assert got == [(i, j, r + 1) for i in range(3000) for r, j in enumerate(np.lexsort((np.arange(3000), dist[i]))[:4].tolist())]
    assert 0 < sum(met) < 3000 * 3000 / 6


def test_lateral_join_ranks_only_what_can_be_near(spark):
    from gridknn.sqlapi import lateral_knn

    r, s = ([(i, [float(i * a % 101), float(i * b % 97)]) for i in range(n)] for a, b, n in ((7, 11, 80), (13, 5, 300)))
    kinds = "id bigint, vec array<double>"
    found = lateral_knn(spark.createDataFrame(r, kinds), spark.createDataFrame(s, kinds), 3)
    near = lambda v: sorted((sum((x - y) ** 2 for x, y in zip(v, w, strict=True)), j) for j, w in s)[:3]
    assert sorted((x.r_id, x.dist, x.s_id) for x in found.collect()) == sorted((i, d, j) for i, v in r for d, j in near(v))
    assert "cap" in found._jdf.queryExecution().optimizedPlan().toString()
    # Without a vector there is no distance, and no cap either; all rows of R have their K.
    odd = lateral_knn(spark.createDataFrame(r, kinds), spark.createDataFrame([*s, (999, None)], kinds), 3)
    assert odd.count() == 240


def test_letters_are_counted_as_their_expressions_say(spark, tmp_path):
    from gridknn.workloads.features import PointSet, doc

    texts = ["", None, "The tenth EEL, ThThat", "ÄÖ İstanbul ΣΑΣ ß sesese", "eee\u0000tt\U0001f600Er", "İİ th"]
    spark.createDataFrame([*enumerate(texts)], "doc_id int, text string").write.parquet(f"{tmp_path}/documents.parquet")
    for d in (16, 64):
        rows = doc(d).frame(spark, str(tmp_path))
        assert sorted(rows.collect()) == sorted(PointSet.frame(doc(d), spark, str(tmp_path)).collect())
        assert "replace" not in rows._jdf.queryExecution().toString()
