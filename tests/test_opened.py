"""Blocks of S that tasks open by place: nothing is sent twice, files go with what they belong to."""

from pathlib import Path

import numpy as np
import pytest

from gridknn import ordering
from gridknn.config import PagedIndexConfig
from gridknn.operators import join
from gridknn.operators.join import knn_join
from gridknn.plans.materialise import checkpointed, folder_of, released
from gridknn.points import points
from gridknn.report import RunReport
from tests.test_join import CONFIGS, SMALL, brute, clustered, frame, rows


@pytest.fixture(scope="module")
def data(spark):
    r, s = clustered(150, 6, 1, False), clustered(220, 6, 2)
    s[:20] = np.floor(r[np.arange(20) % 10])
    return r, s, frame(spark, r).cache(), frame(spark, s, 1000).cache()


SWITCHES = ("norotation", "nosort", "noschedule", "norule1", "norule2", "nosub", "noreduced", "mbr", "keyaxes", "pointrule", "default")


@pytest.mark.parametrize("name", SWITCHES)
def test_no_block_of_s_is_sent(data, name, monkeypatch):
    r, s, dr, ds = data
    monkeypatch.setattr(join, "_wave", None)
    assert rows(knn_join(dr, ds, 4, config=CONFIGS[name])) == brute(r, s, 4)


@pytest.mark.parametrize("name", ["small", "split", "waves", "runs"])
def test_blocks_are_sent_where_tasks_cannot_open_them(data, name, monkeypatch):
    r, s, dr, ds = data
    monkeypatch.setattr(ordering, "can_open", lambda path: False)
    monkeypatch.setattr(join, "ONE_WAVE_BYTES", 0)
    monkeypatch.setattr(join, "_opened", None)
    assert rows(knn_join(dr, ds, 4, config=CONFIGS[name])) == brute(r, s, 4)


def test_many_candidates_are_found_as_they_are_read(data, monkeypatch):
    r, s, dr, ds = data
    monkeypatch.setattr(join, "STATE_BYTES", 0)
    report = RunReport()
    found = knn_join(dr, ds, 300, config=SMALL.but(rule2=False, rule1=False), report=report)
    assert report.counts["n_dist"] == 0
    assert rows(found) == brute(r, s, 300)
    assert report.dist_selectivity == 1 == report.block_selectivity


def test_a_checkpoint_is_not_written_again_and_files_go(spark, data):
    r, s, dr, ds = data
    with released():
        kept = checkpointed(dr)
        assert points(kept)[1:] == (len(r), 6)
        place = Path(folder_of(kept).removeprefix("file:"))
        before = sum(1 for _ in place.parent.iterdir())
        points(kept)
        assert sum(1 for _ in place.parent.iterdir()) == before
        near = rows(knn_join(kept, ds, 3, method="paged_index", config=PagedIndexConfig(20, 8)))
        assert near == brute(r, s, 3)
        assert [*place.parent.glob("rdd-*/bodies/*.bin")]
    assert not place.exists()


def test_far_blocks_are_not_read(spark):
    x = np.arange(2000.0)[:, None] * np.ones((1, 2))
    report = RunReport()
    near = rows(knn_join(frame(spark, x), frame(spark, x), 1, config=SMALL.but(segments=64), report=report))
    assert [(a, b) for a, b, _, _ in near] == [(i, i) for i in range(2000)]
    assert report.counts["n_rows_sent"] < 10 * 2000


def test_cells_of_the_sql_grid_follow_the_size_of_s(data):
    r, s, dr, ds = data
    assert join.sql_side(1000, 10, 2) == 8 and join.sql_side(60_000, 10, 2) == 39 and join.sql_side(10**9, 1, 2) == 64
    assert rows(knn_join(dr, ds, 1, method="grid_sql")) == brute(r, s, 1)


def test_the_cost_table_reads_its_points_from_tables(spark, tmp_path):
    import duckdb

    from gridknn.workloads import catalog

    con = duckdb.connect()
    for i, (_, _, _, table, column) in enumerate(catalog._COST_CASES):
        spark.range(600 + 100 * i).selectExpr(f"IF(id % 100 = 0, NULL, CAST(id AS DOUBLE)) AS {column}").write.parquet(str(tmp_path / f"{table}.parquet"))
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM '{tmp_path}/{table}.parquet/*.parquet'")
    got = catalog.queries()["cost_model_table"](spark, str(tmp_path)).collect()
    assert [x.points for x in got] == [594 + 99 * i for i in range(5)]
    assert sorted(map(tuple, got)) == sorted(con.execute(catalog.oracles()["cost_model_table"]).fetchall())


def test_sql_methods_rank_only_what_can_be_near(data):
    r, s, dr, ds = data
    plan = knn_join(dr, ds, 2, method="brute")._jdf.queryExecution().analyzed().toString()
    assert "cap" in plan and "zip_with" not in plan.lower()
    for method in ("brute", "grid_sql"):
        assert [x[:2] for x in rows(knn_join(dr, dr, 3, method=method, exclude_self=True))] == [x[:2] for x in brute(r, r, 3, exclude=True, first=0)]


def test_brute_ranks_few_pairs_a_row(spark, monkeypatch):
    """Caps from growing shares of S leave some 16 K pairs a row to rank; every pair is compared, and ties stay."""
    rng = np.random.default_rng(11)
    x = rng.integers(0, 3000, (4000, 2)).astype(float)
    x[100:200] = x[300:400]
    s = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "id long, vec array<double>")
    met, ranked = [], join.ranked
    monkeypatch.setattr(join, "ranked", lambda pairs, *rest: met.append(pairs.count()) or ranked(pairs, *rest))
    for exclude in (False, True):
        got = {(a.r_id, a.rank): (a.s_id, a.dist) for a in knn_join(s.limit(300), s, 2, method="brute", exclude_self=exclude).collect()}
        assert len(got) == 600
        for r, _ in list(got)[::25]:
            dist = ((x - x[r]) ** 2).sum(1)
            if exclude:
                dist[r] = np.inf
            want = np.lexsort((np.arange(len(x)), dist))[:2]
            assert [got[r, 1], got[r, 2]] == [(j, dist[j]) for j in want]
    assert max(met) < 40 * 300


def test_stored_points_are_compressed_and_go_with_their_checkpoint(spark):
    from pyspark.sql import functions as F

    from gridknn.plans.materialise import stored

    df = spark.range(20000).select("id", F.transform(F.sequence(F.lit(0), F.lit(9)), lambda x: (F.col("id") % 50 + x).cast("double")).alias("vec"))
    size = lambda x: sum(p.stat().st_size for p in Path(folder_of(x).removeprefix("file:")).rglob("*") if p.is_file())
    with released():
        kept = stored(df)
        assert sorted(tuple(r) for r in kept.collect()) == sorted(tuple(r) for r in df.collect()) and kept.dtypes == df.dtypes
        from gridknn.plans import materialise

        folders = [path.removeprefix("file:") for _, path in materialise._HELD[-1]]
        stored_size = sum(p.stat().st_size for f in folders for p in Path(f).rglob("*") if p.is_file())
        assert stored_size * 4 < size(checkpointed(df))
    assert not any(Path(f).exists() for f in folders)


@pytest.fixture(scope="module")
def copied(spark):
    """Few different points, each many times and in different blocks."""
    rng = np.random.default_rng(3)
    kinds = np.floor(clustered(12, 4, 5, False))
    r, s = kinds[rng.integers(0, 12, 260)], kinds[rng.integers(2, 12, 230)]
    s[::29] += 1
    return r, s, frame(spark, r).cache(), frame(spark, s, 1000).cache()


@pytest.mark.parametrize(("k", "lazy"), [(3, False), (300, True)])
def test_equal_rows_meet_once_and_all_their_ids_return(copied, k, lazy, monkeypatch):
    r, s, dr, ds = copied
    if lazy:
        monkeypatch.setattr(join, "STATE_BYTES", 0)
        monkeypatch.setattr(join, "EMIT_ROWS", 50)
    report = RunReport()
    found = rows(knn_join(dr, ds, k, config=SMALL.but(rule2=False, rule1=False), report=report))
    assert found == brute(r, s, k)
    # Both sides fall to a few points a block, so that less than a tenth of the pairs is computed.
    rows_of = len(r) * len(s)
    assert report.counts["n_dist"] * 10 < rows_of
    assert rows(knn_join(dr, ds, k, metric=1)) == brute(r, s, k, 1)
    assert rows(knn_join(dr, dr, k, exclude_self=True)) == brute(r, r, k, exclude=True, first=0)


def test_copies_become_one_row_in_its_box():
    from gridknn.kernel import Block, distinct, mbr_boxes, merged, sub_blocks

    x = np.floor(np.random.default_rng(1).random((7, 3)) * 9)[np.arange(70) % 7]
    starts = sub_blocks(70, 5)
    plain = Block(np.arange(70)[::-1].copy(), x, x / 9, starts, *mbr_boxes(x / 9, starts))
    one = distinct(plain, 4)
    assert (one.vec == x[:7]).all() and (np.diff(one.first) == 4).all() and one.ids[:4].tolist() == [6, 13, 20, 27]
    for a, b, lo, hi in zip(one.starts, one.starts[1:], one.lo, one.hi, strict=False):
        assert b > a and (one.rot[a:b] >= lo).all() and (one.rot[a:b] <= hi).all()
    assert one.starts[-1] == 7 and len(distinct(plain).ids) == 70
    few = Block(np.arange(9), x[:9], x[:9], sub_blocks(9, 5), *mbr_boxes(x[:9], sub_blocks(9, 5)))
    assert distinct(few) is few
    both = merged([few, one])
    assert both.first.tolist() == [*range(9), *range(9, 38, 4)] and len(both.vec) == 16
