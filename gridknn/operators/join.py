"""KNN join: for each row of R the K nearest rows of S, exact, by one of several methods."""

from __future__ import annotations

import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.accumulators import AccumulatorParam
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridknn.config import GridConfig, PagedIndexConfig, r_blocks_per_task
from gridknn.functions.metric import Metric, lp_distance
from gridknn.grid import equal_grid, equidepth_grid, max_gaps, min_gaps
from gridknn.kernel import ABS, COUNTERS, REL, Block, Candidates, Rules, distinct, join_blocks, limit, merged
from gridknn.ordering import Layout, PreparedSet, Shelf, prepare, unpack
from gridknn.packing import build_tree
from gridknn.plans.materialise import checkpointed
from gridknn.plans.schedule import Directory, block_pairs, fits_directory, run_of, runs_of, static_theta
from gridknn.points import points
from gridknn.report import RunReport
from gridknn.rotation import AxisScale, Rotation, fit_rotation, fit_scale

#: An S side of at most so many bytes may be sent to every task.
BROADCAST_BYTES = 64 << 20
#: Bytes of S, over all pairs of blocks, up to which one wave sends them.
ONE_WAVE_BYTES = 1 << 28
#: Candidates of up to so many bytes are written before the join returns, so that they are found once however often they are read; more are found as they are read.
STATE_BYTES = 1 << 28
#: Bytes of S blocks that a task keeps, for the R blocks that come next.
SHELF_BYTES = 96 << 20
#: Rows of S that meet an R block at once, at most, unless one block has more.
MEET_ROWS = 16384
#: Up to this K the methods without Python bound each row's distances beforehand.
SQL_CAP_K = 64
#: The first cap of all pairs is the K-th among so many times K rows of S, later ones are among so many times more; rows of R a task.
CAP_SHARE, CAP_STEP, CAP_ROWS = 8, 8, 1 << 14
METHODS = ("grid", "grid_sql", "block_nlj", "paged_index", "rtree", "index_nlj", "broadcast", "brute")
NEAR = "r_id bigint, s_id bigint, dist double, rank int"
#: Rows of the result that a task passes on at once.
EMIT_ROWS = 1 << 16
STATE = "r_block bigint, chunk int, top double, ids binary, dist binary, cand binary, counts array<bigint>, io_us bigint"


def knn_join(r: DataFrame, s: DataFrame, k: int, *, metric: float = 2, method: str = "grid", r_id: str = "id", s_id: str = "id", r_vec="vec", s_vec="vec",
             exclude_self: bool = False, root: bool = False, nest: bool = False, max_dist: float | None = None, within: list[str] | None = None,
             on_invalid: str = "error", config: GridConfig | PagedIndexConfig | None = None, traversal: str = "best_first", report: RunReport | None = None) -> DataFrame:
    """(r_id, s_id, dist, rank): the min(K, |S|) nearest rows of S for each row of R, ties to the smaller s_id.

    ``dist`` is the power distance (squared for the Euclidean metric) unless ``root``; ``nest`` gives one row a point of R with an array.
    ``max_dist`` (in the unit of the output) keeps only neighbours within it; ``within`` names columns that both must share.  Ids of S must
    be unique.  ``report``, if given, is filled with counts and times.
    """
    if k < 1:
        raise ValueError("k must be at least 1")
    if method not in METHODS:
        raise ValueError(f"method must be one of {METHODS}")
    m, report, group = Metric(metric), report if report is not None else RunReport(), within or []
    report.method = method
    same = r is s and r_id == s_id and r_vec == s_vec
    pr, n_r, d = points(r, r_id, r_vec, on_invalid, group)
    ps, n_s, d_s = (pr, n_r, d) if same else points(s, s_id, s_vec, on_invalid, group)
    if n_r and n_s and d != d_s:
        raise ValueError(f"vectors of unequal lengths: {d} in R, {d_s} in S")
    report.rows_r, report.rows_s = n_r, n_s
    eps = np.inf if max_dist is None else float(max_dist) if not root or m.p == 1 or m.is_max else float(max_dist) ** m.p
    if not n_r or not n_s:
        found = pr.sparkSession.createDataFrame([], "r_id bigint, s_id bigint, dist double, rank int")
    elif method in ("brute", "grid_sql"):
        found = _declarative(pr, ps, k, m, exclude_self, eps, group, method == "grid_sql", n_r, n_s)
    elif method == "broadcast" and n_s * (d + 1) * 8 <= BROADCAST_BYTES and not group:
        found = _broadcast(pr, ps, k, m, exclude_self, eps, d)
    elif method == "index_nlj" and n_s * (d + 1) * 16 <= BROADCAST_BYTES and not group:
        from gridknn.baselines.index_nlj import index_nlj

        found = index_nlj(pr, ps, n_s, k, m, exclude_self, eps, d, config if isinstance(config, PagedIndexConfig) else PagedIndexConfig(), traversal, report)
    else:
        # A "broadcast" or "index_nlj" whose S is too large to send takes the block join instead.
        blocks = {"broadcast": "grid", "index_nlj": "paged_index"}.get(method, method)
        pair = prepare_pair(pr, ps, n_r, n_s, d, m, blocks, config, same, group, report)
        found = join_prepared(*pair, k, m, rules_for(blocks, config, pair[0].layout, exclude_self), config, eps, report)
    if root and m.p != 1 and not m.is_max:
        found = found.withColumn("dist", F.pow("dist", F.lit(1.0 / m.p)) if m.p != 2 else F.sqrt("dist"))
    return nested(found) if nest else found


def self_knn_join(df: DataFrame, k: int, **options) -> DataFrame:
    """KNN join of a set with itself; prepared once.  A point is its own neighbour unless ``exclude_self``."""
    return knn_join(df, df, k, **options)


def nested(found: DataFrame) -> DataFrame:
    """One row a point of R: neighbours as an array by rank (K structs at most)."""
    row = F.struct("rank", "s_id", "dist")
    return found.groupBy("r_id").agg(F.transform(F.array_sort(F.collect_list(row)), lambda x: F.struct(x["s_id"].alias("s_id"), x["dist"].alias("dist"), x["rank"].alias("rank"))).alias("neighbours"))


def ranked(pairs: DataFrame, k: int, by: list[str] | None = None) -> DataFrame:
    w = Window.partitionBy(*(by or ["r_id"])).orderBy("dist", "s_id")
    return pairs.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def _sides(pr: DataFrame, ps: DataFrame, group: list[str]) -> tuple[DataFrame, DataFrame, Column | None]:
    a = pr.select(F.col("id").alias("r_id"), F.col("vec").alias("r_vec"), *group)
    b = ps.select(F.col("id").alias("s_id"), F.col("vec").alias("s_vec"), *[F.col(g).alias(f"_{g}") for g in group])
    on = None
    for g in group:
        on = F.col(g).eqNullSafe(F.col(f"_{g}")) if on is None else on & F.col(g).eqNullSafe(F.col(f"_{g}"))
    return a, b, on


def _plain_distance(a: Column, b: Column, d: int, p: float) -> Column:
    """The power distance of arrays of d numbers; written out where they are few and squared, in the same order of sums, so that Spark compiles it."""
    if p != 2 or not 0 < d <= 32:
        return lp_distance(a, b, p, root=False)
    total = F.lit(0.0)
    for i in range(d):
        total = total + (a[i] - b[i]) * (a[i] - b[i])
    return total


def capped(a: DataFrame, ps: DataFrame, n_s: int, k: int, p: float, share: int = 32) -> DataFrame:
    """R with ``cap``, a distance within which K rows of S lie for certain: the K-th among a few hundred of them.  Farther pairs need no place in the ranking."""
    some = ps.select("vec").orderBy(F.xxhash64("id")).limit(min(n_s, share * k)).agg(F.collect_list("vec").alias("_some"))
    dist = F.sort_array(F.transform("_some", lambda v: lp_distance(F.col("r_vec"), v, p, root=False)))
    return a.crossJoin(F.broadcast(some)).withColumn("cap", F.coalesce(F.get(dist, F.lit(k - 1)) * (1 + 1e-9), F.lit(np.inf))).drop("_some")


def _axes(df: DataFrame, side: str, d: int) -> DataFrame:
    """The vector as one number a column, so that a pair's distance opens no arrays."""
    return df.select("*", *[F.coalesce(F.col(f"{side}_vec")[i], F.lit(0.0)).alias(f"{side}{i}") for i in range(d)]).drop(f"{side}_vec")


def _tightened(a: DataFrame, b: DataFrame, dist: Column, n_s: int, k: int, parts: int) -> DataFrame:
    """R with caps from growing shares of S, each share ranked only within the caps before it; the last leaves some 16 K candidates a row at most.
    Pairs of one row of R stay in the task that finds them."""
    m = CAP_SHARE * k
    a = checkpointed(a)
    while 2 * CAP_STEP * m <= n_s:
        m *= CAP_STEP
        some = b.where(F.pmod(F.xxhash64("s_id"), F.lit(n_s)) < m)
        pairs = a.repartition(parts, "r_id").crossJoin(F.broadcast(some)).where(dist <= F.col("cap")).select("r_id", dist.alias("_kth"))
        kth = pairs.withColumn("_rank", F.row_number().over(Window.partitionBy("r_id").orderBy("_kth"))).where(F.col("_rank") == k).drop("_rank")
        a = checkpointed(a.join(kth, "r_id", "left").withColumn("cap", F.least("cap", F.coalesce(F.col("_kth") * (1 + 1e-9), F.col("cap")))).drop("_kth"))
    return a


def _declarative(pr, ps, k, m: Metric, exclude_self, eps, group, blocked: bool, n_r: int, n_s: int) -> DataFrame:
    """All pairs (the oracle), or the pairs of blocks that boxes leave, in DataFrame functions alone."""
    if blocked:
        return _grid_sql(pr, ps, k, m, exclude_self, eps, group, n_s)
    a, b, on = _sides(pr, ps, group)
    d = len(ps.select("vec").first()[0])
    dist = _plain_distance(F.col("r_vec"), F.col("s_vec"), d, m.p)
    if on is None and k <= SQL_CAP_K:
        wanted = k + int(exclude_self)
        parts = max(int(pr.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-n_r // CAP_ROWS))
        a = capped(a.repartition(parts, "r_id"), ps, n_s, wanted, m.p, CAP_SHARE)
        if m.p == 2 and 0 < d <= 32:
            a, b, dist = _axes(a, "r", d), _axes(b, "s", d), F.lit(0.0)
            for i in range(d):
                dist = dist + (F.col(f"r{i}") - F.col(f"s{i}")) * (F.col(f"r{i}") - F.col(f"s{i}"))
        a = _tightened(a, b, dist, n_s, wanted, parts).repartition(parts, "r_id")
        pairs = a.crossJoin(F.broadcast(b) if n_s * (d + 1) * 8 <= BROADCAST_BYTES else b).where(dist <= F.col("cap"))
    else:
        pairs = a.crossJoin(b) if on is None else a.join(b, on)
    pairs = pairs.where("r_id <> s_id") if exclude_self else pairs
    pairs = pairs.select("r_id", "s_id", dist.alias("dist"))
    return ranked(pairs.where(F.col("dist") <= eps) if np.isfinite(eps) else pairs, k).select("r_id", "s_id", "dist", "rank")


def sql_side(n_s: int, k: int, axes: int) -> int:
    """Cells an axis: 8 for a small S, more as S grows, so that a cell's share of S stays small; at most 64, since all pairs of cells are bounded."""
    return max(8, min(64, round((n_s / (4 * k)) ** (1 / axes))))


def _grid_sql(pr, ps, k, m: Metric, exclude_self, eps, group, n_s: int) -> DataFrame:
    """Grid join without Python: cells of the first two axes are blocks, of some 4 K rows of S; a static bound from MaxDist and counts prunes pairs of blocks."""
    from gridknn.functions.metric import box_max_dist_col, box_min_dist_col

    both = pr.select("vec").unionByName(ps.select("vec"))
    d = both.select(F.size("vec")).first()[0]
    axes = min(2, d)
    side = sql_side(n_s, k, axes)
    ends = both.agg(*[f(F.col("vec")[i]).alias(f"{n}{i}") for i in range(axes) for n, f in (("lo", F.min), ("hi", F.max))]).first()
    step = [max((ends[f"hi{i}"] - ends[f"lo{i}"]) / side, 1e-300) for i in range(axes)]
    cell = F.array(*[F.least(F.lit(side - 1), F.floor((F.col("vec")[i] - ends[f"lo{i}"]) / step[i])).cast("int") for i in range(axes)])

    def blocks(df: DataFrame) -> tuple[DataFrame, DataFrame]:
        rows = df.withColumn("cell", cell)
        keys = ["cell", *group]
        boxes = rows.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"), *[F.min(F.col("vec")[i]).alias(f"lo{i}") for i in range(d)], *[F.max(F.col("vec")[i]).alias(f"hi{i}") for i in range(d)])
        return rows, boxes.select(*keys, "n", F.array(*[f"lo{i}" for i in range(d)]).alias("lo"), F.array(*[f"hi{i}" for i in range(d)]).alias("hi"))

    (rows_r, box_r), (rows_s, box_s) = blocks(pr), blocks(ps)
    x = box_r.select(F.col("cell").alias("cell_r"), F.col("lo").alias("lo_r"), F.col("hi").alias("hi_r"), *group)
    y = box_s.select(F.col("cell").alias("cell_s"), "n", "lo", "hi", *[F.col(g).alias(f"_{g}") for g in group])
    on = F.lit(True)
    for g in group:
        on = on & F.col(g).eqNullSafe(F.col(f"_{g}"))
    args = (F.col("lo_r"), F.col("hi_r"), F.col("lo"), F.col("hi"), m.p)
    pairs = x.join(y, on).withColumn("near", box_min_dist_col(*args)).withColumn("far", box_max_dist_col(*args))
    upto = F.sum("n").over(Window.partitionBy("cell_r", *group).orderBy("far", "cell_s").rowsBetween(Window.unboundedPreceding, 0))
    cap = F.min(F.when(F.col("upto") >= k + int(exclude_self), F.col("far"))).over(Window.partitionBy("cell_r", *group))
    pairs = pairs.withColumn("upto", upto).withColumn("cap", F.least(F.coalesce(cap, F.lit(np.inf)), F.lit(float(eps)))).where("near <= cap * (1 + 1e-9)")
    a = rows_r.select(F.col("id").alias("r_id"), F.col("vec").alias("r_vec"), F.col("cell").alias("cell_r"), *group)
    b = rows_s.select(F.col("id").alias("s_id"), F.col("vec").alias("s_vec"), F.col("cell").alias("cell_s"), *[F.col(g).alias(f"_{g}") for g in group])
    dist = _plain_distance(F.col("r_vec"), F.col("s_vec"), d, m.p)
    if use_cap := not group and k <= SQL_CAP_K:
        a = checkpointed(capped(a, ps, n_s, k + int(exclude_self), m.p))
    joined = a.join(pairs.select("cell_r", "cell_s", *group), ["cell_r", *group]).join(b, "cell_s")
    joined = joined.where(dist <= F.col("cap")) if use_cap else joined
    for g in group:
        joined = joined.where(F.col(g).eqNullSafe(F.col(f"_{g}")))
    joined = joined.where("r_id <> s_id") if exclude_self else joined
    found = joined.select("r_id", "s_id", dist.alias("dist"))
    return ranked(found.where(F.col("dist") <= eps) if np.isfinite(eps) else found, k).select("r_id", "s_id", "dist", "rank")


def _broadcast(pr, ps, k, m: Metric, exclude_self, eps, d) -> DataFrame:
    """S, of a checked size, at every task; one pass over R."""
    from gridknn.arrow import matrix
    from gridknn.kernel import Block, mbr_boxes, sub_blocks

    rows = ps.select("id", "vec").collect()
    shared = pr.sparkSession.sparkContext.broadcast((np.array([x.id for x in rows], np.int64), np.array([x.vec for x in rows], float).reshape(-1, d)))
    rules = Rules(reduced=False, schedule=False, rule1=False, rule2=False, exclude_self=exclude_self)

    def block(ids, vec, size) -> Block:
        starts = sub_blocks(len(ids), size)
        return Block(ids, vec, vec, starts, *mbr_boxes(vec, starts))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, vec = shared.value
        s = block(ids, vec, 1024)
        for batch in batches:
            if not batch.num_rows:
                continue
            own = batch.column(0).to_numpy()
            state = Candidates(len(own), k, eps)
            join_blocks(block(own, matrix(batch.column(1), d), 256), s, state, rules, m, dict.fromkeys(COUNTERS, 0))
            yield from _emit(own, state)

    return pr.select("id", "vec").mapInArrow(run, "r_id bigint, s_id bigint, dist double, rank int")


def _emit(ids: np.ndarray, state: Candidates) -> Iterator[pa.RecordBatch]:
    row, rank = np.nonzero(np.isfinite(state.dist))
    yield pa.RecordBatch.from_arrays([pa.array(ids[row]), pa.array(state.ids[row, rank]), pa.array(state.dist[row, rank]), pa.array((rank + 1).astype(np.int32))], names=["r_id", "s_id", "dist", "rank"])


def rules_for(method: str, config, layout: Layout, exclude_self: bool) -> Rules:
    if method == "block_nlj":
        return Rules(rule1=False, rule2=False, reduced=False, schedule=False, exclude_self=exclude_self)
    if isinstance(config, PagedIndexConfig) or method in ("paged_index", "rtree"):
        return Rules(reduced=False, scale=layout.scale.factor, exclude_self=exclude_self)
    c = config or GridConfig()
    return Rules(c.rule1, c.rule2, c.reduced, c.schedule, c.chunk, layout.scale.factor, exclude_self, c.rule1_form == "point")


def prepare_pair(pr: DataFrame, ps: DataFrame, n_r: int, n_s: int, d: int, metric: Metric, method: str, config, same: bool, group: list[str], report: RunReport) -> tuple[PreparedSet, PreparedSet]:
    """Both inputs laid out in blocks by the method's order; rotation, scale and cuts are fitted on both together."""
    both = pr.select("vec") if same else pr.select("vec").unionByName(ps.select("vec"))
    still = Rotation(np.zeros(d), np.eye(d), np.ones(d), "none")
    phase = "index" if method in ("paged_index", "rtree") else "prepare"
    with report.phase(phase):
        if method == "block_nlj":
            c = config if isinstance(config, GridConfig) else GridConfig()
            lay_r = lay_s = Layout("natural", d, still, AxisScale(np.zeros(d), 1.0, np.zeros(d)), c.rows_per_block, c.sub_block)
        elif method in ("paged_index", "rtree"):
            c = config if isinstance(config, PagedIndexConfig) else PagedIndexConfig()
            sample = lambda df, n: np.array([x.vec for x in df.select("vec").sample(min(1.0, 1.2 * c.sample_rows / max(1, n)), seed=7).limit(c.sample_rows).collect()], float).reshape(-1, d)
            layout = lambda df, n: Layout(
                "packed", d, still, AxisScale(np.zeros(d), 1.0, np.zeros(d)), c.page_rows, c.page_rows if method == "rtree" else c.bucket_rows,
                tree=build_tree(sample(df, n), max(1, -(-n // max(1, c.page_rows * 3 // 4))), c.packing), packing=c.packing,
            )
            lay_r = layout(pr, n_r)
            lay_s = lay_r if same else layout(ps, n_s)
        else:
            c = config if isinstance(config, GridConfig) else GridConfig()
            if c.rotation == "pca" and metric.p != 2:
                raise ValueError("principal axes keep the Euclidean distance only")
            kind = ("pca" if metric.p == 2 else "variance_order") if c.rotation == "auto" else c.rotation
            rotation = fit_rotation(both, d, kind, c.sample)
            scale = fit_scale(both, rotation, d)
            grid = None
            if c.order == "grid":
                grid = equal_grid(scale.extent, c.segments, c.unit_boxes) if c.grid == "equal" else equidepth_grid(both, rotation, scale, c.segments, c.histogram_bins, c.cut_source)
            lay_r = lay_s = Layout("grid" if grid else "natural", d, rotation, scale, c.rows_per_block, c.sub_block, grid, c.box, c.key_axes)
        r_set = prepare(pr, n_r, lay_r, group)
        s_set = r_set if same else prepare(ps, n_s, lay_s, group)
    return r_set, s_set


def join_prepared(r: PreparedSet, s: PreparedSet, k: int, metric: Metric, rules: Rules, config, eps: float, report: RunReport) -> DataFrame:
    """Each R block with the S blocks nearest first, opened by place; where tasks cannot open them or their boxes are too many, they are sent in waves."""
    c = config if isinstance(config, GridConfig) else GridConfig()
    if r.folder and s.folder and fits_directory(s, c.max_boxes):
        return _opened(r, s, k, metric, rules, c, eps, report)
    return _sent(r, s, k, metric, rules, config, eps, report)


def _opened(r: PreparedSet, s: PreparedSet, k: int, metric: Metric, rules: Rules, c: GridConfig, eps: float, report: RunReport) -> DataFrame:
    """One pass: a task takes neighbouring runs of R blocks (single blocks, unless ``r_rows`` names a buffer) and reads S blocks as long as their MinDist is
    within the run's pruning distance.  Only the boxes are sent; blocks that no run needs are never read.  Equal rows of a run meet S once."""
    spark, d, group, layout_r, layout_s = r.boxes.sparkSession, r.layout.d, r.group, r.layout, s.layout
    pruning, extra, folder_r, folder_s = rules.rule2, int(rules.exclude_self), r.folder, s.folder
    run = 1 if group or c.r_rows is None else r_blocks_per_task(r.rows, d, k, layout_r.rows_per_block, 1, c.r_rows)
    with report.phase("schedule"):
        report.blocks_r, report.blocks_s = (r.n_blocks if run == 1 else runs_of(r, run).count()), s.n_blocks
        report.directory_bytes = (report.blocks_r + report.blocks_s) * (16 * d + 16)
        report.counts["n_bound_block"] += report.blocks_r * report.blocks_s
        cap = float(metric.scaled(eps, rules.scale)) if pruning else np.inf
        # At least one block is read by each run, at most all.
        if c.max_bytes is not None and report.blocks_r * min(s.rows, layout_s.rows_per_block) * 8 * (d + 1) > c.max_bytes:
            raise ValueError(f"more than max_bytes={c.max_bytes} bytes of S would be read")
        shared = spark.sparkContext.broadcast(Directory(s.boxes, "block_id", d, group, places=True))
        parts = max(1, min(report.blocks_r, max(int(spark.conf.get("spark.sql.shuffle.partitions")), 4 * spark.sparkContext.defaultParallelism)))
        order = [run_of(F.col("block_id"), run).alias("run"), "block_id", "lo", "hi", "file", "at", "sizes", *group]
        todo = r.boxes.select(*order).repartitionByRange(parts, "run").sortWithinPartitions("run", "block_id")
    added = spark.sparkContext.accumulator([0] * (len(COUNTERS) + 1), _Sums()) if r.rows * min(k, s.rows) * 16 > STATE_BYTES else None
    alone = rules.exclude_self  # equal rows leave out different ids

    def one(at: Directory, shelf: Shelf, number: int, block: Block, lo: np.ndarray, hi: np.ndarray, g: tuple) -> Iterator[pa.RecordBatch]:
        block = block if alone else distinct(block)
        state, count, of = Candidates(len(block.vec), k, eps), dict.fromkeys(COUNTERS, 0), at.members.get(g)
        waited = 0
        if of is not None:
            near = metric.total(metric.terms(min_gaps(lo, hi, at.lo[of], at.hi[of])))
            top, order = cap, np.arange(len(of))
            if rules.schedule or (c.static_theta and pruning):
                far = metric.total(metric.terms(max_gaps(lo, hi, at.lo[of], at.hi[of])))
                order = np.lexsort((at.ids[of], far, near)) if rules.schedule else order
                if c.static_theta and pruning:
                    top = min(top, static_theta(at.sizes[of], far, k + extra))
            order = order[near[order] <= top * (1 + REL) + ABS]
            i, rows = 0, 0
            while i < len(order):
                if pruning:
                    bound = limit(state.theta, rules, metric).max()
                    if near[order[i]] > bound:
                        if rules.schedule:
                            break
                        i += 1
                        continue
                # The first block alone, then as many rows as have been met so far, so that pruning distances tighten early.
                now, taken, most = [], 0, min(rows, MEET_ROWS)
                while i < len(order) and (not now or taken + at.sizes[of[order[i]]] <= most) and not (pruning and near[order[i]] > bound):
                    now.append(of[order[i]])
                    taken, i = taken + int(at.sizes[now[-1]]), i + 1
                start = time.perf_counter_ns()
                blocks = [shelf.block(j, at.file[j], at.at[j], at.parts[j]) for j in now]
                waited += time.perf_counter_ns() - start
                count["n_pairs"] += len(now)
                count["n_rows_sent"] += taken
                rows += taken
                join_blocks(block, merged(blocks), state, rules, metric, count)
        top = float(limit(state.theta, rules, metric).max())
        counts = [count[x] for x in COUNTERS]
        if added is not None:
            added.add([*counts, waited // 1000])
            yield from _rows(block, state)
            return
        dist, ids = (x if block.first is None else np.repeat(x, np.diff(block.first), 0) for x in (state.dist, state.ids))
        yield pa.RecordBatch.from_arrays([
            pa.array([number], pa.int64()), pa.array([0], pa.int32()), pa.array([top]), *(pa.array([x.tobytes()], pa.binary()) for x in (block.ids, dist, ids)),
            pa.array([counts], pa.list_(pa.int64())), pa.array([waited // 1000], pa.int64()),
        ], names=[x.split()[0] for x in STATE.split(", ")])

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, own, shelf = shared.value, Shelf(folder_r, layout_r), Shelf(folder_s, layout_s, SHELF_BYTES, None if alone else k)
        number, held = None, []

        def close() -> Iterator[pa.RecordBatch]:
            lo, hi = np.min([x["lo"] for x in held], 0), np.max([x["hi"] for x in held], 0)
            block = merged([own.block(0, x["file"], x["at"], x["sizes"]) for x in held if own.kept.clear() is None])
            yield from one(at, shelf, number, block, lo, hi, tuple(held[0][g] for g in group))

        for batch in batches:
            for x in batch.to_pylist():
                if x["run"] != number and held:
                    yield from close()
                    held = []
                number = x["run"]
                held.append(x)
        if held:
            yield from close()

    with report.phase("join"):
        kind = STATE if added is None else NEAR
        states = todo.mapInArrow(meet, kind)
        # The plan refers to S, so that its files stay as long as the rows can be read.
        states = states.unionByName(s.boxes.limit(0).select(*[F.lit(None).cast(x.split(" ", 1)[1]).alias(x.split()[0]) for x in kind.split(", ")]))
        if added is not None:
            report.pending.append(added)
            return states
        states = checkpointed(states)
        _count(states, report)
        return _result(states, None, k, False)


def _rows(block: Block, state: Candidates) -> Iterator[pa.RecordBatch]:
    """Candidates of a run as rows of the result, of all ids that a row of the block stands for, some ``EMIT_ROWS`` at a time."""
    width = int(np.isfinite(state.dist).sum(1).max(initial=0))
    if not width:
        return
    of = np.arange(len(block.vec)) if block.first is None else np.repeat(np.arange(len(block.vec)), np.diff(block.first))
    step = max(1, EMIT_ROWS // width)
    ranks, whole = np.tile(np.arange(1, width + 1, dtype=np.int32), step), bool(np.isfinite(state.dist[:, :width]).all())
    for a in range(0, len(of), step):
        row = of[a : a + step]
        dist = state.dist[row, :width].ravel()
        cols = [np.repeat(block.ids[a : a + step], width), state.ids[row, :width].ravel(), dist, ranks[: len(dist)]]
        if not whole:
            full = np.isfinite(dist)
            cols = [x[full] for x in cols]
        yield pa.RecordBatch.from_arrays([pa.array(x) for x in cols], names=["r_id", "s_id", "dist", "rank"])


class _Sums(AccumulatorParam):
    def zero(self, value: list[int]) -> list[int]:
        return [0] * len(value)

    def addInPlace(self, a: list[int], b: list[int]) -> list[int]:  # noqa: N802
        return [x + y for x, y in zip(a, b, strict=True)]


def _count(states: DataFrame, report: RunReport) -> None:
    sums = states.agg(*[F.sum(F.col("counts")[i]).alias(c) for i, c in enumerate(COUNTERS)], F.sum("io_us").alias("io")).first()
    for c in COUNTERS:
        report.counts[c] += sums[c] or 0
    report.io_s += (sums["io"] or 0) / 1e6


def _sent(r: PreparedSet, s: PreparedSet, k: int, metric: Metric, rules: Rules, config, eps: float, report: RunReport) -> DataFrame:
    """Seed wave, growing waves if asked for, then all pairs that the pruning distances leave; exact whatever the waves."""
    c = config if isinstance(config, GridConfig) else GridConfig()
    per_task = config.blocks_per_task if config is not None else c.blocks_per_task
    pruning, d, extra = rules.rule2, r.layout.d, int(rules.exclude_self)
    parallelism = int(r.blocks.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    run = 1 if r.group else r_blocks_per_task(r.rows, d, k, r.layout.rows_per_block, parallelism, c.r_rows)
    with report.phase("schedule"):
        cap = float(metric.scaled(eps, rules.scale)) if pruning else np.inf
        runs = runs_of(r, run)
        pairs = checkpointed(block_pairs(runs, s, k, metric, rules.schedule, c.static_theta and pruning, cap, c.max_boxes, extra, pruning))
        left, rows, longest = pairs.agg(F.count(F.lit(1)), F.coalesce(F.sum("s_rows"), F.lit(0)), F.coalesce(F.max("seq"), F.lit(0))).first()
        report.blocks_r, report.blocks_s = (r.n_blocks if run == 1 else runs.count()), s.n_blocks
        report.directory_bytes = (report.blocks_r + report.blocks_s) * (16 * d + 16)
        report.counts["n_bound_block"] += report.blocks_r * report.blocks_s
        sent = rows * 8 * (d + 1)
        if isinstance(config, GridConfig) and config.max_pairs is not None and left > config.max_pairs:
            raise ValueError(f"{left} block pairs are left, more than max_pairs={config.max_pairs}")
        if c.max_bytes is not None and sent > c.max_bytes:
            raise ValueError(f"{sent} bytes of S would be sent, more than max_bytes={c.max_bytes}")
    with report.phase("join"):
        # Where all pairs are small, one wave costs less than what a second one would spare.
        waves = 1 if not pruning or sent <= ONE_WAVE_BYTES and longest < per_task else max(1, c.waves)
        # As many seed blocks as hold K rows, at least seed_blocks.
        before = F.coalesce(F.sum("s_rows").over(Window.partitionBy("r_block").orderBy("seq").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        todo = pairs.withColumn("_before", before) if waves > 1 else pairs
        states = None
        for wave in range(waves - 1):
            now = (F.col("seq") < c.seed_blocks * 8**wave) | (F.col("_before") < k + extra)
            done = _wave(todo.where(now).drop("_before"), r, s, k, metric, rules, 1 << 30, states, eps, report, run)
            states = done if states is None else checkpointed(done.unionByName(states.join(done.select("r_block"), "r_block", "left_anti")))
            todo = checkpointed(todo.where(~now).join(states.select("r_block", "top"), "r_block").where("min_dist <= top").drop("top"))
            if todo.isEmpty():
                return _result(states, None, k)
        done = _wave(todo.drop("_before"), r, s, k, metric, rules, per_task, states, eps, report, run)
        return _result(done, None if states is None else states.join(done.select("r_block").distinct(), "r_block", "left_anti"), k)


def _wave(pairs: DataFrame, r: PreparedSet, s: PreparedSet, k: int, metric: Metric, rules: Rules, per_task: int, seeds: DataFrame | None, eps: float, report: RunReport, run_blocks: int = 1) -> DataFrame:
    """Join the given pairs.  Each (run of R blocks, stretch of its S list) is a stream in one task: candidates so far, the R blocks, then S blocks nearest first.

    The first stretch continues from the seeds' candidates; the others start empty below the seeds' pruning distances and are merged later.
    """
    spark, layout_r, layout_s = pairs.sparkSession, r.layout, s.layout
    rank = F.row_number().over(Window.partitionBy("r_block").orderBy("seq")) - 1
    tasks = pairs.withColumn("chunk", F.floor(rank / per_task).cast("int"))
    body, none = ["ids", "vec", "starts", "sub"], lambda c: F.lit(None).cast("binary").alias(c)
    stream = tasks.join(s.blocks.select(F.col("block_id").alias("s_block"), *body), "s_block").select("r_block", "chunk", "seq", "min_dist", *body, none("dist"), none("cand"))
    streams = tasks.select("r_block", "chunk").distinct()
    own = streams.join(r.blocks.select("block_id", run_of(F.col("block_id"), run_blocks).alias("r_block"), *body), "r_block")
    # R blocks come before all S blocks, in their order.
    stream = stream.unionByName(own.select("r_block", "chunk", F.lit(-1).alias("seq"), F.col("block_id").cast("double").alias("min_dist"), *body, none("dist"), none("cand")))
    if seeds is not None:
        stream = stream.unionByName(streams.join(seeds.select("r_block", "dist", "cand"), "r_block").select("r_block", "chunk", F.lit(-2).alias("seq"), F.lit(0.0).alias("min_dist"), *map(none, body), "dist", "cand"))
    # Streams are dealt by hash; twice as many partitions as streams keep them apart.
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    parts = max(parts, min(2 * report.blocks_r, 16 * parts))
    stream = stream.repartition(parts, "r_block", "chunk").sortWithinPartitions("r_block", "chunk", "seq", "min_dist")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key = block = state = count = None
        pieces, start_from, waited = [], None, 0

        def open_():
            nonlocal block, state, pieces
            block, pieces = merged(pieces), []
            state = Candidates(len(block.ids), k, eps)
            if start_from is not None:
                dist = np.frombuffer(start_from[0]).reshape(-1, k)
                if key[1] == 0:
                    state.dist, state.ids = dist.copy(), np.frombuffer(start_from[1], np.int64).reshape(-1, k).copy()
                else:
                    state.max_dist = np.minimum(eps, dist[:, -1])

        def close():
            # "top" is the block's largest pruning distance in the rotated scale.
            if block is None:
                open_()
            top = float(limit(state.theta, rules, metric).max())
            return pa.RecordBatch.from_arrays([
                pa.array([key[0]], pa.int64()), pa.array([key[1]], pa.int32()), pa.array([top]), *(pa.array([x.tobytes()], pa.binary()) for x in (block.ids, state.dist, state.ids)),
                pa.array([[count[c] for c in COUNTERS]], pa.list_(pa.int64())), pa.array([waited // 1000], pa.int64()),
            ], names=[c.split()[0] for c in STATE.split(", ")])

        while True:
            start = time.perf_counter_ns()
            batch = next(batches, None)
            waited += time.perf_counter_ns() - start
            if batch is None:
                break
            for x in range(batch.num_rows):
                row = {n: batch.column(i)[x].as_py() for i, n in enumerate(batch.schema.names)}
                if (row["r_block"], row["chunk"]) != key:
                    if key is not None:
                        yield close()
                        waited = 0
                    key, block, pieces, start_from, count = (row["r_block"], row["chunk"]), None, [], None, dict.fromkeys(COUNTERS, 0)
                if row["seq"] == -2:
                    start_from = row["dist"], row["cand"]
                    continue
                if row["seq"] == -1:
                    pieces.append(unpack(row, layout_r))
                    continue
                if block is None:
                    open_()
                if rules.rule2 and row["min_dist"] > limit(state.theta, rules, metric).max():
                    continue
                other = unpack(row, layout_s)
                count["n_pairs"] += 1
                count["n_rows_sent"] += len(other.ids)
                join_blocks(block, other, state, rules, metric, count)
        if key is not None:
            yield close()

    done = checkpointed(stream.mapInArrow(run, STATE))
    _count(done, report)
    return done


def _result(done: DataFrame, others: DataFrame | None, k: int, split: bool | None = None) -> DataFrame:
    """Rows of the final states; where an R block's list was cut in stretches, their candidates are merged."""
    states = done if others is None else done.unionByName(others)
    split = not done.where("chunk > 0").isEmpty() if split is None else split

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for x in batch.to_pylist():
                ids = np.frombuffer(x["ids"], np.int64)
                state = Candidates(len(ids), k)
                state.dist, state.ids = np.frombuffer(x["dist"]).reshape(-1, k), np.frombuffer(x["cand"], np.int64).reshape(-1, k)
                row, rank = np.nonzero(np.isfinite(state.dist))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.full(len(row), x["r_block"])), pa.array(row), pa.array(ids[row]), pa.array(state.ids[row, rank]), pa.array(state.dist[row, rank]), pa.array((rank + 1).astype(np.int32))],
                    names=["r_block", "r_row", "r_id", "s_id", "dist", "rank"],
                )

    rows = states.select("r_block", "ids", "dist", "cand").mapInArrow(run, "r_block bigint, r_row bigint, r_id bigint, s_id bigint, dist double, rank int")
    rows = ranked(rows.drop("rank"), k, ["r_block", "r_row"]) if split else rows
    return rows.select("r_id", "s_id", "dist", F.col("rank").cast(T.IntegerType()).alias("rank"))
