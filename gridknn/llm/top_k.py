"""Exact k largest inner products of many queries over many vectors, by descending length and rotated partial sums.

Vectors are sorted by length, longest first, and packed into blocks.  All queries meet the longest block first, which gives
each a score to beat.  Then a block of queries is sent to those groups of blocks whose longest vector times the length of some query
can reach that query's score; blocks of a group that cannot are skipped; in the others the inner
product of the leading rotated axes plus, by Cauchy-Schwarz, the product of the lengths of what remains bounds each pair, and
only pairs whose bound reaches the score to beat are computed in full.  The rotation (from the singular vectors of a
bounded sample) moves most of the length to the leading axes; any rotation gives the same result.

Bounds are raised by a relative margin well above rounding error, and decide only what is skipped; scores are computed from the
vectors as given; integers whose products could pass 2**53, beyond which doubles are not exact, are refused.

Edge cases: vectors that are null or hold a null or non-finite component take no part, neither as query nor as candidate;
shorter vectors count as padded with zeros; ties go to the smaller id; a query's own id is no candidate; repeated rows of
another id each count; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridknn.llm.common import checkpointed, parallelism, tidy

BLOCK_ROWS = 2048
GROUP_BLOCKS = 4
SAMPLE_ROWS = 4096
LEAD_SHARE = 0.25
MARGIN = 1e-9
#: Lengths of the longest vectors of runs of groups, which every task of queries gets.
MAX_BOUNDS = 4096

PACKED = "block bigint, longest double, ids binary, rows binary"
FOUND = "query_id bigint, vec_id bigint, score double"


def usable(vec):
    bad = F.exists(vec, lambda x: x.isNull() | F.isnan(x.cast("double")) | (F.abs(x.cast("double")) == float("inf")))
    return vec.isNotNull() & ~F.coalesce(bad, F.lit(True))


def _pack(d: int, block_rows: int):
    """Rows (id, vec) of a partition, in order, to blocks of at most ``block_rows``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part, seq, ids, rows = TaskContext.get().partitionId(), 0, [], []

        def flush():
            nonlocal seq, ids, rows
            m = np.zeros((len(rows), d))
            for i, v in enumerate(rows):
                m[i, : len(v)] = v
            out = pa.RecordBatch.from_pydict({"block": [(part << 32) + seq], "longest": [float(np.sqrt((m * m).sum(1)).max())], "ids": [np.array(ids, np.int64).tobytes()], "rows": [m.tobytes()]},
                                             schema=pa.schema([("block", pa.int64()), ("longest", pa.float64()), ("ids", pa.binary()), ("rows", pa.binary())]))
            seq, ids, rows = seq + 1, [], []
            return out

        for batch in batches:
            for i, v in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                ids.append(i)
                rows.append(v)
                if len(rows) == block_rows:
                    yield flush()
        if rows:
            yield flush()

    return run


class Best:
    """The k best candidates so far of each query of a block; ties to the smaller id."""

    def __init__(self, ids: np.ndarray, k: int, theta: np.ndarray):
        self.ids, self.k, self.theta = ids, k, theta.copy()
        self.score: list[np.ndarray] = [np.zeros(0)] * len(ids)
        self.other: list[np.ndarray] = [np.zeros(0, np.int64)] * len(ids)

    def offer(self, row: int, ids: np.ndarray, scores: np.ndarray) -> None:
        keep = (scores >= self.theta[row]) & (ids != self.ids[row])
        s, o = np.concatenate([self.score[row], scores[keep]]), np.concatenate([self.other[row], ids[keep]])
        order = np.lexsort((o, -s))[: self.k]
        self.score[row], self.other[row] = s[order], o[order]
        if len(order) == self.k:
            self.theta[row] = max(self.theta[row], s[order[-1]])


def _exact(q: np.ndarray, c: np.ndarray) -> np.ndarray:
    """Inner products; exact for integers, whose products the caller has found to stay below 2**53."""
    return q @ c.T


def _meet(best: Best, q: np.ndarray, block: dict, rotation: np.ndarray, lead: int) -> None:
    ids, c, lengths, turned, rest = block["ids"], block["rows"], block["lengths"], block["turned"], block["rest"]
    size = np.sqrt((q * q).sum(1))
    live = np.flatnonzero(size * lengths.max() * (1 + MARGIN) + MARGIN >= best.theta)
    if not len(live):
        return
    t = q[live] @ rotation
    q_rest = np.sqrt((t[:, lead:] ** 2).sum(1))
    bound = t[:, :lead] @ turned[:, :lead].T + np.outer(q_rest, rest)
    slack = MARGIN * (1 + np.outer(size[live], lengths))
    near = bound + slack >= best.theta[live, None]
    if near.mean() > 0.1:
        scores = _exact(q[live], c)
        for i, row in enumerate(live):
            s = np.where(ids == best.ids[row], -np.inf, scores[i])
            if len(s) > 4 * best.k:
                cut = np.partition(s, len(s) - best.k)[len(s) - best.k]
                pick = np.flatnonzero(s >= max(cut, best.theta[row]))
            else:
                pick = np.arange(len(s))
            best.offer(row, ids[pick], s[pick])
    else:
        for i, row in enumerate(live):
            if len(pick := np.flatnonzero(near[i])):
                best.offer(row, ids[pick], _exact(q[row : row + 1], c[pick])[0])


def _unpack(ids: bytes, rows: bytes, d: int, rotation: np.ndarray, lead: int) -> dict:
    m = np.frombuffer(rows).reshape(-1, d)
    turned = m @ rotation
    return {"ids": np.frombuffer(ids, np.int64), "rows": m, "lengths": np.sqrt((m * m).sum(1)), "turned": turned, "rest": np.sqrt((turned[:, lead:] ** 2).sum(1))}


def exact_top_k(queries: DataFrame, vectors: DataFrame, k: int, id_col: str = "id", vec_col: str = "vec", block_rows: int = BLOCK_ROWS) -> DataFrame:
    """The k best candidates of each query: query_id, rank from 1, vec_id, score (double)."""
    spark = vectors.sparkSession
    clean = lambda df: df.where(F.col(id_col).isNotNull() & usable(F.col(vec_col))).select(F.col(id_col).cast("bigint").alias("id"), F.col(vec_col).cast("array<double>").alias("vec"))
    c, q = clean(vectors), clean(queries)
    top = F.max(F.array_max(F.transform("vec", F.abs)))
    (n, d, high), (d_q, high_q) = c.agg(F.count(F.lit(1)), F.max(F.size("vec")), top).first(), q.agg(F.max(F.size("vec")), top).first()
    d = max(d or 0, d_q or 0, 1)
    if isinstance(vectors.schema[vec_col].dataType.elementType, T.IntegralType) and d * (high or 0) * (high_q or 0) >= 2.0**53:
        raise ValueError("inner products of these integers may pass 2**53, beyond which doubles are not exact")
    sample = np.zeros((SAMPLE_ROWS, d))
    for i, r in enumerate(c.orderBy(F.xxhash64("id")).limit(SAMPLE_ROWS).toLocalIterator()):
        sample[i, : len(r.vec)] = r.vec
    rotation = np.linalg.eigh(sample.T @ sample)[1][:, ::-1]  # right singular vectors of the sample, the largest first
    lead = max(1, int(d * LEAD_SHARE))

    length = F.sqrt(F.aggregate("vec", F.lit(0.0), lambda a, x: a + x * x))
    parts = max(1, -(-n // (block_rows * GROUP_BLOCKS)))
    packed = c.withColumn("length", length).repartitionByRange(parts, F.col("length").desc(), "id").sortWithinPartitions(F.col("length").desc(), "id")
    blocks = checkpointed(packed.select("id", "vec").mapInArrow(tidy(_pack(d, block_rows)), PACKED))
    asked = checkpointed(q.repartition(max(1, parallelism(spark) // 4), "id").mapInArrow(tidy(_pack(d, 1024)), PACKED))
    first = blocks.orderBy(F.col("longest").desc(), "block").limit(1).collect()  # one block, of at most block_rows rows
    if not first:
        return spark.createDataFrame([], "query_id bigint, rank int, vec_id bigint, score double")
    head_ids, head_rows = bytes(first[0].ids), bytes(first[0].rows)
    # Groups stand by falling length; of at most so many bounds each covers a run of groups.
    step = -(-parts // MAX_BOUNDS)
    longest = {r.run: r.longest for r in blocks.groupBy(F.floor(F.shiftright("block", 32) / step).alias("run")).agg(F.max("longest").alias("longest")).collect()}
    bounds = np.maximum.accumulate(np.array([longest.get(i, 0.0) for i in range(-(-parts // step))])[::-1])[::-1]

    def seed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        head = _unpack(head_ids, head_rows, d, rotation, lead)
        for batch in batches:
            for r in batch.to_pylist():
                m = np.frombuffer(r["rows"]).reshape(-1, d)
                best = Best(np.frombuffer(r["ids"], np.int64), k, np.full(len(m), -np.inf))
                _meet(best, m, head, rotation, lead)
                # Only groups whose longest vector can reach the k-th best score of some query of the block are met.
                size = np.sqrt((m * m).sum(1))
                reach = (size[:, None] * bounds[None] * (1 + MARGIN) + MARGIN >= best.theta[:, None]).any(0)
                groups = min(parts, step * (int(np.flatnonzero(reach)[-1]) + 1)) if reach.any() else 0
                yield pa.RecordBatch.from_pydict({"ids": [r["ids"]], "rows": [r["rows"]], "theta": [best.theta.tobytes()], "groups": [groups]}, schema=pa.schema([("ids", pa.binary()), ("rows", pa.binary()), ("theta", pa.binary()), ("groups", pa.int64())]))

    # Each group of blocks (one range of lengths) meets the queries that it can serve: its blocks come first, then the query blocks stream by.
    seeded = checkpointed(asked.mapInArrow(tidy(seed), "ids binary, rows binary, theta binary, groups bigint")).where("groups > 0")
    grouped = blocks.select((F.shiftright("block", 32)).alias("g"), F.lit(0).alias("kind"), (-F.col("longest")).alias("at"), "ids", "rows", F.lit(None).cast("binary").alias("theta"))
    sent = seeded.select(F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("groups") - 1)).alias("g"), F.lit(1).alias("kind"), F.lit(0.0).alias("at"), "ids", "rows", "theta")
    stream = grouped.unionByName(sent).repartition(parts, "g").sortWithinPartitions("g", "kind", "at")

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        g, held = None, []
        for batch in batches:
            for r in batch.to_pylist():
                if r["g"] != g:
                    g, held = r["g"], []
                if r["kind"] == 0:
                    held.append(_unpack(r["ids"], r["rows"], d, rotation, lead))
                    continue
                m = np.frombuffer(r["rows"]).reshape(-1, d)
                best = Best(np.frombuffer(r["ids"], np.int64), k, np.frombuffer(r["theta"]))
                for block in held:
                    _meet(best, m, block, rotation, lead)
                sizes = [len(s) for s in best.score]
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(best.ids, sizes)), pa.array(np.concatenate(best.other)), pa.array(np.concatenate(best.score))], names=["query_id", "vec_id", "score"])

    found = stream.mapInArrow(tidy(join), FOUND)
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
