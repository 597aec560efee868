"""Point sets on the given tables: each as a Spark function and as the SQL of the same integer axes.

A set is a list of axis expressions over a FROM clause, written so that Spark and DuckDB read them alike, or a pair of texts.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: The letters and letter pairs counted in documents.
LETTERS = "e t a o n i s r h l d c u m f p".split()
PAIRS = (
    "th he in er an re on at en nd ti es or te of ed is it al ar st to nt ng se ha as ou io le ve co me de hi ri ro ic ne ea ra ce li ch ll be ma si".split()
)
EVENT_TYPES = ("signup", "click", "error", "view", "purchase")


@dataclass(frozen=True)
class PointSet:
    name: str
    tables: tuple[str, ...]
    id: str
    axes: tuple[str, ...]  # in DuckDB's dialect
    source: str  # what follows FROM
    keep: tuple[str, ...] = ()

    @property
    def d(self) -> int:
        return len(self.axes)

    def sql(self) -> str:
        cols = ", ".join(f"({a})::BIGINT AS v{i}" for i, a in enumerate(self.axes))
        return f"SELECT {self.id} AS id, {cols}{''.join(', ' + k for k in self.keep)} FROM {self.source}"

    def frame(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        """The set over the tables of a folder; the tables are parameters of the statement, so several folders can be read in one session."""
        spark_sql = lambda s: re.sub(r"\b(" + "|".join(self.tables) + r")\b(?=\s|$|\))", r"{\1}", s)
        cols = ", ".join(f"CAST({_spark(a)} AS BIGINT)" for a in self.axes)
        read = {t: spark.read.parquet(f"{sf_dir.rstrip('/')}/{t}.parquet") for t in self.tables}
        return spark.sql(f"SELECT CAST({self.id} AS BIGINT) AS id, array({cols}) AS vec{''.join(', ' + k for k in self.keep)} FROM {spark_sql(_spark(self.source))}", **read)


def _spark(text: str) -> str:
    text = text.replace("//", " div ").replace("::DOUBLE", "").replace("::BIGINT", "")
    text = re.sub(r"date_diff\('day', (DATE '[^']*'), (\w+)\)", r"datediff(\2, \1)", text)
    return re.sub(r"embedding\[(\d+)\]", lambda m: f"CAST(embedding[{int(m[1]) - 1}] AS DOUBLE)", text)


DAY0 = "DATE '1992-01-01'"


def day(column: str) -> str:
    return f"date_diff('day', {DAY0}, {column})"


PART = PointSet("part", ("part",), "p_partkey", ("p_size * 200", "floor((p_retailprice - 900) * 100 + 0.5)"), "part", ("p_brand",))
SUPP = PointSet("supp", ("supplier",), "s_suppkey", ("s_nationkey * 400", "floor(s_acctbal + 0.5)"), "supplier", ("s_nationkey AS nation",))
CUST = PointSet("cust", ("customer",), "c_custkey", ("c_nationkey * 400", "floor(c_acctbal + 0.5)"), "customer", ("c_nationkey AS nation",))
ORD_PART = PointSet(
    "ord_part", ("lineitem", "part"), "l_orderkey", ("max(p_size) * 200", "floor((max(p_retailprice) - 900) * 100 + 0.5)"), "lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_orderkey"
)
EVT = PointSet(
    "evt", ("events",), "user_id", (*(f"count(CASE WHEN event_type = '{t}' THEN 1 END)" for t in EVENT_TYPES), "sum(floor(value * 100 + 0.5))"), "events GROUP BY user_id"
)


def emb(d: int) -> PointSet:
    axes = tuple(f"floor(embedding[{j + 1}]::DOUBLE * 1000000 + 0.5)" for j in range(d))
    return PointSet(f"emb{d}", ("embeddings",), "vec_id", axes, "embeddings", ("label",))


@dataclass(frozen=True)
class LetterSet(PointSet):
    """Documents by shares of letters and letter pairs, counted in one pass over each text in lower case; the axes' own expressions lower and copy it for every axis."""

    terms: tuple[str, ...] = ()

    def frame(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        terms, kind = self.terms, pa.list_(pa.int64())

        def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                texts = zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True)
                shares = [[None] * len(terms) if low is None else [low.count(t) * 10000 // n for t in terms] for low, n in texts]
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(shares, kind)], names=["id", "vec"])

        rows = spark.read.parquet(f"{sf_dir.rstrip('/')}/documents.parquet")
        texts = rows.select(F.col("doc_id").cast("bigint").alias("id"), F.lower("text").alias("low"), F.greatest(F.lit(1), F.length("text")).alias("n"))
        return texts.mapInArrow(count, "id bigint, vec array<bigint>")


def doc(d: int) -> PointSet:
    axes = tuple(f"((length(lower(text)) - length(replace(lower(text), '{t}', ''))) // {len(t)} * 10000) // greatest(1, length(text))" for t in (LETTERS + PAIRS)[:d])
    return LetterSet(f"doc{d}", ("documents",), "doc_id", axes, "documents", terms=tuple((LETTERS + PAIRS)[:d]))


STAR_AXES = ("floor(l_quantity * 200)", "floor(l_extendedprice / 10)", "floor(l_discount * 100000 + 0.5)", "floor(l_tax * 100000 + 0.5)")
STAR_ID = "row_number() OVER (ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey)"
STAR4 = PointSet("star4", ("lineitem",), STAR_ID, STAR_AXES, "lineitem")


def star4(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``STAR4`` of every line, with its ids by rank without a window over all rows."""
    from gridknn.operators.asof import global_rank

    key = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]
    rows = spark.read.parquet(f"{sf_dir.rstrip('/')}/lineitem.parquet").select(*key, F.array(*[F.expr(a).cast("bigint") for a in STAR_AXES]).alias("vec"))
    return global_rank(rows, key, "id").select("id", "vec")


def star10(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ten attributes of a line and what it refers to, and an id by rank without a window over all rows."""
    from gridknn.operators.asof import global_rank

    t = lambda n: spark.read.parquet(f"{sf_dir.rstrip('/')}/{n}.parquet")
    since = lambda c: F.datediff(c, F.lit("1992-01-01").cast("date")) * 4
    rows = t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(t("part"), F.col("l_partkey") == F.col("p_partkey")).join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey"))
    axes = [F.expr(a) for a in STAR_AXES] + [since(F.col("l_shipdate")), since(F.col("o_orderdate")), F.floor(F.col("o_totalprice") / 50), F.floor((F.col("p_retailprice") - 900) * 10), F.col("p_size") * 200, F.floor(F.col("s_acctbal") + 0.5)]
    named = rows.select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.array(*[a.cast("bigint") for a in axes]).alias("vec"))
    return global_rank(named, ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"], "id").select("id", "vec")


ORD7 = PointSet(
    "ord7", ("lineitem", "orders"), "l_orderkey",
    ("count(*)", "sum(floor(l_quantity + 0.5))", "floor(sum(floor(l_extendedprice + 0.5)) / 100)", f"min({day('l_shipdate')})", f"max({day('l_shipdate')})", "floor(max(floor(o_totalprice + 0.5)) / 100)", f"max({day('o_orderdate')})"),
    "lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY l_orderkey",
)


def clustered(d: int, table: str = "events", key: str = "event_id") -> PointSet:
    """Ten bell-shaped clusters by integer arithmetic on the key (repeating after 1,000,003 keys, so that no product passes 64 bits)."""
    axes, row = [], f"({key} % 1000003)"
    for j in range(d):
        centre = f"((7919 * ({row} % 10) + 104729 * {j}) * ({row} % 10 + {j + 31})) % 1000"
        offset = " + ".join(f"((40503 * {row} * {row} + 69069 * {row} + 7919 * {3 * j + t + 1} * ({row} + 17)) % 2147483647) % 61" for t in range(3))
        axes.append(f"{centre} + {offset} - 90")
    return PointSet(f"clu{d}_{table}", (table,), key, tuple(axes), table)


def clustered_lines(spark: SparkSession, sf_dir: str, d: int) -> DataFrame:
    """The clusters on the ranks of all lines, without a window over all rows."""
    from gridknn.operators.asof import global_rank

    key = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]
    ranks = global_rank(spark.read.parquet(f"{sf_dir.rstrip('/')}/lineitem.parquet").select(*key), key, "id").select("id")
    return ranks.select("id", F.array(*[F.expr(_spark(a)).cast("bigint") for a in clustered(d, "lineitem", "id").axes]).alias("vec"))


def distance_sql(d: int, p: float = 2, a: str = "a", b: str = "b") -> str:
    gaps = [f"abs({a}.v{i} - {b}.v{i})" for i in range(d)]
    if p == float("inf"):
        return f"greatest({', '.join(gaps)})" if d > 1 else gaps[0]
    return " + ".join(gaps if p == 1 else ["*".join([g] * int(p)) for g in gaps])


def knn_sql(r: PointSet, s: PointSet, k: int, p: float = 2, exclude_self: bool = False, max_dist: int | None = None, where: str = "TRUE", r_where: str = "TRUE") -> str:
    """The K smallest (distance, id) of each R row among all pairs, kept in one bounded list a row."""
    dist = distance_sql(r.d, p)
    rules = [where, *(["a.id <> b.id"] if exclude_self else []), *([f"({dist}) <= {max_dist}"] if max_dist is not None else [])]
    return f"""
WITH r AS ({r.sql()}), s AS ({s.sql()}),
best AS (SELECT a.id AS r_id, min(({dist})::HUGEINT * 1000000000 + b.id, {k}) AS best FROM r a JOIN s b ON {' AND '.join(rules)} WHERE {r_where} GROUP BY a.id),
flat AS (SELECT r_id, unnest(best) AS packed, unnest(range(1, len(best) + 1)) AS rank FROM best)
SELECT r_id, (packed % 1000000000)::BIGINT AS s_id, (packed // 1000000000)::BIGINT AS dist, rank::INTEGER AS rank FROM flat"""
