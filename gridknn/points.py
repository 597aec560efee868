"""Point sets: (id BIGINT, vec ARRAY<DOUBLE>), validated."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridknn.plans.materialise import stored


def as_vector(df: DataFrame, vec: str | list[str]) -> Column:
    """An array<double> from an array, a vector of the ML library, or numeric, date, time and boolean columns."""
    if isinstance(vec, list):
        return F.array(*[_number(df, c) for c in vec])
    kind = df.schema[vec].dataType
    if isinstance(kind, T.ArrayType):
        return F.col(vec).cast("array<double>")
    from pyspark.ml.functions import vector_to_array

    return vector_to_array(F.col(vec))


def _number(df: DataFrame, c: str) -> Column:
    kind = df.schema[c].dataType
    if isinstance(kind, T.DateType):
        return F.datediff(F.col(c), F.lit("1970-01-01").cast("date")).cast("double")
    if isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
        return F.unix_micros(F.col(c).cast("timestamp")).cast("double")
    if isinstance(kind, T.DayTimeIntervalType):
        return F.col(c).cast("bigint").cast("double")
    return F.col(c).cast("double")


def from_map(col: str, vocabulary: list[str]) -> Column:
    """A dense vector from a map column and the keys that are its axes."""
    return F.array(*[F.coalesce(F.element_at(F.col(col), k), F.lit(0.0)).cast("double") for k in vocabulary])


def one_hot(c: str, domain: list, weight: float = 1.0) -> list[Column]:
    """One axis for each value of a small domain: ``weight`` where the column equals it, else 0 (null and other values: all 0)."""
    return [F.when(F.col(c) == F.lit(v), F.lit(float(weight))).otherwise(F.lit(0.0)) for v in domain]


def from_json(c: str, fields: list[str], missing: float = 0.0) -> list[Column]:
    """One axis for each numeric field of a column of JSON objects; null, unreadable or absent: ``missing``."""
    row = F.from_json(F.col(c), ", ".join(f"`{f}` double" for f in fields))
    return [F.coalesce(row[f], F.lit(float(missing))) for f in fields]


def assemble(df: DataFrame, id_col: str, specs: list[str | list[Column]]) -> DataFrame:
    """(id, vec) from column names (numeric, date, time, boolean) and lists of axes such as ``one_hot`` and ``from_json`` give, in this order."""
    axes = [a for s in specs for a in ([_number(df, s)] if isinstance(s, str) else s)]
    return df.select(F.col(id_col).cast("bigint").alias("id"), F.array(*axes).alias("vec"))


def points(df: DataFrame, id_col: str = "id", vec: str | list[str] = "vec", on_invalid: str = "error", group: list[str] | None = None) -> tuple[DataFrame, int, int]:
    """The point set, its number of rows and of axes.  Rows with a null or non-finite vector or a null id are an error or dropped.

    The set is written once, since fitting, ordering and packing each read it; a checkpoint of these columns is taken as it is.
    """
    columns = df.select(F.col(id_col).cast("bigint").alias("id"), as_vector(df, vec).alias("vec"), *(group or []))
    written = getattr(df, "is_checkpoint", False) and dict(df.dtypes) == dict(columns.dtypes) and (id_col, vec) == ("id", "vec")
    wanted = columns if written else stored(columns)
    bad = F.col("id").isNull() | F.col("vec").isNull() | F.coalesce(F.exists("vec", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))), F.lit(False))
    n, wrong, low, high = wanted.agg(
        F.count(F.lit(1)), F.count(F.when(bad, 1)), F.min(F.when(~bad, F.size("vec"))), F.max(F.when(~bad, F.size("vec")))
    ).first()
    if wrong and on_invalid == "error":
        raise ValueError(f"{wrong} rows without a usable id and vector; on_invalid='drop' leaves them out")
    if low != high:
        raise ValueError(f"vectors of unequal lengths: {low} to {high}")
    return (wanted.where(~bad) if wrong else wanted), n - wrong, high or 0
