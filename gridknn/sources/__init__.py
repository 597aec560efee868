"""Reading point sets and writing results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from gridknn.points import as_vector


def read_points(spark: SparkSession, path: str, id_col: str, vec: str | list[str], format: str = "parquet", schema: str | None = None, where: str | None = None, keep: list[str] | None = None, **options) -> DataFrame:
    """(id, vec and ``keep``) from files of any format Spark reads; only these columns, and the rows of ``where``, are read."""
    from pyspark.sql import functions as F

    reader = spark.read.format(format).options(**options)
    df = (reader.schema(schema) if schema else reader).load(path)
    df = df.where(where) if where else df
    return df.select(F.col(id_col).cast("bigint").alias("id"), as_vector(df, vec).alias("vec"), *(keep or []))


def table_points(spark: SparkSession, name_or_sql: str, id_col: str, vec: str | list[str]) -> DataFrame:
    """The same from a table, a view or a query."""
    from pyspark.sql import functions as F

    df = spark.sql(name_or_sql) if " " in name_or_sql.strip() else spark.table(name_or_sql)
    return df.select(F.col(id_col).cast("bigint").alias("id"), as_vector(df, vec).alias("vec"))


def write_result(found: DataFrame, path: str, format: str = "parquet", mode: str = "overwrite", ranges: int | None = None) -> None:
    """A join's result in files by ranges of r_id, sorted, so that readers of a range skip the others."""
    out = found.repartitionByRange(ranges, "r_id") if ranges else found.repartitionByRange("r_id")
    out.sortWithinPartitions("r_id", "rank").write.mode(mode).format(format).save(path)


def drain(df: DataFrame) -> None:
    """Compute every row and keep none (for timing)."""
    df.write.format("noop").mode("overwrite").save()
