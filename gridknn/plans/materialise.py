"""Reliable materialisation in the folder that all executors share."""

from __future__ import annotations

import gc
import tempfile
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: What was written since each open :func:`released` block began.
_HELD: list[list[tuple[SparkSession, str]]] = []


def shared_folder(spark: SparkSession) -> str:
    """The folder that the cluster names in ``spark.checkpoint.dir``; only where that is unset in local mode (tests) is a temporary one made."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if base is None:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        base = tempfile.mkdtemp(prefix="shared-")
    return base.rstrip("/")


def checkpoint_root(spark: SparkSession) -> str:
    """This session's folder of checkpoints."""
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        sc.setCheckpointDir(shared_folder(spark))
    return sc._jsc.sc().getCheckpointDir().get()


def checkpointed(df: DataFrame) -> DataFrame:
    """Write ``df`` to the shared folder and cut its lineage."""
    checkpoint_root(df.sparkSession)
    out = df.checkpoint(eager=True)
    out.is_checkpoint = True
    if _HELD:
        _HELD[-1].append((df.sparkSession, folder_of(out)))
    return out


def stored(df: DataFrame) -> DataFrame:
    """The same for large tables of points: the rows are Parquet files in the folder of an empty checkpoint, since Spark's own checkpoints are not compressed.
    The result's plan refers to that checkpoint, so that the files stay as long as the rows can be read."""
    spark = df.sparkSession
    empty = checkpointed(spark.createDataFrame([], "none int"))
    folder = f"{folder_of(empty)}/rows"
    df.write.option("compression", "zstd").parquet(folder)
    out = spark.read.schema(df.schema).parquet(folder).unionByName(empty.select(*[F.lit(None).cast(f.dataType).alias(f.name) for f in df.schema.fields]))
    out.is_checkpoint = True
    # Shuffled files of what was written are of no more use.
    gc.collect()
    spark.sparkContext._jvm.System.gc()
    return out


def folder_of(checkpoint: DataFrame) -> str:
    """The folder of a checkpointed DataFrame; Spark deletes all of it once nothing refers to the DataFrame's rows, where it cleans checkpoints."""
    return checkpoint._jdf.queryExecution().logical().rdd().getCheckpointFile().get()


def hadoop_path(spark: SparkSession, path: str) -> tuple:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), p


@contextmanager
def released() -> Iterator[None]:
    """What is checkpointed within the block goes at its end, shuffled files too; for a block that has read all it wants of them."""
    _HELD.append([])
    try:
        yield
    finally:
        held = _HELD.pop()
        for spark, path in held:
            files, p = hadoop_path(spark, path)
            files.delete(p, True)
        gc.collect()
        for spark in {id(s): s for s, _ in held}.values():
            spark.sparkContext._jvm.System.gc()
