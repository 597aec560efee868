"""Helpers shared by the training-data operators."""

from __future__ import annotations

import contextlib
import ctypes
import gc
import tempfile
import uuid
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space that separates words: space, tab, line feed, vertical tab, form feed, carriage return.
WORD_JAVA = r"[^\x20\x09-\x0D]+"

#: Bits of the filters that tell most ids of a small set from others.
FILTER_MASK = (1 << 24) - 1
#: Bytes of a batch that a task works on at a time.
SLICE_BYTES = 4 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder the cluster names in ``spark.checkpoint.dir``.  Only where that is unset in local mode (tests) is a temporary folder made."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if base is None:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        base = tempfile.mkdtemp(prefix="shared-")
    return base.rstrip("/")


def checkpointed(df: DataFrame) -> DataFrame:
    """Materialise ``df`` reliably in the shared folder and cut its lineage."""
    sc = df.sparkSession.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        sc.setCheckpointDir(shared_folder(df.sparkSession))
    return df.checkpoint(eager=True)


def parallelism(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions", "200")))


def text_or_empty(col: str = "text"):
    return F.coalesce(F.col(col), F.lit(""))


@contextlib.contextmanager
def scratch(spark: SparkSession):
    """A folder for tables that outlive a job but not an operator, below ``spark.checkpoint.dir``; removed at the end."""
    path = f"{shared_folder(spark)}/tables-{uuid.uuid4().hex}"
    try:
        yield path
    finally:
        remove(spark, path)


def remove(spark: SparkSession, path: str) -> None:
    place = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(place, True)


def release(spark: SparkSession) -> None:
    """Let go of shuffle files and checkpoints that nothing refers to any more, now rather than at the driver's next full collection."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def tidy(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """``run`` for mapInArrow over batches of bounded bytes; what a task held goes back to the system at its end, since workers live on and share an executor's memory."""

    def sliced(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            step = max(1, batch.num_rows * SLICE_BYTES // max(1, batch.nbytes))
            for i in range(0, batch.num_rows, step):
                yield batch.slice(i, step)

    def tidied(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(sliced(batches))
        finally:
            gc.collect()
            pa.default_memory_pool().release_unused()
            with contextlib.suppress(OSError, AttributeError):
                ctypes.CDLL(None).malloc_trim(0)

    return tidied


def id_filter(ids: DataFrame) -> np.ndarray:
    """A bit array of fixed size with a bit for each id of a one-column table without nulls; tells most other ids apart before a shuffle."""
    size = FILTER_MASK + 1

    def packed(bits: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_pydict({"bits": [zlib.compress(np.packbits(bits).tobytes(), 1)]}, schema=pa.schema([("bits", pa.binary())]))

    def unpacked(raw: bytes) -> np.ndarray:
        return np.unpackbits(np.frombuffer(zlib.decompress(raw), np.uint8)).astype(bool)

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = np.zeros(size, bool)
        for batch in batches:
            bits[batch.column(0).to_numpy() & FILTER_MASK] = True
        if bits.any():
            yield packed(bits)

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = np.zeros(size, bool)
        for batch in batches:
            for raw in batch.column(0):
                bits |= unpacked(raw.as_py())
        yield packed(bits)

    total = np.zeros(size, bool)
    for r in ids.mapInArrow(tidy(mark), "bits binary").coalesce(8).mapInArrow(tidy(merge), "bits binary").collect():
        total |= unpacked(bytes(r.bits))
    return total
