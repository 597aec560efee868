"""Mixing sources to target weights by systematic sampling; DataFrame functions only.

Every document of a source has the same expected number of copies, target / source size.  Within a source the documents
stand in a fixed order (size class, hash, key); the expected copies are summed along it, one offset in [0, 1) is added,
and a document is emitted once for each whole number its interval crosses.

Because the order goes by size, the words taken stay close to the target.  Prefix sums never need a whole source in one
task: a source is cut into (size class, hash) cells, whose counts give each cell's start, and a window runs within a cell.

Edge cases: a null text has size 0; a null source is a source of its own and comes last; a source without words takes
nothing; repeated rows each take their own place in the order.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from gridknn.llm.common import WORD_JAVA, text_or_empty

#: Cells a size class of a source is cut into; any number gives the same mix.
CELLS = 256
MOST_COPIES = 3


def size_class(size: Column) -> Column:
    """16 times the bit length plus the three bits after the first: classes of at most an eighth's width."""
    bits = F.length(F.bin(size))
    return (bits * 16 + F.call_function("shiftright", size, F.greatest(bits - 4, F.lit(0)))).cast("int")


def hash_unit(value: Column) -> Column:
    """A number in [0, 1) from 52 bits of an MD5."""
    return F.conv(F.substring(F.md5(value), 1, 13), 16, 10).cast("bigint").cast("double") / F.lit(float(1 << 52))


def source_targets(sizes: DataFrame, cycle: tuple[int, ...] = (1, 2, 3), most: int = MOST_COPIES) -> DataFrame:
    """One row a source: source, weight, source_size, target.  Targets share all words by weight and stop at ``most`` times the source's size.

    The excess is shared again by weight: that ends in one level, the same for all sources below their stop.  Sources are
    sorted by stop / weight; the level follows from the stops before and the weights from a source on.
    """
    per = sizes.groupBy("source").agg(F.sum("size").cast("bigint").alias("source_size"))
    rank = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    weights = F.array(*[F.lit(w) for w in cycle])
    per = per.withColumn("weight", F.element_at(weights, (rank % len(cycle) + 1).cast("int")).cast("bigint"))
    per = per.withColumn("stop", F.col("source_size") * most)
    per = per.withColumn("place", F.row_number().over(Window.orderBy(F.col("stop") / F.col("weight"), F.col("source").asc_nulls_last())))
    order = Window.orderBy("place")
    before, after, everything = order.rowsBetween(Window.unboundedPreceding, -1), order.rowsBetween(0, Window.unboundedFollowing), Window.partitionBy(F.lit(0))
    per = per.withColumn("left", F.sum("source_size").over(everything) - F.coalesce(F.sum("stop").over(before), F.lit(0))).withColumn("weights", F.sum("weight").over(after))
    per = per.withColumn("level", F.col("left") / F.col("weights"))
    # The first source, in this order, whose share at its level is below its stop sets the level for itself and all after.
    open_ = F.col("level") * F.col("weight") < F.col("stop")
    per = per.withColumn("final", F.min_by("level", F.when(open_, F.col("place"))).over(everything))
    target = F.when(F.col("final").isNull(), F.col("stop").cast("double")).otherwise(F.least(F.col("stop").cast("double"), F.col("final") * F.col("weight")))
    return per.select("source", "weight", "source_size", target.alias("target"))


def mix(docs: DataFrame, key: str = "doc_id", seed: str = "mix", cycle: tuple[int, ...] = (1, 2, 3), whole: bool = False) -> DataFrame:
    """Rows of ``docs`` (key and source) with size, source_size, target and copies; ``whole`` adds all of a row's columns as the struct row."""
    keep = ["row"] if whole else []
    text = text_or_empty()
    sized = docs.select(
        F.col(key), F.col("source"), *([F.struct(*docs.columns).alias("row")] if whole else []),
        F.regexp_count(text, F.lit(WORD_JAVA)).cast("bigint").alias("size"),
        F.substring(F.md5(text), 1, 12).alias("_tie"),
    )
    sized = sized.withColumn("_class", size_class(F.col("size"))).withColumn("_source", F.coalesce(F.concat(F.lit("s"), F.col("source")), F.lit("n")))
    sized = sized.withColumn("_cell", (F.conv(F.substring(F.md5(F.coalesce(F.col(key).cast("string"), F.lit(""))), 1, 4), 16, 10).cast("int") % CELLS))
    cell = ["_source", "_class", "_cell"]
    cells = sized.groupBy("source", *cell).agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("size"))
    targets = source_targets(cells.select("source", "size"), cycle)
    targets = targets.select(F.coalesce(F.concat(F.lit("s"), F.col("source")), F.lit("n")).alias("_source"), "source_size", "target")
    along = Window.partitionBy("_source").orderBy("_class", "_cell").rowsBetween(Window.unboundedPreceding, -1)
    starts = cells.select(*cell, F.coalesce(F.sum("n").over(along), F.lit(0)).alias("_start"))
    within = Window.partitionBy(*cell).orderBy("size", F.col(key), "_tie")
    placed = sized.withColumn("_i", F.row_number().over(within)).join(starts.join(targets, "_source"), cell)
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    offset = hash_unit(F.concat(F.lit(seed + ":"), F.col("_source")))
    upto = lambda i: F.floor(i.cast("double") * F.col("_rate") + F.col("_u")).cast("bigint")
    place = F.col("_start") + F.col("_i")
    return (
        placed.withColumn("_rate", rate).withColumn("_u", offset)
        .withColumn("copies", F.least(F.lit(MOST_COPIES).cast("bigint"), upto(place) - upto(place - 1)))
        .select(key, "source", *keep, "size", "source_size", "target", "copies")
    )


def mixed_documents(docs: DataFrame, key: str = "doc_id", seed: str = "mix") -> DataFrame:
    """The mix itself: each row of ``docs`` as often as it was drawn, with the columns of ``docs``."""
    drawn = mix(docs, key, seed, whole=True).where("copies > 0")
    return drawn.select("row", F.explode(F.sequence(F.lit(1).cast("bigint"), F.col("copies"))).alias("_copy")).select("row.*")
