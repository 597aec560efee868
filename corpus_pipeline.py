"""A corpus pipeline in five stages: toxic documents go, repeated passages go, near duplicates go, sources are mixed, texts are encoded.

Each stage takes (spark, docs, sf_dir), works on all rows of ``docs`` and returns the columns of documents; the last returns the
encoded documents.  ``run`` writes every stage's result as a table and reads it back for the next.

Edge cases: an empty table gives an empty table at every stage; null and empty texts are never toxic, never repeated and never near
duplicates, so they stay up to the mix, whose rules for rows of size 0 are those of the mixing operator; rows with a null doc_id
are documents like others, but line dedup neither changes them nor compares with them; other columns are carried along.
"""

from __future__ import annotations

import uuid

from gridknn import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridknn.llm import line_dedup, mixing, piece_codec, shingle_join, toxicity
from gridknn.llm.common import checkpointed, remove, shared_folder, table

#: A document goes if its toxicity is at least this.
TOXIC_FROM = 0.5


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose toxicity is below ``TOXIC_FROM``, unchanged."""
    model = toxicity.fit(docs, toxicity.learnable(table(spark, sf_dir, "labels")))
    return toxicity.score(docs, model).where(F.col("toxicity") < TOXIC_FROM).select(*docs.columns)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without the passages that an earlier document has; n_chars follows the text."""
    cleaned = line_dedup.dedup_lines(docs).select(*docs.columns)
    return cleaned.withColumn("n_chars", F.length("text").cast("bigint")).select(*docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates; texts without words stay.

    The row with the smallest doc_id stays (null last), of several texts with that doc_id the one with the smallest hash, and of rows alike in
    both any one.  Rows are told apart by doc_id and text, so another text with a dropped row's doc_id stays.
    """
    rows = shingle_join.near_duplicates(docs).where("n_shingles > 0").groupBy("component", "doc_id", "tid").agg(F.count(F.lit(1)).alias("times"))
    rows = checkpointed(rows.select("component", "doc_id", "tid", "times", F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "tid").alias("place")))
    first = rows.groupBy("component").agg(F.min("place").alias("first"))
    marked = checkpointed(rows.join(first, "component").withColumn("stays", F.col("place") == F.col("first")).where("not stays or times > 1").select(F.col("doc_id").alias("_doc"), F.col("tid").alias("_tid"), "stays"))
    tid = F.xxhash64(docs["text"])
    same = docs["doc_id"].eqNullSafe(marked["_doc"]) & (tid == marked["_tid"])
    kept = docs.join(marked, same, "left_anti")
    repeated = marked.where("stays")
    once = docs.join(repeated, docs["doc_id"].eqNullSafe(repeated["_doc"]) & (tid == repeated["_tid"]), "left_semi").withColumn("_tid", F.xxhash64("text")).dropDuplicates(["doc_id", "_tid"]).drop("_tid")
    return kept.unionByName(once)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mix: each document as often as it was drawn."""
    return mixing.mixed_documents(docs)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, source and the ids of every text, with their number and whether decoding gives the text back."""
    coded = piece_codec.encode_decode(docs.select("doc_id", "source", "text"), _tokenizer_assets.path("piece_bpe_32k.model"))
    same = F.col("decoded") == F.coalesce("text", F.lit(""))
    return coded.select("doc_id", "source", "ids", F.size("ids").cast("bigint").alias("n_tokens"), same.alias("round_trip"))


STAGES = [
    ("toxicity", drop_toxic),
    ("line dedup", drop_repeated_lines),
    ("n-gram Jaccard join", drop_near_duplicates),
    ("mixing sources to target weights", mix_sources),
    ("SentencePiece encoding and decoding", encode_pieces),
]

#: SQL can express neither the toxicity model nor the alignment; tests check each stage against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The encoded documents, read from the table of the last stage; the tables of the others are removed."""
    base = f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        try:
            stage(spark, docs, sf_dir).write.parquet(f"{base}/{k}")
        finally:
            if k:
                remove(spark, f"{base}/{k - 1}")
        docs = spark.read.parquet(f"{base}/{k}")
    return docs
