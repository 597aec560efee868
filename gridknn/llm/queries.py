"""The ``opN_<name>`` queries, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridknn import _tokenizer_assets

from gridknn.llm import fingerprint, html_extract, line_dedup, mixing, piece_codec, quality, shingle_join, token_counts, top_k, toxicity
from gridknn.llm.common import table


def op1_shingle_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shingle_join.near_duplicates(table(spark, sf_dir, "documents")).select("doc_id", "n_shingles", "component_id")


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = line_dedup.dedup_lines(table(spark, sf_dir, "documents"))
    return docs.select("doc_id", "text", F.length("text").cast("bigint").alias("n_chars_left"), "n_dropped")


def op3_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mixing.mix(table(spark, sf_dir, "documents"))
    return mixed.select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"), "copies")


def op4_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = html_extract.extract(table(spark, sf_dir, "pages").select("page_id", "url", "html"))
    return pages.select("page_id", "url", "text", F.length("text").cast("bigint").alias("n_chars"))


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    counted = token_counts.token_counts(docs, _tokenizer_assets.path("byte_bpe_50k.json"), budgets=(1024,))
    return counted.select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > 1024).alias("over_limit"), F.col("fit_1024").alias("chars_within_limit"))


def op6_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings").select("vec_id", F.transform("embedding", lambda x: F.floor(256 * x.cast("double"))).alias("vec"), F.col("embedding").alias("raw"))
    vectors = vectors.where(top_k.usable(F.col("raw"))).select("vec_id", "vec")
    found = top_k.exact_top_k(vectors.where(F.col("vec_id") % 50 == 0), vectors, 5, "vec_id", "vec")
    return found.select("query_id", "rank", "vec_id", F.col("score").cast("bigint").alias("score"))


def op7_document_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint.fingerprint_edits(table(spark, sf_dir, "documents"))


def op8_piece_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    coded = piece_codec.encode_decode(docs, _tokenizer_assets.path("piece_bpe_32k.model"))
    return coded.select(
        "doc_id", F.size("ids").cast("bigint").alias("n_tokens"),
        F.sha2(F.array_join(F.col("ids").cast("array<string>"), " "), 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"),
    )


def op9_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    scored = quality.score(docs, quality.fit(docs))
    return scored.select("doc_id", F.col("quality").alias("score"), "weak_label", (F.col("quality") >= 0.5).cast("int").alias("predicted"))


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = toxicity.fit(docs, toxicity.learnable(table(spark, sf_dir, "labels")))
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 5 == 0, F.lit(False))
    return toxicity.score(docs, model).select(
        "doc_id", held_out.alias("held_out"), F.col("toxicity").alias("score"), (F.col("toxicity") >= 0.5).cast("int").alias("predicted"), F.size("toxic_passages").alias("n_passages")
    )


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_shingle_join, op2_line_dedup, op3_source_mix, op4_html_text, op5_token_counts, op6_exact_top_k, op7_document_fingerprints, op8_piece_codec, op9_quality, op10_toxicity)}


_OP1 = r"""
WITH RECURSIVE words AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
grams AS (
  SELECT DISTINCT doc_id, array_to_string(w[i:i + 4], ' ') AS g
  FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS i FROM words WHERE len(w) > 0)),
sizes AS (SELECT doc_id, count(*) AS n FROM grams GROUP BY doc_id),
pairs AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS common FROM grams a JOIN grams b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
links AS (SELECT a, b FROM pairs JOIN sizes x ON x.doc_id = a JOIN sizes y ON y.doc_id = b WHERE 100 * common >= 75 * (x.n + y.n - common)),
sides AS (SELECT a, b FROM links UNION ALL SELECT b, a FROM links),
reach AS (SELECT doc_id AS a, doc_id AS b FROM documents UNION SELECT r.a, s.b FROM reach r JOIN sides s ON s.a = r.b)
SELECT d.doc_id, coalesce(s.n, 0)::BIGINT AS n_shingles, (SELECT min(b) FROM reach r WHERE r.a = d.doc_id) AS component_id
FROM documents d LEFT JOIN sizes s ON s.doc_id = d.doc_id
"""

_OP3 = r"""
WITH sized AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size, coalesce('s' || source, 'n') AS sk,
         ('0x' || substr(md5(coalesce(doc_id::VARCHAR, '')), 1, 4))::BIGINT % 256 AS cell, substr(md5(coalesce(text, '')), 1, 12) AS tie
  FROM documents),
classed AS (SELECT *, length(bin(size)) * 16 + (size >> greatest(length(bin(size)) - 4, 0)) AS class FROM sized),
per AS (
  SELECT source, sk, sum(size)::BIGINT AS source_size, (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1 AS weight
  FROM classed GROUP BY source, sk),
placed AS (SELECT *, source_size * 3 AS stop, row_number() OVER (ORDER BY source_size * 3 / weight, source NULLS LAST) AS place FROM per),
levels AS (
  SELECT *, (sum(source_size) OVER () - coalesce(sum(stop) OVER (ORDER BY place ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::DOUBLE
            / (sum(weight) OVER (ORDER BY place ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING))::DOUBLE AS level FROM placed),
final AS (SELECT (SELECT level FROM levels WHERE level * weight < stop ORDER BY place LIMIT 1) AS level),
targets AS (
  SELECT sk, source_size, CASE WHEN f.level IS NULL THEN stop::DOUBLE ELSE least(stop::DOUBLE, f.level * weight) END AS target FROM levels, final f),
ranked AS (
  SELECT c.*, t.source_size, t.target, row_number() OVER (PARTITION BY c.sk ORDER BY class, cell, size, doc_id, tie) AS i,
         CASE WHEN t.source_size > 0 THEN t.target / t.source_size ELSE 0.0 END AS rate,
         ('0x' || substr(md5('mix:' || c.sk), 1, 13))::BIGINT::DOUBLE / 4503599627370496.0 AS u
  FROM classed c JOIN targets t ON c.sk = t.sk),
copied AS (SELECT *, least(3, floor(i::DOUBLE * rate + u)::BIGINT - floor((i - 1)::DOUBLE * rate + u)::BIGINT) AS copies FROM ranked)
SELECT doc_id, size, source_size, target, copies * size AS taken, copies FROM copied
"""


def _vector_sql(text: str, by: str) -> str:
    """Dense and lane vectors of a text column, as DuckDB lists."""
    clauses = f"[c for c in regexp_split_to_array({text}, '[.!?,;:|][ \\t\\r]+|\\n') if trim(c, ' ') <> '']"
    units = r"flatten([regexp_extract_all(u, '(?:[^ \t\r]{1,32}[ \t\r]*){1,12}') for u in string_split(regexp_replace(c, '[ \t\r]([aouAOU0-9])', chr(10) || '\1', 'g'), chr(10))])"
    marks = f"array_to_string([substr(md5(u), 1, 2) for u in flatten([CASE WHEN length(c) > 120 THEN {units} ELSE [c] END for c in {clauses}])], ' ') || ' '"
    return rf"""
  SELECT {by}, [list_reduce(list_prepend(0::HUGEINT, [('0x' || substr(sha256(p), 1 + 15 * i, 15))::HUGEINT for p in string_split({text}, chr(10)) if trim(p, ' ') <> '']),
                       lambda x, y: (x + y) % 1152921504606846976) for i in range(4)] AS dense,
         [(((length(replace(m, printf('%02x ', 2 * j + 1), '')) - length(replace(m, printf('%02x ', 2 * j), ''))) // 3) + 65536) % 65536 for j in range(128)] AS lanes
  FROM (SELECT *, {marks} AS m FROM docs)"""


_FP = "array_to_string([printf('%015x', d::BIGINT) for d in {0}dense], '') || ':' || array_to_string([printf('%04x', l) for l in {0}lanes], '')"
_NEAR = """CASE WHEN a.dense = {b}.dense AND a.lanes = {b}.lanes THEN 1.0::DOUBLE
  WHEN list_sum([x * x for x in a.s]) * list_sum([x * x for x in {b}.s]) > 0
  THEN round(greatest(0.0, least(1.0, list_sum([a.s[i] * {b}.s[i] for i in range(1, 129)])::DOUBLE
             / sqrt(list_sum([x * x for x in a.s])::DOUBLE * list_sum([x * x for x in {b}.s])::DOUBLE))), 6) ELSE 0.0 END"""
_SIGNED = "[CASE WHEN l >= 32768 THEN l - 65536 ELSE l END for l in lanes] AS s"
_OP7 = f"""
WITH ordered AS (SELECT doc_id, coalesce(text, '') AS text, row_number() OVER (ORDER BY doc_id, text) AS i, count(*) OVER () AS n FROM documents),
docs AS (
  SELECT a.i, a.doc_id, a.text, length(a.text) AS n_chars, a.i % a.n + 1 AS j,
         substr(a.text, 1, length(a.text) - length(a.text) // 4) || substr(b.text, 1, length(a.text) // 4) AS edited
  FROM ordered a JOIN ordered b ON b.i = a.i % a.n + 1),
own AS (SELECT *, {_SIGNED} FROM ({_vector_sql("text", "i")})),
changed AS (SELECT *, {_SIGNED} FROM ({_vector_sql("edited", "i")}))
SELECT d.doc_id, d.n_chars, sha256(d.edited) AS edited_sha256, {_FP.format("a.")} AS fingerprint, {_FP.format("e.")} AS edited_fingerprint,
       {_NEAR.format(b="e")} AS near_edited, {_NEAR.format(b="x")} AS near_next
FROM docs d JOIN own a ON a.i = d.i JOIN changed e ON e.i = d.i JOIN own x ON x.i = d.j
"""


_OP6 = """
WITH v AS (SELECT vec_id, [floor(256 * x::DOUBLE)::BIGINT for x in embedding] AS vec FROM embeddings
           WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
scored AS (SELECT q.vec_id AS query_id, c.vec_id, list_sum([q.vec[i] * c.vec[i] for i in range(1, len(q.vec) + 1)])::BIGINT AS score
           FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 50 = 0)
SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank, vec_id, score
FROM scored QUALIFY rank <= 5
"""


def oracle_sql() -> dict[str, str]:
    return {"op1_shingle_join": _OP1, "op6_exact_top_k": _OP6, "op3_source_mix": _OP3, "op7_document_fingerprints": _OP7}
