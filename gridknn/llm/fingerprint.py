"""Document fingerprints by a homomorphic multiset hash; DataFrame functions only.

A document is the multiset of its paragraphs (runs between line feeds).  Every paragraph is hashed to one wide vector and
the document's fingerprint is the sum of these vectors, entry by entry, modulo a power of two:

* four dense entries modulo 2**60, cut from the paragraph's SHA-256: they decide equality;
* ``LANES`` sparse entries modulo 2**16: each clause of the paragraph (long ones cut further) adds +1 or -1 to one entry that its MD5 names.
  The inner product of two such sums estimates the inner product of the clause multisets, so their cosine is the likeness.

Sums commute, so paragraphs may come in any order, and a paragraph is inserted or deleted by adding or subtracting its vector
(:func:`add_fingerprints`, :func:`subtract_fingerprints`).

Edge cases: a null text counts as empty; an empty text has the all-zero fingerprint; repeated rows get equal
fingerprints; other columns are carried through untouched.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridknn.llm.common import parallelism, text_or_empty

DENSE, DENSE_MOD = 4, 1 << 60
LANES, LANE_MOD = 128, 1 << 16
#: Where a paragraph is cut into clauses: after punctuation and blanks (not line feeds, so that a paragraph's clauses are its own).
CLAUSE_END = r"[.!?,;:|][ \t\r]+"
#: Clauses of more characters are cut further: before words that start with one of these, so that the cuts come back into step after a
#: change, and after 12 words (a word: up to 32 characters), so that units stay short in any script.
LONG_CLAUSE = 120
INNER_CUT = r"[ \t\r]([aouAOU0-9])"
UNIT = r"(?:[^ \t\r]{1,32}[ \t\r]*){1,12}"


def _let(value: Column, body) -> Column:
    """``body`` of ``value``, which is evaluated once however often ``body`` uses it."""
    return F.element_at(F.transform(F.array(value), lambda x: body(x)), 1)


def _sum_mod(values: Column, mod: int) -> Column:
    return F.aggregate(values, F.lit(0).cast("bigint"), lambda acc, x: (acc + x) % F.lit(mod))


def _entry(i: int):
    return lambda digest: F.conv(F.substring(digest, 1 + 15 * i, 15), 16, 10).cast("bigint")


def dense_vector(text: Column) -> Column:
    """Four sums modulo 2**60 over the paragraphs' SHA-256, as array<bigint>."""
    paragraphs = F.filter(F.split(text, "\n"), lambda p: F.trim(p) != "")
    digests = F.transform(paragraphs, lambda p: F.sha2(p, 256))
    return _let(digests, lambda d: F.array(*[_sum_mod(F.transform(d, _entry(i)), DENSE_MOD) for i in range(DENSE)]))


def _units(clause: Column) -> Column:
    """The units of a long clause; a clause holds no line feed, so one can mark the cuts."""
    return F.flatten(F.transform(F.split(F.regexp_replace(clause, INNER_CUT, "\n$1"), "\n"), lambda u: F.regexp_extract_all(u, F.lit(UNIT), F.lit(0))))


def lane_vector(text: Column) -> Column:
    """``LANES`` signed sums over the clauses, reduced to 0 .. 2**16 - 1, as array<bigint>.

    The first byte of a clause's MD5 names entry (byte // 2) and sign (even: plus).  All bytes of a text are joined to one
    string, in which each byte value is then counted by what its removal shortens.
    """
    clauses = F.filter(F.split(text, CLAUSE_END + "|\n"), lambda c: F.trim(c) != "")
    clauses = F.flatten(F.transform(clauses, lambda c: F.when(F.length(c) > LONG_CLAUSE, _units(c)).otherwise(F.array(c))))
    marks = F.concat(F.array_join(F.transform(clauses, lambda c: F.substring(F.md5(c), 1, 2)), " "), F.lit(" "))
    signs = F.array(*[F.struct(F.lit(f"{2 * j:02x} ").alias("plus"), F.lit(f"{2 * j + 1:02x} ").alias("minus")) for j in range(LANES)])
    left = lambda m, mark: F.length(F.replace(m, mark, F.lit("")))
    # What the removal of "minus" leaves less what the removal of "plus" leaves: three characters a clause.
    count = lambda m, s: F.pmod(F.call_function("div", left(m, s["minus"]) - left(m, s["plus"]), F.lit(3)), F.lit(LANE_MOD).cast("bigint"))
    return _let(marks, lambda m: F.transform(signs, lambda s: count(m, s)))


def encode_fingerprint(dense: Column, lanes: Column) -> Column:
    """Hexadecimal digits: 15 for each dense entry, a colon, 4 for each lane."""
    return F.concat(
        F.array_join(F.transform(dense, lambda x: F.lpad(F.lower(F.hex(x)), 15, "0")), ""),
        F.lit(":"),
        F.array_join(F.transform(lanes, lambda x: F.lpad(F.lower(F.hex(x)), 4, "0")), ""),
    )


def decode_fingerprint(fp: Column) -> tuple[Column, Column]:
    at = lambda start, n: F.conv(fp.substr(start.cast("int"), F.lit(n)), 16, 10).cast("bigint")
    dense = F.transform(F.sequence(F.lit(0), F.lit(DENSE - 1)), lambda i: at(i * 15 + 1, 15))
    lanes = F.transform(F.sequence(F.lit(0), F.lit(LANES - 1)), lambda i: at(i * 4 + DENSE * 15 + 2, 4))
    return dense, lanes


def fingerprint(text: Column) -> Column:
    return encode_fingerprint(dense_vector(text), lane_vector(text))


def add_fingerprints(a: Column, b: Column) -> Column:
    """Fingerprint of the union of two paragraph multisets (insertion)."""
    return _combine(a, b, lambda x, y: x + y)


def subtract_fingerprints(a: Column, b: Column) -> Column:
    """Fingerprint of ``a`` without the paragraphs of ``b`` (deletion)."""
    return _combine(a, b, lambda x, y: x - y)


def _combine(a: Column, b: Column, op) -> Column:
    (da, la), (db, lb) = decode_fingerprint(a), decode_fingerprint(b)
    return encode_fingerprint(
        F.zip_with(da, db, lambda x, y: F.pmod(op(x, y), F.lit(DENSE_MOD))),
        F.zip_with(la, lb, lambda x, y: F.pmod(op(x, y), F.lit(LANE_MOD))),
    )


def lane_likeness(same: Column, a: Column, b: Column) -> Column:
    """1 if ``same``, else the cosine of the signed lanes, 0 if negative or if either is zero; six decimals."""
    signed = lambda x: F.when(x >= LANE_MOD // 2, x - LANE_MOD).otherwise(x)
    total = lambda v: F.aggregate(v, F.lit(0).cast("bigint"), lambda acc, x: acc + x)
    dot = total(F.zip_with(a, b, lambda x, y: signed(x) * signed(y)))
    square = lambda v: total(F.transform(v, lambda x: signed(x) * signed(x))).cast("double")
    norms = square(a) * square(b)
    cosine = _let(norms, lambda n: F.when(n > 0, F.greatest(F.lit(0.0), F.least(F.lit(1.0), dot.cast("double") / F.sqrt(n)))).otherwise(F.lit(0.0)))
    return F.when(same, F.lit(1.0)).otherwise(F.round(cosine, 6))


def likeness(a: Column, b: Column) -> Column:
    """Likeness of two fingerprint strings, 0 to 1."""
    return lane_likeness(a == b, decode_fingerprint(a)[1], decode_fingerprint(b)[1])


def with_next(df: DataFrame, key: str, columns: list[str], tie: list[str]) -> DataFrame:
    """Add next_<c> for each of ``columns``: the value in the row that follows in ascending ``key`` (the first row's, after the last).

    No task sees all rows: the keys are cut into buckets at quantiles that are keys themselves, so each bucket starts with a
    known key; rows with that key also go, marked, to the end of the bucket before.  Rows without a key come first; ties are
    ordered by ``tie``.
    """
    from pyspark.sql import Window

    n = 4 * parallelism(df.sparkSession)
    low = -(1 << 63)
    df = df.withColumn("_k", F.coalesce(F.col(key).cast("bigint"), F.lit(low)))
    found = df.agg(F.min("_k").alias("lo"), F.percentile_approx("_k", [i / n for i in range(1, n)], 100 * n).alias("cuts")).first()
    cuts = sorted({found["lo"], *(found["cuts"] or [])}) if found["lo"] is not None else [0]
    step = max(1, int(len(cuts) ** 0.5))
    groups = [cuts[i : i + step] for i in range(0, len(cuts), step)]
    lit = lambda xs: F.array(*[F.lit(x).cast("bigint") for x in xs])
    coarse = F.size(F.filter(lit([g[0] for g in groups]), lambda c: c <= F.col("_k"))) - 1
    fine = F.size(F.filter(F.element_at(F.array(*[lit(g) for g in groups]), coarse + 1), lambda c: c <= F.col("_k")))
    first_of = F.array_contains(lit(cuts), F.col("_k"))
    last = len(cuts) - 1
    own = F.col("_b")
    places = F.when(first_of, F.array(
        F.struct(own.alias("bucket"), F.lit(0).alias("guest")),
        F.struct(F.when(own == 0, F.lit(last)).otherwise(own - 1).alias("bucket"), F.lit(1).alias("guest")),
    )).otherwise(F.array(F.struct(own.alias("bucket"), F.lit(0).alias("guest"))))
    dealt = df.withColumn("_b", coarse * step + fine - 1).withColumn("_p", F.explode(places))
    w = Window.partitionBy(F.col("_p.bucket")).orderBy(F.col("_p.guest"), F.col("_k"), *tie)
    out = dealt.select("*", *[F.lead(c).over(w).alias(f"next_{c}") for c in columns])
    return out.where(F.col("_p.guest") == 0).drop("_k", "_b", "_p")


def fingerprint_edits(docs: DataFrame) -> DataFrame:
    """Fingerprint every text and its edited form (the last quarter replaced by the start of the next document)."""
    base = docs.select("doc_id", text_or_empty().alias("text"))
    base = base.withColumn("n_chars", F.length("text").cast("bigint"))
    base = base.withColumn("dense", dense_vector(F.col("text"))).withColumn("lanes", lane_vector(F.col("text")))
    pairs = with_next(base, "doc_id", ["text", "dense", "lanes"], ["text"])
    quarter = F.floor(F.col("n_chars") / 4).cast("int")
    edited = F.concat(F.col("text").substr(F.lit(1), F.col("n_chars").cast("int") - quarter), F.col("next_text").substr(F.lit(1), quarter))
    return (
        pairs.withColumn("edited", edited)
        .withColumn("edited_dense", dense_vector(F.col("edited")))
        .withColumn("edited_lanes", lane_vector(F.col("edited")))
        .select(
            "doc_id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"),
            encode_fingerprint(F.col("dense"), F.col("lanes")).alias("fingerprint"),
            encode_fingerprint(F.col("edited_dense"), F.col("edited_lanes")).alias("edited_fingerprint"),
            lane_likeness(_same("dense", "edited_dense", "lanes", "edited_lanes"), F.col("lanes"), F.col("edited_lanes")).alias("near_edited"),
            lane_likeness(_same("dense", "next_dense", "lanes", "next_lanes"), F.col("lanes"), F.col("next_lanes")).alias("near_next"),
        )
    )


def _same(a: str, b: str, c: str, d: str) -> Column:
    return reduce(lambda x, y: x & y, [F.col(a) == F.col(b), F.col(c) == F.col(d)])
