"""The corpus pipeline's stages on small tables with planted cases."""

import random

import corpus_pipeline
from tests.llm.test_operators import components, sentences


def test_stages(spark, tmp_path):
    rng = random.Random(12)
    passage = sentences(rng, 9)
    docs, labels = [], []
    for i in range(240):
        text, toxic = sentences(rng, 7), 0
        if i % 6 == 0:
            text, toxic = text.replace(". ", " grub vilest. ", 3), 1
        docs.append((i, text, "en", f"s{i % 3}", len(text)))
        labels.append((i, 1, toxic))
    clean = [d for d in docs if d[0] % 6]
    copy = clean[3][1].split()
    copy[2] = "changed"
    docs += [(300, passage + "\n" + sentences(rng, 5), "en", "s0", 0), (301, sentences(rng, 8) + "\n" + passage, "en", "s1", 0), (302, " ".join(copy), "en", "s2", 0), (303, clean[5][1], "en", None, 0), (304, None, None, None, None)]
    spark.createDataFrame(docs, "doc_id bigint, text string, lang string, source string, n_chars bigint").write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame(labels, "doc_id bigint, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    table = spark.read.parquet(str(tmp_path / "documents.parquet"))
    stages = dict(corpus_pipeline.STAGES)
    kept = stages["toxicity"](spark, table, str(tmp_path)).cache()
    ids = {r.doc_id for r in kept.collect()}
    assert kept.columns == table.columns and {i for i in range(240) if i % 6} | {300, 301, 302, 303, 304} <= ids and len(ids & set(range(0, 240, 6))) <= 2
    lines = stages["line dedup"](spark, kept, str(tmp_path)).cache()
    text = {r.doc_id: r.text for r in lines.collect()}
    assert set(text) == ids and passage in text[300] and passage not in text[301]
    near = stages["n-gram Jaccard join"](spark, lines, str(tmp_path)).cache()
    root, _ = components([(d, t) for d, t in text.items()])
    assert {r.doc_id for r in near.collect()} == {d for d, r in root.items() if d == r}
    mixed = stages["mixing sources to target weights"](spark, near, str(tmp_path)).cache()
    assert mixed.columns == table.columns and mixed.count() > 0
    coded = stages["SentencePiece encoding and decoding"](spark, mixed, str(tmp_path))
    assert coded.count() == mixed.count() and all(r.round_trip and r.ids[-1] == 2 for r in coded.collect())
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == mixed.count()


def test_near_duplicates_by_row(spark, tmp_path):
    """Null keys, repeated rows, one key on two texts, clashing columns, an empty table."""
    a, b, c = (" ".join(f"{x}{i}" for i in range(40)) for x in "abc")
    rows = [(1, a), (2, a), (2, b), (None, a), (None, c), (None, c), (3, c), (3, c), (4, None), (4, None), (5, ""), (None, "odd one out here")]
    columns = ", ".join(f"{n} int" for n in ("tid", "sid", "component", "n_shingles", "key", "times", "stays"))
    docs = spark.createDataFrame([(*r, *range(7)) for r in rows], f"doc_id bigint, text string, {columns}")
    stage = dict(corpus_pipeline.STAGES)["n-gram Jaccard join"]
    got = stage(spark, docs, "")
    assert got.columns == docs.columns
    key = lambda r: (str(r[0]), str(r[1]))
    assert sorted(((r.doc_id, r.text) for r in got.collect()), key=key) == sorted([(1, a), (2, b), (3, c), (4, None), (4, None), (5, ""), (None, "odd one out here")], key=key)


def test_empty_tables(spark, tmp_path):
    empty = spark.createDataFrame([], "doc_id bigint, text string, lang string, source string, n_chars bigint, n_dropped int, size int")
    empty.write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([], "doc_id bigint, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


def test_line_ends_fall_at_one_look_ahead():
    """The pattern that finds lines' ends skips most white space early and finds what trying every alternative finds."""
    import random
    import re

    from gridknn.llm.line_dedup import END

    plain = re.compile(r"\s(?:(?<=[\n])\s*|(?<=[.!?]\s)\s*|\s*\n\s*|\s*(?=[A-ZÀ-ÖØ-Þ]))")
    rnd = random.Random(5)
    for _ in range(2000):
        text = "".join(rnd.choice("aB.! \n\t À?9\r é") for _ in range(60))
        assert [m.span() for m in END.finditer(text)] == [m.span() for m in plain.finditer(text)]
    assert END.pattern.count(r"(?=[\sA-Z") == 1
