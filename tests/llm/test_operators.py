"""Each training-data operator against a brute-force version, and its edge cases."""

import hashlib
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from gridknn.llm import fingerprint, html_extract, line_dedup, mixing, quality, shingle_join, top_k, toxicity

ODD = [(1, None, "a"), (2, "", "a"), (3, "   \n ", None), (4, "one", "b"), (4, "one", "b"), (5, "x " * 3000, "b"), (None, "no key here at all", None)]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, "doc_id bigint, text string, source string").withColumn("size", F.lit(7)).withColumn("n", F.lit(1)).withColumn("score", F.lit(0)).withColumn("h", F.lit(2))


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], "doc_id bigint, text string, source string")


def sentences(rng, n):
    words = ["the", "of", "and", "tree", "river", "stone", "light", "under", "garden", "window", "walks", "slowly", "many", "people", "seen", "near", "old", "road", "to", "a"]
    return " ".join(" ".join(rng.choice(words) for _ in range(rng.randrange(5, 12))).capitalize() + "." for _ in range(n))


# near duplicates

def shingles(text, k=5):
    w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    return {tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))} if w else set()


def components(docs):
    sets = {d: shingles(t) for d, t in docs}
    root = {d: d for d in sets}
    for a in sets:
        for b in sets:
            if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                old, new = max(root[a], root[b]), min(root[a], root[b])
                root = {d: new if r == old else r for d, r in root.items()}
    return root, {d: len(s) for d, s in sets.items()}


def near_copies(seed=4, bases=12):
    rng, docs = random.Random(seed), []
    for base in range(bases):
        words = sentences(rng, 8).split()
        docs.append((len(docs), " ".join(words)))
        for _ in range(rng.randrange(6)):
            w = list(docs[-1][1].split() if rng.random() < 0.5 else words)  # chains as well as stars
            for _ in range(rng.randrange(4)):
                w[rng.randrange(len(w))] = rng.choice(["new", "words", "here"])
            docs.append((len(docs), " ".join(w).upper() if rng.random() < 0.2 else " ".join(w)))
    return docs


def test_near_duplicates(spark):
    docs = near_copies()
    docs += [(500, None), (501, ""), (502, " \n"), (503, "One two"), (504, "one TWO"), (505, "one two three four five"), (506, "É É É")]
    df = spark.createDataFrame(docs, "doc_id bigint, text string")
    got = {r.doc_id: (r.component_id, r.n_shingles) for r in shingle_join.near_duplicates(df).collect()}
    root, sizes = components(docs)
    assert got == {d: (root[d], sizes[d]) for d, _ in docs}


@pytest.mark.parametrize(("rows", "hot"), [(2, 1 << 20), (2, 3), (1, 2), (1024, 2)])
def test_no_link_is_lost_between_stretches(spark, monkeypatch, rows, hot):
    """Copies of one text that are less and less alike, in stretches and salts of a few classes."""
    monkeypatch.setattr(shingle_join, "HOME_ROWS", rows)
    monkeypatch.setattr(shingle_join, "HOT_ROWS", hot)
    rng = random.Random(rows + hot)
    words = [f"w{i}" for i in range(90)]
    docs = near_copies(7, 5)
    for i in range(25):
        w = list(words)
        for _ in range(rng.randrange(1, 5)):
            w[rng.randrange(len(w))] = f"x{rng.randrange(40)}"
        docs.append((100 + i, " ".join(w[rng.randrange(8):])))
    df = spark.createDataFrame(docs, "doc_id bigint, text string").repartition(3)
    root, _ = components(docs)
    assert {r.doc_id: r.component_id for r in shingle_join.near_duplicates(df).collect()} == {d: root[d] for d, _ in docs}


def test_partial_overlaps_add_up():
    rng = np.random.default_rng(3)
    for m in (2, 9, 40):
        sets = [np.unique(rng.integers(0, 60, rng.integers(0, 40)).astype(np.uint64)) for _ in range(m)]
        open_ = np.triu(np.ones((m, m), bool), 1)
        want = np.array([[len(np.intersect1d(x, y)) for y in sets] for x in sets])
        assert (shingle_join.partial_overlaps(sets, None, open_)[open_] == want[open_]).all()
        assert (shingle_join.partial_overlaps(sets[: m // 2], sets[m // 2 :], np.ones((m // 2, m - m // 2), bool)) == want[: m // 2, m // 2 :]).all()


def test_near_duplicates_edges(odd, empty):
    assert shingle_join.near_duplicates(empty).count() == 0
    assert shingle_join.near_duplicates(odd).count() == len(ODD)


# line dedup

def test_repeated_passages_go_from_later_documents(spark):
    rng = random.Random(8)
    passage = sentences(rng, 10)
    own = [sentences(rng, 6) for _ in range(5)]
    rows = [(1, own[0] + "\n" + passage + "\n" + own[1]), (2, own[2] + " " + passage + " " + own[3]), (3, own[4]), (4, passage + "\n" + passage), (5, own[4].split(".")[0] + ".")]
    out = {r.doc_id: r.text for r in line_dedup.dedup_lines(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert out[1] == rows[0][1] and out[3] == rows[2][1] and out[5] == rows[4][1]
    assert passage not in out[2] and own[2].split(".")[0] in out[2] and own[3].split(".")[-2] in out[2]
    assert len(out[4]) < 0.1 * len(rows[3][1])


def test_passages_in_capitals_go_too(spark):
    rng = random.Random(15)
    upper = sentences(rng, 12).upper()
    title = " ".join(w.capitalize() for w in sentences(rng, 10).replace(".", "").split())
    notice = " ".join(sentences(rng, 9).upper().replace(".", "").split()[:60])
    spaced = sentences(rng, 9).replace(" ", "\t")
    menu = "\n".join(" ".join(sentences(rng, 1).split()[:2]) for _ in range(40))
    flat = " ".join(sentences(rng, 10).lower().replace(".", "").split()[:60])
    own = [sentences(rng, 5) for _ in range(10)]
    rows = [(1, upper), (2, upper), (3, own[0] + " " + notice + " " + own[1]), (4, own[2] + " " + notice + " " + own[3]), (5, title), (6, title), (7, spaced), (8, spaced), (9, menu), (10, own[4] + "\n" + menu), (11, own[5][:-1] + " " + flat + " " + own[6]), (12, own[7][:-1] + " " + flat + " " + own[8])]
    out = {r.doc_id: r.text for r in line_dedup.dedup_lines(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    for first, later in ((1, 2), (3, 4), (5, 6), (7, 8), (9, 10), (11, 12)):
        assert out[first] == rows[first - 1][1]
        assert len(out[later].split()) <= len(rows[later - 1][1].split()) - 45, later
    assert out[2] == out[6] == out[8] == "" and own[2].split(".")[0] in out[4] and own[3][:-1] in out[4] and own[4] in out[10]


def test_line_dedup_edges(odd, empty):
    assert line_dedup.dedup_lines(empty).count() == 0
    out = line_dedup.dedup_lines(odd)
    assert out.columns == [*odd.columns, "n_dropped"]
    assert sorted(map(repr, (r.text for r in out.collect()))) == sorted(repr(t) for _, t, _ in ODD)


def test_alignment_keeps_order():
    assert line_dedup.increasing([3, 1, 2, 5, 4]) in ([1, 2, 4], [1, 2, 3])
    assert line_dedup.patience([7, 8, 9], [9, 1, 2, 3, 7, 8]) == [(0, 4), (1, 5)]
    assert line_dedup.align([1, 2, 3, 4, 5], [1, 2, 9, 4, 5]) == [(0, 0), (1, 1), (3, 3), (4, 4)]
    assert line_dedup.align([5, 5, 5], [5, 5]) == [(0, 0), (1, 1)] and line_dedup.align([], [1]) == []


def test_alignment_by_its_definition():
    """Aligned pairs are equal lines, in order on both sides; blocks are maximal common runs; anchors are kept."""
    rng = random.Random(5)
    for _ in range(400):
        own, other = ([rng.randrange(rng.choice((4, 12, 40))) for _ in range(rng.randrange(25))] for _ in range(2))
        if rng.random() < 0.5:
            cut = rng.randrange(len(other) + 1)
            own = own[:5] + other[cut : cut + 9] + own[5:] + other[:cut][:6]
        pairs = line_dedup.align(own, other)
        assert all(own[i] == other[j] for i, j in pairs)
        assert all(a < c and b < d for (a, b), (c, d) in zip(pairs, pairs[1:]))
        assert set(line_dedup.patience(own, other)) <= set(pairs)
        for (a, b), (c, d) in zip([(-1, -1), *pairs], [*pairs, (len(own), len(other))]):
            assert not set(own[a + 1 : c]) & set(other[b + 1 : d])  # nothing in common is left between


def brute_blocks(own, other, words):
    """Lines in a run of enough words common to both lists: no alignment deletes more."""
    out = set()
    for i in range(len(own)):
        for j in range(len(other)):
            k = 0
            while i + k < len(own) and j + k < len(other) and own[i + k] == other[j + k]:
                k += 1
            if sum(words[i : i + k]) >= line_dedup.BLOCK_WORDS:
                out |= set(range(i, i + k))
    return out


def test_blocks_against_all_common_runs():
    rng = random.Random(11)
    for trial in range(400):
        other = [rng.randrange(1000) for _ in range(rng.randrange(1, 30))]
        own = [rng.randrange(1000, 2000) for _ in range(rng.randrange(12))]
        for _ in range(rng.randrange(4)):  # copied, moved and doubled passages
            a, at = rng.randrange(len(other)), rng.randrange(len(own) + 1)
            own[at:at] = other[a : a + rng.randrange(1, 9)]
        words = [rng.randrange(4, 15) for _ in own]
        got = {i for b in line_dedup.common_blocks(own, other, words) for i, _ in b}
        assert got <= brute_blocks(own, other, words)
        # Of a passage with no repeated line nothing is missed but what a longer block took apart.
        if len(set(own)) == len(own) and len(set(other)) == len(other):
            assert got == brute_blocks(own, other, words), (own, other, words)
    reversed_ = list(range(12))
    assert line_dedup.common_blocks(reversed_[::-1], reversed_, [20] * 12) == []
    three = [{"first": f, "holders": 3 - f, "hs": hs, "wholes": [0] * 3} for f, hs in ((1, [1, 2, 3]), (2, [3, 4, 5]))]
    assert line_dedup.shared_lines([1, 2, 3, 4, 5], [0] * 5, [11] * 5, three) == dict.fromkeys((2, 3, 4), True)


# mixing

def test_mix_meets_its_targets(spark):
    rng = random.Random(2)
    docs = [(i, "w " * rng.randrange(1, 60), rng.choice(["a", "b", "c", None, "d"]) if rng.random() < 0.6 else "a") for i in range(3000)]
    rows = mixing.mix(spark.createDataFrame(docs, "doc_id bigint, text string, source string")).collect()
    per = {}
    for r in rows:
        assert 0 <= r.copies <= 3
        t = per.setdefault(r.source, [0, r.target, r.source_size])
        t[0] += r.copies * r.size
    total = sum(t[2] for t in per.values())
    assert abs(sum(t[1] for t in per.values()) - total) < 1e-6 * total
    for taken, target, size in per.values():
        assert abs(taken - target) < 0.02 * target + 100 and target <= 3 * size


def test_mix_edges(odd, empty):
    assert mixing.mix(empty).count() == 0 == mixing.mixed_documents(empty).count()
    assert mixing.mix(odd).count() == len(ODD)
    assert mixing.mixed_documents(odd).columns == odd.columns


# HTML

def test_main_text():
    long = "The river is wide and the people of the town walk along it on most of the days of the year. " * 3
    page = f"""<!DOCTYPE html><html><head><title>T</title><style>p{{}}</style><script>var x = "<p>no</p>";</script></head><body><nav><ul><li><a href=/>Home</a></ul></nav>
    <div class="ad">Buy the best of all the things that you have seen in this town, now and here.</div><div class=cookie-banner>We use cookies.</div>
    <article><h1>A &amp; B</h1><p>{long}<p>Short<br>one &lt;3<ul><li>Item</li></ul><table><tr><td>Cell<td>Two</table><aside>Side</aside><div id="comments"><p>{long}</div></article>
    <form>Name <input></form><footer>&copy; 2020</footer>"""
    assert html_extract.main_text(page) == f"A & B\n{long.strip()}\nShort one <3\nItem\nCell\nTwo"
    assert html_extract.main_text(f"<body><div><a href=x>Menu one</a> <a href=y>Menu two of it</a></div><p>{long}<p>Short.<p>{long}<div class=sidebar>{long}</div>") == f"{long.strip()}\nShort.\n{long.strip()}"
    for odd in (None, "", "<", "<p", "</p></p>", "<!-- x", "<script>", "<a href='", "&#x;&bogus", "<p>" * 50):
        assert isinstance(html_extract.main_text(odd), str)


def test_long_clauses_are_cut(spark):
    words = [f"{'bcdfghaou'[i * 7 % 9]}{i * 7919 % 997}x#" for i in range(240)]
    text, changed, other = " ".join(words), " ".join([*words[:100], "new", *words[101:]]), " ".join(f"z{i}y" for i in range(240))
    row = spark.createDataFrame([(text, changed, other)], "a string, b string, c string").select(
        fingerprint.likeness(fingerprint.fingerprint(F.col("a")), fingerprint.fingerprint(F.col("b"))).alias("near"),
        fingerprint.likeness(fingerprint.fingerprint(F.col("a")), fingerprint.fingerprint(F.col("c"))).alias("far"),
    ).first()
    assert row.near > 0.8 and row.far < 0.4


def test_pages_as_they_are_written():
    long = "The river is wide and the people of the town walk along it on most of the days of the year. " * 3
    text = html_extract.main_text
    assert text(f'<body><article><script src="a.js" />var x = 1 &lt; 2;</script><p>{long}</article>') == long.strip()
    menu = "".join(f"<li><a href=/a{i}/>Many of the other pages of this town {i}</a>" for i in range(9))
    assert text(f"<body><div><ul>{menu}</ul></div><p>{long}") == long.strip()
    assert text(f"<body><p title=don't>{long}<p class='x' title=it's>{long}") == f"{long.strip()}\n{long.strip()}"
    assert text(f"<body><p data-x=\"a > b\" title = 'c > d'>{long}<svg><title>T</title><path d='M0' /><g /></svg><p>{long}") == f"{long.strip()}\n{long.strip()}"
    assert text(f"<div class='content-sidebar-wrap'><main><p>{long}</main></div>") == long.strip() == text(f"<div class='site has-sidebar'><article><p>{long}</article></div>")
    assert text(f"<aside><article><p>{long}</article></aside>") == ""
    source = "<p><a href=x>One of the works that the text names, with a long title</a>"
    lines = lambda *parts: len(text(f"<article>{''.join(parts)}</article>").split("\n"))
    assert lines(f"<p>{long}", source, f"<p>{long}") == 3 and lines(f"<p>{long}", source, source) == 1 == lines(source, f"<p>{long}")
    import time

    seconds = []
    for n in (4000, 16000):
        start = time.perf_counter()
        text("<div>x</b>" * n)
        seconds.append(time.perf_counter() - start)
    assert seconds[1] < 12 * seconds[0] + 0.5


def test_pages_edges(spark):
    rows = [(1, None, "u", 1, "t"), (1, None, "u", 1, "t"), (None, "", None, 2, "t"), (3, "<p>" + "word of the town and " * 20000, "v", 3, "t"), (4, "plain & text", "w", 4, "t")]
    df = spark.createDataFrame(rows, "page_id bigint, html string, url string, n_chars int, text string")
    out = html_extract.extract(df).collect()
    assert len(out) == 5 and sorted(r.text for r in out)[:3] == ["", "", ""] and max(len(r.text) for r in out) == len("word of the town and ") * 20000 - 1
    assert html_extract.extract(df.where("page_id > 9")).count() == 0


def test_token_and_piece_edges(spark, odd, empty):
    from gridknn import _tokenizer_assets

    from gridknn.llm import piece_codec, token_counts

    counted = token_counts.token_counts(odd.withColumn("n_tokens", F.lit(3)), _tokenizer_assets.path("byte_bpe_50k.json"), budgets=(5,)).collect()
    assert len(counted) == len(ODD) and {r.n_tokens for r in counted if not r.text} == {0} and all(r.fit_5 <= len(r.text or "") for r in counted)
    assert token_counts.token_counts(empty, _tokenizer_assets.path("byte_bpe_50k.json")).count() == 0
    coded = piece_codec.encode_decode(odd.withColumn("ids", F.lit(3)), _tokenizer_assets.path("piece_bpe_32k.model")).collect()
    assert len(coded) == len(ODD) and all(r.decoded == (r.text or "") and r.ids[-1] == 2 for r in coded)
    assert piece_codec.encode_decode(empty, _tokenizer_assets.path("piece_bpe_32k.model")).count() == 0


# exact top-k

def test_top_k(spark):
    rng = np.random.default_rng(1)
    x = rng.integers(-20, 20, (400, 12)) * rng.integers(1, 4, (400, 1))
    x[7] = x[8]
    rows = [(i, v.astype(float).tolist()) for i, v in enumerate(x)] + [(900, None), (950, [1.0, None] + [0.0] * 10), (1000, [float("nan")] * 12)]
    df = spark.createDataFrame(rows, "id bigint, vec array<double>")
    got = {(r.query_id, r.rank): (r.vec_id, r.score) for r in top_k.exact_top_k(df.where("id % 50 = 0"), df, 5, block_rows=32).collect()}
    want = {}
    for q in range(0, 400, 50):
        order = sorted((-int(x[q] @ x[c]), c) for c in range(400) if c != q)[:5]
        want |= {(q, n + 1): (c, -s) for n, (s, c) in enumerate(order)}
    assert got == want
    none = df.where("id < 0")
    assert top_k.exact_top_k(none, none, 5).count() == 0
    huge = spark.createDataFrame([(0, [1 << 30, 1 << 30])], "id bigint, vec array<bigint>")
    with pytest.raises(ValueError):
        top_k.exact_top_k(huge, huge, 1)


def test_top_k_edges(spark):
    """Repeated ids, clashing columns, vectors of uneven lengths, more groups of blocks than one with lengths far apart."""
    rng = np.random.default_rng(2)
    x = rng.normal(0, 1, (900, 4)) * (10.0 ** rng.integers(0, 4, (900, 1)))
    rows = [(int(i % 850), v[: 3 if i % 7 == 0 else 4].tolist(), 1, 2.0) for i, v in enumerate(np.round(x))]
    df = spark.createDataFrame(rows, "id bigint, vec array<double>, rank int, score double")
    full = [(i, v + [0.0] * (4 - len(v))) for i, v, *_ in rows]
    queries = df.where("id % 100 = 3 and id < 800 and id > 60")
    got = {}
    for r in top_k.exact_top_k(queries, df, 3, block_rows=16).collect():
        got.setdefault(r.query_id, []).append((r["rank"], r.vec_id, r.score))
    for q, v in full:
        if q % 100 == 3 and 60 < q < 800:
            order = sorted((-float(np.dot(v, w)), c) for c, w in full if c != q)[:3]
            assert sorted(got[q]) == [(n + 1, c, -s) for n, (s, c) in enumerate(order)], q


# fingerprints

def test_fingerprints_add_up(spark):
    a, b = "First line.\nSecond one, with more.", "Third line; here."
    row = spark.createDataFrame([(a, b, b + "\n" + a)], "a string, b string, ab string")
    fp = {c: fingerprint.fingerprint(F.col(c)) for c in ("a", "b", "ab")}
    got = row.select(
        (fingerprint.add_fingerprints(fp["a"], fp["b"]) == fp["ab"]).alias("added"), (fingerprint.subtract_fingerprints(fp["ab"], fp["b"]) == fp["a"]).alias("taken"),
        fingerprint.likeness(fp["ab"], fp["ab"]).alias("same"), fingerprint.likeness(fp["a"], fp["b"]).alias("other"),
    ).first()
    assert got.added and got.taken and got.same == 1 and got.other < 0.6


def test_edits(odd, empty):
    assert fingerprint.fingerprint_edits(empty).count() == 0
    rows = fingerprint.fingerprint_edits(odd).collect()
    order = sorted(((-(1 << 63) if k is None else k), t or "") for k, t, _ in ODD)
    want = []
    for i, (_, t) in enumerate(order):
        n = len(t) // 4
        want.append(hashlib.sha256((t[: len(t) - n] + order[(i + 1) % len(order)][1][:n]).encode()).hexdigest())
    assert sorted(r.edited_sha256 for r in rows) == sorted(want)


# classifiers

def test_maximal_segments():
    def brute(s):
        """Recursive definition: the best segment, then the same on both sides."""
        best = max(((sum(s[i:j]), -(j - i), i, j) for i in range(len(s)) for j in range(i + 1, len(s) + 1)), default=(0, 0, 0, 0))
        if best[0] <= 0:
            return []
        _, _, i, j = best
        return brute(s[:i]) + [(i, j)] + [(a + j, b + j) for a, b in brute(s[j:])]

    rng = random.Random(6)
    for _ in range(300):
        s = [rng.uniform(-1, 1) for _ in range(rng.randrange(14))]
        assert [(a, b) for a, b, _ in toxicity.maximal_segments(np.array(s))] == [(a, b) for a, b in brute(s)]


def test_toxicity_separates(spark, odd, empty):
    rng = random.Random(3)
    docs, labels = [], []
    for i in range(600):
        text = sentences(rng, 6)
        if i % 5 == 0:
            words = text.split()
            for _ in range(4):
                words.insert(rng.randrange(len(words)), rng.choice(["vile", "vilest", "grub"]))
            text = " ".join(words)
        docs.append((i, text))
        labels.append((i, int(i % 5 == 0)))
    d, lab = spark.createDataFrame(docs, "doc_id bigint, text string"), spark.createDataFrame(labels, "doc_id bigint, toxic int")
    model = toxicity.fit(d, toxicity.learnable(lab))
    out = toxicity.score(d, model).collect()
    assert sum((r.toxicity >= 0.5) == (r.doc_id % 5 == 0) for r in out) >= 590
    spans = [docs[r.doc_id][1][p.start : p.end] for r in out if r.doc_id % 5 == 0 for p in r.toxic_passages]
    assert spans and all(re.search("vil|grub", s) for s in spans)
    assert toxicity.score(odd, model).count() == len(ODD) and toxicity.score(empty, model).count() == 0
    long = spark.createDataFrame([(1, "İ " * 40 + "vile " * 9), (2, "vile" * 5000)], "doc_id bigint, text string")
    first = {r.doc_id: r for r in toxicity.score(long, model).collect()}[1]
    assert any(p.end >= 80 + 40 for p in first.toxic_passages)
    hot = toxicity.fit(d.unionByName(d.where("doc_id = 1")).unionByName(d.where("doc_id = 1")), toxicity.learnable(lab))
    assert hot.table == model.table
    nothing = toxicity.fit(empty, toxicity.learnable(lab))
    assert all(0 <= r.toxicity <= 1 for r in toxicity.score(odd, nothing).collect())


def test_quality_without_labels(spark, odd, empty):
    rng = random.Random(9)
    docs = [(i, sentences(rng, 12) if i % 6 else " ".join(rng.choice(["CLICK!!", "$$$", "win##", "NOW!!"]) for _ in range(80))) for i in range(300)]
    df = spark.createDataFrame(docs, "doc_id bigint, text string")
    out = quality.score(df, model := quality.fit(df)).collect()
    assert sum((r.quality >= 0.5) == (r.doc_id % 6 != 0) for r in out) >= 295
    assert quality.score(odd, model).count() == len(ODD)
    assert quality.score(empty, quality.fit(empty)).count() == 0


def test_components_of_paths_stars_and_loops(spark, monkeypatch):
    from gridknn.llm import graph

    rng = random.Random(1)
    edges = [(i, i + 1) for i in range(100, 160)] + [(7, i) for i in range(20, 60)] + [(3, 3), (None, 4)]
    edges += [(rng.randrange(1000, 1200), rng.randrange(1000, 1200)) for _ in range(120)]
    want = {}
    for a, b in edges:
        if a is not None and a != b:
            x, y = want.setdefault(a, {a}), want.setdefault(b, {b})
            if x is not y:
                x |= y
                want |= dict.fromkeys(y, x)
    df = spark.createDataFrame(edges, "a bigint, b bigint")
    for size in (50, 500_000):
        monkeypatch.setattr(graph, "TASK_EDGES", size)
        assert {r.node: r.component for r in graph.connected_components(df).collect()} == {n: min(c) for n, c in want.items()}


def test_alignment_leaves_gaps_that_share_nothing(monkeypatch):
    from gridknn.llm import line_dedup

    tried, patience = [], line_dedup.patience
    monkeypatch.setattr(line_dedup, "patience", lambda own, other: tried.append((own, other)) or patience(own, other))
    own, other = [1, 2, 3, 10, 11, 12, 4, 5], [6, 7, 10, 11, 12, 8, 9]
    assert line_dedup.align(own, other) == [(3, 2), (4, 3), (5, 4)]
    assert tried == [(own, other)]
