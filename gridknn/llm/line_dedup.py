"""Removal of passages that repeat across documents: shared rare lines find the pairs, patience alignment the common blocks.

A piece is a run of text that ends at a line feed, after a sentence, or before a capitalised word, so that a passage inside a
paragraph has pieces of its own.  A piece of at least ``LINE_WORDS`` words is a line.  Shorter pieces that follow one another
(titles, lists, text in capitals) are joined; a joined line ends before a longer piece and, once it has ``LINE_WORDS`` words, at
the end of a sentence or line, before a piece that its own text marks as a beginning, and at ``LONG_WORDS``.  Pieces of more than
``LONG_WORDS`` words are cut before words marked likewise.  So a passage soon has the same lines whatever stands before it.
Lines of at least ``LINE_WORDS`` words are hashed; the few shorter ones belong to the line before them (a second hash tells
whether they agree as well).  Words are what white space separates.

1. Of each line hash that several documents hold, the first holder (smallest doc_id) keeps its copy.  Hashes that only one
   document holds fall away in the aggregation, so a document's partners are found through the lines it shares.
2. Each later document is paired with the first holders of its shared lines: one partner for each line, never all pairs of
   a line's documents, so a line that a third of all documents hold costs one row a document.  Of the partner only those lines are sent
   that a common block around a line of this kind can reach.
3. Patience alignment of the two line sequences, rarest partners first: lines that occur once on both sides, in their longest increasing
   order, are anchors, and matches grow from them both ways; between anchors it goes on, by the longest common run where no line is single.
4. Common blocks (aligned lines that follow one another on both sides) of at least ``BLOCK_WORDS`` words are deleted from the later
   document; nothing else changes.  While an alignment finds such a block, the lines left are aligned anew, so a passage that was moved or
   that stands twice in a document is found too.  Lines that both documents hold in another order, or scattered, stay.

Edge cases: null and empty texts stay as they are; documents with a null doc_id are neither partners nor changed; rows that
share a doc_id are never partners of one another, and equal ones lose the same lines; a document that is a copy of an earlier one ends
empty or with its shorter runs; other columns are carried through untouched.
"""

from __future__ import annotations

import bisect
import re
from collections import Counter, defaultdict
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridknn.llm.common import FILTER_MASK, checkpointed, id_filter, scratch, tidy

LINE_WORDS = 4
#: Words of the short lines after a line, at most.
TAIL_WORDS = LINE_WORDS - 1
#: A piece of more words is cut further, and a joined line takes no more pieces from then on.
LONG_WORDS = 32
#: One of so many words or short pieces, chosen by its text, begins a new line.
JOINED = 8
BLOCK_WORDS = 30
#: White space that holds a line feed, follows a sentence or precedes a capital; it begins with one character class, so that the search skips to it.
#: So does what follows it, unless a sentence or line has ended: most white space falls at one look ahead.
END = re.compile(r"\s(?:(?<=[\n])\s*|(?<=[.!?]\s)\s*|(?=[\sA-ZÀ-ÖØ-Þ])(?:\s*\n\s*|\s*(?=[A-ZÀ-ÖØ-Þ])))")
WORD = re.compile(r"\S+")


def cut(words: list[str]) -> list[int]:
    """Where the lines of a long piece begin: at words chosen by their own text, so that cuts fall alike in other surroundings."""
    begin, digest = 0, xxhash.xxh3_64_intdigest
    begins = [0]
    for i in [*[i for i, w in enumerate(words) if digest(w) % JOINED == 0], len(words)]:
        while i - begin > LONG_WORDS:
            begins.append(begin := begin + LONG_WORDS)
        if LINE_WORDS <= i - begin and i < len(words):
            begins.append(begin := i)
    return begins


def line_spans(text: str) -> list[tuple[int, int, int, int]]:
    """(start, stop, stop with the white space after it, words) of every line; one of fewer words than ``LINE_WORDS`` belongs to the line before."""
    lines: list[tuple[int, int, int, int]] = []
    add, digest, span = lines.append, xxhash.xxh3_64_intdigest, re.Match.span
    at = joined = 0
    # Of the short pieces that are being joined: where they begin and stop.
    first = last_stop = last_after = 0
    for stop, after in [*map(span, END.finditer(text)), (len(text), len(text))]:
        words = len(split := text[at:stop].split())
        if words >= LINE_WORDS:
            if joined:
                add((first, last_stop, last_after, joined))
                joined = 0
            if words <= LONG_WORDS:
                add((at, stop, after, words))
            else:
                spans = [*map(span, WORD.finditer(text, at, stop))]
                begins = [*cut(split), words]
                lines += [(spans[i][0], spans[j - 1][1], spans[j][0] if j < words else after, j - i) for i, j in zip(begins, begins[1:])]
        elif words:
            if joined >= LINE_WORDS and (joined >= LONG_WORDS or text[last_stop - 1] in ".!?" or "\n" in text[last_stop:at] or digest(text[at:stop]) % JOINED == 0):
                add((first, last_stop, last_after, joined))
                joined = 0
            if not joined:
                first = at
            last_stop, last_after, joined = stop, after, joined + words
        at = after
    if joined:
        add((first, last_stop, last_after, joined))
    return lines


def hashed_lines(text: str) -> list[tuple[int, int | None, int]]:
    """(hash, hash with the short lines after it if there are any, words with them): the lines of enough words; hashes are without the white space at the end."""
    found: list[tuple[int, int | None, int]] = []
    digest, start = xxhash.xxh3_64_intdigest, 0
    for at, stop, _, words in line_spans(text):
        if words >= LINE_WORDS:
            start = at
            found.append((digest(text[at:stop]), None, words))
        elif found:
            found[-1] = (found[-1][0], digest(text[start:stop]), found[-1][2] + words)
    return found


def ends(text: str) -> list[tuple[int, int, int]]:
    """(start, end, end with the short lines after it) of every hashed line."""
    found: list[tuple[int, int, int]] = []
    for at, _, after, words in line_spans(text):
        if words >= LINE_WORDS:
            found.append((at, after, after))
        elif found:
            found[-1] = (*found[-1][:2], after)
    return found


LINES = "doc_id bigint, tid bigint, n int, hs array<bigint>, wholes array<bigint>, words array<int>, own array<bigint>, spans array<bigint>"


def _signed(h: int) -> int:
    return h - (1 << 64) if h >> 63 else h


def _line_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Per document its lines' hashes (whole 0: no short lines after), and for each different line its words (in 15 bits), first and last place (24 bits each)."""
    names = [c.split(" ")[0] for c in LINES.split(", ")]
    for batch in batches:
        ids, tids, sizes, kinds = [], [], [], []
        hs, wholes, words, own, spans = [], [], [], [], []
        for key, tid, text in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
            if not text or key is None or not (lines := hashed_lines(text)):
                continue
            n = len(lines)
            h, w, count = zip(*lines, strict=True)
            ids.append(key)
            tids.append(tid)
            sizes.append(n)
            hs += h
            wholes += w
            words += count
            last = dict(zip(h, range(n), strict=True))
            kinds.append(len(last))
            own += last
            if len(last) == n:
                spans += [min(x, 32767) << 48 | i << 24 | i for i, x in enumerate(count)]
            else:
                first = dict(zip(h[::-1], range(n - 1, -1, -1), strict=True))
                spans += [min(count[first[x]], 32767) << 48 | first[x] << 24 | i for x, i in last.items()]
        if ids:
            signed = lambda x: pa.array(np.array(x, dtype=np.uint64).view(np.int64))
            starts, others = (pa.array(np.concatenate([[0], np.cumsum(x)]).astype(np.int32)) for x in (sizes, kinds))
            whole = signed([w or 0 for w in wholes])
            columns = [pa.array(ids), pa.array(tids), pa.array(sizes, pa.int32())]
            columns += [pa.ListArray.from_arrays(starts, x) for x in (signed(hs), whole, pa.array(words, pa.int32()))]
            columns += [pa.ListArray.from_arrays(others, x) for x in (signed(own), pa.array(spans, pa.int64()))]
            yield pa.RecordBatch.from_arrays(columns, names=names)


def increasing(values: list[int], strictly: bool = True) -> list[int]:
    """Indices of a longest increasing subsequence (patience piles)."""
    tops: list[int] = []
    at: list[int] = []
    back: list[int] = []
    for i, v in enumerate(values):
        k = (bisect.bisect_left if strictly else bisect.bisect_right)(tops, v)
        back.append(at[k - 1] if k else -1)
        if k == len(tops):
            tops.append(v)
            at.append(i)
        else:
            tops[k], at[k] = v, i
    out, i = [], at[-1] if at else -1
    while i >= 0:
        out.append(i)
        i = back[i]
    return out[::-1]


def patience(own: list[int], other: list[int]) -> list[tuple[int, int]]:
    """(i, j) of anchors: lines that occur once in both lists, in their longest common order."""
    times, there = Counter(own), Counter(other)
    at = {h: j for j, h in enumerate(other)}
    single = [(i, at[h]) for i, h in enumerate(own) if times[h] == 1 and there.get(h) == 1]
    return [single[k] for k in increasing([j for _, j in single])]


def longest_run(own: list[int], other: list[int]) -> tuple[int, int, int]:
    """(i, j, length) of the longest run of lines common to both lists, the first of equally long ones."""
    at = defaultdict(list)
    for j, h in enumerate(other):
        at[h].append(j)
    best, ends = (0, 0, 0), {}
    for i, h in enumerate(own):
        now = {}
        for j in at.get(h, ()):
            now[j] = k = ends.get(j - 1, 0) + 1
            if k > best[2]:
                best = (i - k + 1, j - k + 1, k)
        ends = now
    return best


def align(own: list[int], other: list[int]) -> list[tuple[int, int]]:
    """Patience alignment of two lists of line hashes: pairs (i, j), increasing on both sides."""
    out: list[tuple[int, int]] = []
    todo = [(0, len(own), 0, len(other))]
    while todo:
        a, b, c, d = todo.pop()
        # Most gaps between anchors share nothing.
        if a >= b or c >= d or set(own[a:b]).isdisjoint(other[c:d]):
            continue
        anchors = [(a + i, c + j) for i, j in patience(own[a:b], other[c:d])]
        if not anchors:
            i, j, k = longest_run(own[a:b], other[c:d])
            if k:
                out += [(a + i + x, c + j + x) for x in range(k)]
                todo += [(a, a + i, c, c + j), (a + i + k, b, c + j + k, d)]
            continue
        # Matches grow from the anchors; what lies between the grown blocks is aligned in turn.
        at, to = a, c
        for (i, j), (high, top) in zip(anchors, [*anchors[1:], (b, d)], strict=True):
            if i < at:  # already inside the block before
                continue
            x, y = i, j
            while x > at and y > to and own[x - 1] == other[y - 1]:
                x, y = x - 1, y - 1
            todo.append((at, x, to, y))
            while i + 1 < b and j + 1 < d and own[i + 1] == other[j + 1] and (i + 1 < high or (i + 1, j + 1) == (high, top)):
                i, j = i + 1, j + 1
                if (i, j) == (high, top):
                    break
            out += [(x + k, y + k) for k in range(i - x + 1)]
            at, to = i + 1, j + 1
            if (i, j) == (high, top):
                # The next anchor ends this block; it grows on from there.
                out.pop()
                at, to = i, j
        todo.append((at, b, to, d))
    return sorted(out)


def common_blocks(own: list[int], other: list[int], words: list[int]) -> list[list[tuple[int, int]]]:
    """Blocks of aligned lines that follow one another on both sides and have enough words; aligned again while there are any."""
    own, held, found = list(own), set(other), []
    while sum([n for h, n in zip(own, words, strict=True) if h in held]) >= BLOCK_WORDS:
        new, block = [], []
        for pair in [*align(own, other), None]:
            if block and (pair is None or pair != (block[-1][0] + 1, block[-1][1] + 1)):
                if sum(words[i] for i, _ in block) >= BLOCK_WORDS:
                    new.append(block)
                block = []
            block.append(pair)
        if not new:
            break
        found += new
        for block in new:
            for i, _ in block:
                own[i] = None  # matches nothing from now on
    return found


def shared_lines(own: list[int], wholes: list[int], words: list[int], partners: list[dict]) -> dict[int, bool]:
    """Positions of the lines that go, and whether the short lines after them agree as well: blocks shared with one partner each, rarest first."""
    gone: dict[int, bool] = {}
    left = list(own)
    for p in sorted(partners, key=lambda p: (p["holders"], p["first"], p["hs"])):
        for block in common_blocks(left, p["hs"], words):
            for i, j in block:
                gone[i], left[i] = wholes[i] == p["wholes"][j], None
    return gone


def _deletions(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    kinds = [pa.int64(), pa.int64(), pa.list_(pa.int32()), pa.list_(pa.bool_())]
    for batch in batches:
        rows = []
        for key, tid, hs, wholes, words, partners in zip(*(batch.column(i).to_pylist() for i in range(6)), strict=True):
            if gone := shared_lines(hs, wholes, words, partners):
                rows.append((key, tid, sorted(gone), [gone[p] for p in sorted(gone)]))
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=["doc_id", "tid", "drop", "agree"])


def deletions(docs: DataFrame) -> DataFrame:
    """One row for each later document that loses lines: doc_id, tid (of its text), drop (which of its hashed lines), agree (with the short lines after)."""
    spark = docs.sparkSession
    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.xxhash64("text").alias("tid"), "text").mapInArrow(tidy(_line_rows), LINES)
    with scratch(spark) as path:
        # Hashes hardly repeat, so a dictionary of them is built for nothing.
        rows.write.option("parquet.enable.dictionary", "false").parquet(f"{path}/lines")
        lines = spark.read.parquet(f"{path}/lines")
        each = lines.select("doc_id", "tid", F.explode(F.arrays_zip("own", "spans")).alias("l")).select("doc_id", "tid", F.col("l.own").alias("h"), F.col("l.spans").alias("span"))
        # The first holder of each line and how many hold it; combined before the shuffle, so a hot line is one row a task.
        first = each.groupBy("h").agg(F.min("doc_id").alias("first"), F.min_by("span", "doc_id").alias("span"), F.count(F.lit(1)).alias("holders")).where("holders > 1")
        later = each.select("h", "doc_id", "tid").join(first, "h").where(F.col("doc_id") > F.col("first"))
        place = lambda shift: F.shiftright("span", shift).bitwiseAND(0xFFFFFF)
        pairs = later.groupBy("doc_id", "tid", "first").agg(
            F.min("holders").alias("holders"), F.min(place(24)).alias("low"), F.max(place(0)).alias("high"), F.sum(F.shiftright("span", 48) + TAIL_WORDS).alias("words")
        )
        # Documents that share too few words with all their partners have no block; a line's short lines after it may differ.
        all_words = F.sum("words").over(Window.partitionBy("doc_id", "tid"))
        pairs = pairs.withColumn("_all", all_words).where(F.col("_all") >= BLOCK_WORDS).drop("_all", "words").join(lines.select("doc_id", "tid", "n").distinct(), ["doc_id", "tid"])
        pairs = checkpointed(pairs)
        # A block around a line of the pair is no longer than the later document, so that many lines of the partner on both sides are enough.
        start = F.greatest(F.lit(1), F.col("low") + 1 - F.col("n")).cast("int")
        length = (F.col("high") + 1 + F.col("n") - start + 1).cast("int")
        theirs = lines.select(F.col("doc_id").alias("first"), "tid", "hs", "wholes").join(pairs.select("first").distinct(), "first", "left_semi")
        theirs = theirs.dropDuplicates(["first", "tid"]).select("first", "hs", "wholes")
        sent = pairs.join(theirs, "first").select("doc_id", "tid", F.struct("first", "holders", F.slice("hs", start, length).alias("hs"), F.slice("wholes", start, length).alias("wholes")).alias("p"))
        # A document's partners: at most as many as it has lines.
        partners = sent.groupBy("doc_id", "tid").agg(F.collect_list("p").alias("partners"))
        mine = lines.select("doc_id", "tid", "hs", "wholes", "words")
        found = mine.join(partners, ["doc_id", "tid"]).mapInArrow(tidy(_deletions), "doc_id bigint, tid bigint, drop array<int>, agree array<boolean>")
        return checkpointed(found.dropDuplicates(["doc_id", "tid"]))


def _apply(text_at: int, fields: list[str]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, counts = [], []
            for text, drop, agree in zip(*(batch.column(i).to_pylist() for i in (text_at, len(fields), len(fields) + 1)), strict=True):
                if not drop:
                    texts.append(text)
                    counts.append(0)
                    continue
                spans, at, kept = ends(text), 0, []
                for p, whole in zip(drop, agree, strict=True):
                    if p < len(spans):
                        a, b, c = spans[p]
                        kept.append(text[at:a])
                        at = max(at, c if whole else b)
                texts.append("".join(kept) + text[at:])
                counts.append(len(drop))
            columns = [*batch.columns[: len(fields)]]
            columns[text_at] = pa.array(texts, pa.string())
            yield pa.RecordBatch.from_arrays([*columns, pa.array(counts, pa.int32())], names=[*fields, "n_dropped"])

    return run


def dedup_lines(docs: DataFrame) -> DataFrame:
    """``docs`` with the repeated passages taken out of ``text`` of later documents, and n_dropped, the number of lines taken.

    Only documents that may lose lines, by a bit filter on their ids, are joined with their deletions; the others stay where they are.
    """
    docs = docs.drop("n_dropped")
    drops = deletions(docs).select(F.col("doc_id").alias("_doc"), F.col("tid").alias("_tid"), F.col("drop").alias("_drop"), F.col("agree").alias("_agree"))
    bits = docs.sparkSession.sparkContext.broadcast(id_filter(drops.select("_doc")))

    @F.pandas_udf("boolean")
    def may_lose(ids: pd.Series) -> pd.Series:
        return pd.Series(bits.value[ids.to_numpy() & FILTER_MASK])

    marked = docs.withColumn("_may", may_lose(F.coalesce(docs["doc_id"].cast("bigint"), F.lit(0))))
    some = marked.where("_may").drop("_may")
    joined = some.join(drops, (some["doc_id"] == drops["_doc"]) & (F.xxhash64(some["text"]) == drops["_tid"]), "left").select(*[some[c] for c in docs.columns], "_drop", "_agree")
    schema = T.StructType([*docs.schema.fields, T.StructField("n_dropped", T.IntegerType())])
    changed = joined.mapInArrow(tidy(_apply(docs.columns.index("text"), docs.columns)), schema)
    return marked.where("not _may").drop("_may").withColumn("n_dropped", F.lit(0)).union(changed)
