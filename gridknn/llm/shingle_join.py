"""Jaccard self-join on word shingles with the global n-gram order cut vertically, and its connected components.

The global order puts n-grams that are rare in the corpus first (counts over all documents, kept in ``1 << SKETCH_BITS`` hashed
cells, so that the table that is broadcast has a fixed size), then goes by hash.  Any order is right; a rare-first order is fast.
Pivots cut the order into ``FRAGMENTS`` fragments: the head, which holds ``HEAD`` of all n-grams counted, and equal shares of the rest.
Every overlap is counted vertically: the fragments of a set travel apart, each fragment of a pair is counted alone, and the partial
counts are summed per pair.

1. One pass over the texts gives each document's set size and set hash, and the counts for the order.  Documents with equal
   sets become one class; only classes go on.
2. Two sets of similarity t or more share an n-gram among the first (1 - t) share of each (the prefix), and k n-grams where the
   prefixes are longer by k - 1; k grows with the set.  Prefix n-grams are shuffled by n-gram and sorted by set size; n-grams of one class
   only fall away, and so do classes that are left with fewer than k.  N-grams that the counts show to be hot are salted by class for
   everything that needs order within a list.
3. Every class goes to the longest list it stands in, its home.  Stretches of ``HOME_ROWS`` classes of a home meet: their fragments
   arrive one after the other, the partial overlaps of a fragment are counted for all open pairs at once, as a product of incidence matrices, and added
   up; pairs that could not reach their least overlap even if all fragments to come agreed are closed.  A spanning
   forest of the links leaves the task, never a row a pair.
4. Stretches of one home that follow one another meet likewise, which joins the stretches of a large group of near copies.
5. Pairs that share a list, lie in different components and have not met (other homes, other stretches): one of the two visits the
   other's stretch, in blocks, as hosts and visitors meet.  No link is lost, and no pair is named before it is counted.

Hashes of n-grams and sets have 64 bits; sets are told apart by hash and size.

Edge cases: null, empty and blank texts have no n-gram and link with nothing; fewer words than ``size`` make one n-gram; repeated
rows and copies fall in one class; a null key forms rows of its own class as any other text does.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from gridknn.llm.common import FILTER_MASK, checkpointed, id_filter, release, scratch, tidy
from gridknn.llm.graph import connected_components
from gridknn.llm.shingles import shingle_sets

SIZE, PERCENT = 5, 75
#: The prefix is longer by one n-gram for so many of the set, and so many more n-grams of it must be shared.
SHARED_STEP = 100
SKETCH_BITS = 20
FRAGMENTS, HEAD = 7, 0.25
#: Classes and n-grams of a list that one task links in memory; longer lists go in stretches.
HOME_ROWS, HOME_GRAMS = 1024, 4_000_000
#: An n-gram whose cell counts this many more than four mean cells is salted, by so many rows a salt.
HOT_ROWS = 4096
#: Counting of partial sums: columns of a block of the incidence matrix of a stretch.
COLUMNS = 2048


class Order(NamedTuple):
    """The global order of n-grams by cell: rank (rare first), fragment, and salts of hot cells."""

    rank: np.ndarray
    fragment: np.ndarray
    salts: np.ndarray

    def cells(self, h: np.ndarray) -> np.ndarray:
        return (h >> np.uint64(64 - SKETCH_BITS)).view(np.int64)

    def prefix(self, h: np.ndarray) -> np.ndarray:
        """The first n-grams of a set, given by sorted hashes, in the global order."""
        return h[np.argsort(self.rank[self.cells(h)], kind="stable")][: prefix_length(len(h))]

    def cut(self, h: np.ndarray) -> list[np.ndarray]:
        """The set's fragments, each sorted by hash."""
        f = self.fragment[self.cells(h)]
        return np.split(h[np.argsort(f, kind="stable")], np.cumsum(np.bincount(f, minlength=FRAGMENTS))[:-1])


def _set_hash(h: np.ndarray) -> int:
    return int(np.frombuffer(xxhash.xxh3_64_digest(h.tobytes()), dtype=np.int64)[0])


def need(n: int) -> int:
    """Least overlap that a set of n n-grams needs with any partner."""
    return -(-PERCENT * n // 100)


def prefix_length(n: int) -> int:
    return min(n, n - need(n) + 1 + n // SHARED_STEP)


def least_shared(n: Column) -> Column:
    """N-grams that a set of n n-grams shares at least, prefix with prefix, with any similar set: such a set may be smaller, with a shorter prefix."""
    return 1 + F.floor(F.ceil(n * PERCENT / 100) / SHARED_STEP)


def _batch(schema: str, *columns) -> pa.RecordBatch:
    kinds = {"bigint": pa.int64(), "int": pa.int32(), "binary": pa.binary()}
    fields = [(n, kinds[k]) for n, k in (c.split(" ") for c in schema.split(", "))]
    return pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, k) for c, (_, k) in zip(columns, fields, strict=True)], names=[n for n, _ in fields])


SURVEY = "doc_id bigint, tid bigint, key bigint, n int, sid bigint, counts binary"


def _survey(docs: DataFrame, size: int) -> DataFrame:
    """Rows (doc_id, key, n, sid) of every document, and one row a task with its compressed cell counts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(1 << SKETCH_BITS, np.uint32)
        for batch in batches:
            for first, sets in shingle_sets(batch.column(3), size):
                for h in sets:
                    np.add.at(counts, (h >> np.uint64(64 - SKETCH_BITS)).view(np.int64), 1)
                ids = [batch.column(i).slice(first, len(sets)) for i in range(3)]
                yield _batch(SURVEY, *ids, [len(h) for h in sets], [_set_hash(h) if len(h) else None for h in sets], pa.nulls(len(sets), pa.binary()))
        yield _batch(SURVEY, [None], [None], [None], [-1], [None], [zlib.compress(counts.tobytes(), 1)])

    return docs.select("doc_id", "tid", "key", "text").mapInArrow(tidy(run), SURVEY)


def _order(survey: DataFrame) -> Order:
    """Ranks, pivots and salts from the counts, which are added up in tasks of ever fewer partitions, at last here."""

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(1 << SKETCH_BITS, np.uint64)
        for batch in batches:
            for raw in batch.column(0):
                total += _counts(raw.as_py())
        yield _batch("counts binary", [zlib.compress(total.tobytes(), 1)])

    parts = survey.where("n < 0").select("counts")
    while (tasks := parts.rdd.getNumPartitions()) > 16:
        parts = parts.coalesce(max(16, tasks // 64)).mapInArrow(add, "counts binary")
        parts = checkpointed(parts) if tasks > 1024 else parts
    total = np.zeros(1 << SKETCH_BITS, np.uint64)
    for r in parts.toLocalIterator():
        total += _counts(bytes(r.counts))
    rank = np.minimum(255, 8 * np.log2(total.astype(np.float64) + 1)).astype(np.uint8)
    by_order = np.argsort(rank, kind="stable")
    before = np.cumsum(total[by_order]) - total[by_order]
    share = before / max(1, int(total.sum()))
    fragment = np.zeros(1 << SKETCH_BITS, np.uint8)
    fragment[by_order] = np.where(share < HEAD, 0, 1 + (share - HEAD) / (1 - HEAD) * (FRAGMENTS - 1)).astype(np.uint8).clip(0, FRAGMENTS - 1)
    hot = HOT_ROWS + 4 * float(total.mean())
    return Order(rank, fragment, np.ceil(np.maximum(1, total / hot)).astype(np.int64))


def _counts(raw: bytes) -> np.ndarray:
    """A task's counts have 32 bits, sums of them 64."""
    raw = zlib.decompress(raw)
    return np.frombuffer(raw, np.uint32 if len(raw) == 4 << SKETCH_BITS else np.uint64)


#: A posting's place: set size in the upper half, place of the n-gram in the set's order in the lower.
POSTINGS = "h bigint, salt int, sid bigint, place bigint"


def _postings(docs: DataFrame, order: Order, size: int) -> DataFrame:
    """Prefix n-grams, with a salt where they are hot.  Copies that follow one another in a task are sent once."""
    shared = docs.sparkSession.sparkContext.broadcast(order)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        order, seen = shared.value, set()
        for batch in batches:
            for _, sets in shingle_sets(batch.column(0), size):
                if len(seen) > 100_000:
                    seen.clear()
                found: list[tuple] = []
                for h in sets:
                    if len(h) and (sid := _set_hash(h)) not in seen:
                        seen.add(sid)
                        found.append((order.prefix(h), sid, len(h)))
                if found:
                    h, sizes = np.concatenate([f for f, _, _ in found]), [len(f) for f, _, _ in found]
                    sid = np.repeat(np.array([s for _, s, _ in found], np.int64), sizes)
                    salt = ((sid >> 7) % order.salts[order.cells(h)]).astype(np.int32)
                    yield _batch(POSTINGS, h.view(np.int64), salt, sid, (np.repeat(np.array([n for _, _, n in found], np.int64), sizes) << 32) + np.concatenate([np.arange(n) for n in sizes]))

    return docs.select("text").mapInArrow(tidy(run), POSTINGS)


def _lists(docs: DataFrame, order: Order, size: int) -> DataFrame:
    """Postings of n-grams that several classes share.  A salt of a hot n-gram may hold one class; it stays, since the n-gram's other salts may hold more."""
    within = Window.partitionBy("h", "salt").orderBy("place", "sid")
    postings = _postings(docs, order, size).withColumn("_before", F.lag("sid").over(within)).withColumn("_after", F.lead("sid").over(within))
    hot = docs.sparkSession.sparkContext.broadcast(order.salts > 1)

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            h, sid = (batch.column(c).to_numpy().view(np.uint64) for c in ("h", "sid"))
            other = lambda c: batch.column(c).is_valid().to_numpy(zero_copy_only=False) & (batch.column(c).fill_null(0).to_numpy().view(np.uint64) != sid)  # noqa: E731, B023
            wanted = other("_before") | other("_after") | hot.value[(h >> np.uint64(64 - SKETCH_BITS)).view(np.int64)]
            yield pa.RecordBatch.from_arrays([batch.column(i).filter(pa.array(wanted)) for i in range(4)], names=batch.schema.names[:4])

    if not (order.salts > 1).any():
        return postings.where((F.col("_before") != F.col("sid")) | (F.col("_after") != F.col("sid"))).drop("_before", "_after")
    return postings.mapInArrow(tidy(keep), POSTINGS)


def _fragments(docs: DataFrame, order: Order, wanted: DataFrame, tags: str, size: int, frags: range) -> DataFrame:
    """(sid, n, frag, part, tags): some fragments of the wanted classes' sets, cut by the pivots; empty fragments are left out but for the head.

    ``wanted`` has rows (key, sid, tags), ``key`` being that of one of the class's documents.  A bit filter keeps the texts of most other
    documents from moving; only texts move here, which compress, and sets leave the task in fragments.
    """
    wanted = checkpointed(wanted)
    passes = docs.sparkSession.sparkContext.broadcast(id_filter(wanted.select("key")))
    shared = docs.sparkSession.sparkContext.broadcast(order)
    names = [t.split(" ")[0] for t in tags.split(", ")]
    schema = f"sid bigint, n int, frag int, part binary, {tags}"

    def let_pass(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(passes.value[batch.column(0).to_numpy() & FILTER_MASK]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        order = shared.value
        for batch in batches:
            sids = batch.column(1).to_pylist()
            for first, sets in shingle_sets(batch.column(0), size):
                rows = [
                    (sids[i], len(h), f, part.tobytes(), i)
                    for i, h in enumerate(sets, first) if len(h) and _set_hash(h) == sids[i] for f, part in enumerate(order.cut(h)) if f in frags and (len(part) or f == 0)
                ]
                if rows:
                    *columns, at = zip(*rows, strict=True)
                    yield _batch(schema, *columns, *(batch.column(n).take(pa.array(at)) for n in names))

    texts = docs.select("key", "text").mapInArrow(tidy(let_pass), "key bigint, text string")
    return texts.join(wanted, "key").select("text", "sid", *names).mapInArrow(tidy(run), schema)


GROUP = ["g", "stretch", "block"]
TAGS = "g bigint, stretch bigint, block int, visits int"
SMALL = 6


def partial_overlaps(own: list[np.ndarray], other: list[np.ndarray] | None, open_: np.ndarray) -> np.ndarray:
    """Overlap in one fragment of each open pair of two lists of sets, or of one list with itself."""
    sets = own if other is None else own + other
    m, shift = len(own), 0 if other is None else len(own)
    both = np.zeros(open_.shape, np.float64)
    if open_.sum() <= SMALL:
        for i, j in zip(*np.nonzero(open_), strict=True):
            both[i, j] = len(np.intersect1d(sets[i], sets[j + shift], assume_unique=True))
        return both
    # Only sets that are in an open pair, and n-grams that two of them hold.
    use = open_.any(1) | (open_.any(0) if other is None else False)
    use = use if other is None else np.concatenate([use, open_.any(0)])
    row = np.repeat(np.flatnonzero(use), [len(sets[i]) for i in np.flatnonzero(use)])
    if not len(row):
        return both
    _, column, times = np.unique(np.concatenate([sets[i] for i in np.flatnonzero(use)]), return_inverse=True, return_counts=True)
    keep, place = (times > 1)[column], np.cumsum(times > 1) - 1
    row, column = row[keep], place[column[keep]]
    by_column = np.argsort(column, kind="stable")
    row, column = row[by_column], column[by_column]
    for low in range(0, int((times > 1).sum()), COLUMNS):
        a, b = np.searchsorted(column, (low, low + COLUMNS))
        block = np.zeros((len(sets), COLUMNS), np.float32)
        block[row[a:b], column[a:b] - low] = 1
        both += block[:m] @ block[shift:].T
    return both


def spanning(linked: np.ndarray, one_list: bool) -> list[tuple[int, int]]:
    """Pairs (i, j) of a spanning forest of the graph that a matrix of links gives."""
    out, seen_i, seen_j = [], np.zeros(linked.shape[0], bool), np.zeros(linked.shape[1], bool)
    if one_list:
        linked, seen_j = linked | linked.T, seen_i
    for first in np.flatnonzero(linked.any(1)):
        if seen_i[first]:
            continue
        seen_i[first] = True
        todo = [(int(first), True)]
        while todo:
            at, is_row = todo.pop()
            new = np.flatnonzero((linked[at] & ~seen_j) if is_row else (linked[:, at] & ~seen_i))
            (seen_j if is_row else seen_i)[new] = True
            out += [(at, int(x)) if is_row else (int(x), at) for x in new]
            todo += [(int(x), one_list or not is_row) for x in new]
    return out


class _Meeting:
    """A stretch's classes, or hosts and visitors: partial overlaps are added up fragment by fragment until no pair can still reach its least overlap."""

    def __init__(self):
        self.sids: tuple[list, list] = ([], [])
        self.n: tuple[list, list] = ([], [])
        self.at: dict = {}
        self.frag, self.parts, self.sum = 0, {}, None

    def add(self, visits: int, sid: int, n: int, frag: int, part: bytes) -> None:
        if frag != self.frag:
            self.count()
            self.frag = frag
        if self.sum is not None and not self.open.any():
            return
        if frag == 0:
            if (visits, sid) in self.at:
                return
            self.at[visits, sid] = len(self.sids[visits])
            self.sids[visits].append(sid)
            self.n[visits].append(n)
        if (visits, sid) in self.at:
            self.parts[visits, self.at[visits, sid]] = np.frombuffer(part, np.uint64)

    def count(self) -> None:
        """Add the fragment that is complete."""
        alone, none = not self.sids[1], np.zeros(0, np.uint64)
        if self.sum is None:
            na, nb = np.array(self.n[0], float), np.array(self.n[0] if alone else self.n[1], float)
            self.least = np.ceil(PERCENT * (na[:, None] + nb[None]) / (100 + PERCENT))
            self.sum, self.left = np.zeros(self.least.shape), (na, nb)
            self.open = 100 * np.minimum(na[:, None], nb[None]) >= PERCENT * np.maximum(na[:, None], nb[None])
            if alone:
                self.open &= np.triu(np.ones(self.open.shape, bool), 1)
        if self.open.any():
            own, other = ([self.parts.get((v, i), none) for i in range(len(self.sids[v]))] for v in (0, 1))
            self.sum += partial_overlaps(own, None if alone else other, self.open)
            self.left = tuple(x - np.array([len(p) for p in s], float) for x, s in zip(self.left, (own, own if alone else other), strict=True))
            self.open &= self.sum + np.minimum(self.left[0][:, None], self.left[1][None]) >= self.least
        self.parts = {}

    def members(self) -> list[tuple[int, int]]:
        """(visits, sid) of the sets in open pairs."""
        self.count()
        if not self.sids[1]:
            return [(0, self.sids[0][i]) for i in np.flatnonzero(self.open.any(0) | self.open.any(1))]
        return [(v, self.sids[v][i]) for v in (0, 1) for i in np.flatnonzero(self.open.any(1 - v))]

    def links(self) -> list[tuple[int, int]]:
        self.count()
        other = self.sids[1] or self.sids[0]
        return [(self.sids[0][i], other[j]) for i, j in spanning(self.open, not self.sids[1])]


def _groups(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[tuple, _Meeting]]:
    """Each group's key and meeting, when all its rows have come; rows of one group come together, in the order of the fragments."""
    key, meeting = None, _Meeting()
    for batch in batches:
        for *at, visits, sid, n, frag, part in zip(*(batch.column(c).to_pylist() for c in (*GROUP, "visits", "sid", "n", "frag", "part")), strict=True):
            if at != key:
                if key is not None:
                    yield key, meeting
                key, meeting = at, _Meeting()
            meeting.add(visits, sid, n, frag, part)
    if key is not None:
        yield key, meeting


OPEN = "sid bigint, g bigint, stretch bigint, block int, visits int"


def _open_members(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The members of each group that are in a pair which the heads leave open."""
    for key, meeting in _groups(batches):
        if members := meeting.members():
            visits, sids = zip(*members, strict=True)
            yield _batch(OPEN, sids, *([k] * len(sids) for k in key), visits)


def _link_groups(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for _, meeting in _groups(batches):
        if links := meeting.links():
            yield _batch("a bigint, b bigint", *zip(*links, strict=True))


def _met(docs: DataFrame, order: Order, by_class: DataFrame, groups: DataFrame, size: int) -> DataFrame:
    """Links (a, b) within groups of classes (sid, g, stretch, block, visits): of hosts (visits = 0) with visitors, or among hosts where none visit.

    The heads are sent first; only classes in pairs that the heads leave open are sent whole.
    """
    parts = max(1, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))

    def gathered(members: DataFrame, frags: range) -> DataFrame:
        wanted = members.join(by_class.select("sid", "key"), "sid").select("key", "sid", *GROUP, "visits")
        return _fragments(docs, order, wanted, TAGS, size, frags).repartition(parts, *GROUP).sortWithinPartitions(*GROUP, "frag", "visits", "n", "sid")

    open_ = checkpointed(gathered(groups, range(1)).mapInArrow(tidy(_open_members), OPEN))
    release(docs.sparkSession)
    return gathered(open_, range(FRAGMENTS)).mapInArrow(tidy(_link_groups), "a bigint, b bigint")


def _stretches(rows: DataFrame, *by: str) -> Column:
    """Number of the stretch of at most HOME_ROWS classes and some HOME_GRAMS n-grams in which a class stands, in size order."""
    within = Window.partitionBy(*by).orderBy("n", "sid")
    grams = F.sum(F.col("n").cast("bigint")).over(within.rowsBetween(Window.unboundedPreceding, 0))
    return F.floor((F.row_number().over(within) - 1) / HOME_ROWS) + F.floor(grams / HOME_GRAMS)


def _homes(lists: DataFrame) -> DataFrame:
    """(sid, n, g, stretch, length): each class's longest list, its stretch there and the list's length, of classes that share enough."""
    length = F.count(F.lit(1)).over(Window.partitionBy("h", "salt"))
    best = F.max_by(F.struct("h", "salt", "place", "length"), F.struct("length", "h")).alias("home")
    homes = lists.withColumn("length", length).groupBy("sid").agg(best, F.count(F.lit(1)).alias("shared"))
    homes = homes.select("sid", "shared", "home.length", F.col("home.h").alias("g"), "home.salt", F.shiftright("home.place", 32).cast("int").alias("n")).where(F.col("shared") >= least_shared(F.col("n")))
    return homes.withColumn("stretch", F.shiftleft(F.col("salt").cast("bigint"), 32) + _stretches(homes, "g", "salt")).select("sid", "n", "g", "stretch", "length")


def _visiting(visits: DataFrame, hosts: DataFrame) -> DataFrame:
    """Groups for visits (sid, n, g, stretch) to hosts (sid, g, stretch): visitors in blocks, the hosts with each block."""
    visits = visits.withColumn("block", _stretches(visits, "g", "stretch").cast("int"))
    blocks = visits.select(*GROUP).distinct()
    return visits.select("sid", *GROUP, F.lit(1).alias("visits")).unionByName(hosts.join(blocks, ["g", "stretch"]).select("sid", *GROUP, F.lit(0).alias("visits")))


def _next_stretches(homes: DataFrame) -> DataFrame:
    """Every stretch of a list visits the one after it, so that stretches of near copies hang together."""
    places = homes.select("g", "stretch").distinct()
    after = places.withColumn("to", F.lead("stretch").over(Window.partitionBy("g").orderBy("stretch"))).where("to is not null")
    visits = homes.join(after, ["g", "stretch"]).select("sid", "n", "g", F.col("to").alias("stretch"))
    return _visiting(visits, homes.join(after.select("g", F.col("to").alias("stretch")), ["g", "stretch"]).select("sid", "g", "stretch"))


def _remaining(lists: DataFrame, homes: DataFrame, component: DataFrame) -> DataFrame:
    """Groups for all pairs that share a list, lie in different components and have not met.

    Within a list of homes, classes outside its largest component visit the other stretches.  In other lists, classes visit the
    stretches of those that stand there.  So no pair of a list is named alone.
    """
    tagged = checkpointed(homes.join(component.withColumnRenamed("node", "sid"), "sid", "left").withColumn("c", F.coalesce("component", "sid")).drop("component"))
    span = [F.min("n").alias("low"), F.max("n").alias("high"), F.min("c").alias("c_low"), F.max("c").alias("c_high")]
    useful = (F.col("n") * 100 >= PERCENT * F.col("low")) & (F.col("high") * 100 >= PERCENT * F.col("n")) & ((F.col("c_low") != F.col("c")) | (F.col("c_high") != F.col("c")))

    # Stretches of one home list.
    places = tagged.groupBy("g", "stretch").agg(*span)
    several = places.groupBy("g").agg(F.count(F.lit(1)).alias("k"), F.min("c_low").alias("lo"), F.max("c_high").alias("hi")).where("k > 1 and lo <> hi").select("g")
    largest = tagged.join(several, "g").groupBy("g", "c").count().groupBy("g").agg(F.max_by("c", F.struct("count", "c")).alias("most"))
    strays = tagged.join(largest, "g").where("c <> most").select("sid", "n", "c", "g", F.col("stretch").alias("own"))
    inner = strays.join(places.join(several, "g"), "g").where((F.col("own") != F.col("stretch")) & useful).select("sid", "n", "g", "stretch")
    inner_hosts = tagged.join(inner.select("g", "stretch").distinct(), ["g", "stretch"]).select("sid", "g", "stretch")

    # Lists that classes of several homes share; who has the shorter home visits.  ``after``: the n-gram itself and what follows it in
    # the set's order; a similar pair shares no more than that from here on, and fewer than k n-grams came before.
    rows = lists.select("h", "sid", F.col("place").bitwiseAND(0xFFFFFFFF).alias("pos")).join(tagged, "sid").withColumn("after", F.col("n") - F.col("pos") + F.floor(F.col("n") / SHARED_STEP)).drop("pos")
    mixed = rows.groupBy("h").agg(F.min("g").alias("g_lo"), F.max("g").alias("g_hi"), F.min("c").alias("c_lo"), F.max("c").alias("c_hi")).where("g_lo <> g_hi and c_lo <> c_hi").select("h")
    rows = checkpointed(rows.join(mixed, "h", "left_semi").distinct())
    there = rows.groupBy("h", "g", "stretch").agg(*span, F.max("after").alias("reach"), F.struct(F.first("length"), "g").alias("to"))
    guests = rows.select("h", "sid", "n", "c", "after", F.struct("length", "g").alias("own"))
    least = F.ceil(F.lit(PERCENT) * (F.col("n") + F.greatest(F.col("low"), F.ceil(F.col("n") * PERCENT / 100))) / F.lit(100 + PERCENT))
    calls = guests.join(there, "h").where((F.col("own") < F.col("to")) & useful & (F.least("after", "reach") >= least)).select("h", "sid", "n", "g", "stretch")
    calls = checkpointed(calls.withColumn("_shared", F.count(F.lit(1)).over(Window.partitionBy("sid", "g", "stretch"))).where(F.col("_shared") >= least_shared(F.col("n"))).drop("_shared"))
    called = calls.groupBy("h", "g", "stretch").agg(F.min("n").alias("low"))
    hosts = rows.join(called, ["h", "g", "stretch"]).where(F.col("after") >= least).groupBy("sid", "n", "g", "stretch").agg(F.count(F.lit(1)).alias("shared"))
    outer_hosts = hosts.where(F.col("shared") >= least_shared(F.col("n"))).select("sid", "g", "stretch")
    visits = calls.select("sid", "n", "g", "stretch").union(inner).distinct()
    return _visiting(visits, outer_hosts.union(inner_hosts).distinct())


def near_duplicates(docs: DataFrame, size: int = SIZE) -> DataFrame:
    """Per document: doc_id, n_shingles, component_id (the smallest doc_id reachable by links, itself included).

    Also tid, the xxhash64 of the text, and component, which tells components apart even where all their keys are null (null without words).
    """
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text")
    docs = docs.withColumn("tid", F.xxhash64("text")).withColumn("key", F.coalesce("doc_id", "tid"))
    survey = checkpointed(_survey(docs, size))
    members = survey.where("n >= 0").select("doc_id", "tid", "n", "sid", "key")
    by_class = members.where("sid is not null").groupBy("sid").agg(F.min("doc_id").alias("first"), F.min("key").alias("key"))
    order = _order(survey)

    with scratch(spark) as path:
        _lists(docs, order, size).write.parquet(f"{path}/lists")
        lists = spark.read.parquet(f"{path}/lists")
        release(spark)
        homes = checkpointed(_homes(lists))
        several = F.count(F.lit(1)).over(Window.partitionBy("g", "stretch"))
        groups = homes.withColumn("_all", several).where("_all > 1").select("sid", "g", "stretch", F.lit(0).alias("block"), F.lit(0).alias("visits"))
        links = checkpointed(_met(docs, order, by_class, groups, size))
        component = checkpointed(connected_components(links))
        release(spark)
        for rest in (lambda: _next_stretches(homes), lambda: _remaining(lists, homes, component)):
            groups = checkpointed(rest())
            if not groups.isEmpty():
                links = links.unionByName(checkpointed(_met(docs, order, by_class, groups, size)))
                component = checkpointed(connected_components(links))
                release(spark)
    joined = by_class.join(component.withColumnRenamed("node", "sid"), "sid", "left").withColumn("component", F.coalesce("component", "sid"))
    smallest = joined.groupBy("component").agg(F.min("first").alias("component_id"))
    classes = joined.join(smallest, "component").select("sid", "component", "component_id")
    # A hot class is a hot key on the documents' side only; the class side has one row a key.
    return members.join(classes, "sid", "left").select("doc_id", F.col("n").cast("bigint").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"), "tid", "component")
