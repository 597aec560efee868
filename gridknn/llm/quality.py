"""Quality classifier without labels: heuristic labellers, a weak-label model, and a hashed linear scorer.

1. Eight overlapping labellers each vote good (1), bad (-1) or abstain (0) on every document: length, stop words, sentence
   ends, symbols, repeated words, capitals, repeated lines, digits.
2. Expectation-maximisation over the vote patterns of all documents (at most 3**8 patterns are gathered, whatever the corpus)
   estimates the share of good documents and each labeller's votes on good and on bad ones.
3. The posteriors of at most ``MAX_ROWS`` documents (lowest hash of their key) train a logistic model over hashed features
   (words, word shapes, binned statistics), which scores every document.

Edge cases: null and empty texts are scored like any other (they have no word; the length labeller votes bad); a corpus in
which all documents vote alike gets that vote's posterior; repeated rows get equal scores; other columns are carried through.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridknn.llm.common import tidy
from gridknn.llm.html_extract import STOP_WORDS

BUCKETS = 1 << 16
MAX_ROWS = 8192
CACHE_ENTRIES = 200_000
LABELLERS = ("length", "stop_words", "sentence_ends", "symbols", "repeated_words", "capitals", "repeated_lines", "digits")
#: For each statistic: at or beyond which value a labeller votes bad, and good; bad first.
RULES = (
    ("words", 25, 60), ("stop_share", 0.05, 0.12), ("ends_per_word", 0.004, 0.02), ("symbol_share", 0.06, 0.02),
    ("distinct_share", 0.25, 0.4), ("capital_share", 0.3, 0.1), ("copied_lines", 0.3, 0.05), ("digit_share", 0.1, 0.03),
)
_CLASS = np.zeros(256, np.uint8)  # 0 symbol, 1 small letter (and all beyond ASCII), 2 capital, 3 digit, 4 white space, 5 sentence end, 6 other common punctuation
_CLASS[128:] = 1
_CLASS[97:123], _CLASS[65:91], _CLASS[48:58] = 1, 2, 3
for _chars, _c in ((" \t\n\r\x0b\x0c", 4), (".!?", 5), (",;:'\"()-", 6)):
    for _x in _chars:
        _CLASS[ord(_x)] = _c


def statistics(text: str) -> tuple[float, ...]:
    words = text.lower().split()
    n = len(words)
    kinds = np.bincount(_CLASS[np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)], minlength=7).tolist()
    visible = max(1, sum(kinds) - kinds[4])
    lines = [x for x in text.split("\n") if x.strip()]
    copied = 1 - len({*lines}) / len(lines) if lines else 0.0
    # The share of distinct words falls with length by itself; the square root of the count takes that out.
    distinct = len({*words}) / max(1.0, min(n, 10 * n**0.5)) if n else 0.0
    stop = sum(map(STOP_WORDS.__contains__, words))
    return n, stop / max(1, n), kinds[5] / max(1, n), kinds[0] / visible, distinct, kinds[2] / max(1, kinds[1] + kinds[2]), copied, kinds[3] / visible


def votes(stats: tuple[float, ...]) -> tuple[int, ...]:
    out = []
    for value, (_, bad, good) in zip(stats, RULES, strict=True):
        s = 1 if good > bad else -1
        out.append(1 if s * value >= s * good else -1 if s * value <= s * bad else 0)
    return tuple(out)


@dataclass
class WeakLabels:
    """The share of good documents, and P(vote | class) for each labeller: table[labeller][class][vote + 1]."""

    good: float
    table: np.ndarray

    def posterior(self, patterns: np.ndarray) -> np.ndarray:
        logs = np.tile(np.log([1 - self.good, self.good]), (len(patterns), 1))
        for j in range(patterns.shape[1]):
            logs += np.log(self.table[j][:, patterns[:, j] + 1]).T
        return 1 / (1 + np.exp(np.clip(logs[:, 0] - logs[:, 1], -500, 500)))


def fit_votes(patterns: np.ndarray, counts: np.ndarray, rounds: int = 200) -> WeakLabels:
    """EM from the number of bad votes (a labeller abstains or votes good on most junk of other kinds); a Dirichlet prior of one count a vote that leans to the labeller's own meaning keeps the classes from swapping."""
    weight = counts / max(1, counts.sum())
    p = np.choose(np.minimum((patterns < 0).sum(1), 2), [0.95, 0.3, 0.05])
    lean = np.array([[2.0, 1.0, 0.5], [0.5, 1.0, 2.0]]) / max(1, counts.sum()) * max(1.0, counts.sum() * 1e-3)
    model = WeakLabels(0.5, np.full((patterns.shape[1], 2, 3), 1 / 3))
    for _ in range(rounds):
        good = float(np.clip((weight * p).sum(), 1e-4, 1 - 1e-4))
        table = np.stack([np.stack([np.bincount(patterns[:, j] + 1, weights=weight * q, minlength=3) for q in (1 - p, p)]) + lean for j in range(patterns.shape[1])])
        model = WeakLabels(good, table / table.sum(2, keepdims=True))
        new = model.posterior(patterns)
        if np.abs(new - p).max(initial=0) < 1e-9:
            break
        p = new
    return model


class Features:
    """Hashed features of a text: the cells of its distinct words, of their shapes, and of its binned statistics."""

    def __init__(self):
        self.cells: dict[str, tuple[int, int]] = {}

    def __call__(self, text: str, stats: tuple[float, ...]) -> np.ndarray:
        cells = self.cells
        if len(cells) > CACHE_ENTRIES:
            cells.clear()
        words = {*text.split()}
        for w in words:
            if w in cells:
                continue
            shape = "".join("a" if c.islower() else "A" if c.isupper() else "0" if c.isdigit() else c for c in w[:24])
            shape = "".join(c for i, c in enumerate(shape) if i == 0 or shape[i - 1] != c)
            cells[w] = (zlib.crc32(("w" + w.lower()).encode("utf-8", "surrogatepass")) % BUCKETS, zlib.crc32(("s" + shape).encode("utf-8", "surrogatepass")) % BUCKETS)
        found = {c for w in words for c in cells[w]}
        found |= {zlib.crc32(f"b{i}:{int(np.log2(x * 1000 + 1) * 2)}".encode()) % BUCKETS for i, x in enumerate(stats)}
        return np.fromiter(found, np.int64, len(found))


@dataclass
class QualityModel:
    labels: WeakLabels
    weights: np.ndarray = field(default_factory=lambda: np.zeros(BUCKETS))
    bias: float = 0.0

    def score(self, cells: np.ndarray) -> float:
        z = self.bias + self.weights[cells].sum() / max(1.0, len(cells) ** 0.5)
        return float(1 / (1 + np.exp(-np.clip(z, -40, 40))))


def _train(rows: list[tuple[np.ndarray, float]], model: QualityModel, epochs: int = 12, rate: float = 0.5) -> None:
    """Logistic regression on soft labels by adaptive gradient steps, one row at a time in a fixed order."""
    squares, bias_square = np.full(BUCKETS, 1e-2), 1e-2
    for _ in range(epochs):
        for cells, y in rows:
            scale = 1 / max(1.0, len(cells) ** 0.5)
            g = model.score(cells) - y
            step = g * scale + 1e-5 * model.weights[cells]
            squares[cells] += step * step
            model.weights[cells] -= rate * step / np.sqrt(squares[cells])
            bias_square += g * g
            model.bias -= rate * g / bias_square**0.5


def fit(docs: DataFrame, max_rows: int = MAX_ROWS) -> QualityModel:
    def survey(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()
        for batch in batches:
            seen.update(votes(statistics(x or "")) for x in batch.column(0).to_pylist())
        yield pa.RecordBatch.from_pydict({"votes": [list(k) for k in seen], "n": [*seen.values()]}, schema=pa.schema([("votes", pa.list_(pa.int32())), ("n", pa.int64())]))

    patterns = docs.select("text").mapInArrow(tidy(survey), "votes array<int>, n bigint").groupBy("votes").agg(F.sum("n").alias("n")).collect()
    if not patterns:
        return QualityModel(WeakLabels(0.5, np.full((len(LABELLERS), 2, 3), 1 / 3)))
    patterns.sort(key=lambda r: r.votes)
    model = QualityModel(fit_votes(np.array([r.votes for r in patterns]), np.array([r.n for r in patterns], dtype=float)))
    # At most max_rows keys are broadcast, and so many rows of cells gathered: one text a key, however often it is repeated.
    chosen = docs.where(F.col("doc_id").isNotNull()).select("doc_id").distinct().orderBy(F.xxhash64("doc_id")).limit(max_rows)
    sample = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").groupBy("doc_id").agg(F.min("text").alias("text"))

    def featurise(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cells = Features()
        for batch in batches:
            stats = [statistics(x or "") for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([
                batch.column(0), pa.array([list(votes(s)) for s in stats], pa.list_(pa.int32())),
                pa.array([cells(x or "", s).astype(np.int32) for x, s in zip(batch.column(1).to_pylist(), stats, strict=True)], pa.list_(pa.int32())),
            ], names=["doc_id", "votes", "cells"])

    rows = sample.mapInArrow(tidy(featurise), "doc_id bigint, votes array<int>, cells array<int>").collect()
    rows.sort(key=lambda r: (zlib.crc32(str(r.doc_id).encode()), r.doc_id, sorted(r.cells)))
    if rows:
        y = model.labels.posterior(np.array([r.votes for r in rows]))
        _train([(np.array(r.cells, np.int64), float(p)) for r, p in zip(rows, y, strict=True)], model)
    return model


def score(df: DataFrame, model: QualityModel, text: str = "text") -> DataFrame:
    """Add quality (the linear score, 0 to 1), weak_label (the posterior of the votes) and votes."""
    added = [T.StructField("quality", T.DoubleType()), T.StructField("weak_label", T.DoubleType()), T.StructField("votes", T.ArrayType(T.IntegerType()))]
    names = [f.name for f in added]
    kept = [f for f in df.schema.fields if f.name not in names]
    shared = df.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m, cells = shared.value, Features()
        for batch in batches:
            texts = [x or "" for x in batch.column(text).to_pylist()]
            stats = [statistics(x) for x in texts]
            marks = [list(votes(s)) for s in stats]
            quality = [m.score(cells(x, s)) for x, s in zip(texts, stats, strict=True)]
            weak = m.labels.posterior(np.array(marks).reshape(-1, len(LABELLERS)))
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(f.name) for f in kept), pa.array(quality, pa.float64()), pa.array(weak, pa.float64()), pa.array(marks, pa.list_(pa.int32()))], names=[*(f.name for f in kept), *names]
            )

    return df.mapInArrow(tidy(run), T.StructType([*kept, *added]))
