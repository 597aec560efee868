"""Toxic passages by maximum-scoring segments over token log-odds, and a document score from their extreme-value statistics.

Training, on at most ``max_rows`` labelled rows (those with the lowest hash of their key):

* A token's features are its prefixes of 3 to 6 letters and the whole word, shorter first.  The toxic share of each, counted in
  documents, has a Dirichlet prior centred on the share of the feature before, the first on the overall share; the token's
  score is the log-odds of the last share over the overall one, less a drift that makes ordinary text score below zero.
* On a part of the rows kept for that, the score distribution of clean text gives lambda (the root of E[exp(lambda s)] = 1)
  and the clean documents' best segments give K by maximum likelihood: the best of n tokens exceeds S with probability
  1 - exp(-K n exp(-lambda S)).
* A logistic curve over the best segment's and the other significant segments' normalised scores gives the document score.

Scoring finds all maximal scoring segments of a document in one pass, in time linear in its tokens.

Edge cases: null and empty texts have no token and get the score of a document without evidence; without any labelled
toxic row every document scores the overall share; repeated rows get equal scores; other columns are carried through.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridknn.llm.common import tidy

WORD = re.compile(r"\w+")
PREFIXES = (3, 4, 5, 6)
MAX_ROWS = 30_000
LEAST_TOXIC = 3  # a feature needs so many toxic documents to move a score
CACHE_ENTRIES = 200_000
#: Letters of a word from which its hash stands for it.
LONG_WORD = 40
#: Bins of token scores from which lambda is solved.
BINS = np.linspace(-12, 12, 193)
PASSAGES = T.ArrayType(T.StructType([T.StructField("start", T.IntegerType()), T.StructField("end", T.IntegerType()), T.StructField("score", T.DoubleType())]))


def features(word: str) -> list[str]:
    whole = "w" + word if len(word) <= LONG_WORD else f"x{xxhash.xxh3_64_hexdigest(word.encode('utf-8', 'surrogatepass'))}"
    return [f"{n}{word[:n]}" for n in PREFIXES if len(word) > n] + [whole]


def maximal_segments(scores: np.ndarray) -> list[tuple[int, int, float]]:
    """All maximal scoring segments [start, end) of a sequence, in order; linear time.

    Each new run of positive scores looks back along segments whose prefix sums start lower; it either stands alone or
    swallows those that end lower than itself.
    """
    positive = scores > 0
    if not positive.any():
        return []
    sums = np.concatenate(([0.0], np.cumsum(scores, dtype=np.float64)))
    edge = np.flatnonzero(np.diff(np.concatenate(([False], positive, [False])).astype(np.int8)))
    stack: list[list] = []  # [start, end, sum before, sum after, index of the last segment with a lower sum before]
    for start, end in zip(edge[::2].tolist(), edge[1::2].tolist(), strict=True):
        low, high = sums[start], sums[end]
        j = len(stack) - 1
        while True:
            while j >= 0 and stack[j][2] >= low:
                j = stack[j][4]
            if j < 0 or stack[j][3] >= high:
                break
            start, low = stack[j][0], stack[j][2]
            back = stack[j][4]
            del stack[j:]
            j = back
        stack.append([start, end, low, high, j])
    return [(s, e, float(after - before)) for s, e, before, after, _ in stack]


@dataclass
class ToxicModel:
    base: float = 0.0  # overall toxic share
    table: dict[str, tuple[int, int]] = field(default_factory=dict)  # feature: toxic, clean documents
    prior: float = 8.0
    drift: float = 1.0
    scale: float = 1.0  # lambda
    k: float = 1.0
    weights: tuple[float, float, float] = (0.0, 0.0, 0.0)

    def token_score(self, word: str) -> float:
        rate = self.base
        for f in features(word):
            toxic, clean = self.table.get(f, (0, 0))
            rate = (toxic + self.prior * rate) / (toxic + clean + self.prior)
        return math.log(rate / (1 - rate)) - math.log(self.base / (1 - self.base)) - self.drift

    def scorer(self):
        cache: dict[str, float] = {}

        def scores(text: str) -> np.ndarray:
            # Words are those of the text itself, so that passages found in them are places in it.
            words = WORD.findall(text)
            if len(cache) > CACHE_ENTRIES:
                cache.clear()
            for w in {*words}:
                if w not in cache:
                    cache[w] = self.token_score(w.lower())
            return np.fromiter(map(cache.__getitem__, words), dtype=np.float64, count=len(words))

        return scores

    def evidence(self, n: int, segments: list[float]) -> tuple[float, float]:
        """Normalised score of the best segment, and of the significant others together."""
        bits = sorted((self.scale * s - math.log(self.k * max(n, 1)) for s in segments), reverse=True)
        return max(-10.0, min(60.0, bits[0])) if bits else -10.0, math.log1p(sum(b for b in bits[1:] if b > 0))

    def probability(self, n: int, segments: list[float]) -> float:
        best, more = self.evidence(n, segments)
        a, b, c = self.weights
        return 1 / (1 + math.exp(-max(-40.0, min(40.0, a + b * best + c * more))))


def _solve_scale(counts: np.ndarray) -> float:
    """The positive root of E[exp(x s)] = 1 for the binned scores, 1 where clean text has no positive score."""
    mid = (BINS[:-1] + BINS[1:]) / 2
    p = counts / max(1, counts.sum())
    if not p[mid > 0].any() or (p * mid).sum() >= 0:
        return 1.0
    low, high = 1e-6, 1.0
    f = lambda x: (p * np.exp(x * mid)).sum() - 1
    while f(high) < 0 and high < 64:
        high *= 2
    for _ in range(60):
        x = (low + high) / 2
        low, high = (x, high) if f(x) < 0 else (low, x)
    return low


def _logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2) -> tuple[float, ...]:
    x = np.column_stack([np.ones(len(x)), x])
    w = np.zeros(x.shape[1])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -40, 40)))
        g = x.T @ (p - y) + ridge * w
        h = (x * (p * (1 - p))[:, None]).T @ x + (ridge + 1e-9) * np.eye(x.shape[1])
        step = np.linalg.solve(h, g)
        w -= np.clip(step, -2, 2)
        if abs(step).max() < 1e-8:
            break
    return tuple(map(float, w))


def fit(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_ROWS) -> ToxicModel:
    """``docs``: doc_id, text; ``labels``: doc_id, toxic, only rows that may be learnt from.  A fourth of the rows calibrates."""
    spark = docs.sparkSession
    rows = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))
    rows = rows.withColumn("_h", F.xxhash64("doc_id")).orderBy("_h").limit(max_rows).withColumn("part", F.pmod("_h", F.lit(4)).cast("int"))
    # At most max_rows rows of three integers are broadcast.
    known = docs.select("doc_id", "text").join(F.broadcast(rows.drop("_h")), "doc_id")
    # One text a key, so at most max_rows rows, however often a key is repeated.
    known = known.groupBy("doc_id").agg(F.min("text").alias("text"), F.min("toxic").alias("toxic"), F.min("part").alias("part")).select("text", "toxic", "part")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: tuple[Counter, Counter] = (Counter(), Counter())
        n = [0, 0]
        for batch in batches:
            for text, toxic, part in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if part:
                    n[toxic > 0] += 1
                    found[toxic > 0].update({f for w in {w.lower() for w in WORD.findall(text or "")} for f in features(w)})
        names = [*(found[0].keys() | found[1].keys())]
        yield pa.RecordBatch.from_pydict({"f": ["", *names], "clean": [n[0], *(found[0][f] for f in names)], "toxic": [n[1], *(found[1][f] for f in names)]},
                                         schema=pa.schema([("f", pa.string()), ("clean", pa.int64()), ("toxic", pa.int64())]))

    totals = known.mapInArrow(tidy(count), "f string, clean bigint, toxic bigint").groupBy("f").agg(F.sum("toxic").alias("toxic"), F.sum("clean").alias("clean"))
    # At most the features of toxic documents among max_rows rows, over LEAST_TOXIC.
    table = {r.f: (r.toxic, r.clean) for r in totals.where((F.col("toxic") >= LEAST_TOXIC) | (F.col("f") == "")).collect()}
    toxic, clean = table.pop("", (0, 0))
    model = ToxicModel(base=(toxic + 0.5) / (toxic + clean + 1), table=table)
    shared = spark.sparkContext.broadcast(model)

    def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scores = shared.value.scorer()
        for batch in batches:
            out: dict[str, list] = {"toxic": [], "n": [], "segments": [], "bins": []}
            for text, y, part in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if part == 0:
                    s = scores(text or "")
                    out["toxic"].append(int(y > 0))
                    out["n"].append(len(s))
                    out["segments"].append([x for _, _, x in maximal_segments(s)])
                    out["bins"].append(np.histogram(np.clip(s, BINS[0], BINS[-1]), BINS)[0].tolist())
            yield pa.RecordBatch.from_pydict(out, schema=pa.schema([("toxic", pa.int32()), ("n", pa.int64()), ("segments", pa.list_(pa.float64())), ("bins", pa.list_(pa.int64()))]))

    seen = known.mapInArrow(tidy(measure), "toxic int, n bigint, segments array<double>, bins array<bigint>").collect()
    quiet = [r for r in seen if not r.toxic and r.n]
    if quiet:
        model.scale = _solve_scale(np.sum([r.bins for r in quiet], axis=0))
        model.k = len(quiet) / sum(r.n * math.exp(-model.scale * max(r.segments, default=0.0)) for r in quiet)
    y = np.array([r.toxic for r in seen], dtype=float)
    share = math.log(model.base / (1 - model.base))
    if 0 < y.sum() < len(y):
        model.weights = _logistic(np.array([model.evidence(r.n, r.segments) for r in seen]), y)
    elif toxic:
        model.weights = (share, 0.5, 0.5)
    else:
        model.weights = (share, 0.0, 0.0)
    return model


def score(df: DataFrame, model: ToxicModel, text: str = "text") -> DataFrame:
    """Add toxicity (0 to 1) and toxic_passages: the significant segments as code point spans with normalised scores."""
    added = [T.StructField("toxicity", T.DoubleType()), T.StructField("toxic_passages", PASSAGES)]
    kept = [f for f in df.schema.fields if f.name not in ("toxicity", "toxic_passages")]
    shared = df.sparkSession.sparkContext.broadcast(model)
    spans = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32()), ("score", pa.float64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        scores = m.scorer()
        for batch in batches:
            probability, passages = [], []
            for t in batch.column(text).to_pylist():
                t = t or ""
                s = scores(t)
                segments = maximal_segments(s)
                probability.append(m.probability(len(s), [x for _, _, x in segments]))
                bits = [(a, b, m.scale * x - math.log(m.k * max(len(s), 1))) for a, b, x in segments]
                if strong := [x for x in bits if x[2] > 0]:
                    at = [w.span() for w in WORD.finditer(t)]
                    strong = [{"start": at[a][0], "end": at[b - 1][1], "score": x} for a, b, x in strong]
                passages.append(strong)
            columns = [*(batch.column(f.name) for f in kept), pa.array(probability, pa.float64()), pa.array(passages, spans)]
            yield pa.RecordBatch.from_arrays(columns, names=[*(f.name for f in kept), "toxicity", "toxic_passages"])

    return df.mapInArrow(tidy(run), T.StructType([*kept, *added]))


def learnable(labels: DataFrame) -> DataFrame:
    """Labelled rows that are not held out: those whose CRC-32 of the key's text leaves a remainder by 5."""
    return labels.where(F.crc32(F.col("doc_id").cast("string")) % 5 != 0)
