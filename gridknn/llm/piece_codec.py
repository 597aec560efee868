"""SentencePiece BPE encoding and decoding by vectorised merge rounds.

A text is cut where no piece of the vocabulary can cross (before a space mark that follows something else), so words can
be encoded apart and each distinct word once.  The words of a batch stand in one flat symbol array.  A round finds, per
word, the best merge that is due (a segmented minimum of the pair ranks), makes all its occurrences from the left at once,
and closes the gaps; words in which nothing is due leave the array; rounds go on until it is empty.

Merging all occurrences at once is what one-at-a-time merging gives unless a merge makes a pair that is due at once or
earlier; words where that happens take only their leftmost merge in that round, so the result is exact for any vocabulary.

Edge cases: a null or empty text has no pieces (only the end id, if asked for); characters outside the vocabulary become
byte ids; repeated rows are encoded each; other columns are carried through untouched.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from gridknn.llm.common import tidy

MARK = "▁"
NEVER = np.int32(2**31 - 1)
CACHE_ENTRIES = 250_000
#: Code points that are encoded at once; only bounds memory (words and arrays take some hundred bytes for each).
SLICE_CHARS = 500_000


class PieceCodec:
    def __init__(self, path: str):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        self.size = n = model.vocab_size()
        self.pieces = [model.id_to_piece(i) for i in range(n)]
        self.end, self.unknown = model.eos_id(), model.unk_id()
        self.bytes_at = {int(self.pieces[i][3:5], 16): i for i in range(n) if model.is_byte(i)}
        usable = [i for i in range(n) if not (model.is_byte(i) or model.is_control(i) or model.is_unknown(i))]
        ids = {self.pieces[i]: i for i in usable}
        assert all(set(p) == {MARK} or MARK not in p[1:] for p in ids), "a piece crosses a space mark"
        self.single = {p: i for p, i in ids.items() if len(p) == 1}
        scores = np.array([model.get_score(i) for i in usable])
        rank = np.full(n, NEVER, dtype=np.int32)
        rank[usable] = np.unique(-scores, return_inverse=True)[1]
        self.rank = rank
        keys, made = [], []
        for p, i in ids.items():
            for k in range(1, len(p)):
                a, b = ids.get(p[:k]), ids.get(p[k:])
                if a is not None and b is not None:
                    keys.append(a * n + b)
                    made.append(i)
        self._build(np.array(keys, dtype=np.int64), np.array(made, dtype=np.int32))
        self.surface = [b""] * n
        for i in usable:
            self.surface[i] = self.pieces[i].replace(MARK, " ").encode()
        self.surface[self.unknown] = " ⁇ ".encode()
        for b, i in self.bytes_at.items():
            self.surface[i] = bytes([b])
        self._words: dict[str, bytes] = {}
        self._general = re.compile(f"{MARK}*[^{MARK}]+|{MARK}+")

    # A hash table of pairs in two arrays, probed for many pairs at once.
    def _build(self, keys: np.ndarray, made: np.ndarray) -> None:
        self.bits = max(4, int(np.ceil(np.log2(len(keys) * 8 + 1))))
        self.slots = np.full(1 << self.bits, -1, dtype=np.int64)
        self.value = np.zeros(1 << self.bits, dtype=np.int32)
        for k, v, h in zip(keys.tolist(), made.tolist(), self._hash(keys).tolist(), strict=True):
            while self.slots[h] >= 0:
                h = (h + 1) & ((1 << self.bits) - 1)
            self.slots[h], self.value[h] = k, v

    def _hash(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def _made(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """The piece each pair makes, -1 for none."""
        keys = np.where((left < self.size) & (right < self.size), left.astype(np.int64) * self.size + right, -2)
        out = np.full(len(keys), -1, dtype=np.int32)
        todo = np.flatnonzero(keys >= 0)
        h = self._hash(keys[todo])
        while len(todo):
            found = self.slots[h]
            hit = found == keys[todo]
            out[todo[hit]] = self.value[h[hit]]
            on = ~hit & (found >= 0)
            todo, h = todo[on], (h[on] + 1) & ((1 << self.bits) - 1)
        return out

    def _due(self, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        made = self._made(left, right)
        return made, np.where(made >= 0, self.rank[made], NEVER)

    def encode_words(self, words: list[str]) -> list[np.ndarray]:
        """Ids of each of many words (with their space marks), all at once."""
        n = self.size
        flat = "".join(words)
        single = self.single
        sym = np.fromiter((single.get(c, n + ord(c)) for c in flat), dtype=np.int32, count=len(flat))
        word = np.repeat(np.arange(len(words), dtype=np.int32), [len(w) for w in words])
        done: list[tuple[np.ndarray, np.ndarray]] = []
        while len(sym):
            inside = word[:-1] == word[1:]
            made, rank = np.full(len(sym), -1, np.int32), np.full(len(sym), NEVER, np.int32)
            at = np.flatnonzero(inside)
            made[at], rank[at] = self._due(sym[at], sym[at + 1])
            starts = np.flatnonzero(np.concatenate(([True], ~inside)))
            sizes = np.diff(np.append(starts, len(sym)))
            best = np.repeat(np.minimum.reduceat(rank, starts), sizes)
            idle = best == NEVER
            due = (rank == best) & ~idle
            where = np.flatnonzero(due)
            if len(where):
                # Of occurrences that overlap, every other one from the left.
                fresh = np.concatenate(([True], np.diff(where) > 1))
                where = where[(where - np.maximum.accumulate(np.where(fresh, where, 0))) % 2 == 0]
                where = self._exact(where, sym, word, made, best)
                sym[where] = made[where]
                keep = ~idle
                keep[where + 1] = False
            else:
                keep = np.zeros(len(sym), bool)
            if idle.any():
                done.append((word[idle], sym[idle]))
            sym, word = sym[keep], word[keep]
        if not done:
            return [np.zeros(0, np.int32) for _ in words]
        word, sym = (np.concatenate(x) for x in zip(*done, strict=True))
        order = np.argsort(word, kind="stable")
        word, sym = word[order], sym[order]
        if (sym >= n).any():
            word, sym = self._as_bytes(word, sym)
        return np.split(sym, np.searchsorted(word, np.arange(1, len(words))))

    def _exact(self, where, sym, word, made, best) -> np.ndarray:
        """Drop all but the leftmost merge in words where a merge makes a pair that is due no later than the merge itself."""
        own = word[where]
        several = np.concatenate(([False], own[1:] == own[:-1]))
        several[:-1] |= several[1:]
        at = where[several]
        if not len(at):
            return where
        after = sym.copy()
        after[where] = made[where]
        gone = np.zeros(len(sym) + 1, bool)
        gone[where + 1] = True
        soon = np.zeros(len(at), bool)
        left = np.where(gone[at - 1] & (at >= 2), at - 2, at - 1)
        ok = (at >= 1) & (left >= 0)
        ok[ok] &= word[left[ok]] == word[at[ok]]
        soon[ok] |= self._due(after[left[ok]], made[at[ok]])[1] <= best[at[ok]]
        right = at + 2
        ok = right < len(sym)
        ok[ok] &= word[right[ok]] == word[at[ok]]
        soon[ok] |= self._due(made[at[ok]], sym[right[ok]])[1] <= best[at[ok]]
        if not soon.any():
            return where
        slow = np.isin(own, word[at[soon]])
        first = np.concatenate(([True], own[1:] != own[:-1]))
        return where[~slow | first]

    def _as_bytes(self, word: np.ndarray, sym: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        out_w, out_s = [], []
        for w, s in zip(word.tolist(), sym.tolist(), strict=True):
            ids = [s] if s < self.size else [self.bytes_at[b] for b in chr(s - self.size).encode("utf-8", "surrogatepass")]
            out_s += ids
            out_w += [w] * len(ids)
        return np.array(out_w, np.int32), np.array(out_s, np.int32)

    def words_of(self, text: str) -> list[str]:
        """The text's words without the leading space mark each of them has, or with all marks where there is more to it."""
        if "  " in text or MARK in text or "\0" in text or text[:1] == " " or text[-1:] == " ":
            return ["\0" + w for w in self._general.findall(MARK + text.replace(" ", MARK))]
        return text.split(" ")

    def encode(self, texts: list[str], end: bool = True) -> list[np.ndarray]:
        split = [self.words_of(t) if t else [] for t in texts]
        cache = self._words
        new = {w for ws in split for w in ws if w not in cache}
        if len(cache) + len(new) > CACHE_ENTRIES:
            cache.clear()
            new = {w for ws in split for w in ws}
        if new:
            new = list(new)
            # A word that starts with a zero character stands for itself; others get the mark that the split took.
            for w, ids in zip(new, self.encode_words([w[1:] if w[:1] == "\0" else MARK + w for w in new]), strict=True):
                cache[w] = ids.astype(np.int32).tobytes()
        tail = np.array([self.end] if end else [], np.int32).tobytes()
        return [np.frombuffer(b"".join([*map(cache.__getitem__, ws), tail]), dtype=np.int32) for ws in split]

    def decode(self, ids: np.ndarray) -> str:
        ids = ids.tolist()
        pieces = [*map(self.surface.__getitem__, ids)]
        try:
            # A control id (no surface) before the last parts the byte ids on its sides.
            text = b"".join(pieces).decode() if all(pieces[:-1]) else "".join(self._lenient(ids))
        except UnicodeDecodeError:
            text = "".join(self._lenient(ids))
        first = next((i for i in ids if self.surface[i]), None)
        return text[1:] if first is not None and self.pieces[first].startswith(MARK) else text

    def _lenient(self, ids: list[int]) -> Iterator[str]:
        """Runs of byte ids as UTF-8, each byte that fits nowhere as a replacement character."""
        run = b""
        numbers = {i: b for b, i in self.bytes_at.items()}
        for i in [*ids, None]:
            if i in numbers:
                run += bytes([numbers[i]])
                continue
            while run:
                for n in (4, 3, 2, 1, 0):
                    try:
                        if n and len(run) >= n and len(c := run[:n].decode()) == 1:
                            yield c
                            break
                    except UnicodeDecodeError:
                        pass
                else:
                    n = 1
                    yield "�"
                run = run[n or 1 :]
            if i is not None:
                yield self.surface[i].decode()


@lru_cache(maxsize=2)
def codec(path: str) -> PieceCodec:
    return PieceCodec(path)


def _slices(texts: list[str]) -> Iterator[tuple[int, int]]:
    start = chars = 0
    for i, t in enumerate(texts):
        if i > start and chars + len(t) > SLICE_CHARS:
            yield start, i
            start, chars = i, 0
        chars += len(t)
    if start < len(texts):
        yield start, len(texts)


def encode_decode(df: DataFrame, path: str, text: str = "text", ids: str = "ids", decoded: str = "decoded", end: bool = True) -> DataFrame:
    """Add the ids of every text and the text that decoding them gives; names that ``df`` already has are replaced."""
    kept = [f for f in df.schema.fields if f.name not in (ids, decoded)]
    schema = T.StructType([*kept, T.StructField(ids, T.ArrayType(T.IntegerType(), False)), T.StructField(decoded, T.StringType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(path)
        try:
            yield from coded(c, batches)
        finally:
            c._words.clear()

    def coded(c: PieceCodec, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [x or "" for x in batch.column(text).to_pylist()]
            for i, j in _slices(texts):
                encoded = c.encode(texts[i:j], end)
                offsets = np.concatenate(([0], np.cumsum([len(e) for e in encoded]))).astype(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(encoded) if encoded else np.zeros(0, np.int32)))
                part = batch.slice(i, j - i)
                columns = [*(part.column(f.name) for f in kept), lists, pa.array([c.decode(e) for e in encoded], pa.string())]
                yield pa.RecordBatch.from_arrays(columns, names=[f.name for f in schema.fields])

    return df.mapInArrow(tidy(run), schema)
