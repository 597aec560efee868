"""Exact token counts of a byte-level BPE at every prefix of a text, by dynamic programming.

The encoding of a prefix is determined by its last token: among the tokens that end a prefix, exactly one can follow the
encoding of what stands before it.  So with the last token of every shorter prefix known, the next one is found by trying
the tokens that end there (a suffix automaton over the vocabulary names them, longest first), and its count is one more than that
of the prefix before it.  Whether two tokens may stand side by side is decided from the merge ranks alone
(:meth:`PrefixCounter._joins`).  The counts at all prefixes of a piece are kept; budgets are answered from them.

Pre-tokenisation is that of the vocabulary file: a pattern cuts the text into pieces, each is encoded alone.  Counts of
prefixes that end inside a piece follow the pattern as if the text ended there.

Edge cases: a null text counts as empty (0 tokens); a special string of the file inside a text is one token, as the
tokenizers library does by default; repeated rows are counted each; other columns are carried through untouched.
"""

from __future__ import annotations

import gc
import json
from array import array
from bisect import bisect_right
from collections.abc import Iterator
from functools import lru_cache
from itertools import accumulate, chain

import ahocorasick
import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from gridknn.llm.common import tidy

#: Fixed values of the byte-level format: the pre-tokenisation pattern and the bytes that stand for themselves.
PATTERN = r"'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\p{White_Space}\p{L}\p{N}]+|\p{White_Space}+(?!\P{White_Space})|\p{White_Space}+"
PRINTABLE = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]

#: Pieces whose counts are kept; chunks whose totals are kept.
PIECES, CHUNKS = 400_000, 600_000
#: Characters of text whose new pieces are counted together.
SLICE = 4_000_000


class _Memo(dict):
    """A dict that computes what it lacks and starts anew when full."""

    def __init__(self, make, limit: int):
        super().__init__()
        self.make, self.limit = make, limit

    def __missing__(self, key):
        if len(self) >= self.limit:
            self.clear()
        self[key] = value = self.make(key)
        return value


class PrefixCounter:
    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        rest = (b for b in range(256) if b not in set(PRINTABLE))
        byte_of = {chr(b): b for b in PRINTABLE} | {chr(256 + i): b for i, b in enumerate(rest)}
        raw = lambda s: bytes(byte_of[c] for c in s)
        merges = [m.split(" ") if isinstance(m, str) else m for m in spec["model"]["merges"]]
        # Tokens are numbered by the rank of the merge that makes them, single bytes first.
        self.number = {bytes([b]): b for b in range(256)}
        self.parts: list[tuple[int, int] | None] = [None] * 256
        self.pair: dict[tuple[int, int], int] = {}
        for a, b in merges:
            joined = raw(a) + raw(b)
            left, right = self.number[raw(a)], self.number[raw(b)]
            if joined not in self.number:
                self.number[joined] = len(self.parts)
                self.parts.append((left, right))
            self.pair.setdefault((left, right), self.number[joined])
        self.special = [t["content"] for t in spec.get("added_tokens", [])]
        self._special = regex.compile("(" + "|".join(map(regex.escape, self.special)) + ")") if self.special else None
        self._pattern = regex.compile(PATTERN)
        self._odd = regex.compile(r" \p{White_Space}|\p{White_Space} ")
        # Every token that ends at a byte, longest first.
        self._ends = ahocorasick.Automaton()
        for token, n in self.number.items():
            self._ends.add_word(token.decode("latin-1"), (len(token), n))
        self._ends.make_automaton()
        self._pairs = _Memo(lambda ab: self._joins(*divmod(ab, len(self.parts))), 2 * PIECES)
        self._piece = _Memo(lambda s: self._packed(s.encode("utf-8", "surrogatepass")), PIECES)
        self._total = _Memo(lambda s: sum(self._piece[p][-1] for p in self._pattern.findall(s)), CHUNKS)

    def _joins(self, a: int, b: int) -> bool:
        """Whether a then b is what BPE makes of their bytes: no merge across the border is due before both are complete.

        The tokens are taken apart, latest merge first; a merge across the border counts if its rank is below that of the
        part just undone (on the left: not above, since at equal rank the left one goes first).
        """
        limit = len(self.parts)
        while True:
            if self.pair.get((a, b), limit) < limit:
                return False
            if self.parts[a] is None and self.parts[b] is None:
                return True
            if a > b:
                limit, a = a, self.parts[a][1]
            else:
                limit, b = b + 1, self.parts[b][0]

    def piece_prefixes(self, piece: bytes) -> list[int]:
        """Token counts of all byte prefixes of one piece, from 0."""
        last, count, pairs, n, size = [-1], [0], self._pairs, 0, len(self.parts)
        for end, (length, token) in self._ends.iter(piece.decode("latin-1")):
            if end == n:
                start = end + 1 - length
                if start == 0 or pairs[last[start] * size + token]:
                    last.append(token)
                    count.append(count[start] + 1)
                    n += 1
        return count

    def _packed(self, piece: bytes) -> bytes | array:
        """The counts, one byte each where that is enough."""
        count = self.piece_prefixes(piece)
        return bytes(count) if count[-1] < 256 else array("L", count)

    def learn(self, chunks: list[list[str]]) -> None:
        """Count what is new in the chunks of some texts, each piece once."""
        known, total = self._piece, self._total
        new = set().union(*chunks).difference(total)
        if len(total) + len(new) > CHUNKS:
            total.clear()
            new = set().union(*chunks)
        new = list(new)
        find = self._pattern.findall
        # A blank and plain letters are one piece by the pattern.
        split = [[c] if c[:1] == " " and c.isascii() and c[1:].isalpha() else find(c) for c in new]
        pieces = set(chain.from_iterable(split)).difference(known)
        if len(known) + len(pieces) > PIECES:
            known.clear()
            pieces = set(chain.from_iterable(split))
        for p in pieces:
            known[p] = self._packed(p.encode("utf-8", "surrogatepass"))
        for c, ps in zip(new, split, strict=True):
            total[c] = known[ps[0]][-1] if len(ps) == 1 else sum(known[p][-1] for p in ps)

    def _chunk(self, text: str) -> np.ndarray:
        """Counts at every non-empty code point prefix of a text without special strings."""
        out: list[int] = []
        before = total = 0  # tokens up to the piece before, up to this piece
        previous = ""
        for piece in self._pattern.findall(text):
            counts = self._piece[piece]
            if len(counts) == len(piece) + 1:
                own = [total + n for n in counts[1:]]
            else:
                own = [total + counts[at] for at in accumulate(len(c.encode("utf-8", "surrogatepass")) for c in piece)]
            if len(piece) == 3 and piece[0] == "'" and piece[1:] in ("ll", "ve", "re"):
                own[1] = total + 2  # as the end of a text, the quote and the letter are two pieces
            if previous.isspace() and piece[0].isspace():  # as the end of a text, the run is one piece
                own[0] = before + self._piece[previous + piece[0]][-1]
            out += own
            before, total, previous = total, total + counts[-1], piece
        return np.array(out, dtype=np.uint32)

    def _chunks(self, text: str) -> list[str] | None:
        """Pieces of text that can be counted alone: cuts before single spaces; None where white space stands side by side."""
        if self._odd.search(text):
            return None
        words = text.split(" ")
        return [words[0], *map(" ".__add__, words[1:])]

    def count(self, text: str, chunks: list[str] | None = None) -> int:
        if self._special and self._special.search(text):
            parts = self._special.split(text)
            return sum(1 if i % 2 else self.count(p) for i, p in enumerate(parts) if p)
        chunks = chunks or self._chunks(text)
        if chunks is None:
            return sum(self._piece[p][-1] for p in self._pattern.findall(text))
        return sum(map(self._total.__getitem__, chunks))

    def prefix_counts(self, text: str) -> np.ndarray:
        """Entry i is the token count of the first i code points, from 0 to the whole text."""
        if self._special and (m := self._special.search(text)):
            head = self.prefix_counts_plain(text[: m.end() - 1])
            tail = self.prefix_counts(text[m.end() :])
            return np.concatenate([head, tail + self.count(text[: m.start()]) + 1])
        return self.prefix_counts_plain(text)

    def prefix_counts_plain(self, text: str) -> np.ndarray:
        chunks = self._chunks(text)
        if chunks is None:
            return np.concatenate([np.zeros(1, np.uint32), self._chunk(text)])
        totals = np.cumsum([0, *map(self._total.__getitem__, chunks)])[:-1]
        flat = np.concatenate([np.zeros(0, np.int64), *map(self._chunk, chunks)])
        base = np.repeat(totals, [len(c) for c in chunks])
        return np.concatenate([np.zeros(1, np.int64), flat + base])

    def fit(self, text: str, budget: int, chunks: list[str] | None = None) -> int:
        """Code points of the longest prefix of at most ``budget`` tokens."""
        chunks = None if self._special and self._special.search(text) else chunks or self._chunks(text)
        if chunks is None:
            return int(np.flatnonzero(self.prefix_counts(text) <= budget)[-1])
        # Totals up to each chunk grow, so only the chunk in which the budget ends is looked into.
        upto = [0, *accumulate(map(self._total.__getitem__, chunks))]
        k = bisect_right(upto, budget) - 1
        inside = np.flatnonzero(self._chunk(chunks[k]) + upto[k] <= budget) if k < len(chunks) and chunks[k] else []
        return sum(map(len, chunks[:k])) + (int(inside[-1]) + 1 if len(inside) else 0)


@lru_cache(maxsize=4)
def counter(path: str) -> PrefixCounter:
    return PrefixCounter(path)


def token_counts(df: DataFrame, path: str, text: str = "text", budgets: tuple[int, ...] = (), prefixes: bool = False) -> DataFrame:
    """Add n_bytes and n_tokens; for each budget, fit_<budget>: code points of the longest prefix within it; optionally all prefix counts.

    Names that ``df`` already has are replaced.
    """
    added = [T.StructField("n_bytes", T.LongType()), T.StructField("n_tokens", T.LongType())]
    added += [T.StructField(f"fit_{b}", T.LongType()) for b in budgets]
    added += [T.StructField("prefix_tokens", T.ArrayType(T.IntegerType()))] * prefixes
    names = {f.name for f in added}
    kept = [f for f in df.schema.fields if f.name not in names]
    schema = T.StructType([*kept, *added])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = counter(path)
        gc.disable()  # millions of strings and no cycles
        try:
            for batch in batches:
                row = 0
                while row < batch.num_rows:
                    texts, size = [], 0
                    while row + len(texts) < batch.num_rows and (size < SLICE or not texts):
                        texts.append(batch.column(text)[row + len(texts)].as_py() or "")
                        size += len(texts[-1])
                    yield counted(count, batch.slice(row, len(texts)), texts)
                    row += len(texts)
        finally:
            gc.enable()
            for kept_counts in (count._piece, count._total, count._pairs):
                kept_counts.clear()

    def counted(count: PrefixCounter, batch: pa.RecordBatch, texts: list[str]) -> pa.RecordBatch:
        chunks = list(map(count._chunks, texts))
        count.learn([c for c in chunks if c])
        totals = list(map(count.count, texts, chunks))
        columns = [batch.column(f.name) for f in kept]
        columns += [pa.array([len(x.encode("utf-8", "surrogatepass")) for x in texts], pa.int64()), pa.array(totals, pa.int64())]
        for b in budgets:
            columns.append(pa.array([len(x) if n <= b else count.fit(x, b, c) for x, n, c in zip(texts, totals, chunks, strict=True)], pa.int64()))
        if prefixes:
            columns.append(pa.array([count.prefix_counts(x).astype(np.int32) for x in texts], pa.list_(pa.int32())))
        return pa.RecordBatch.from_arrays(columns, names=[f.name for f in schema.fields])

    return df.mapInArrow(tidy(run), schema)
