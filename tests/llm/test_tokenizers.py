"""Token counts and piece ids against the libraries, on plain and odd texts."""

import random

from gridknn import _tokenizer_assets
import pytest
import sentencepiece
from tokenizers import Tokenizer

from gridknn.llm.piece_codec import PieceCodec
from gridknn.llm.token_counts import PrefixCounter

ODD = [
    "", " ", "  ", "a", " a", "a ", "a  b", "a   b  ", "\n\nx", "a\n \nb", "a \n b\t c", "don't we'll they've I'r 's 'll", "!!<|endoftext|>x <|endoftext", "日本語 テキスト 🎉🎉", "é è ü ß ñ",
    "\0a\0 b", "▁▁a ▁b", "aaaaaaaaaaaaaaaaaaaaaaaaaa", " " * 40 + "x" + " " * 17, "ababababab", "1234567890 12", "x y z \x1c q", "\r\n\r\nA", "﻿bom", "Ünïcödé ﬁ ligature", "he" * 300,
]


def texts(n=300):
    rng = random.Random(5)
    letters = "aabcdeeefghilmnorstu   ''.,!?\n\t-_0123éß日🎉▁ <|"
    return ODD + ["".join(rng.choice(letters) for _ in range(rng.randrange(60))) for _ in range(n)]


@pytest.fixture(scope="module")
def count():
    return PrefixCounter(_tokenizer_assets.path("byte_bpe_50k.json"))


def test_counts_at_every_prefix(count):
    lib = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    for t in texts():
        want = [len(e.ids) for e in lib.encode_batch([t[:i] for i in range(len(t) + 1)], add_special_tokens=False)]
        assert count.prefix_counts(t).tolist() == want, t
        assert count.count(t) == want[-1], t
        for budget in (0, 1, 5, 20):
            assert count.fit(t, budget) == max(i for i, n in enumerate(want) if n <= budget)


def test_every_token_counts_as_one(count):
    for raw, n in count.number.items():
        assert count.parts[n] is None or count.piece_prefixes(raw)[-1] == 1


def test_ids_and_decoding():
    path = _tokenizer_assets.path("piece_bpe_32k.model")
    lib, codec = sentencepiece.SentencePieceProcessor(model_file=path), PieceCodec(path)
    many = texts(2000)
    for t, ids in zip(many, codec.encode(many), strict=True):
        want = lib.encode(t, add_eos=True)
        assert ids.tolist() == want, t
        assert codec.decode(ids) == lib.decode(want), t


def test_decoding_any_ids():
    path = _tokenizer_assets.path("piece_bpe_32k.model")
    lib, codec = sentencepiece.SentencePieceProcessor(model_file=path), PieceCodec(path)
    import numpy as np

    rng = random.Random(3)
    for _ in range(500):
        ids = [rng.choice([rng.randrange(32000), rng.randrange(3, 259), 259, 29871, 1, 2]) for _ in range(rng.randrange(12))]
        assert codec.decode(np.array(ids, dtype=np.int32)) == lib.decode(ids), ids


def test_piece_codec_encodes_few_characters_at_once():
    from gridknn.llm import piece_codec

    texts = [f"{i} " * 20_000 for i in range(40)]
    parts = [*piece_codec._slices(texts)]
    assert [i for a, b in parts for i in range(a, b)] == [*range(40)]
    assert max(sum(len(t) for t in texts[a:b]) for a, b in parts) <= 1 << 19
