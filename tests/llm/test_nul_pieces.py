"""Texts with NUL characters keep them."""

import itertools

import numpy as np
import pytest

from patternspark.llm import bpe, simple8b

vocab = pytest.importorskip("patternspark._tokenizer_assets")
TEXTS = ["a \0b c", "a \0", "\0 \0", "a \0\0b", "a \0 b", "x  y \0z", "\0", " \0", "a \0b. c \0d, e", *map("".join, itertools.product(" \0a\n.", repeat=5))]


def test_nul_after_a_blank_byte_bpe():
    import tiktoken

    path = vocab.path("byte_bpe_multi_50k.tiktoken")
    ref = tiktoken.Encoding("own", pat_str=vocab.PATTERN, mergeable_ranks=bpe.read_ranks(path), special_tokens={})
    codec = bpe.ByteBpe(path, vocab.PATTERN)
    got = codec.encode(TEXTS)
    assert [codec.decode(x).decode() for x in got] == TEXTS
    assert [np.frombuffer(x, "<u4").tolist() for x in got] == [ref.encode_ordinary(t) for t in TEXTS]


def test_nul_after_a_blank_token_files():
    from tokenizers import Tokenizer

    path = vocab.path("byte_bpe_50k.json")
    engine = Tokenizer.from_file(path)
    got = simple8b.library_encoder(path).encode(TEXTS)
    assert [np.frombuffer(x, "<u4").tolist() for x in got] == [engine.encode(t, add_special_tokens=False).ids for t in TEXTS]
