"""Added tokens written in a text are one id, as by the plain library call."""

import itertools

import numpy as np
import pytest

from patternspark.llm import simple8b

vocab = pytest.importorskip("patternspark._tokenizer_assets")
END = "<|endoftext|>"
TEXTS = [END, f"one {END} two", f"one{END}two", f"a {END}. b", f"a\n{END}\nb", f" {END} ", f"{END}{END}", f"a  {END}  b", f"\0 {END}", "<|endoftext", *map("".join, itertools.product([" ", "a", "\n", ".", END], repeat=4))]


def test_added_tokens():
    from tokenizers import Tokenizer

    path = vocab.path("byte_bpe_50k.json")
    engine = Tokenizer.from_file(path)
    got = [np.frombuffer(x, "<u4").tolist() for x in simple8b.library_encoder(path).encode(TEXTS)]
    assert got == [engine.encode(t, add_special_tokens=False).ids for t in TEXTS] and 50256 in got[0]
