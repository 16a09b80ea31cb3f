"""Ids are those of the ``tokenizers`` library for every text, whichever engine made them."""

import numpy as np
import pytest

from hybridscan.llm import packing


@pytest.mark.parametrize(
    "text",
    ["a <|endoftext|> b", "<|endoftext|>", "<|endoftext|><|endoftext|>x", "<|endoftext", "\n" * 1_000_010 + "x", "a" + " \n" * 600_000, "plain text, 12 words' worth"],
    ids=["between", "alone", "twice", "cut short", "long run", "long mixed run", "plain"],
)
def test_ids_are_the_librarys(text):
    from hybridscan import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    want = Tokenizer.from_file(path).encode(text, add_special_tokens=False).ids
    encode = packing.Encoder(path)
    encode.left = 0
    assert np.frombuffer(encode(text), "<u4").tolist() == [*want, 0]
