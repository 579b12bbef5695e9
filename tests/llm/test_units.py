"""Ids by units equal ids of the whole texts."""

import random

import numpy as np

from ringscan.llm import tokens

ALPHABET = " \n\t\r\x0b\x1c\x85\xa0 　abcABC'sdlt019!?.,_\xe9\xdf\xd7œ́中😀²"


def test_units_give_the_ids_of_whole_texts():
    own, pick = tokens.tokenizer(), random.Random(7)
    texts = ["", " ", "a" * 5000, "<|endoftext|> x.<|endoftext|>"] + ["".join(pick.choices(ALPHABET, k=pick.randint(0, 25))) for _ in range(4000)]
    for text, ids in zip(texts, tokens.encoded(texts), strict=True):
        assert np.array_equal(ids, own.encode(text, add_special_tokens=False).ids), repr(text)
