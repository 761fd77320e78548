"""Word ids before full stops and commas against the tokenizer on whole texts."""

import random

import numpy as np
import pyarrow as pa
from clustertune import _tokenizer_assets as P

from clustertune.llm import rans_store


def test_letters_that_decompose_before_stops():
    words = rans_store.WordIds(P.path("word_bpe_49k.json"))
    letters = [chr(c) for lo, hi in ((0x958, 0x95F), (0x9DC, 0x9DD), (0x9DF, 0x9DF), (0xA33, 0xA36), (0xA59, 0xA5E), (0xFB1D, 0xFB4E)) for c in range(lo, hi + 1)]
    letters += list("azAZéßİΣ中") + ["é"]
    texts = [f"पहा{x}{stop} a{x}{stop} {x}{stop}" for x in letters for stop in ",."]
    ids, sizes = words.encode(pa.array(texts), 2)
    for t, own in zip(texts, np.split(ids, np.cumsum(sizes)[:-1])):
        assert own.tolist() == [*words.tokenizer.encode(t, add_special_tokens=False).ids, 2], t


def test_case_marks_and_symbols():
    """Folded case and symbols at word ends against the library on hostile words."""
    rng = random.Random(3)
    words = rans_store.WordIds(P.path("word_bpe_49k.json"))
    kinds = ["abcXYZHhIiJjTtWw", "़̱́̇̈̌̂ௗ", "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~", "éÉßİıſΣςǅÅK中पक़१1 \n\t\x1c"]
    ends = ["", "'s", "'S", "'LL.", "<|ENDOFTEXT|>", "<|endoftext|>."]
    texts = ["".join(rng.choice(rng.choice(kinds)) for _ in range(rng.randint(0, 14))) + rng.choice(ends) for _ in range(5000)]
    ids, sizes = words.encode(pa.array(texts), 2)
    for t, own in zip(texts, np.split(ids, np.cumsum(sizes)[:-1])):
        assert own.tolist() == [*words.tokenizer.encode(t, add_special_tokens=False).ids, 2], t
