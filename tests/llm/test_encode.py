import random

import numpy as np

from topicspark.llm.encode import FAST, Encoder, default_tokenizer


def test_engines_agree_on_every_fast_character():
    e = Encoder(default_tokenizer())
    for c in (chr(c) for c in range(0x3000) if FAST.match(chr(c))):
        texts = ["a" + c + "b", " " + c + c + " x", "  " + c, "1" + c + "'s" + c, c + " \n " + c + "9", c]
        slow = [x.ids for x in e.slow.encode_batch(texts, add_special_tokens=False)]
        assert [e.fast[0].encode_ordinary(t) for t in texts] == slow


def test_random_texts_equal_the_library():
    e, rng = Encoder(default_tokenizer()), random.Random(2)
    pool = [chr(c) for c in range(32, 0x250)] + list("日本  \u0085\x1c") + ["<|endoftext|>", "'ll", "\n\n", "   "]
    texts = ["".join(rng.choice(pool) for _ in range(rng.randint(0, 60))) for _ in range(2000)]
    assert all(np.array_equal(a, e.slow.encode(t, add_special_tokens=False).ids) for a, t in zip(e.ids(texts), texts))
