import tracemalloc

import numpy as np

from taxalign.llm import common


def test_words_are_hashed_in_pieces():
    rng = np.random.default_rng(1)
    texts = [b"one two", b"", b"x" * (common.HASHED + 9) + b" y", bytes(rng.choice(list(b"abcdef  "), 3 * common.HASHED).tolist())]
    data, off = np.frombuffer(b"".join(texts), np.uint8), np.concatenate([[0], np.cumsum([len(t) for t in texts])])
    words = common.Words(data, off)
    assert (words.hash == common.ranges(common.prefix(common.byte_values(words.low)), words.start, words.end)).all()


def test_memory_of_words_follows_the_piece():
    text = np.frombuffer(b"a longword of text " * (4 << 20 >> 4), np.uint8)
    tracemalloc.start()
    common.Words(text, np.array([0, len(text)]))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 25 * len(text)
