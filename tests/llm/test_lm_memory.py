import tracemalloc

import numpy as np

from corpusql.llm import lm_automaton as lm


def test_lm_blocks_hold_the_hashes_of_one_order_at_a_time():
    """Peak bytes a token while a block is keyed; all orders' hashes and sorts together took 109."""
    words = np.random.default_rng(3).integers(0, 20_000, (400, 500)).astype(str)
    texts, tokens = [" ".join(w) for w in words], words.size + len(words)
    del words
    lm._block_keys(texts[:2], lm.LmParams(order=3), 49)
    tracemalloc.start()
    try:
        uniques = lm._block_keys(texts, lm.LmParams(order=3), 49)[-1]
        peak = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert peak < 95 * tokens and [len(inv) for _, inv in uniques] == [tokens] * 3
