import math
from collections import Counter

import numpy as np

from corpusql.llm import lm_automaton as lm
from corpusql.llm import registry
from corpusql.llm import wordhash as wh

from .helpers import LOWER, WORD
from .test_python_ops import fold


def test_lm_query_follows_a_chain_of_contexts(spark, sf):
    """The query's trigrams against plain counts of every context length, and better than the bigrams."""
    p = lm.LmParams(order=3)
    rows = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()
    tok = [[" ", *WORD.findall((r["text"] or "").translate(LOWER)), "\n"] for r in rows]
    c = Counter(tuple(t[i : i + k]) for r, t in zip(rows, tok) if fold(r["doc_id"]) != 1 for k in (1, 2, 3) for i in range(len(t) - k + 1))
    c[(" ",)] = c[("\n",)]
    words = {g[0]: m for g, m in c.items() if len(g) == 1 and g[0] != " " and m}
    n, once, twice = sum(words.values()), sum(m == 1 for m in words.values()), sum(m == 2 for m in words.values())
    want = {}
    for r, t in zip(rows, tok):
        s = 0.0
        for i in range(1, len(t)):
            q = float(lm.word_probability(np.array([words.get(t[i], 0)]), n, len(words), once, twice)[0])
            for k in (1, 2):
                h = tuple(t[max(i - k, 0) : i])
                if len(h) == k and c[h]:
                    m = p.concentration * c[h] ** p.growth
                    q = (c[(*h, t[i])] + m * q) / (c[h] + m)
            s += math.log10(q)
        want[r["doc_id"]] = s
    got = {r["doc_id"]: r for r in registry.op6_lm_automaton(spark, sf).collect()}
    assert {k: round(r["score"], 4) for k, r in got.items()} == {k: round(v, 4) for k, v in want.items()}
    pairs = {r["doc_id"]: r["score"] for r in lm.score(spark.read.parquet(f"{sf}/documents.parquet")).collect()}
    assert sum(r["score"] - pairs[k] for k, r in got.items() if r["held_out"]) > 0


def test_lm_keys_do_not_follow_the_order_of_texts():
    texts = ["a b c", "d", "", "e f g h", "a b"]
    keys = [[u.tolist() for u, _ in lm._block_keys(t, lm.LmParams(order=4))[-1]] for t in (texts, texts[::-1])]
    assert keys[0] == keys[1]


def test_lm_keys_are_as_long_as_the_input_needs():
    assert lm.key_bits(0) == 21 and lm.key_bits(1 << 28) == 49 and lm.key_bits(10**14) == 64
    u = lm._block_keys(["a b c a b d"], lm.LmParams(order=3), 40)[-1]
    assert all(int(x.max()) < 1 << 40 for x, _ in u[1:]) and [len(x) for x, _ in u] == [5, 6, 7]
    for bits in (40, 64):
        keys = np.sort(np.random.default_rng(1).integers(0, 1 << (bits - 1), 500, dtype=np.uint64) * np.uint64(2))
        cells = list(lm._cells(keys, 7, bits))
        assert [a for _, a, _ in cells] == [0, *[b for *_, b in cells[:-1]]] and cells[-1][2] == 500 and all(0 <= s < 7 for s, *_ in cells)


def test_planes_and_pieces_round_trip():
    for x in ([], [0], [0, 0, 0], [1, 255], [256, 0, 1], [2**64 - 1, 0], [2**40]):
        a = np.array(x, dtype=np.uint64)
        assert (wh.unplanes(wh.planes(a), np.uint64) == a).all() and len(wh.planes(a)) <= 1 + 8 * len(a)
        b = (a % np.uint64(2**32)).astype(np.uint32)
        assert (wh.unplanes(wh.planes(b), np.uint32) == b).all()
    texts = ["A b c", None, "", " d\te ", "f " * 50, "g"]
    for piece in (1, 7, 1 << 20):
        assert all((x == y).all() for x, y in zip(wh.word_hashes(texts, piece), wh.word_hashes(texts)))
