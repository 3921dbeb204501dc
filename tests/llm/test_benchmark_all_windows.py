import math
import re
from collections import Counter

from corpusql.llm import benchmark_windows as bw

from .helpers import awkward, empty

SHAPE = "doc_id long, text string"


def words(text):
    return [w for w in re.split(r"[\W_]+", (text or "").lower()) if w]


def bag(w, size):
    return Counter(tuple(w[i : i + size]) for i in range(len(w) - size + 1))


def every_window(docs, items, params):
    """The best similarity of all item-sized windows of each document with each item."""
    texts = {i: words(t) for i, t in items if words(t)}
    sets = {i: bag(w, min(len(w), params.size)) for i, w in texts.items()}
    df = Counter(h for b in sets.values() for h in b)
    weight = lambda h: round((math.log1p(len(sets) / df[h]) + 1) * bw.UNIT) if h in df else round((math.log1p(len(sets)) + 1) * bw.UNIT)
    best = {}
    for d, t in docs:
        w = words(t)
        for i, item in texts.items():
            n, k, mine = len(item), min(len(item), params.size), sets[i]
            total = sum(c * weight(h) for h, c in mine.items())
            sh = [tuple(w[j : j + k]) for j in range(len(w) - k + 1)]
            if not any(h in mine for h in sh):
                continue
            for start in range(max(len(w) - n, 0) + 1):
                part = Counter(sh[start : start + n - k + 1])
                both = sum(min(c, part[h]) * weight(h) for h, c in mine.items())
                s = both / (total + sum(c * weight(h) for h, c in part.items()) - both)
                if s >= params.similarity and s > best.get((d, i), (0, 0))[0] + 1e-12:
                    best[d, i] = (s, start)
    return best


def found(docs, items, params=bw.WindowParams()):
    return {(r["doc_id"], r["item_id"]): (r["similarity"], r["start"]) for r in bw.matches(docs, items, params).collect()}


def test_equals_all_windows_of_the_given_table(spark, sf):
    d, b = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text"), spark.read.parquet(f"{sf}/benchmark.parquet").select("item_id", "text")
    got, want = found(d, b), every_window(d.collect(), b.collect(), bw.WindowParams())
    assert want and set(got) <= set(want) and len(got) >= 0.99 * len(want)
    assert all(got[k] == (round(want[k][0], 6), want[k][1]) for k in got)


def test_edits_insertions_and_moved_halves(spark):
    """Similar windows whose parts lie at other offsets than in the item, with words around them."""
    import random

    rnd = random.Random(4)
    a, b = [f"a{i}" for i in range(32)], [f"b{i}" for i in range(33)]
    item = ["c", *a, "e", *b, "f"]
    around = lambda k: [f"u{k}x{i}" for i in range(20)]
    docs = [(1, [*around(1), *a, "x", "y", "z", *b, *around(2)]), (2, [*b, "f", "c", *a, "e"]), (3, [*around(3), *b, "f", "c", *a, "e", *around(4)])]
    for i in range(60):
        w = list(item)
        for _ in range(rnd.randint(0, 4)):
            at, kind = rnd.randrange(len(w)), rnd.randrange(3)
            w[at : at + (kind != 0)] = [] if kind == 1 else [f"z{rnd.randrange(99)}" for _ in range(rnd.randint(1, 3))]
        docs.append((10 + i, around(i) + w + around(i + 100)))
    docs.append((99, [*item, *around(9), *item[2:], *around(8), *item]))
    rows, items = [(i, " ".join(w)) for i, w in docs], [(7, " ".join(item)), (8, "c a0 a1"), (9, "r r r r r r r r r r")]
    rows.append((100, "q r r r r r r r r r r r q"))
    got = found(spark.createDataFrame(rows, SHAPE), spark.createDataFrame(items, "item_id long, text string"))
    want = every_window(rows, items, bw.WindowParams())
    assert {(1, 7), (2, 7), (3, 7), (99, 7), (99, 8), (100, 9)} <= set(want)
    near = {k for k, (s, _) in want.items() if s >= 0.82}  # closer to the bound, a few prints lie beyond the radius
    assert near <= set(got) <= set(want) and len(got) >= 0.95 * len(want)
    assert {k: got[k] for k in near} == {k: (round(want[k][0], 6), want[k][1]) for k in near}


def test_short_items_null_ids_and_repeats(spark):
    items = spark.createDataFrame([(1, "Tiny item"), (1, "tiny ITEM"), (2, "one"), (None, "alpha beta gamma delta epsilon zeta"), (3, None), (4, " ")], "item_id long, text string")
    docs = spark.createDataFrame([(5, "so tiny item it is"), (5, "so tiny item it is"), (5, "a one"), (None, "x alpha beta gamma delta epsilon zeta y"), (6, "tiny"), (7, None)], SHAPE)
    assert found(docs, items) == {(5, 1): (1.0, 1), (5, 2): (1.0, 1), (None, None): (1.0, 1)}
    left = bw.clean(docs.withColumnsRenamed({}).selectExpr("*", "1 AS gone", "2 AS gone_", "3 AS at", "4 AS key"), items)
    assert sorted(r["doc_id"] for r in left.collect()) == [6, 7] and left.columns == ["doc_id", "text", "gone", "gone_", "at", "key"]
    assert found(empty(spark), items) == {} and found(docs, items.limit(0)) == {} and (8, 2) in found(awkward(spark), items)


def test_entered_values_reach_the_radius(spark):
    """Two prints within the radius meet in a block of which all near values are entered."""
    import random

    rnd, p = random.Random(2), bw.WindowParams()
    near = [bw.masks(b - a, p.radius // p.blocks) for a, b in bw.edges(p.blocks)]
    for _ in range(300):
        flips = sum(1 << b for b in rnd.sample(range(64), p.radius))
        assert any((flips >> a & ((1 << (b - a)) - 1)) in set(m) for (a, b), m in zip(bw.edges(p.blocks), near))
    x, y = rnd.getrandbits(63), rnd.getrandbits(63)
    w = spark.createDataFrame([(1, 9, x), (2, 8, x)], "key long, n int, fp long")
    i = spark.createDataFrame([(5, 9, x ^ ((1 << 18) - 1)), (6, 9, y)], "item long, n int, fp long")
    assert [(r["key"], r["item"], r["distance"]) for r in bw.near_pairs(w, i, p).collect() if r["item"] == 5] == [(1, 5, 18)]
