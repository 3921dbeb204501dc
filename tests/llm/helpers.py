"""Plain reference versions and awkward inputs."""

import re
from collections import Counter

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, h string, length long, bucket int, node long, w string, " \
    "base string, linked string, own int, gone int, _gone int, _row int, body long, at int, item long, key long, weak int, bin int"


def awkward(spark, extra=()):
    """Nulls, blanks, a very long text, ties, repeated rows, and extra columns named like internal ones."""
    long = " ".join(f"word{i % 997} AKIA{'Q' * 18}" if i % 5000 == 0 else f"word{i % 997}" for i in range(40_000))
    texts = [(1, "Same text here with ten words in it for you all"), (2, "same text HERE with ten words in it for you all"), (3, None), (4, ""),
             (5, " \n\t "), (6, long), (7, long + " end"), (8, "one"), (8, "one"), (9, "\u00c9t\u00e9 \U0001f600 na\u00efve\u00a0word"), (10, "a b c"), (None, "null id text")]
    rows = [(i, t, None, None if i == 9 else "s", None, "x", 1, 1, 1, "x", "b", "l", *[1] * 10) for i, t in [*texts, *extra]]
    return spark.createDataFrame(rows, SCHEMA)


def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def components(n, links):
    par = {i: i for i in n}

    def f(x):
        while par[x] != x:
            par[x] = par[par[x]]
            x = par[x]
        return x

    for a, b in links:
        a, b = f(a), f(b)
        par[max(a, b)] = min(a, b)
    return {i: f(i) for i in n}


def shingles(text, k):
    w = WORD.findall((text or "").translate(LOWER))
    return frozenset(tuple(w[i : i + k]) for i in range(len(w) - k + 1)) if len(w) >= k else frozenset([tuple(w)] if w else [])


def near_links(sets):
    inv = {}
    for i, s in sets.items():
        for x in s:
            inv.setdefault(x, []).append(i)
    for i, s in sets.items():
        for j, n in Counter(j for x in s for j in inv[x] if j < i).items():
            if 100 * n >= 80 * (len(s) + len(sets[j]) - n):
                yield i, j
