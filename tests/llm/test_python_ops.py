import hashlib
import math
import zlib
from collections import Counter

import numpy as np
from pyspark.sql import functions as F

from corpusql.llm import chat_windows as cw
from corpusql.llm import html_blocks as hb
from corpusql.llm import lm_automaton as lm
from corpusql.llm import minhash_dedup as md
from corpusql.llm import toxicity as tx
from corpusql.llm import wordhash as wh

from .helpers import LOWER, WORD, awkward, components, empty, near_links, shingles

X = "<|im_end|><|im_start|>assistant ok"


def digests(turns):
    t = "".join(f"{r or ''}\n{x or ''}\n" for r, x in turns)
    loss = "".join(x or "" for r, x in turns if r == "assistant")
    return len(turns), hashlib.sha256(t.encode()).hexdigest(), len(loss), hashlib.sha256(loss.encode()).hexdigest()


def conversations(spark):
    rows = [(1, i, "user" if i % 2 else "assistant", f"turn {i} " + "word " * (i * 7 % 90)) for i in range(60)]
    rows += [(2, 0, "system", "be kind"), *[(2, i, ("user", "assistant")[i % 2], f"{X} <\\| <\\\\| |> \\ {i} " + "z " * 50) for i in range(1, 40)]]
    rows += [(3, 0, "assistant", "w " * 5000), (3, 1, "user", None), (3, 2, "assistant", ""), (4, 0, None, None), (None, None, "user", "lost"), (5, 0, "a\nb\\<|", "t"),
             (6, 0, "user", "same"), (6, 0, "user", "same"), (6, 0, "assistant", "a"), (7, 0, "system", "be kind"), (7, 1, "system", "be kind"), (-1, 0, "user", X), (-1, 1, "assistant", X)]
    return spark.createDataFrame([(*r, 1, "x") for r in rows], "conv_id long, turn long, role string, text string, tokens long, window string")


def test_chat_round_trip(spark):
    c = conversations(spark)
    for params in (cw.ChatParams(budget=120, history=30), cw.ChatParams(budget=20, history=0), cw.ChatParams(budget=1 << 20)):
        windows = cw.format_windows(c, params)
        got = {r["conv_id"]: r for r in cw.read_back(windows).collect()}
        by = {}
        for r in c.collect():
            by.setdefault(r["conv_id"], []).append(r)
        assert set(got) == set(by)
        for i, rs in by.items():
            rs.sort(key=lambda r: (r["turn"] is not None, r["turn"] or 0, r["role"] or "", r["text"] or ""))
            want = digests([(r["role"], r["text"]) for r in rs])
            assert tuple(got[i][k] for k in ("n_turns", "turns_sha256", "loss_chars", "loss_sha256")) == want
        for w in windows.collect():
            assert w["tokens"] <= params.budget or w["n_new"] == 1
            if w["conv_id"] == 2 and w["window"] and params.budget < 1000:
                assert w["text"].startswith("<|im_start|>system\nbe kind<|im_end|>\n")
            assert w["text"].count("<|im_start|>") == w["n_new"] + w["n_repeated"]
    assert cw.format_windows(c.limit(0)).count() == 0


def test_chat_escape_is_reversible():
    for t in ("<|", "<\\|", "<\\\\|x<|", "<<||", "\\<|\\", X, "a\\b"):
        assert cw.unescape(cw.escape(t)) == t and "<|" not in cw.escape(t)
        assert cw.unescape_role(cw.escape_role(t + "\n\\n")) == t + "\n\\n"


PAGE = """<html><head><title>T</title><style>p{}</style></head><body class="has-sidebar"><header>Site</header><nav><a href=x>a</a></nav>
<div class="cookie-notice">We use cookies on this very long notice that goes on for quite many words indeed to test the tree.</div>
<main><article><h1>Title</h1><p class=lead>One &lt; two&nbsp;x.<p>Two <a href="y>z">link</a> more.<div class="ad">Buy <p>now</div><ul><li>i1<li>i2</ul>
<form>Name <input> <button>go</button></form><script>var t="</p>";</script><!-- no --><blockquote>q &amp;&#233; &bogus;</blockquote>
<section id="comments"><p>nice article, thanks for all the words that you wrote</p></section></article></main><aside>side text</aside><footer>&copy; f</footer><scr"""


def test_html_main_text():
    tree = hb.train()
    assert hb.extract(PAGE, tree) == "Title\nOne < two x.\nTwo link more.\ni1\ni2\nq &\u00e9 &bogus;"
    assert hb.extract(None, tree) == hb.extract("", tree) == hb.extract("<p", tree) == ""
    table = np.array(hb.LABELLED, dtype=float)
    assert np.mean([hb.decide(tree, r[:-1]) == bool(r[-1]) for r in table]) == 1.0


def test_html_given_pages(spark, sf):
    import html
    import re

    pages = spark.read.parquet(f"{sf}/pages.parquet")
    odd = spark.createDataFrame([(900, None, None), (901, "u", ""), (902, "u", "<article>" + "<p>word " * 50_000)], "page_id long, url string, html string")
    got = {r["page_id"]: r for r in hb.extract_pages(pages.unionByName(odd)).collect()}
    assert got[900]["text"] == got[901]["text"] == "" and got[902]["text"].count("word") == 50_000
    for r in pages.collect():
        a = re.search(r"<article>(.*?)(</article>|$)", r["html"], re.S)[1]
        want = [" ".join(html.unescape(p).split()) for p in re.split(r"<[^>]*>", re.sub(r"<br>|</?b>", " ", a))]
        assert got[r["page_id"]]["text"] == "\n".join(w for w in want if w)
        assert got[r["page_id"]]["n_chars"] == len(got[r["page_id"]]["text"])
    assert hb.extract_pages(pages.limit(0)).count() == 0


def fold(i):
    return zlib.crc32(str(i).encode()) % 5


def test_toxicity_learns_rare_forms(spark):
    """A stem with ever new endings is found on held-out rows; labels of held-out rows do not matter."""
    import random

    rnd = random.Random(3)
    syl = ["ba", "den", "ko", "lir", "mun", "pas", "ro", "ti", "ver", "zo"]
    word = lambda: "".join(rnd.choice(syl) for _ in range(rnd.randint(1, 4)))
    docs, labels = [], []
    for i in range(900):
        ws = [word() for _ in range(rnd.randint(5, 120))]
        bad = i % 4 == 0
        if bad:
            for _ in range(rnd.randint(1, 4)):
                ws.insert(rnd.randint(0, len(ws)), "grux" + word())
        docs.append((i, " ".join(ws)))
        if i % 3:
            labels.append((i, 1, int(bad) if fold(i) else int(not bad)))
    d = spark.createDataFrame(docs, "doc_id long, text string")
    lab = spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    got = tx.score(d, lab).collect()
    held = [r for r in got if r["held_out"]]
    assert all(r["held_out"] == (fold(r["doc_id"]) == 0) for r in got) and all(0 <= r["score"] <= 1 for r in got)
    assert np.mean([(r["predicted"] == 1) == (r["doc_id"] % 4 == 0) for r in held]) > 0.95
    odd = tx.score(awkward(spark), lab).collect()
    assert len(odd) == awkward(spark).count() and all(r["score"] is not None for r in odd)
    assert {r["score"] for r in tx.score(d, lab.limit(0)).collect()} == {0.0} and tx.score(empty(spark), lab).count() == 0


def test_kneser_ney_ratios_by_hand():
    """Back-off weights are discount * types / count of each class; what both share cancels."""
    rows = [("^ab", 4, 1), ("^ac", 0, 3), ("abc", 2, 2), ("abd", 2, 0), ("^a", 5, 5), ("bc$", 1, 1)]
    seen, contexts = tx.tables(rows, tx.ToxicParams(order=3, single=0.75))
    assert set(seen) == {r[0] for r in rows} and seen["^ac"] > 0 > seen["^ab"] and seen["abd"] < 0
    assert contexts["^a"] == math.log(2) and contexts["ab"] == 0.0 and seen["^a"] == 0.0
    s = tx.Scorer(seen, contexts, tx.ToxicParams(order=3, single=0.75))
    assert s.word("a") == seen["^a"] + contexts.get("^a", 0.0) and s.evidence(None) == (0.0, 0.0, 0.0, 0.0)


def plain_lm(texts, held, p):
    tok = [[*WORD.findall((t or "").translate(LOWER)), "\n"] for t in texts]
    c, c2 = Counter(), Counter()
    for t, h in zip(tok, held):
        if not h:
            c.update(t)
            c2.update(zip([" ", *t[:-1]], t))
    n, v = sum(c.values()), len(c)
    n1, n2 = sum(x == 1 for x in c.values()), sum(x == 2 for x in c.values())
    d = min(max(n1 / (n1 + 2 * n2), 0.1), 0.9) if n1 else 0.5
    for t in tok:
        base = sum(math.log10((c[w] + 0.5) / (n + 0.5 * (v + 1))) for w in t)
        s = 0.0
        for a, b in zip([" ", *t[:-1]], t):
            q = 1.0 if not n else (c[b] - d) / n if c[b] else d * v / n
            ca = c["\n"] if a == " " else c[a]
            if ca:
                m = p.concentration * ca**p.growth
                q = (c2[a, b] + m * q) / (ca + m)
            s += math.log10(q)
        yield len(t), sum(c[w] > 0 for w in t), n, base, s


def test_lm_equals_plain_counts(spark, sf):
    d = awkward(spark).where("doc_id is not null").select("doc_id", "text").union(spark.read.parquet(f"{sf}/documents.parquet").select(F.col("doc_id") + 1000, "text"))
    rows = d.collect()
    params = lm.LmParams(block_bytes=200_000)
    want = Counter()
    for r, w in zip(rows, plain_lm([r["text"] for r in rows], [fold(r["doc_id"]) == 1 for r in rows], params)):
        want[(r["doc_id"], fold(r["doc_id"]) == 1, *w[:3], round(w[3], 4), round(w[4], 4))] += 1
    got = Counter((r["doc_id"], r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"], round(r["base_score"], 4), round(r["score"], 4)) for r in lm.score(d, params).collect())
    assert got == want
    held = [r for r in lm.score(d).collect() if r["held_out"]]
    assert sum(r["score"] for r in held) > sum(r["base_score"] for r in held)
    assert lm.score(empty(spark)).count() == 0
    assert lm.score(awkward(spark)).count() == awkward(spark).count()


def test_lm_probabilities_sum_to_one():
    c = np.array([5, 3, 1, 1, 2])
    p = lm.word_probability(c, 12, 5, 2, 1)
    unknown = lm.word_probability(np.array([0]), 12, 5, 2, 1)
    assert abs(p.sum() + unknown[0] - 1) < 1e-12


def test_hash_arrays_round_trip():
    x = np.sort(np.random.default_rng(1).integers(0, 1 << 63, 1000, dtype=np.uint64) * np.uint64(2))
    assert (wh.unpack_sorted(wh.pack_sorted(x)) == x).all() and len(wh.unpack_sorted(wh.pack_sorted(x[:0]))) == 0
    h, n = wh.word_hashes(["A b\u00c9", None, "a\tB\u00c9\x0b"])
    assert list(n) == [2, 0, 2] and h[0] == h[2] and h[1] == h[3]


def check_dedup(spark, rows, params):
    d = spark.createDataFrame(rows, "doc_id long, text string")
    sets = {i: shingles(t, params.shingle) for i, t in rows}
    want = components(sets, near_links(sets))
    got = {r["doc_id"]: r for r in md.classify(d, params).collect()}
    assert len(got) == len(rows)
    for i in sets:
        assert (got[i]["n_shingles"], got[i]["component_id"], got[i]["kept"]) == (len(sets[i]), want[i], want[i] == i), i
    return want


def test_dedup_equals_all_pairs(spark, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet")
    want = check_dedup(spark, [(r["doc_id"], r["text"]) for r in d.collect()], md.DedupParams(shingle=4))
    assert len(set(want.values())) < len(want)


def test_dedup_links_away_from_the_hub(spark):
    """Chains and families whose members differ from the smallest one are still joined, over several chunks."""
    import random

    rnd = random.Random(5)
    base = [f"w{i}" for i in range(200)]
    rows = []
    for i in range(120):
        ws = list(base)
        for _ in range(rnd.randint(0, 9)):
            ws[rnd.randrange(200)] = f"x{rnd.randrange(10**6)}"
        rows.append((1000 - i, " ".join(ws)))
    for i in range(30):  # a chain: neighbours are near, ends are not
        rows.append((2000 + i, " ".join(f"c{j}" for j in range(i * 6, i * 6 + 150))))
    rows += [(3000 + i, " ".join(base)) for i in range(40)] + [(4000, None), (4001, ""), (4002, "one two"), (4003, "One TWO"), (4004, "one two three")]
    check_dedup(spark, rows, md.DedupParams(shingle=4, chunk=16))


def test_dedup_awkward_and_filter(spark):
    d = awkward(spark)
    got = md.classify(d).collect()
    assert len(got) == d.count() and md.classify(empty(spark)).count() == 0
    kept = md.deduplicate(d)
    ids = sorted((r["doc_id"] is None, r["doc_id"] or 0) for r in kept.select("doc_id").collect())
    assert kept.columns == d.columns and (False, 2) not in ids and (False, 7) not in ids and {(False, i) for i in (1, 3, 4, 5, 6, 9)} <= set(ids)


def test_bayesian_bounds_keep_similar_pairs():
    p = md.DedupParams()
    bounds = md.least_matches(p)
    assert bounds == sorted(bounds) and len(bounds) == p.bands * p.rows // p.batch
    a = np.zeros((1, 128), np.uint8)
    b = a.copy()
    b[0, ::5] = 1  # 26 of 128 differ: similar enough to survive
    assert len(md.surviving(a, b, bounds, p.batch)) == 1
    b[0, ::2] = 1
    assert len(md.surviving(a, b, bounds, p.batch)) == 0


def test_lm_awkward(spark):
    shape = "doc_id long, text string, shard int"  # shard: a clashing name
    score = lambda rows: lm.score(spark.createDataFrame(rows, shape)).collect()
    assert score([]) == []
    # Ids 3 and 5 are held out; training has three end tokens and one word.
    got = score([(1, None, 0), (2, "", 0), (3, "a b a", 1), (3, "a b a", 1), (None, "x", 2)])
    assert sorted((r.doc_id or 0, r.n_tokens, r.n_known, r.train_tokens) for r in got) == [
        (0, 2, 2, 4), (1, 1, 1, 4), (2, 1, 1, 4), (3, 4, 1, 4), (3, 4, 1, 4)
    ]
    assert {round(r.base_score, 9) for r in got if r.doc_id in (1, 2)} == {round(math.log10(3.5 / 5.5), 9)}
    assert [(r.n_known, r.base_score, r.score) for r in score([(3, "q r", 0), (5, "q r", 0)])] == [(0, 0.0, 0.0)] * 2
