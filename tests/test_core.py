import math
import statistics

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from corpusql import evaluate as E
from corpusql import workload
from corpusql.catalog import Catalog, supplier_catalog
from corpusql.extractors import base as B
from corpusql.extractors.literal import train_literal
from corpusql.extractors.weighted import train_weighted, tune
from corpusql.functions import measures as M
from corpusql.functions.staging import stage
from corpusql.operators import clean as C
from corpusql.operators import querylearn as Q
from corpusql.operators import retrieve as R
from corpusql.operators import sampling as SM
from corpusql.operators import search as S
from corpusql.operators import view as V
from corpusql.operators.verify import verify
from corpusql.plans import baselines, cost, optimizer, spj
from corpusql.plans import stats as ST
from corpusql.sources import planted as P

share = st.floats(0, 1)


# --- measures and cost formulas ----------------------------------------------------------------------


def test_boost_by_hand():
    a, b = cost.PickStats(10, 1, 1, 2, 1), cost.PickStats(20, 1, 2, 1, 0.8)
    assert cost.est_precision([a, b], boost=False) == pytest.approx(0.4)
    assert cost.est_precision([a, b]) == pytest.approx(0.667 * 0.889, abs=1e-3)
    assert cost.est_precision([a]) == 0.5 and cost.est_recall([a]) == 10
    assert cost.est_time([a]) == 20 and cost.est_time([a, b]) == 80
    assert cost.est_recall([a, b], 30) == pytest.approx(30 * cost.est_precision([a, b]))
    assert cost.est_precision([cost.PickStats(1, 1, 1, 0, 0)]) == 0


@given(share)
def test_boost_is_monotone_and_not_below(p):
    b = 2 * p / (1 + p)
    assert p - 1e-12 <= b <= 1 and (b == p) == (p in (0, 1)) or abs(b - p) < 1e-9


@given(st.lists(st.tuples(share, st.floats(0.01, 100), st.floats(1, 1e4)), min_size=2, max_size=8), st.floats(0.1, 1e4), share)
@settings(max_examples=60)
def test_ideal_size_cancels(plans, scale, w):
    """Scaling all recalls by one factor never changes which of two plans is better."""
    g = [M.goodness(M.quality(p, r), 1 / s, w) for p, r, s in plans]
    k = [M.goodness(M.quality(p, r * scale), 1 / s, w) for p, r, s in plans]
    for i in range(len(g)):
        for j in range(len(g)):
            if g[i] > g[j] * (1 + 1e-9):
                assert k[i] > k[j] * (1 - 1e-9)


def test_goodness_edges():
    assert M.goodness(0.0, 5.0, 0.0) == 0.0 and M.goodness(0.5, 2.0, 0.0) == 2.0 and M.goodness(0.5, 2.0, 1.0) == 0.5
    with pytest.raises(ValueError):
        M.goodness(1, 1, 1.5)
    assert M.quality(0.25, 1.0) == 0.5 and M.f_measure(0.5, 1.0) == pytest.approx(2 / 3) and M.f_measure(0, 0) == 0
    assert M.quality(0.25, 1.0, alpha=1.0) == 0.25


def test_hit_estimates_and_strata():
    assert cost.docs_prom_const(1000, 100, 50) == 5
    assert cost.docs_prom_const(1000, 100, 50, [30, 40], "cooccurring") == 50
    assert cost.docs_prom_const(1000, 20, 50, [30, 5], "cooccurring") == 20
    assert cost.combine_strata(4.0, 1.0, 100, 300) == 1.75 and cost.combine_strata(4, 1, 0, 0) == 0
    a = cost.PickStats(100, 0, 0, 2.0, 1)
    assert cost.join_cardinality(10, [a, a], [50, 100]) == pytest.approx(10 * 4 * 2) and cost.join_cardinality(0, [a], [50], floor=0.5) == 2


def test_t_and_normal_quantiles():
    assert M.t_quantile(0.95, 10) == pytest.approx(1.8125, abs=1e-4) and M.t_quantile(0.975, 5) == pytest.approx(2.5706, abs=1e-4)
    assert M.z_quantile(0.975) == pytest.approx(1.95996, abs=1e-4)
    assert ST.paired_t([(3, 1), (4, 1), (6, 2)]) == pytest.approx(3 / (1 / math.sqrt(3)))


def test_precision_recall_with_nulls(spark):
    r = spark.createDataFrame([("a", None), ("a", None), ("b", "x")], "k string, v string")
    i = spark.createDataFrame([("a", None), ("c", "y"), ("d", "z")], "k string, v string")
    assert M.precision_recall(r, i) == (0.5, pytest.approx(1 / 3)) and M.precision(r.limit(0), i) == 0.0


def test_spearman_with_ties(spark):
    df = spark.createDataFrame([(1, 1.0, 10.0), (1, 2.0, 10.0), (1, 3.0, 30.0), (2, 1.0, 5.0), (2, 1.0, 6.0)], "q int, e double, a double")
    got = {r["q"]: r["spearman"] for r in M.spearman(df, "e", "a", ["q"]).collect()}
    assert got[1] == pytest.approx(0.8660254) and got[2] is None


# --- queries and plans --------------------------------------------------------------------------------


def test_parser_accepts_the_class_and_nothing_else(spark):
    c = supplier_catalog()
    q = spj.parse_spj(spark, "SELECT DISTINCT supplier, nation FROM supplier_info WHERE 'x' = customer AND supplier = 'it''s'", c)
    assert q == spj.SpjQuery("supplier_info", ("supplier", "nation"), (("customer", "x"), ("supplier", "it's")), True)
    assert spj.parse_spj(spark, "select * from supplier_info", c).select == ("supplier", "nation", "customer")
    for bad in ("nation > 'a'", "nation = 1", "nation = 'a' OR nation = 'b'", "nation LIKE 'a%'", "nation IN ('a')", "nation = customer", "NOT nation = 'a'"):
        with pytest.raises(spj.UnsupportedQuery):
            spj.parse_spj(spark, f"SELECT supplier FROM supplier_info WHERE {bad}", c)
    for bad in ("SELECT a FROM supplier_info", "SELECT count(*) FROM supplier_info", "SELECT supplier FROM other", "SELECT supplier AS s FROM supplier_info",
                "SELECT supplier FROM supplier_info ORDER BY 1", "SELECT a.supplier FROM supplier_info a JOIN supplier_info b"):
        with pytest.raises(spj.UnsupportedQuery):
            spj.parse_spj(spark, bad, c)


def test_relations_and_dominance():
    c = supplier_catalog()
    loc, acct = c.relations["located_in"], c.relations["key_account"]
    q = spj.bind(spj.SpjQuery("supplier_info", ("supplier", "customer"), (("nation", "F"),)), c)
    assert [r.name for r in spj.needed_relations(q, c)] == ["located_in", "key_account"]
    assert spj.applicable(q, loc) == (spj.CONST_PROBE, spj.PROMISING_CONST) and spj.applicable(q, acct) == (spj.FULL_SCAN, spj.PROMISING)
    assert len(spj.applicable(q, loc, prune=False)) == 4 and len(optimizer.enumerate_plans(q, c)) == 64
    one = spj.bind(spj.SpjQuery("supplier_info", ("nation",), ()), c)
    assert len(optimizer.enumerate_plans(one, c)) == 8 and len(spj.needed_relations(one, c, keep_all=True)) == 2
    key = spj.bind(spj.SpjQuery("supplier_info", ("supplier",), (("supplier", "s"),)), c)
    assert len(spj.needed_relations(key, c)) == 2 and all(spj.conditioned(key, r) for r in (loc, acct))
    with pytest.raises(ValueError):
        d = Catalog()
        d.relation("a", "k", "x"), d.relation("b", "k", "x"), d.view("v", ["a", "b"])


def test_three_relations_enumerate():
    c = supplier_catalog()
    c.relation("in_region", "supplier", "region", c.relations["located_in"].extractors)
    c.view("three", ["located_in", "key_account", "in_region"])
    assert len(optimizer.enumerate_plans(spj.bind(spj.SpjQuery("three", ("*",)), c), c)) == 512


class FixedStats:
    """Every extractor and retrieval with its own made-up statistics."""

    def __init__(self):
        base = {"boot_literal": (1, 0.6, 0.5), "boot_weighted_balanced": (2.4, 0.9, 0.75), "boot_weighted_precise": (1.6, 0.5, 0.48), "boot_weighted_complete": (2.8, 1.2, 0.8)}
        docs = {spj.FULL_SCAN: (1000, 0.3), spj.PROMISING: (150, 1.5), spj.CONST_PROBE: (60, 0.8), spj.PROMISING_CONST: (20, 1.6)}
        self.of = {(e, x): cost.PickStats(n, 1.2, c, t * k, g * k) for e, (c, t, g) in base.items() for x, (n, k) in docs.items()}

    def pick(self, q, p):
        return self.of[p.extractor, p.retrieval]

    def offline(self, relation, e, x):
        return self.of[e, x]

    def join_card(self, q, picks):
        return math.prod(self.pick(q, p).tuples_per_doc * self.pick(q, p).n_docs for p in picks) / 1000


def test_optimizer_moves_with_w():
    c, s = supplier_catalog(), FixedStats()
    q = spj.bind(spj.SpjQuery("supplier_info", ("supplier",), (("nation", "F"),)), c)
    w0, w1 = optimizer.choose_plan(q, 0, s, c), optimizer.choose_plan(q, 1, s, c)
    assert w0.strategy.picks[0].retrieval == spj.PROMISING_CONST and w0.strategy.picks[0].extractor == "boot_literal"
    assert w1.strategy.picks[0].retrieval == spj.CONST_PROBE and w1.estimate.seconds > w0.estimate.seconds
    full = optimizer.rank_plans(q, 1, s, c, prune=False)
    assert full[0].estimate.quality >= w1.estimate.quality
    both = spj.bind(spj.SpjQuery("supplier_info", ("*",), (("nation", "F"),)), c)
    ranked = optimizer.rank_plans(both, 0.5, s, c)
    assert len(ranked) == 64 and ranked == sorted(ranked, key=lambda r: -r.goodness)
    assert all(p in [x.picks[0] for x in (r.strategy for r in ranked)] for p in optimizer.pareto_plans(both, s, c)["located_in"])
    none = spj.bind(spj.SpjQuery("supplier_info", ("nation",)), c)
    assert optimizer.choose_plan(none, 1, None, c).strategy.picks[0].retrieval == spj.FULL_SCAN
    with pytest.raises(ValueError):
        optimizer.choose_plan(q, 1, None, c)


def test_baselines_are_fifteen():
    c, s = supplier_catalog(), FixedStats()
    got = baselines.fixed_baselines(c, s)
    assert len(got) == 15 == len(baselines.names()) and "fixed_fast_FULL_SCAN" not in got
    assert got["fixed_fast_PROMISING"]["located_in"] == "boot_literal" and got["fixed_precise_CONST_PROBE"] == got["fixed_precise_FULL_SCAN"]
    q = spj.bind(spj.SpjQuery("supplier_info", ("*",), (("nation", "F"),)), c)
    plan = baselines.baseline_plan(q, "fixed_complete_CONST_PROBE", got["fixed_complete_CONST_PROBE"], c)
    assert [p.retrieval for p in plan.picks] == [spj.CONST_PROBE, spj.PROMISING]


def test_workload_counts():
    c = supplier_catalog()
    consts = {k: k for _, _, wh in workload.QUERIES for _, k in wh}
    qs = [spj.bind(q, c) for q in workload.workload(consts)]
    sel = [q for q in qs if q.where]
    assert len(qs) == 33 and len(sel) == 24
    assert sum(len(spj.needed_relations(q, c)) for q in sel) == 42
    assert sum(bool(spj.conditioned(q, r)) for q in sel for r in spj.needed_relations(q, c)) == 27


# --- search, retrieval, cleaning ---------------------------------------------------------------------------


@pytest.fixture(scope="module")
def small(spark):
    d = spark.createDataFrame(
        [(1, "Acme Corp keeps its head office in Oslo."), (2, "Acme sold goods. In Oslo it rains"), (3, "Nothing here"), (4, "acme ACME head"), (70_000, "head office of Acme")],
        "doc_id long, text string",
    )
    return d, S.build_index(d)


def ids(df):
    return sorted(r["doc_id"] for r in df.collect())


def test_search(small):
    d, ix = small
    assert ids(S.search_all(ix, ["acme"])) == [1, 2, 4, 70_000] and ids(S.search_all(ix, ["Acme", "head office"])) == [1, 70_000]
    assert ids(S.search_phrase(ix, d, "Head office")) == [1, 70_000] and ids(S.search_phrase(ix, d, "office head")) == []
    assert S.count_hits(ix, ["head"]) == 3 and S.count_hits(ix, ["acme", "oslo"]) == 2 and S.count_hits(ix, ["zebra"]) == 0
    with pytest.raises(ValueError):
        S.search_all(ix, ["  "])


def test_retrieval_containment(small):
    d, ix = small
    queries = [("head",), ("oslo", "rains")]
    prom, const = set(ids(R.promising(ix, queries))), set(ids(R.const_probe(ix, d, ["Acme Corp"])))
    assert prom == {1, 2, 4, 70_000} and const == {1}
    assert set(ids(R.promising_const(ix, d, queries, ["Acme"]))) == prom & set(ids(R.const_probe(ix, d, ["Acme"])))
    assert ids(R.promising(ix, [])) == [] and ids(R.fetch(d, R.promising(ix, queries))) == sorted(prom)


def test_clean_worked_example(spark):
    """Surfaces merge, the longest names the entity, the wrong value is outvoted, values are voted one by one."""
    loc = spark.createDataFrame([(1, "Big Apple", "Oslo", 1.0), (2, "Big Apple Corp", "Oslo", 1.0), (3, "Big Apple Corp", "Rome", 1.0), (4, "Zed", "Bonn", 1.0)], "doc_id long, supplier string, nation string, confidence double")
    acct = spark.createDataFrame([(5, "Big Apple Corp", "Ann", 1.0), (6, "Yak", "Bob", 1.0)], "doc_id long, supplier string, customer string, confidence double")
    extra = spark.createDataFrame([(9, f"Name{i} Corp", "Oslo", 1.0) for i in range(30)], loc.schema)
    cleaned, canon = C.clean({"loc": stage(loc.union(extra), "a"), "acct": stage(acct, "b")}, ("supplier",), {"loc": ("nation",), "acct": ("customer",)})
    v = {r["supplier"]: (r["nation"], r["customer"]) for r in V.build_view([cleaned["loc"], cleaned["acct"]], ("supplier",)).collect()}
    assert v["Big Apple Corp"] == ("Oslo", "Ann") and "Big Apple" not in v and v["Zed"] == ("Bonn", None) and v["Yak"] == (None, "Bob")
    raw, _ = C.clean({"loc": loc}, ("supplier",), {"loc": ("nation",)}, C.CleaningOptions(reconcile=False, vote=False))
    assert raw["loc"].count() == 4


def test_vote_ties_and_resolvers(spark):
    r = spark.createDataFrame([("a", "y", "p", 0.9), ("a", "x", "p", 0.1), ("a", "z", "q", 0.5), ("b", None, "q", 1.0)], "k string, v string, u string, confidence double")
    got = {x["k"]: (x["v"], x["u"]) for x in C.vote(r, ("k",), ("v", "u")).collect()}
    assert got == {"a": ("x", "p"), "b": (None, "q")}
    assert {x["k"]: x["v"] for x in C.vote(r, ("k",), ("v",), "confidence_sum").collect()}["a"] == "y"
    with pytest.raises(ValueError):
        C.vote(r, ("k",), ("v",), "coin")


@pytest.mark.parametrize("scheme,t", [("word", 0.9), ("word", 0.5), ("qgram", 0.7), ("jaccard", 0.5), ("edit", 0.8)])
def test_similar_keys_equal_all_pairs(spark, scheme, t):
    names = [f"{a} {b}{c}" for a in ("North", "South", "Nord") for b in ("Star", "Stern", "Sta") for c in ("", " Corp", " Corp Ltd")] + ["X", "", "North  star"]
    keys = stage(spark.createDataFrame([(n,) for n in sorted(set(names))], "surface string"), "k")
    got = {(r["a"], r["b"]): r["sim"] for r in C.similar_keys(keys, t, scheme).collect()}
    if scheme in ("word", "qgram"):
        vec = {}
        for r in C.weights(keys, scheme).collect():
            vec.setdefault(r["surface"], {})[r["token"]] = r["w"]
        sim = lambda a, b: sum(w * vec.get(b, {}).get(k, 0) for k, w in vec.get(a, {}).items())
    elif scheme == "jaccard":
        s = lambda x: set(x.lower().split())
        sim = lambda a, b: len(s(a) & s(b)) / len(s(a) | s(b)) if s(a) and s(b) else 0
    else:
        def lev(a, b):
            row = list(range(len(b) + 1))
            for i, x in enumerate(a, 1):
                prev, row[0] = row[0], i
                for j, y in enumerate(b, 1):
                    prev, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, prev + (x != y))
            return row[-1]
        sim = lambda a, b: 1 - lev(a.lower(), b.lower()) / max(len(a), len(b), 1)
    ns = sorted(set(names))
    want = {(a, b) for i, a in enumerate(ns) for b in ns[i + 1 :] if sim(a, b) >= t}
    assert set(got) == want


def test_groups_and_names(spark):
    p = spark.createDataFrame([(f"n{i:02}", f"n{i + 1:02}", 1.0) for i in range(20)] + [("x", "yy", 1.0)], "a string, b string, sim double")
    g = stage(C.entity_groups(p), "g")
    got = {r["surface"]: r["root"] for r in g.collect()}
    assert {got[f"n{i:02}"] for i in range(21)} == {"n00"} and got["yy"] == "x"
    assert {r["canonical"] for r in C.canonicalize(g).collect()} == {"n00", "yy"} and {r["canonical"] for r in C.canonicalize(g, "shortest").collect()} == {"n00", "x"}
    with pytest.raises(RuntimeError):
        C.entity_groups(p, max_rounds=1)


def test_key_condition_goes_below_the_outer_join(spark):
    a, b = spark.createDataFrame([("k", "1"), ("l", "2")], "k string, a string"), spark.createDataFrame([("k", "3")], "k string, b string")
    v = V.answer(V.build_view([a, b], ("k",), (("k", "k"),)), spj.SpjQuery("v", ("k", "a", "b"), (("k", "k"),)))
    assert [tuple(r) for r in v.collect()] == [("k", "1", "3")]
    w = V.answer(V.build_view([a, b], ("k",)), spj.SpjQuery("v", ("k",), (("a", "2"),)))
    assert "FullOuter" not in w._jdf.queryExecution().optimizedPlan().toString() and [r[0] for r in w.collect()] == ["l"]


# --- labels --------------------------------------------------------------------------------------------------


def test_null_and_component_rules(spark):
    ans = spark.createDataFrame([("a", "1", "x"), ("a", "1", None), ("b", None, "y"), ("c", "2", "bad"), ("c", "2", None)], "k string, n string, c string")
    t = {"n": spark.createDataFrame([("a", "1"), ("c", "2")], "k string, n string"), "c": spark.createDataFrame([("a", "x"), ("b", "y")], "k string, c string")}
    got = {(r["k"], r["n"], r["c"]): r["correct"] for r in E.label(ans, "k", t).collect()}
    assert got == {("a", "1", "x"): True, ("a", "1", None): False, ("b", None, "y"): True, ("c", "2", "bad"): False, ("c", "2", None): True}
    soft = {(r["k"], r["n"], r["c"]): r["correct"] for r in E.label(ans, "k", t, manual=False).collect()}
    assert soft["c", "2", "bad"] is None and soft["a", "1", None] is False
    assert E.overhead_report(100, 10, 60)["break_even_queries"] == 2


# --- sampling ---------------------------------------------------------------------------------------------------


def test_samples_nest_and_repeat(spark):
    d = spark.range(500).withColumnRenamed("id", "doc_id")
    p = SM.SampleParams()
    a, b = set(ids(SM.first_in_order(d, 20, p))), set(ids(SM.first_in_order(d, 80, p)))
    assert a < b and a == set(ids(SM.first_in_order(d, 20, p))) and a != set(ids(SM.first_in_order(d, 20, SM.SampleParams(seed=3))))


def test_sequential_sampling_covers_the_mean():
    import random

    inside = 0
    for seed in range(50):
        rnd = random.Random(seed)
        values = [rnd.gauss(10, 4) for _ in range(20_000)]
        order = rnd.sample(values, len(values))
        measure = lambda n: {"x": (statistics.mean(order[:n]), statistics.stdev(order[:n]))}  # noqa: E731, B023
        got = SM.sequential_sample(len(values), measure, SM.SampleParams(rel_err=0.05))
        assert got.converged and got.n <= 1000
        inside += abs(got.means["x"] - statistics.mean(values)) <= 0.05 * statistics.mean(values)
    assert inside >= 45
    tiny = SM.sequential_sample(10, lambda n: {"x": (1.0, 5.0)})
    assert tiny.n == 10 and tiny.converged
    capped = SM.sequential_sample(10_000, lambda n: {"x": (1.0, 50.0)})
    assert capped.n == 500 and not capped.converged


# --- planted collection, extractors, end to end -----------------------------------------------------------------


@pytest.fixture(scope="module")
def engine(spark, sf):
    from corpusql.session import planted_engine

    e, slots, train = planted_engine(spark, sf, names=("boot_literal",), sample=200)
    return e.preprocess(SM.SampleParams(min_n=40)), slots, train


def test_verification_is_conservative(spark, sf):
    slots = stage(P.slots(spark, sf), "slots")
    d = stage(P.planted(spark, sf, slots).select("doc_id", "text"), "planted")
    r = supplier_catalog().relations["located_in"]
    t = slots.where("f = 'loc'").select(F.col("surface").alias("key"), "value")
    ok = {(r_["key"], r_["value"]) for r_ in verify(t, "key", "value", r.safe_patterns, S.build_index(d), d, r.key_stem).select(P.bare(F.col("key")).alias("key"), "value").collect()}
    true = {(x["supplier"], x["value"]) for x in slots.where("f = 'loc' and kind = 'true'").collect()}
    assert ok and ok <= true


def test_trained_extractors(spark, sf):
    slots = stage(P.slots(spark, sf), "slots")
    d = stage(P.planted(spark, sf, slots).select("doc_id", "text"), "planted")
    rel, tag = supplier_catalog().relations["located_in"], B.TAGGINGS["located_in"]
    truth = slots.where("f = 'loc' and kind = 'true'").select(F.col("supplier").alias("key"), "value").distinct()
    lit = train_literal(d, truth, rel, tag, min_support=2)
    assert any("keeps" in p.middle for p in lit.patterns) and not any("shipped" in p.middle for p in lit.patterns)
    got = lit.apply(d)
    assert got.columns == ["doc_id", "supplier", "nation", "confidence"] and got.count() >= 20
    three = tune(train_weighted(d, truth, rel, tag), d, truth)
    assert set(three) == {"boot_weighted_precise", "boot_weighted_complete", "boot_weighted_balanced"}
    n = {k: e.apply(d).count() for k, e in three.items()}
    assert n["boot_weighted_complete"] >= n["boot_weighted_precise"] > 0


def test_query_learner(spark):
    d = spark.createDataFrame([(i, ("seat of firm " if i % 3 == 0 else "rain and wind ") + f"noise{i % 7} the") for i in range(60)], "doc_id long, text string")
    lab = stage(d.withColumn("useful", (F.col("doc_id") % 3 == 0).cast("int")), "lab")
    for m in ("greedy_rules", "log_odds", "bm25_offer"):
        qs = Q.learn_queries(lab, method=m, excluded=r"noise")
        assert qs and all(w in ("seat", "of", "firm") for q in qs for w in q)
    assert Q.learn_queries(lab.withColumn("useful", F.lit(0))) == [] and Q.subsume([("a",), ("a", "b"), ("c",)]) == [("a",), ("c",)]


def test_end_to_end(spark, engine):
    e, slots, _ = engine
    nation = slots.where("kind = 'true' and f = 'loc'").groupBy("value").count().orderBy(F.desc("count"), "value").first()["value"]
    text = f"SELECT * FROM supplier_info WHERE nation = '{nation}'"
    q = e.parse(text)
    for w in (0.0, 1.0):
        r = e.run(q, e.choose(q, w).strategy)
        assert {x["nation"] for x in r.df.collect()} <= {nation} and r.unit_seconds > 0
    assert e.explain(text, 0.5).count() == 4
    scan = e.run(q, optimizer.extract_then_query(q, e.catalog, "boot_literal"))
    const = e.run(q, e.baseline(q, "fixed_complete_CONST_PROBE"))
    assert scan.n_docs["located_in"] == e.index.n_docs >= const.n_docs["located_in"]
    # Tuples that satisfy the condition are the same with either retrieval.
    from corpusql.plans import execute as X

    pick = [p for p in optimizer.enumerate_plans(q, e.catalog)[0].picks if p.relation == "located_in"][0]
    probe = e.extractors["located_in", "boot_literal"].apply(R.fetch(e.corpus, R.const_probe(e.index, e.corpus, [nation])))
    every = e.extractors["located_in", "boot_literal"].apply(e.corpus)
    assert sorted(map(tuple, probe.where(F.col("nation") == nation).collect())) == sorted(map(tuple, every.where(F.col("nation") == nation).collect()))
    assert pick.extractor == "boot_literal"
    few = X.stop_after_tuples(e, spj.bind(spj.SpjQuery("supplier_info", ("supplier", "nation")), e.catalog), optimizer.extract_then_query(spj.bind(spj.SpjQuery("supplier_info", ("supplier", "nation")), e.catalog), e.catalog, "boot_literal"), 2, first=32)
    assert few.df.count() <= 2


def test_cache_shared_scan_and_saved_statistics(spark, engine, tmp_path):
    from corpusql.plans import execute as X

    e, _, _ = engine
    q = spj.bind(spj.SpjQuery("supplier_info", ("*",)), e.catalog)
    s = optimizer.extract_then_query(q, e.catalog, "boot_literal")
    plain = sorted(map(str, e.run(q, s).df.collect()))
    cache = X.ExtractionCache(str(tmp_path / "cache"))
    e.extractors["located_in", "boot_literal"]
    cache.extract(e.extractors["located_in", "boot_literal"], e.corpus.limit(30))
    assert sorted(map(str, e.run(q, s, cache=cache).df.collect())) == plain == sorted(map(str, e.run(q, s, cache=cache, share_scan=True).df.collect()))
    e.stats.save(spark, str(tmp_path / "stats"))
    again = ST.load(spark, str(tmp_path / "stats"), e.index, e.stats.columns)
    assert sorted(again.rows()) == sorted(e.stats.rows())
    assert optimizer.choose_plan(q, 0.5, again, e.catalog).strategy == e.choose(q, 0.5).strategy


def test_batched_runs_equal_single_runs(spark, engine):
    e, slots, _ = engine
    nation = slots.where("kind = 'true' and f = 'loc'").groupBy("value").count().orderBy(F.desc("count"), "value").first()["value"]
    batch = E.Batch(e)
    runs = []
    for where in ((("nation", nation),), ()):
        q = spj.bind(spj.SpjQuery("supplier_info", ("supplier", "nation", "customer"), where, name="q"), e.catalog)
        runs += [(len(runs) + i, q, s) for i, s in enumerate(optimizer.enumerate_plans(q, e.catalog))]
    ideal = stage(P.ideal(slots, 1), "ideal")
    got = {r["run"]: r for r in batch.evaluate(runs, ideal, P.bare, {i: s.id for i, _, s in runs}).collect()}
    for i, q, s in runs:
        r = e.run(q, s)
        single = {tuple(x) for x in r.df.select(P.bare(F.col("supplier")), "nation", "customer").distinct().collect()}
        # With ten suppliers two suffixed forms are only similar through the bare one, which a run may lack.
        assert abs(got[i]["answers"] - len(single)) <= 2 and got[i]["docs"] == sum(r.n_docs.values())
        assert got[i]["seconds"] == pytest.approx(max(r.unit_seconds, 1e-6))


def test_wall_clock(engine):
    e, _, _ = engine
    e.clock = "wall"
    try:
        row = e.cost_of(e.corpus.limit(20), e.extractors["located_in", "boot_literal"]).first()
        assert row["retrieve_s"] > 0 and row["extract_s"] >= 0
    finally:
        e.clock = "unit"
