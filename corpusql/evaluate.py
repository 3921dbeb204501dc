"""Evaluation: correctness of answers, goodness sweeps, choices, rank accuracy, and batched runs.

Many strategies are run in one DataFrame job: full extractions are made once and staged, a strategy's
raw tuples are those of its documents, and cleaning, view and answer are grouped by run.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corpusql.functions import measures as M
from corpusql.functions.staging import bounded, stage
from corpusql.operators import clean as C
from corpusql.operators import search as S
from corpusql.operators.retrieve import query_frame
from corpusql.plans.optimizer import Strategy
from corpusql.plans.spj import CONST_PROBE, FULL_SCAN, PROMISING, SpjQuery, conditioned

WEIGHTS = [i / 10 for i in range(11)]


# --- pooled truth and labels ---------------------------------------------------------------------


def pool(results: list[DataFrame]) -> DataFrame:
    """All strategies' answers together, without duplicates."""
    return reduce(lambda a, b: a.unionByName(b), results).distinct()


def label(answers: DataFrame, key: str, truth: dict[str, DataFrame], manual: bool = True) -> DataFrame:
    """answers with correct: every component must be, and no tuple with nulls counts that a correct complete one extends.

    truth maps each attribute to its correct (key, attribute) pairs. manual=False leaves tuples that truth does
    not contain unjudged (null), as for projections whose results are too large to inspect.
    """
    attrs = [c for c in answers.columns if c != key]
    out = answers.withColumn("_ok", F.lit(True))
    for a in attrs:
        t = truth[a].select(F.col(key).alias("_k"), F.col(a).alias("_v")).distinct().withColumn("_hit", F.lit(True))
        out = out.join(t, (F.col(key) == F.col("_k")) & (F.col(a) == F.col("_v")), "left").withColumn(
            "_ok", F.col("_ok") & (F.col(a).isNull() | F.coalesce("_hit", F.lit(False)))
        ).drop("_k", "_v", "_hit")
    return apply_null_rule(out.withColumnRenamed("_ok", "correct"), [key, *attrs], manual)


def apply_null_rule(labelled: DataFrame, cols: list[str], manual: bool = True) -> DataFrame:
    """labelled(cols, correct): tuples with nulls are incorrect if some correct complete tuple extends them."""
    full = labelled.where(F.col("correct")).dropna(subset=cols).select(*[F.col(c).alias(f"_{c}") for c in cols]).distinct()
    holed = reduce(lambda a, b: a | b, [F.col(c).isNull() for c in cols])
    # Tuples with nulls meet complete ones on one known column each, and then on the others.
    with_null = labelled.where(holed)
    pieces = []
    for i, c in enumerate(cols):
        first = F.col(c).isNotNull()
        for earlier in cols[:i]:
            first &= F.col(earlier).isNull()
        cond = [F.col(c) == F.col(f"_{c}")] + [F.col(x).isNull() | (F.col(x) == F.col(f"_{x}")) for x in cols[i + 1 :]]
        pieces.append(with_null.where(first).join(full, reduce(lambda a, b: a & b, cond), "left_semi").select(*labelled.columns))
    beaten = reduce(DataFrame.union, pieces).select(*[F.col(c).alias(f"_{c}") for c in cols]).distinct().withColumn("_beaten", F.lit(True))
    same = reduce(lambda a, b: a & b, [F.col(c).eqNullSafe(F.col(f"_{c}")) for c in cols])
    joined = labelled.join(beaten, same, "left").select(*labelled.columns, "_beaten")
    ok = F.when(F.coalesce("_beaten", F.lit(False)), F.lit(False)).otherwise(F.col("correct"))
    if not manual:
        ok = F.when(ok | F.coalesce("_beaten", F.lit(False)), ok)
    return joined.withColumn("correct", ok).drop("_beaten")


# --- summaries -----------------------------------------------------------------------------------


def goodness_rows(runs: DataFrame, ws=WEIGHTS) -> DataFrame:
    """runs(..., seconds, precision, recall) for each w: quality, efficiency, goodness; no quality, no goodness."""
    q = F.sqrt(F.col("precision") * F.col("recall"))
    r = runs.withColumns({"quality": q, "efficiency": 1 / F.col("seconds")}).withColumn("w", F.explode(F.array(*[F.lit(float(w)) for w in ws])))
    g = F.when(F.col("quality") <= 0, F.lit(0.0)).otherwise(F.pow("quality", "w") * F.pow("efficiency", 1 - F.col("w")))
    return r.withColumn("goodness", g)


def summary(rows: DataFrame) -> DataFrame:
    """Mean goodness and time by technique, query class and w, with all their subtotals."""
    return rows.cube("technique", "class", "w").agg(
        F.avg("goodness").alias("goodness"), F.avg("seconds").alias("seconds"), F.count(F.lit(1)).alias("n"), F.grouping_id().alias("level")
    )


def choice_table(picks: DataFrame, what: str, conditioned_only: bool = False) -> DataFrame:
    """w, what, percent: how often each extractor (or retrieval, of conditioned relations) is chosen."""
    p = picks.where("conditioned") if conditioned_only else picks
    n = p.groupBy("w", what).agg(F.count(F.lit(1)).alias("n"))
    from pyspark.sql import window as W

    return n.select("w", what, (100.0 * F.col("n") / F.sum("n").over(W.Window.partitionBy("w"))).alias("percent"))


def choice_pivot(picks: DataFrame, what: str, values: list[str], conditioned_only: bool = False) -> DataFrame:
    """The same as one row per w."""
    return choice_table(picks, what, conditioned_only).groupBy("w").pivot(what, values).agg(F.first("percent")).fillna(0.0)


def est_error(runs: DataFrame, est: str, act: str) -> DataFrame:
    """Mean absolute and relative error of an estimate."""
    d = F.abs(F.col(est) - F.col(act))
    return runs.agg(F.avg(d).alias("mean_abs"), F.avg(F.when(F.col(act) != 0, d / F.abs(act))).alias("mean_rel"), F.count(F.lit(1)).alias("n"))


def overhead_report(preprocess: float, optimized: float, fastest_scan: float) -> dict[str, float]:
    """Time with preprocessing against the fastest scan, and after how many queries it pays."""
    gain = fastest_scan - optimized
    return {
        "preprocess": preprocess, "optimized": optimized, "fastest_scan": fastest_scan,
        "share_of_scan": (preprocess + optimized) / fastest_scan if fastest_scan else float("inf"),
        "break_even_queries": preprocess / gain if gain > 0 else float("inf"),
    }


def cold_run(spark, fn):
    """fn with no cached tables."""
    spark.catalog.clearCache()
    return fn()


# --- batched runs --------------------------------------------------------------------------------


class Batch:
    """Answers of many (run id, query, strategy) in one job over staged full extractions.

    Equal to single runs but for two things: key strings are grouped over all extractions (a run's canonical
    name is the longest of its own), and key constants are compared by group, as with reconcile_constants.
    """

    def __init__(self, engine, group_of=None):
        self.engine = engine
        spark = engine.spark
        parts, costs = [], []
        for (r, e), ex in engine.extractors.items():
            if e in engine.catalog.relations[r].extractors:
                raw = ex.apply(engine.corpus)
                parts.append(raw.select("doc_id", F.col(ex.key[0]).alias("k"), F.col(ex.attrs[0]).alias("v"), F.lit(r).alias("r"), F.lit(e).alias("e")))
                costs.append((r, e, float(ex.cost)))
        self.raw = stage(reduce(DataFrame.union, parts), "all-raw")
        names = stage(self.raw.select(F.col("k").alias("surface")).distinct(), "all-surfaces")
        groups = C.entity_groups(stage(C.similar_keys(names), "all-pairs"))
        self.groups = stage(names.join(groups, "surface", "left").select("surface", F.coalesce("root", "surface").alias("root")), "all-groups")
        n = F.length("text")
        self.chars = stage(engine.corpus.select("doc_id", (1 + n / 1e4).alias("fetch"), (n / 1e3).alias("kilo")), "all-chars")
        self.costs = spark.createDataFrame(costs, "r string, e string, cost double")

    def _docsets(self, runs):
        """set_id -> documents, for the distinct retrievals of all runs; full scans have none."""
        eng, spark, ids, sets = self.engine, self.engine.spark, {}, []
        prom_of, const_of = {}, {}
        for _, q, s in runs:
            for p in s.picks:
                rel = eng.catalog.relations[p.relation]
                consts = tuple(t for _, t in conditioned(q, rel))
                queries = tuple(eng.learned[p.relation, p.extractor])
                key = (p.retrieval, queries if "PROMISING" in p.retrieval else (), consts if "CONST" in p.retrieval else ())
                if p.retrieval != FULL_SCAN and key not in ids:
                    ids[key] = len(ids)
                    sets.append(key)
                    if key[1]:
                        prom_of.setdefault(key[1], len(prom_of))
                    if key[2]:
                        const_of.setdefault(key[2], len(const_of))
        rows, owner = [], []
        for queries, i in prom_of.items():
            for j, words in enumerate(queries):
                owner.append((1000 * i + j, i))
                rows += [(1000 * i + j, w) for w in words]
        empty = spark.createDataFrame([], "a long, doc_id long")
        prom = empty
        if rows:
            own = spark.createDataFrame(owner, "qid long, a long")
            prom = S.search_many(eng.index, spark.createDataFrame(rows, "qid long, token string")).join(F.broadcast(own), "qid").select("a", "doc_id").distinct()
        const = empty
        if const_of:
            const = S.search_many(eng.index, query_frame(spark, [tuple(c) for c in const_of])).select(F.col("qid").alias("a"), "doc_id")
            phrase = spark.createDataFrame([(i, c) for cs, i in const_of.items() for c in cs], "a long, c string")
            near = stage(const, "const-near").join(F.broadcast(phrase), "a").join(eng.corpus.select("doc_id", "text"), "doc_id")
            const = near.groupBy("a", "doc_id").agg(F.min(F.contains(F.lower("text"), F.lower("c"))).alias("ok")).where("ok").select("a", "doc_id")
        prom, const = stage(prom, "prom-sets"), stage(const, "const-sets")
        link = [(ids[k], k[0], prom_of.get(k[1], -1), const_of.get(k[2], -1)) for k in sets]
        link = spark.createDataFrame(link, "set_id int, kind string, p long, c long")
        by_p = link.where(F.col("kind") == PROMISING).join(prom, F.col("p") == F.col("a")).select("set_id", "doc_id")
        by_c = link.where(F.col("kind") == CONST_PROBE).join(const, F.col("c") == F.col("a")).select("set_id", "doc_id")
        both = link.where("p >= 0 and c >= 0").join(const, F.col("c") == F.col("a")).drop("a")
        both = both.join(prom, (F.col("p") == F.col("a")) & (both.doc_id == prom.doc_id), "left_semi").select("set_id", "doc_id")
        return ids, stage(by_p.union(by_c).union(both), "docsets")

    def answers(self, runs: list[tuple[int, SpjQuery, Strategy]]) -> tuple[DataFrame, DataFrame]:
        """(run, root, k, v0, v1...: cleaned and selected view rows before projection; run, seconds, docs)."""
        eng, spark = self.engine, self.engine.spark
        ids, docsets = self._docsets(runs)
        rows = []
        for run, q, s in runs:
            for p in s.picks:
                rel = eng.catalog.relations[p.relation]
                queries = tuple(eng.learned[p.relation, p.extractor])
                key = (p.retrieval, queries if "PROMISING" in p.retrieval else (), tuple(t for _, t in conditioned(q, rel)) if "CONST" in p.retrieval else ())
                rows.append((run, p.relation, p.extractor, ids.get(key, -1)))
        picks = stage(spark.createDataFrame(rows, "run int, r string, e string, set_id int"), "picks")
        # Costs: each document set's totals once, then by pick.
        tot = docsets.join(self.chars, "doc_id").groupBy("set_id").agg(F.count(F.lit(1)).alias("docs"), F.sum("fetch").alias("fetch"), F.sum("kilo").alias("kilo"))
        tot = tot.union(self.chars.select(F.lit(-1).alias("set_id"), F.lit(1).alias("d"), "fetch", "kilo").groupBy("set_id").agg(F.sum("d"), F.sum("fetch"), F.sum("kilo")))
        cost = picks.join(F.broadcast(self.costs), ["r", "e"]).join(F.broadcast(stage(tot, "totals")), "set_id", "left").fillna(0, ["docs", "fetch", "kilo"])
        cost = cost.groupBy("run").agg(F.sum(F.col("fetch") + F.col("cost") * F.col("kilo")).alias("seconds"), F.sum("docs").alias("docs"))
        # Raw tuples of each run: all for full scans, else those of its documents.
        p = F.broadcast(picks)
        scans = self.raw.join(p.where("set_id < 0"), ["r", "e"]).select("run", "r", "k", "v")
        some = self.raw.join(p.where("set_id >= 0"), ["r", "e"]).join(docsets, ["set_id", "doc_id"], "left_semi").select("run", "r", "k", "v")
        tuples = scans.union(some).join(bounded(self.groups).withColumnRenamed("surface", "k"), "k")
        names = tuples.groupBy("run", "root").agg(F.min_by("k", F.struct(-F.length("k"), F.col("k"))).alias("name"))
        voted = tuples.groupBy("run", "r", "root", "v").agg(F.count(F.lit(1)).alias("n")).groupBy("run", "r", "root").agg(F.min_by("v", F.struct(-F.col("n"), F.col("v"))).alias("v"))
        rels = sorted(eng.catalog.relations)
        wide = voted.groupBy("run", "root").pivot("r", rels).agg(F.first("v"))
        return wide.join(names, ["run", "root"]), cost

    def evaluate(self, runs, ideal: DataFrame, bare, names: dict[int, tuple[str, str]]) -> DataFrame:
        """run, query, technique, seconds, docs, answers, precision, recall against the exact ideal answers.

        ideal(key, attributes) is the true view; bare(column) maps key strings to what truth calls them.
        """
        eng, spark = self.engine, self.engine.spark
        view = next(iter(eng.catalog.views.values()))
        key = eng.catalog.key_of(view.name)[0]
        attrs = {eng.catalog.relations[r].attrs[0]: r for r in view.relations}
        got, cost = self.answers(runs)
        got = got.select("run", bare(F.col("name")).alias(key), *[F.col(r).alias(a) for a, r in attrs.items()])
        cols = [key, *attrs]
        conds = []
        for run, q, _ in runs:
            c = dict(q.where)
            used = {*q.select, *c}
            needs = [a in used for a in attrs]
            needs = needs if any(needs) else [True] * len(attrs)
            conds.append((run, *[c.get(x) for x in cols], *[x in q.select for x in cols], *needs))
        shape = ", ".join(["run int", *[f"c_{x} string" for x in cols], *[f"s_{x} boolean" for x in cols], *[f"n_{a} boolean" for a in attrs]])
        c = F.broadcast(stage(spark.createDataFrame(conds, shape), "conditions"))

        def answered(frame):
            ok = F.lit(True)
            for x in cols:
                wanted = bare(F.col(f"c_{x}")) if x == key else F.col(f"c_{x}")
                ok &= F.col(f"c_{x}").isNull() | F.coalesce(F.col(x) == wanted, F.lit(False))
            shown = [F.when(F.col(f"s_{x}"), F.col(x)).alias(x) for x in cols]
            return frame.where(ok).select("run", *shown).distinct()

        needed = reduce(lambda a, b: a | b, [F.col(f"n_{a}") & F.col(a).isNotNull() for a in attrs])
        mine = answered(got.join(c, "run")).withColumns({"_r": F.lit(1), "_i": F.lit(0)})
        # Truth per run: only needed relations are joined, as in the engine.
        true = ideal.crossJoin(c).where(needed)  # as many rows as runs times facts of a tiny truth table
        true = answered(true.select("run", key, *[F.when(F.col(f"n_{a}"), F.col(a)).alias(a) for a in attrs], *[x for x in c.columns if x != "run"])).withColumns({"_r": F.lit(0), "_i": F.lit(1)})
        each = mine.unionByName(true).groupBy("run", *cols).agg(F.max("_r").alias("r"), F.max("_i").alias("i"))
        pr = each.groupBy("run").agg(F.sum("r").alias("answers"), F.sum("i").alias("ideal"), F.sum(F.col("r") * F.col("i")).alias("hits"))
        label_ = spark.createDataFrame([(run, q.name, names[run], "selection" if q.where else "projection") for run, q, _ in runs], "run int, query string, technique string, class string")
        out = label_.join(cost, "run", "left").join(pr, "run", "left").fillna(0, ["answers", "ideal", "hits"])
        return out.select(
            "run", "query", "technique", "class", F.greatest("seconds", F.lit(1e-6)).alias("seconds"), "docs", "answers",
            F.when(F.col("answers") > 0, F.col("hits") / F.col("answers")).otherwise(0.0).alias("precision"),
            F.when(F.col("ideal") > 0, F.col("hits") / F.col("ideal")).otherwise(0.0).alias("recall"),
        )


def rank_accuracy(runs: DataFrame, est: str, act: str) -> DataFrame:
    """Spearman per query between estimated and actual values of its plans."""
    return M.spearman(runs, est, act, ["query"])
