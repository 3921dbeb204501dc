"""The experiments: optimizer against fixed plans and full scans, choices, ranking accuracy, overhead."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corpusql import evaluate as E
from corpusql import workload
from corpusql.functions.staging import stage
from corpusql.plans import baselines as B
from corpusql.plans import optimizer as O
from corpusql.plans import spj
from corpusql.sources import planted

WS = (0.0, 0.5, 1.0)


class Experiments:
    """Everything over one planted engine; evaluated runs are staged once."""

    def __init__(self, engine, slots: DataFrame):
        self.engine, self.slots = engine, slots
        self.consts = workload.constants(slots, split=1)
        self.queries = [spj.bind(q, engine.catalog) for q in workload.workload(self.consts)]
        self.ideal = stage(planted.ideal(slots, split=1), "ideal")
        self.batch = E.Batch(engine)
        self._all = None
        self.planning: dict[tuple[str, float], float] = {}  # (query, w) -> seconds of the first choice, hit counts included

    def plans_of(self, q, w: float) -> O.RankedPlan:
        began = time.perf_counter()
        chosen = self.engine.choose(q, w)
        self.planning.setdefault((q.name, w), time.perf_counter() - began)
        return chosen

    def evaluated(self, runs, names) -> DataFrame:
        """The runs with planning_s: what the optimizer took to choose them, which is part of their seconds."""
        took = [(i, self.planning[q.name, float(names[i].split("@")[1])]) for i, q, _ in runs if "@" in names[i]]
        own = self.engine.spark.createDataFrame(took, "run int, planning_s double")
        done = self.batch.evaluate(runs, self.ideal, planted.bare, names).join(F.broadcast(own), "run", "left").fillna(0.0, ["planning_s"])
        return done.withColumn("seconds", F.col("seconds") + F.col("planning_s"))

    def techniques(self, ws=E.WEIGHTS):
        """(run, query, strategy) of the optimizer at each w and of all baselines, with the runs' techniques."""
        fixed = B.fixed_baselines(self.engine.catalog, self.engine.stats)
        runs, names, picks = [], {}, []
        for q in self.queries:
            for w in ws:
                s = self.plans_of(q, w).strategy
                names[len(runs)] = f"optimizer@{w:.1f}"
                picks += [(q.name, w, p.relation, p.extractor, p.retrieval, bool(spj.conditioned(q, self.engine.catalog.relations[p.relation]))) for p in s.picks if q.where]
                runs.append((len(runs), q, s))
            for name, ex in fixed.items():
                if not q.where and "CONST" in name:
                    continue
                names[len(runs)] = name
                runs.append((len(runs), q, B.baseline_plan(q, name, ex, self.engine.catalog)))
        return runs, names, picks

    def sweep(self) -> DataFrame:
        """Mean goodness and seconds (planning included) by technique, class and w; the optimizer's run is the one chosen for that w."""
        runs, names, _ = self.techniques()
        done = stage(self.evaluated(runs, names), "evaluated")
        rows = E.goodness_rows(done)
        own = F.try_to_number(F.split("technique", "@")[1], F.lit("9.9")).cast("double")
        rows = rows.where(~F.col("technique").startswith("optimizer") | (F.abs(own - F.col("w")) < 1e-9))
        rows = rows.withColumn("technique", F.when(F.col("technique").startswith("optimizer"), "optimizer").otherwise(F.col("technique")))
        return rows.groupBy("technique", "class", "w").agg(F.avg("goodness").alias("goodness"), F.avg("seconds").alias("seconds"), F.avg("planning_s").alias("planning_s"), F.count(F.lit(1)).alias("n"))

    def picks(self, ws=WS) -> DataFrame:
        _, _, picks = self.techniques(ws)
        return self.engine.spark.createDataFrame(picks, "query string, w double, relation string, extractor string, retrieval string, conditioned boolean")

    def all_plans(self) -> DataFrame:
        """query, plan, estimated and actual seconds, precision, recall, quality of every plan of every query."""
        if self._all is None:
            runs, names, est = [], {}, []
            for q in self.queries:
                for r in O.rank_plans(q, 0.5, self.engine.stats, self.engine.catalog):
                    names[len(runs)] = r.strategy.id
                    est.append((len(runs), r.estimate.seconds, r.estimate.precision, r.estimate.quality))
                    runs.append((len(runs), q, r.strategy))
            done = self.batch.evaluate(runs, self.ideal, planted.bare, names)
            e = self.engine.spark.createDataFrame(est, "run int, est_seconds double, est_precision double, est_quality double")
            self._all = stage(done.join(e, "run"), "all-plans")
        return self._all

    def rank_accuracy(self) -> DataFrame:
        """query, measure, spearman: efficiency, quality and goodness (w = 0.5), estimated against actual."""
        p = self.all_plans()
        p = p.withColumns({"quality": F.sqrt(F.col("precision") * F.col("recall")), "eff": 1 / F.col("seconds"), "est_eff": 1 / F.col("est_seconds")})
        p = p.withColumns({"good": F.sqrt(F.col("quality") * F.col("eff")), "est_good": F.sqrt(F.col("est_quality") * F.col("est_eff"))})
        parts = [
            E.rank_accuracy(p, a, b).select("query", F.lit(m).alias("measure"), "spearman", "n")
            for m, a, b in (("efficiency", "est_eff", "eff"), ("quality", "est_quality", "quality"), ("goodness", "est_good", "good"))
        ]
        return parts[0].union(parts[1]).union(parts[2])

    def estimate_errors(self) -> DataFrame:
        p = self.all_plans()
        a = E.est_error(p, "est_seconds", "seconds").select(F.lit("seconds").alias("measure"), "*")
        b = E.est_error(p.where("answers > 0"), "est_precision", "precision").select(F.lit("precision").alias("measure"), "*")
        return a.union(b)

    def scan_suite(self) -> DataFrame:
        """The three scan baselines on all queries against the optimizer at w = 0.5: unit seconds and documents."""
        fixed = B.fixed_baselines(self.engine.catalog, self.engine.stats)
        runs, names = [], {}
        for q in self.queries:
            for name in [n for n in fixed if n.endswith("FULL_SCAN")]:
                names[len(runs)] = name
                runs.append((len(runs), q, B.baseline_plan(q, name, fixed[name], self.engine.catalog)))
            names[len(runs)] = "optimizer@0.5"
            runs.append((len(runs), q, self.plans_of(q, 0.5).strategy))
        return self.evaluated(runs, names)

    def empty_answers(self) -> DataFrame:
        """Queries where the promising part alone finds nothing: the retrieval decides at w = 0."""
        runs, names = [], {}
        for q in self.queries:
            if q.name in ("w05", "w09", "w17"):
                for p in O.enumerate_plans(q, self.engine.catalog):
                    names[len(runs)] = p.id
                    runs.append((len(runs), q, p))
        return self.batch.evaluate(runs, self.ideal, planted.bare, names)

    def boost_ablation(self) -> DataFrame:
        """Joined plans: plain and boosted precision estimates against the actual precision."""
        out = []
        for q in self.queries:
            for s in O.enumerate_plans(q, self.engine.catalog):
                if len(s.picks) > 1:
                    each = [self.engine.stats.pick(q, p) for p in s.picks]
                    out.append((q.name, s.id, O.C.est_precision(each, False), O.C.est_precision(each, True)))
        e = self.engine.spark.createDataFrame(out, "query string, technique string, plain double, boosted double")
        j = self.all_plans().join(e, ["query", "technique"]).where("answers > 0")
        return j.agg(
            F.avg(F.abs(F.col("plain") - F.col("precision"))).alias("plain_error"), F.avg(F.abs(F.col("boosted") - F.col("precision"))).alias("boosted_error"),
            F.avg(F.col("plain") - F.col("precision")).alias("plain_bias"), F.avg(F.col("boosted") - F.col("precision")).alias("boosted_bias"),
        )

    def joint_hit_ablation(self) -> DataFrame:
        """Documents of learned queries and constants together: both estimates against the true count."""
        from corpusql.operators import retrieve as R
        from corpusql.plans.cost import docs_prom_const

        st, rows, seen = self.engine.stats, [], set()
        for q in self.queries:
            for rel in spj.needed_relations(q, self.engine.catalog):
                consts = tuple(t for _, t in spj.conditioned(q, rel))
                e = rel.extractors[0]
                if consts and (rel.name, consts) not in seen:
                    seen.add((rel.name, consts))
                    h, p = st.docs_const(consts), st.strata[rel.name, e][0].size
                    hits = st.query_hits[rel.name, e]
                    true = R.promising_const(self.engine.index, self.engine.corpus, self.engine.learned[rel.name, e], list(consts)).count()
                    rows.append((rel.name, " & ".join(consts), h, p, docs_prom_const(st.n_docs, h, p, hits), docs_prom_const(st.n_docs, h, p, hits, "cooccurring"), true))
        return self.engine.spark.createDataFrame(rows, "relation string, constants string, h_const long, h_prom long, independent double, cooccurring double, actual long")

    def sample_sizes(self) -> DataFrame:
        rows = [(r, e, s, x.size, x.n, x.converged) for (r, e), both in self.engine.stats.strata.items() for s, x in zip(("promising", "rest"), both)]
        return self.engine.spark.createDataFrame(rows, "relation string, extractor string, stratum string, size long, n long, converged boolean")

    def overhead(self) -> dict[str, float]:
        """Unit seconds: sampled documents' cost, and the rare-customer query against the fastest scan."""
        pre = sum(x.n * (x.retrieve_s + x.extract_s) for both in self.engine.stats.strata.values() for x in both)
        q = next(q for q in self.queries if q.name == "w17")
        done = {r["technique"]: r["seconds"] for r in self.scan_suite().where("query = 'w17'").select("technique", "seconds").collect()}
        best = min(v for k, v in done.items() if k.endswith("FULL_SCAN"))
        return E.overhead_report(pre, done["optimizer@0.5"], best) | {"query": q.name}
