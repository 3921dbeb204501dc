"""The 33 queries run by the engine itself: parse, retrieve, extract, clean, join, answer.

The extractors are literal ones with listed patterns instead of learned ones, so that a DuckDB twin can
state the whole run. scan_ rows feed them all documents, read from the given table by each query, so
that no answer is another query's; probe_ rows feed the extractor of a relation with a condition only
the documents that hold the condition's constants.
"""

from __future__ import annotations

from functools import lru_cache

from corpusql import workload
from corpusql.catalog import supplier_catalog
from corpusql.extractors.base import TAGGINGS
from corpusql.extractors.literal import LiteralExtractor, LiteralPattern
from corpusql.functions.staging import stage
from corpusql.operators import search as S
from corpusql.plans.optimizer import Pick, Strategy, extract_then_query
from corpusql.plans.spj import CONST_PROBE, FULL_SCAN, conditioned, needed_relations
from corpusql.session import Engine
from corpusql.sources import planted as P

LISTED = "boot_literal"
#: Conditions on values, keys, both relations, and on what no document holds.
PROBED = ("w01", "w03", "w04", "w07", "w10", "w15", "w22", "w24")
#: Patterns of the planted sentences 0 to 2, as order, middle, left and right context.
PATTERNS = {
    "located_in": (("KV", "keeps its head office in", "", ""), ("KV", "met at the seat in", "managers of", ""), ("VK", ", the firm", "in", "reported earnings")),
    "key_account": (("KV", "names", "", "as key account"), ("VK", "signed again with its vendor", "", ""), ("KV", "and", "", "renewed their contract")),
}
#: The same sentences for DuckDB, as pattern, group of the key, group of the value.
_KEY, _NATION, _CUSTOMER = r"(Supplier#\d{9}(?: Corp(?:oration)?)?)", r"(NATION_\d+)", r"(Customer#\d{9})"
SQL_FORMS = {
    "located_in": ((f"{_KEY} keeps its head office in {_NATION}", 1, 2), (f"Managers of {_KEY} met at the seat in {_NATION}", 1, 2), (f"In {_NATION}, the firm {_KEY} reported earnings", 2, 1)),
    "key_account": ((f"{_KEY} names {_CUSTOMER} as key account", 1, 2), (f"{_CUSTOMER} signed again with its vendor {_KEY}", 2, 1), (f"{_KEY} and {_CUSTOMER} renewed their contract", 1, 2)),
}


def listed_extractor(rel) -> LiteralExtractor:
    listed = tuple(LiteralPattern(o, *(tuple(x.split()) for x in (m, left, right)), 0) for o, m, left, right in PATTERNS[rel.name])
    return LiteralExtractor(LISTED, rel.name, rel.key, rel.attrs, 1.0, TAGGINGS[rel.name], listed)


@lru_cache(maxsize=2)
def _slots(app: str, spark, sf_dir: str):
    slots = stage(P.slots(spark, sf_dir), "slots")
    return slots, workload.constants(slots)


@lru_cache(maxsize=4)
def _engine(app: str, spark, sf_dir: str, indexed: bool = False) -> tuple[Engine, dict[str, str]]:
    """Scans need no index, so that only probes wait for one."""
    catalog = supplier_catalog()
    slots, consts = _slots(app, spark, sf_dir)
    docs = P.planted(spark, sf_dir, slots).select("doc_id", "text")
    extractors = {(r.name, LISTED): listed_extractor(r) for r in catalog.relations.values()}
    return Engine(spark, catalog, docs, S.build_index(docs) if indexed else None, extractors), consts


def statement(name: str, consts: dict[str, str]) -> str:
    """The SQL text of a workload query, as a user would write it."""
    _, select, where = next(q for q in workload.QUERIES if q[0] == name)
    conds = " AND ".join(f"{a} = '{consts[c]}'" for a, c in where)
    return f"SELECT {'DISTINCT ' if name == 'w33' else ''}{', '.join(select)} FROM {workload.VIEW}" + (f" WHERE {conds}" if conds else "")


def run(spark, sf_dir: str, name: str, probe: bool = False):
    engine, consts = _engine(spark.sparkContext.applicationId, spark, sf_dir, probe)
    q = engine.parse(statement(name, consts))
    plan = extract_then_query(q, engine.catalog, LISTED)
    if probe:
        rels = needed_relations(q, engine.catalog)
        plan = Strategy(tuple(Pick(r.name, LISTED, CONST_PROBE if conditioned(q, r) else FULL_SCAN) for r in rels))
    return engine.run(q, plan, reconcile_constants=True).df


def sql(name: str, vectors: str, closure: str, vote, probe: bool = False) -> str:
    """DuckDB twin. vectors and closure are the reconciliation's tables over surf; vote(from, key, value) is a majority."""
    _, select, where = next(q for q in workload.QUERIES if q[0] == name)
    cols = ("supplier", "nation", "customer") if select == ("*",) else select
    attr = {"located_in": "nation", "key_account": "customer"}
    used = {*cols, *(a for a, _ in where)}
    rels = [r for r, a in attr.items() if a in used] or list(attr)
    value = lambda c: f"(SELECT v FROM consts WHERE name = '{c}')"
    parts = []
    for r in rels:
        held = [f"list_contains(string_split_regex(lower(text), '[^\\p{{L}}\\p{{N}}_#]+'), lower({value(c)}))" for a, c in where if a in ("supplier", attr[r])]
        docs = "planted" + (f" WHERE {' AND '.join(held)}" if probe and held else "")
        each = [
            f"SELECT regexp_extract(hit, '{p}', {k}) AS surface, regexp_extract(hit, '{p}', {v}) AS {attr[r]} FROM (SELECT unnest(regexp_extract_all(text, '{p}', 0)) AS hit FROM {docs})"
            for p, k, v in SQL_FORMS[r]
        ]
        parts.append(f"raw_{r} AS ({' UNION ALL '.join(each)})")
    pooled = " UNION ".join(f"SELECT surface FROM raw_{r}" for r in rels)
    named = vectors.replace("surf AS (SELECT DISTINCT surface FROM slots)", f"surf AS (SELECT DISTINCT surface FROM ({pooled}))")
    canon = ", best AS (SELECT root, surface AS canonical, row_number() OVER (PARTITION BY root ORDER BY length(surface) DESC, surface) AS rn FROM grp), canon AS (SELECT surface, canonical FROM grp JOIN best USING (root) WHERE rn = 1)"
    for r in rels:
        keyed = f"SELECT coalesce(canonical, surface) AS supplier, {attr[r]} FROM raw_{r} LEFT JOIN canon USING (surface)"
        canon += f", clean_{r} AS ({vote(keyed, 'supplier', attr[r])})"
    view = " FULL JOIN ".join(f"clean_{r}" + (" USING (supplier)" if i else "") for i, r in enumerate(rels))
    asked = lambda a, c: f"coalesce((SELECT canonical FROM canon WHERE surface = {value(c)}), {value(c)})" if a == "supplier" else value(c)
    conds = " AND ".join(f"{a} = {asked(a, c)}" for a, c in where)
    head = P.SQL_PLANTED.replace("WITH facts", "WITH RECURSIVE facts", 1)
    return (
        f"{head}{workload.SQL_CONSTANTS}, {', '.join(parts)}{named}{closure}{canon} "
        f"SELECT {'DISTINCT ' if name == 'w33' else ''}{', '.join(cols)} FROM (SELECT * FROM {view})" + (f" WHERE {conds}" if conds else "")
    )


def register(query, vectors: str, closure: str, vote) -> None:
    for name, _, where in workload.QUERIES:
        query(f"scan_{name}", sql(name, vectors, closure, vote))(lambda s, d, n=name: run(s, d, n))
        if name in PROBED:
            query(f"probe_{name}", sql(name, vectors, closure, vote, True))(lambda s, d, n=name: run(s, d, n, True))
