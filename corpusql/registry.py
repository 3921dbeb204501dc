"""All queries of the engine with their DuckDB twins."""

from __future__ import annotations

from functools import lru_cache, reduce

from pyspark.sql import functions as F
from pyspark.sql import window as W

from corpusql import evaluate as E
from corpusql import native_runs, workload, workload_runs
from corpusql.functions import measures as M
from corpusql.functions.staging import stage, table
from corpusql.functions.text import sql_h32, tokens
from corpusql.operators import clean as C
from corpusql.operators import retrieve as R
from corpusql.operators import search as S
from corpusql.operators import view as V
from corpusql.operators.verify import verify
from corpusql.plans import cost
from corpusql.plans import spj
from corpusql.plans import stats as ST
from corpusql.sources import native as N
from corpusql.sources import planted as P

QUERIES: dict = {}
SQL: dict = {}


def query(name: str, sql: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if sql:
            SQL[name] = sql
        return fn

    return add


def queries():
    return dict(QUERIES)


def oracle_sql():
    return dict(SQL)


# --- shared, once per session and collection --------------------------------------------------------


@lru_cache(maxsize=8)
def _index(app: str, spark, sf_dir: str, what: str) -> S.Index:
    docs = N.dialogues(spark, sf_dir) if what == "dialogues" else table(spark, sf_dir, "documents").select("doc_id", "text")
    return S.build_index(docs)


def index(spark, sf_dir, what="documents") -> S.Index:
    return _index(spark.sparkContext.applicationId, spark, sf_dir, what)


@lru_cache(maxsize=4)
def _engine(app: str, spark, sf_dir: str):
    from corpusql.operators.sampling import SampleParams
    from corpusql.session import planted_engine

    engine, slots, train = planted_engine(spark, sf_dir)
    return engine.preprocess(SampleParams(min_n=60)), slots, train


def engine(spark, sf_dir):
    return _engine(spark.sparkContext.applicationId, spark, sf_dir)


@lru_cache(maxsize=4)
def _experiments(app: str, spark, sf_dir: str):
    from corpusql.experiments import Experiments

    e, slots, _ = engine(spark, sf_dir)
    return Experiments(e, slots)


def experiments(spark, sf_dir):
    return _experiments(spark.sparkContext.applicationId, spark, sf_dir)


def docs(spark, sf_dir):
    return table(spark, sf_dir, "documents").select("doc_id", "text")


# --- index and retrieval -----------------------------------------------------------------------------

TOKENS = "string_split_regex(lower(text), '[^\\p{L}\\p{N}_#]+')"
SQL_POSTINGS = f"WITH post AS (SELECT DISTINCT doc_id, unnest({TOKENS}) AS token FROM documents)"
PROBE = "Licensed under the Apache License, Version 2.0."
LEARNED = [("license",), ("released", "under"), ("token",)]


@query("full_scan_count", "SELECT count(*) AS n_docs FROM documents")
def full_scan_count(spark, sf_dir):
    return R.full_scan(docs(spark, sf_dir)).agg(F.count(F.lit(1)).alias("n_docs"))


@query("token_df_top", f"{SQL_POSTINGS} SELECT token, count(*) AS df FROM post WHERE token <> '' GROUP BY token ORDER BY df DESC, token LIMIT 50")
def token_df_top(spark, sf_dir):
    return index(spark, sf_dir).token_stats.orderBy(F.desc("df"), "token").limit(50)


@query("token_df_all", f"{SQL_POSTINGS} SELECT token, count(*) AS df FROM post WHERE token <> '' GROUP BY token")
def token_df_all(spark, sf_dir):
    return index(spark, sf_dir).token_stats


@query("hit_count_word", f"{SQL_POSTINGS} SELECT token AS word, count(*) AS hits FROM post WHERE token = 'license' GROUP BY token")
def hit_count_word(spark, sf_dir):
    return index(spark, sf_dir).token_stats.where("token = 'license'").select(F.col("token").alias("word"), F.col("df").alias("hits"))


@query("hit_count_and", f"{SQL_POSTINGS} SELECT count(*) AS hits FROM (SELECT doc_id FROM post WHERE token IN ('licensed', 'the', 'apache') GROUP BY doc_id HAVING count(*) = 3)")
def hit_count_and(spark, sf_dir):
    return S.search_all(index(spark, sf_dir), ["licensed", "the", "apache"]).agg(F.count(F.lit(1)).alias("hits"))


@query("phrase_hits", "SELECT b.item_id, d.doc_id FROM benchmark b JOIN documents d ON contains(lower(d.text), lower(b.text))")
def phrase_hits(spark, sf_dir):
    b = table(spark, sf_dir, "benchmark").select(F.col("item_id").alias("qid"), F.col("text").alias("phrase"))
    return S.search_phrases(index(spark, sf_dir), docs(spark, sf_dir), b).select(F.col("qid").alias("item_id"), "doc_id")


@query("const_probe_license", f"SELECT doc_id FROM documents WHERE contains(lower(text), lower('{PROBE}'))")
def const_probe_license(spark, sf_dir):
    return R.const_probe(index(spark, sf_dir), docs(spark, sf_dir), [PROBE])


_PROM = " UNION ".join(
    f"SELECT doc_id FROM post WHERE token IN ({', '.join(repr(w) for w in q)}) GROUP BY doc_id HAVING count(*) = {len(q)}" for q in LEARNED
)


@query("prom_union_ids", f"{SQL_POSTINGS} {_PROM}")
def prom_union_ids(spark, sf_dir):
    return R.promising(index(spark, sf_dir), LEARNED)


@query("prom_and_const_ids", f"{SQL_POSTINGS}, prom AS ({_PROM}) SELECT doc_id FROM prom JOIN documents USING (doc_id) WHERE contains(lower(text), lower('{PROBE}'))")
def prom_and_const_ids(spark, sf_dir):
    return R.promising_const(index(spark, sf_dir), docs(spark, sf_dir), LEARNED, [PROBE])


@query("fetch_promising", f"{SQL_POSTINGS}, prom AS ({_PROM}) SELECT doc_id, md5(text) AS digest FROM prom JOIN documents USING (doc_id)")
def fetch_promising(spark, sf_dir):
    got = R.fetch(docs(spark, sf_dir), R.promising(index(spark, sf_dir), LEARNED))
    return got.select("doc_id", F.md5("text").alias("digest"))


@query("dialog_hits", "WITH d AS (SELECT conv_id, string_agg(text, chr(10) ORDER BY turn) AS text FROM conversations GROUP BY conv_id) "
       f"SELECT token, count(*) AS df FROM (SELECT DISTINCT conv_id, unnest({TOKENS}) AS token FROM d) WHERE token <> '' GROUP BY token")
def dialog_hits(spark, sf_dir):
    return index(spark, sf_dir, "dialogues").token_stats


@query("dialog_docs", "SELECT conv_id AS doc_id, string_agg(text, chr(10) ORDER BY turn, role, text) AS text FROM conversations GROUP BY conv_id")
def dialog_docs(spark, sf_dir):
    return N.dialogues(spark, sf_dir)


# --- native extraction, votes, views -------------------------------------------------------------------


def _sql_source(attr: str) -> str:
    pattern, group = N.SOURCE_PATTERNS[attr]
    return f"SELECT doc_id, source, unnest(regexp_extract_all(text, '{pattern}', {group})) AS {attr} FROM documents"


for _attr in N.SOURCE_PATTERNS:
    query(f"extract_{_attr}", _sql_source(_attr))(
        lambda spark, sf_dir, a=_attr: N.source_extractor(a).apply(N.documents(spark, sf_dir)).drop("confidence")
    )

_HOST = "regexp_extract(url, '^https?://([^/?#]+)', 1)"
_SITE = {
    "lang": f"SELECT page_id AS doc_id, {_HOST} AS host, regexp_extract(html, '<html lang=\"([a-z]+)\"', 1) AS lang FROM pages WHERE regexp_matches(html, '<html lang=\"([a-z]+)\"')",
    "lang_url": f"SELECT page_id AS doc_id, {_HOST} AS host, regexp_extract(url, '^https?://[^/]+/([a-z]{{2}})/', 1) AS lang FROM pages WHERE regexp_matches(url, '^https?://[^/]+/([a-z]{{2}})/')",
    "title": f"SELECT page_id AS doc_id, {_HOST} AS host, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title FROM pages WHERE regexp_matches(html, '<title>([^<]+)</title>')",
    "footer": f"SELECT doc_id, host, owner FROM (SELECT page_id AS doc_id, {_HOST} AS host, trim(regexp_extract(html, '<footer>[^<]*&middot;([^<]*)</footer>', 1)) AS owner FROM pages) WHERE owner <> ''",
    "lang_words": None,
}
for _name, _sql in _SITE.items():
    query(f"extract_site_{_name}", _sql)(lambda spark, sf_dir, n=_name: N.site_relations(spark, sf_dir)[n].drop("confidence"))


@query("tone_extract_pr", """
WITH t AS (SELECT doc_id, regexp_matches(lower(text), '(^|[^a-z])(disgusting|idiot|moron|pathetic|stupid|worthless)([^a-z]|$)') AS hit FROM documents),
j AS (SELECT hit, toxic FROM t JOIN labels USING (doc_id)),
c AS (SELECT count(*) FILTER (hit AND toxic = 1)::DOUBLE AS good, count(*) FILTER (hit)::DOUBLE AS found, count(*) FILTER (toxic = 1)::DOUBLE AS ideal FROM j)
SELECT round(good / found, 6) AS p, round(good / ideal, 6) AS r, round(sqrt(good / found * good / ideal), 6) AS quality,
  round(2 * (good / found) * (good / ideal) / (good / found + good / ideal), 6) AS f1 FROM c""")
def tone_extract_pr(spark, sf_dir):
    lab = table(spark, sf_dir, "labels").select(F.col("doc_id").cast("string").alias("doc"), "toxic")
    t = N.tone(spark, sf_dir).join(lab.select("doc"), "doc", "left_semi").where("tone = 'abusive'").select("doc")
    p, r = M.precision_recall(t, lab.where("toxic = 1").select("doc"))
    row = (round(p, 6), round(r, 6), round(M.quality(p, r), 6), round(M.f_measure(p, r), 6))
    return spark.createDataFrame([row], "p double, r double, quality double, f1 double")


def _sql_vote(frm: str, key: str, value: str) -> str:
    return (
        f"SELECT {key}, {value} FROM (SELECT {key}, {value}, row_number() OVER (PARTITION BY {key} ORDER BY count(*) DESC, {value}) AS rn "
        f"FROM ({frm}) GROUP BY {key}, {value}) WHERE rn = 1"
    )


_SQL_PRIORITY = "SELECT CAST(o_custkey AS VARCHAR) AS cust, o_orderpriority AS priority FROM orders"
_SQL_SEGMENT = "SELECT CAST(c_custkey AS VARCHAR) AS cust, c_mktsegment AS segment FROM customer"
_SQL_ACTION = "SELECT CAST(user_id AS VARCHAR) AS \"user\", event_type AS action FROM events"
_VOTES = {
    "vote_license_by_source": (_sql_source("license"), ("source",), "license", lambda s, d: N.source_extractor("license").apply(N.documents(s, d))),
    "vote_lang_by_host": (_SITE["lang"], ("host",), "lang", lambda s, d: N.site_relations(s, d)["lang"]),
    "vote_priority_by_customer": (_SQL_PRIORITY, ("cust",), "priority", N.cust_priority),
    "vote_action_by_user": (_SQL_ACTION, ("user",), "action", N.user_action),
}
for _name, (_frm, _key, _val, _fn) in _VOTES.items():
    query(_name, _sql_vote(_frm, f'"{_key[0]}"', _val))(lambda s, d, fn=_fn, k=_key, v=_val: C.vote(fn(s, d), k, (v,)))


def _source_clean(spark, sf_dir, attrs):
    d = N.documents(spark, sf_dir)
    return [C.vote(N.source_extractor(a).apply(d), ("source",), (a,)) for a in attrs]


_SQL_SOURCE_VIEW = "SELECT * FROM " + " FULL JOIN ".join(f"({_sql_vote(_sql_source(a), 'source', a)}) {a}_r" + (" USING (source)" if i else "") for i, a in enumerate(N.SOURCE_PATTERNS))


@query("source_view_outer", _SQL_SOURCE_VIEW)
def source_view_outer(spark, sf_dir):
    return V.build_view(_source_clean(spark, sf_dir, N.SOURCE_PATTERNS), ("source",))


_SQL_CUSTOMER_VIEW = f"SELECT * FROM ({_SQL_SEGMENT}) s FULL JOIN ({_sql_vote(_SQL_PRIORITY, 'cust', 'priority')}) p USING (cust)"


def _customer_view(spark, sf_dir, where=()):
    return V.build_view([N.cust_segment(spark, sf_dir), C.vote(N.cust_priority(spark, sf_dir), ("cust",), ("priority",))], ("cust",), where)


@query("customer_view_outer", _SQL_CUSTOMER_VIEW)
def customer_view_outer(spark, sf_dir):
    return _customer_view(spark, sf_dir)


@query("spj_source_by_license", f"SELECT source, email FROM ({_SQL_SOURCE_VIEW}) WHERE license = '{PROBE}'")
def spj_source_by_license(spark, sf_dir):
    q = spj.bind(spj.SpjQuery("source_info", ("source", "email"), (("license", PROBE),)), N.source_catalog())
    names = [r.attrs[0] for r in spj.needed_relations(q, N.source_catalog())]
    return V.answer(V.build_view(_source_clean(spark, sf_dir, names), ("source",), q.where), q)


def _sql_native(text: str) -> str:
    """A statement over the outer join of the relations that it names, each voted by source."""
    named = [a for a in N.SOURCE_PATTERNS if f" {a}" in text]
    joined = " FULL JOIN ".join(f"({_sql_vote(_sql_source(a), 'source', a)}) {a}_r" + (" USING (source)" if i else "") for i, a in enumerate(named))
    return text.replace("source_info", f"(SELECT * FROM {joined})")


for _name, _text in native_runs.STATEMENTS.items():
    query(f"native_scan_{_name}", _sql_native(_text))(lambda s, d, n=_name: native_runs.scan(s, d, n))
query("x12_native_choices")(lambda s, d: native_runs.choices(s, d))


@query("spj_host_by_lang", f"SELECT host FROM ({_sql_vote(_SITE['lang'], 'host', 'lang')}) WHERE lang = 'fr'")
def spj_host_by_lang(spark, sf_dir):
    v = C.vote(N.site_relations(spark, sf_dir)["lang"], ("host",), ("lang",))
    return V.answer(v, spj.SpjQuery("site_info", ("host",), (("lang", "fr"),)))


@query("spj_customer_two_conditions", f"SELECT cust FROM ({_SQL_CUSTOMER_VIEW}) WHERE segment = 'BUILDING' AND priority = '1-URGENT'")
def spj_customer_two_conditions(spark, sf_dir):
    q = spj.SpjQuery("customer_info", ("cust",), (("segment", "BUILDING"), ("priority", "1-URGENT")))
    return V.answer(_customer_view(spark, sf_dir, q.where), q)


@query("spj_customer_by_key", f"SELECT * FROM ({_SQL_CUSTOMER_VIEW}) WHERE cust = '7'")
def spj_customer_by_key(spark, sf_dir):
    q = spj.SpjQuery("customer_info", ("cust", "segment", "priority"), (("cust", "7"),))
    return V.answer(_customer_view(spark, sf_dir, q.where), q)


@query("spj_projection_all", f"SELECT DISTINCT segment, priority FROM ({_SQL_CUSTOMER_VIEW})")
def spj_projection_all(spark, sf_dir):
    return V.answer(_customer_view(spark, sf_dir), spj.SpjQuery("customer_info", ("segment", "priority"), distinct=True))


@query("richer_sql_over_view", f"SELECT segment, count(*) AS n FROM ({_SQL_CUSTOMER_VIEW}) WHERE priority IN ('1-URGENT', '2-HIGH') OR segment LIKE 'B%' GROUP BY segment")
def richer_sql_over_view(spark, sf_dir):
    _customer_view(spark, sf_dir).createOrReplaceTempView("customer_info")
    return spark.sql("SELECT segment, count(*) AS n FROM customer_info WHERE priority IN ('1-URGENT', '2-HIGH') OR segment LIKE 'B%' GROUP BY segment")


# --- planted collection and workload -------------------------------------------------------------------


@query("planted_facts_location", "SELECT s_name AS supplier, n_name AS nation FROM supplier JOIN nation ON s_nationkey = n_nationkey")
def planted_facts_location(spark, sf_dir):
    return P.located_in(spark, sf_dir)


@query("planted_facts_region", "SELECT s_name AS supplier, r_name AS region FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def planted_facts_region(spark, sf_dir):
    return P.in_region(spark, sf_dir)


@query("planted_facts_account", f"SELECT supplier, value AS customer FROM ({P.SQL_FACTS}) WHERE f = 'acct'")
def planted_facts_account(spark, sf_dir):
    return P.key_account(spark, sf_dir)


@query("planted_sentences", f"{P.SQL_SLOTS} SELECT k, f, supplier, value, kind, CAST(template AS INTEGER) AS template, surface, doc_id, sentence FROM slots")
def planted_sentences(spark, sf_dir):
    return P.slots(spark, sf_dir)


@query("planted_documents", f"{P.SQL_PLANTED} SELECT doc_id, md5(text) AS digest, lang, source, split FROM planted")
def planted_documents(spark, sf_dir):
    return P.planted(spark, sf_dir).select("doc_id", F.md5("text").alias("digest"), "lang", "source", "split")


@query("planted_truth_view", f"{P.SQL_PLANTED} SELECT supplier, nation, customer FROM ideal")
def planted_truth_view(spark, sf_dir):
    return P.ideal(P.slots(spark, sf_dir))


def _workload_on_truth(spark, sf_dir, name):
    slots = stage(P.slots(spark, sf_dir), "slots")
    from corpusql.catalog import supplier_catalog

    cat = supplier_catalog()
    q = next(spj.bind(q, cat) for q in workload.workload(workload.constants(slots)) if q.name == name)
    s = slots.where("kind = 'true'")
    clean = {
        "located_in": s.where("f = 'loc'").select("supplier", F.col("value").alias("nation")).distinct(),
        "key_account": s.where("f = 'acct'").select("supplier", F.col("value").alias("customer")).distinct(),
    }
    view = V.build_view([clean[r.name] for r in spj.needed_relations(q, cat)], ("supplier",), q.where)
    return V.answer(view, q)


for _n, _sel, _wh in workload.QUERIES:
    query(_n, f"{P.SQL_PLANTED}{workload.SQL_CONSTANTS} {workload.sql_query(_sel, _wh, _n == 'w33')}")(
        lambda spark, sf_dir, n=_n: _workload_on_truth(spark, sf_dir, n)
    )

_SAFE_LOC = r"(Supplier#\d{9}(?: Corp(?:oration)?)?) keeps its head office in (NATION_\d+)\."
_SQL_SAFE = f"""{P.SQL_PLANTED}, hits AS (SELECT unnest(regexp_extract_all(text, '{_SAFE_LOC}', 0)) AS hit FROM planted),
raw AS (SELECT regexp_replace(regexp_extract(hit, '{_SAFE_LOC}', 1), ' Corp(oration)?$', '') AS supplier, regexp_extract(hit, '{_SAFE_LOC}', 2) AS nation FROM hits)"""


def _safe_raw(spark, sf_dir):
    hit = P.planted(spark, sf_dir).select(F.explode(F.regexp_extract_all("text", F.lit(_SAFE_LOC), F.lit(0))).alias("hit"))
    return hit.select(P.bare(F.regexp_extract("hit", _SAFE_LOC, 1)).alias("supplier"), F.regexp_extract("hit", _SAFE_LOC, 2).alias("nation"))


@query("scan_extract_w07", f"{_SQL_SAFE}, v AS ({_sql_vote('SELECT * FROM raw', 'supplier', 'nation')}) SELECT supplier, nation FROM v WHERE nation = 'NATION_7'")
def scan_extract_w07(spark, sf_dir):
    v = C.vote(_safe_raw(spark, sf_dir), ("supplier",), ("nation",))
    return V.answer(v, spj.SpjQuery("supplier_info", ("supplier", "nation"), (("nation", "NATION_7"),)))


@query("extract_then_query_all", f"{_SQL_SAFE}, v AS ({_sql_vote('SELECT * FROM raw', 'supplier', 'nation')}) SELECT supplier, nation FROM v")
def extract_then_query_all(spark, sf_dir):
    return C.vote(_safe_raw(spark, sf_dir), ("supplier",), ("nation",))


_SQL_VECTORS = """, surf AS (SELECT DISTINCT surface FROM slots),
feat AS (SELECT surface, token, count(*) AS tf FROM (SELECT surface, unnest(string_split_regex(lower(surface), '[^\\p{L}\\p{N}_#]+')) AS token FROM surf) WHERE token <> '' GROUP BY ALL),
df AS (SELECT token, count(*) AS df FROM feat GROUP BY token), u AS (SELECT count(*)::DOUBLE AS u FROM surf),
raw AS (SELECT surface, token, tf * ln(u / df) AS x FROM feat JOIN df USING (token) CROSS JOIN u),
vec AS (SELECT surface, token, x / sqrt(sum(x * x) OVER (PARTITION BY surface)) AS w FROM raw),
pairs AS (SELECT a.surface AS a, b.surface AS b, sum(a.w * b.w) AS sim FROM vec a JOIN vec b ON a.token = b.token AND a.surface < b.surface GROUP BY ALL HAVING sum(a.w * b.w) >= 0.9 - 1e-12)"""


def _surfaces(spark, sf_dir):
    return stage(P.slots(spark, sf_dir).select("surface").distinct(), "surfaces")


@query("similar_keys_pairs", f"{P.SQL_SLOTS}{_SQL_VECTORS} SELECT a, b, round(sim, 6) AS sim FROM pairs")
def similar_keys_pairs(spark, sf_dir):
    return C.similar_keys(_surfaces(spark, sf_dir)).withColumn("sim", F.round("sim", 6))


_SQL_CLOSURE = """, arcs AS (SELECT a, b FROM pairs UNION SELECT b, a FROM pairs),
walk AS (SELECT a AS surface, a AS seen FROM arcs UNION SELECT w.surface, arcs.b FROM walk w JOIN arcs ON w.seen = arcs.a),
grp AS (SELECT surface, min(seen) AS root FROM walk GROUP BY surface)"""
_SQL_REC = P.SQL_SLOTS.replace("WITH facts", "WITH RECURSIVE facts", 1)


@query("entity_groups", f"{_SQL_REC}{_SQL_VECTORS}{_SQL_CLOSURE} SELECT surface, root FROM grp")
def entity_groups(spark, sf_dir):
    return C.entity_groups(stage(C.similar_keys(_surfaces(spark, sf_dir)), "pairs"))


@query("canonical_longest", f"""{_SQL_REC}{_SQL_VECTORS}{_SQL_CLOSURE}, best AS (SELECT root, surface AS canonical, row_number() OVER (PARTITION BY root ORDER BY length(surface) DESC, surface) AS rn FROM grp)
SELECT surface, canonical FROM grp JOIN best USING (root) WHERE rn = 1""")
def canonical_longest(spark, sf_dir):
    return C.canonicalize(entity_groups(spark, sf_dir))


@query("verify_safe_patterns", f"""{P.SQL_PLANTED} SELECT DISTINCT s.supplier, s.value AS nation FROM slots s
WHERE s.f = 'loc' AND EXISTS (SELECT 1 FROM planted p WHERE contains(lower(p.text), lower(s.supplier || ' keeps its head office in ' || s.value || '.')))""")
def verify_safe_patterns(spark, sf_dir):
    slots = stage(P.slots(spark, sf_dir), "slots")
    d = stage(P.planted(spark, sf_dir, slots).select("doc_id", "text"), "planted")
    t = slots.where("f = 'loc'").select("supplier", F.col("value").alias("nation"))
    return verify(t, "supplier", "nation", ["{key} keeps its head office in {value}."], S.build_index(d), d)


workload_runs.register(query, _SQL_VECTORS, _SQL_CLOSURE, _sql_vote)


# --- statistics and cost model ---------------------------------------------------------------------------

_SAMPLED = f"{sql_h32(chr(39) + 's|' + chr(39) + ' || CAST(doc_id AS VARCHAR)')} % 4 = 0"


def _sampled(c="doc_id"):
    return F.pmod(P.h32(F.concat(F.lit("s|"), F.col(c).cast("string"))), F.lit(4)) == 0


@query("sample_join_scaled", f"""{P.SQL_SLOTS}, smp AS (SELECT * FROM slots WHERE {_SAMPLED}),
a AS (SELECT supplier FROM smp WHERE f = 'loc'), b AS (SELECT supplier FROM smp WHERE f = 'acct'),
j AS (SELECT count(*)::DOUBLE AS j_s FROM a JOIN b USING (supplier)), n AS (SELECT count(*) FILTER (f = 'loc')::DOUBLE AS na, count(*) FILTER (f = 'acct')::DOUBLE AS nb FROM slots),
m AS (SELECT (SELECT count(*) FROM a)::DOUBLE AS ma, (SELECT count(*) FROM b)::DOUBLE AS mb)
SELECT round(j_s * na / ma * nb / mb, 6) AS join_card FROM j, n, m""")
def sample_join_scaled(spark, sf_dir):
    s = stage(P.slots(spark, sf_dir), "slots")
    smp = s.where(_sampled())
    a, b = smp.where("f = 'loc'").select("supplier"), smp.where("f = 'acct'").select("supplier")
    j = a.join(b, "supplier").count()
    n = [s.where(F.col("f") == f).count() for f in ("loc", "acct")]
    card = cost.join_cardinality(j, [cost.PickStats(1, 0, 0, x, 0) for x in n], [a.count(), b.count()])
    return spark.createDataFrame([(round(card, 6),)], "join_card double")


@query("stratified_weighted_mean", f"""{SQL_POSTINGS}, prom AS (SELECT DISTINCT doc_id FROM post WHERE token = 'license'),
d AS (SELECT documents.doc_id, length(text) AS chars, prom.doc_id IS NOT NULL AS p FROM documents LEFT JOIN prom USING (doc_id)),
w AS (SELECT p, count(*)::DOUBLE AS size FROM d GROUP BY p), m AS (SELECT p, avg(chars) AS mean FROM d WHERE {_SAMPLED} GROUP BY p)
SELECT round(sum(size * mean) / sum(size), 6) AS mean_chars FROM w JOIN m USING (p)""")
def stratified_weighted_mean(spark, sf_dir):
    prom = S.search_all(index(spark, sf_dir), ["license"]).withColumn("p", F.lit(True))
    d = docs(spark, sf_dir).select("doc_id", F.length("text").alias("chars")).join(prom, "doc_id", "left").fillna(False, ["p"])
    rows = {r["p"]: r for r in d.groupBy("p").agg(F.count(F.lit(1)).alias("size"), F.avg(F.when(_sampled(), F.col("chars"))).alias("mean")).collect()}
    a, b = rows[True], rows[False]
    return spark.createDataFrame([(round(cost.combine_strata(a["mean"], b["mean"], a["size"], b["size"]), 6),)], "mean_chars double")


_SQL_HITS = f"""{SQL_POSTINGS}, nd AS (SELECT count(*)::DOUBLE AS n FROM documents), c AS (SELECT DISTINCT doc_id FROM post WHERE token = 'licensed'),
q AS (SELECT DISTINCT token, doc_id FROM post WHERE token IN ('apache', 'token', 'gnu')), h AS (SELECT (SELECT count(*) FROM c)::DOUBLE AS hc, (SELECT count(DISTINCT doc_id) FROM q)::DOUBLE AS hp)"""


def _hits(spark, sf_dir):
    ix = index(spark, sf_dir)
    per = [S.count_hits(ix, [w]) for w in ("apache", "token", "gnu")]
    hp = R.promising(ix, [("apache",), ("token",), ("gnu",)]).count()
    return ix.n_docs, S.count_hits(ix, ["licensed"]), hp, per


@query("prom_const_independence", f"{_SQL_HITS} SELECT round(hc * hp / n, 6) AS est FROM h, nd")
def prom_const_independence(spark, sf_dir):
    n, hc, hp, _ = _hits(spark, sf_dir)
    return spark.createDataFrame([(round(cost.docs_prom_const(n, hc, hp), 6),)], "est double")


@query("prom_const_min_rule", f"{_SQL_HITS} SELECT least((SELECT sum(least(k, hc)) FROM (SELECT count(*)::DOUBLE AS k FROM q GROUP BY token)), hc, hp) AS est FROM h")
def prom_const_min_rule(spark, sf_dir):
    n, hc, hp, per = _hits(spark, sf_dir)
    return spark.createDataFrame([(float(cost.docs_prom_const(n, hc, hp, per, "cooccurring")),)], "est double")


@query("paired_t", f"""{SQL_POSTINGS}, nd AS (SELECT count(*)::DOUBLE AS n FROM documents), prom AS (SELECT DISTINCT doc_id FROM post WHERE token = 'license'),
w AS (SELECT token, count(*)::DOUBLE AS h, count(prom.doc_id)::DOUBLE AS x FROM post LEFT JOIN prom USING (doc_id) WHERE token IN ('apache', 'mit', 'gnu', 'cc', 'token', 'the') GROUP BY token),
d AS (SELECT x - h * (SELECT count(*) FROM prom) / n AS d FROM w, nd)
SELECT round(avg(d) / (stddev_samp(d) / sqrt(count(*))), 6) AS t FROM d""")
def paired_t(spark, sf_dir):
    ix = index(spark, sf_dir)
    prom = S.search_all(ix, ["license"]).count()
    pairs = []
    for w in ("apache", "mit", "gnu", "cc", "token", "the"):
        if h := S.count_hits(ix, [w]):
            pairs.append((S.count_hits(ix, [w, "license"]), h * prom / ix.n_docs))
    return spark.createDataFrame([(round(ST.paired_t(pairs), 6),)], "t double")


#: Templates up to which each extractor knows the sentences, and its cost a thousand characters; templates up to
#: which learned queries find the documents. The constant asked for is the first nation that is stated.
EXTRACTORS, LIKELY = {"a": (1, 1.0), "b": (3, 3.0)}, 1
_SQL_COSTS = f"""{P.SQL_SLOTS}, chars AS (SELECT doc_id, coalesce(length(text), 0) AS n FROM documents),
asked AS (SELECT min(value) AS nation FROM slots WHERE f = 'loc'),
rets AS (SELECT f, 'CONST_PROBE' AS ret, doc_id FROM slots WHERE f = 'loc' AND value = (SELECT nation FROM asked) GROUP BY f, doc_id
  UNION ALL SELECT f, 'PROMISING_CONST', doc_id FROM slots WHERE f = 'loc' GROUP BY f, doc_id HAVING bool_or(value = (SELECT nation FROM asked)) AND bool_or(template <= {LIKELY})
  UNION ALL SELECT 'acct', 'FULL_SCAN', doc_id FROM documents
  UNION ALL SELECT f, 'PROMISING', doc_id FROM slots WHERE f = 'acct' AND template <= {LIKELY} GROUP BY f, doc_id),
got AS (SELECT f, ret, doc_id, n FROM rets JOIN chars USING (doc_id)),
fetched AS (SELECT f, ret, count(*)::DOUBLE AS docs, 1 + avg(n) / 1e4 AS rt, avg(n) / 1e3 AS kilo FROM got GROUP BY f, ret),
exts AS (SELECT * FROM (VALUES {', '.join(f"('{x}', {last}, {c}::DOUBLE)" for x, (last, c) in EXTRACTORS.items())}) t(ext, last, cost)),
found AS (SELECT f, ret, ext, count(*)::DOUBLE AS tup, (count(*) FILTER (kind = 'true'))::DOUBLE AS cor FROM got JOIN slots USING (f, doc_id) JOIN exts ON template <= last GROUP BY f, ret, ext),
s AS (SELECT f, ret, ext, docs, rt, cost * kilo AS et, coalesce(tup, 0) / docs AS tup, coalesce(cor, 0) / docs AS cor FROM fetched CROSS JOIN exts LEFT JOIN found USING (f, ret, ext)),
smp AS (SELECT f, supplier FROM slots WHERE {_SAMPLED}),
m AS (SELECT (SELECT count(*) FROM smp a JOIN smp b USING (supplier) WHERE a.f = 'loc' AND b.f = 'acct')::DOUBLE AS j_s, count(*) FILTER (f = 'loc')::DOUBLE AS na, count(*) FILTER (f = 'acct')::DOUBLE AS nb FROM smp),
share AS (SELECT *, CASE WHEN tup > 0 THEN cor / tup ELSE 0::DOUBLE END AS p FROM s),
p AS (SELECT x.ext || '/' || x.ret AS pick1, y.ext || '/' || y.ret AS pick2, x.docs * (x.rt + x.et) + y.docs * (y.rt + y.et) AS sec,
  (2 * x.p / (1 + x.p)) * (2 * y.p / (1 + y.p)) AS boosted, x.p * y.p AS plain,
  CASE WHEN na > 0 AND nb > 0 THEN j_s * (x.tup * x.docs / na) * (y.tup * y.docs / nb) ELSE 0::DOUBLE END AS jc FROM share x JOIN share y ON x.f = 'loc' AND y.f = 'acct' CROSS JOIN m)"""


def _cost_stats(spark, sf_dir):
    """Statistics of each (fact, extractor, retrieval) over the planted slots and all documents, and the join in a sample."""
    s = stage(P.slots(spark, sf_dir), "slots")
    chars = table(spark, sf_dir, "documents").select("doc_id", F.coalesce(F.length("text"), F.lit(0)).alias("n"))
    loc, acct = s.where("f = 'loc'"), s.where("f = 'acct'")
    known, likely = F.col("value") == F.lit(loc.agg(F.min("value")).first()[0]), F.col("template") <= LIKELY
    both = loc.groupBy("doc_id").agg(F.max(known).alias("k"), F.max(likely).alias("l")).where("k and l")
    sets = [("loc", "CONST_PROBE", loc.where(known)), ("loc", "PROMISING_CONST", both), ("acct", "FULL_SCAN", chars), ("acct", "PROMISING", acct.where(likely))]
    rets = reduce(lambda a, b: a.union(b), [d.select(F.lit(f).alias("f"), F.lit(r).alias("ret"), "doc_id").distinct() for f, r, d in sets])
    got = stage(rets.join(chars, "doc_id"), "fetched")
    fetched = got.groupBy("f", "ret").agg(F.count(F.lit(1)).alias("docs"), F.avg("n").alias("n")).collect()
    each = [F.count_if(c).alias(f"{x}{i}") for x, (last, _) in EXTRACTORS.items() for i, c in enumerate((F.col("template") <= last, (F.col("template") <= last) & (F.col("kind") == "true")))]
    found = {(r["f"], r["ret"]): r for r in got.join(s.select("f", "doc_id", "template", "kind"), ["f", "doc_id"]).groupBy("f", "ret").agg(*each).collect()}
    out = {}
    for r in fetched:
        for x, (_, c) in EXTRACTORS.items():
            tup, cor = (found[r["f"], r["ret"]][f"{x}{i}"] if (r["f"], r["ret"]) in found else 0 for i in (0, 1))
            out[r["f"], x, r["ret"]] = cost.PickStats(float(r["docs"]), 1 + r["n"] / 1e4, c * (r["n"] / 1e3), tup / r["docs"], cor / r["docs"])
    smp = s.where(_sampled())
    a, b = (smp.where(F.col("f") == f).select("supplier") for f in ("loc", "acct"))
    return out, float(a.join(b, "supplier").count()), [float(a.count()), float(b.count())]


@query("cost_table", f"""{_SQL_COSTS} SELECT pick1, pick2, round(sec, 6) AS seconds, round(plain, 6) AS plain, round(boosted, 6) AS boosted, round(boosted * jc, 6) AS recall,
round(pow(boosted, 0.5) * pow(boosted * jc, 0.5), 6) AS quality, round(pow(pow(boosted, 0.5) * pow(boosted * jc, 0.5), 0.5) * pow(1 / sec, 0.5), 6) AS goodness FROM p""")
def cost_table(spark, sf_dir):
    st, joined, sampled = _cost_stats(spark, sf_dir)
    rows = []
    for a in (k for k in st if k[0] == "loc"):
        for b in (k for k in st if k[0] == "acct"):
            each = [st[a], st[b]]
            e = cost.estimate(each, cost.join_cardinality(joined, each, sampled))
            rows.append(("/".join(a[1:]), "/".join(b[1:]), *[round(v, 6) for v in (e.seconds, cost.est_precision(each, False), e.precision, e.recall, e.quality, e.goodness(0.5))]))
    return spark.createDataFrame(rows, "pick1 string, pick2 string, seconds double, plain double, boosted double, recall double, quality double, goodness double")


#: Weights; each extractor finds abuse by the first insults of the list, at a cost of 1 a word and thousand characters.
_GRID_WEIGHTS, _GRID_WORDS = (0.0, 0.25, 0.5, 0.75, 1.0), range(1, len(N.INSULTS) + 1)
_SQL_GRID = f"""WITH h AS ({' UNION ALL '.join(f"SELECT doc_id, source, coalesce(length(text), 0) AS n, {k} AS words, coalesce(regexp_matches(lower(text), '{N.insult_pattern(k)}'), false) AS hit FROM documents" for k in _GRID_WORDS)}),
c AS (SELECT source, words, count(*) FILTER (hit AND toxic = 1)::DOUBLE AS good, count(*) FILTER (hit)::DOUBLE AS found, count(*) FILTER (toxic = 1)::DOUBLE AS ideal, count(*) + sum(n) / 1e4 + words * sum(n) / 1e3 AS s
  FROM h JOIN labels USING (doc_id) GROUP BY source, words),
g AS (SELECT source, words, coalesce(good / nullif(found, 0), 0) AS p, coalesce(good / nullif(ideal, 0), 0) AS r, s FROM c)"""


@query("quality_goodness_grid", f"""{_SQL_GRID} SELECT source, words, round(p, 6) AS p, round(r, 6) AS r, round(s, 6) AS s, w, round(sqrt(p * r), 6) AS quality,
CASE WHEN p * r = 0 THEN 0.0::DOUBLE ELSE round(pow(sqrt(p * r), w) * pow(1 / s, 1 - w), 6) END AS goodness FROM g CROSS JOIN (VALUES {', '.join(f'({w}::DOUBLE)' for w in _GRID_WEIGHTS)}) t(w)""")
def quality_goodness_grid(spark, sf_dir):
    each = [F.struct(F.lit(k).alias("words"), F.coalesce(F.lower("text").rlike(N.insult_pattern(k)), F.lit(False)).alias("hit")) for k in _GRID_WORDS]
    d = table(spark, sf_dir, "documents").select("doc_id", "source", F.coalesce(F.length("text"), F.lit(0)).alias("n"), F.array(*each).alias("each"))
    h = d.join(table(spark, sf_dir, "labels").select("doc_id", "toxic"), "doc_id").select("source", "n", "toxic", F.inline("each"))
    toxic, chars = F.col("toxic") == 1, F.sum("n")
    c = h.groupBy("source", "words").agg(
        F.count_if(F.col("hit") & toxic).alias("good"), F.count_if("hit").alias("found"), F.count_if(toxic).alias("ideal"),
        (F.count(F.lit(1)) + chars / 1e4 + F.col("words") * chars / 1e3).alias("seconds"),
    )
    share = lambda n: F.coalesce(F.try_divide(F.col("good").cast("double"), F.col(n).cast("double")), F.lit(0.0))
    g = E.goodness_rows(c.select("source", "words", "seconds", share("found").alias("precision"), share("ideal").alias("recall")), _GRID_WEIGHTS)
    return g.select("source", "words", *[F.round(a, 6).alias(b) for a, b in (("precision", "p"), ("recall", "r"), ("seconds", "s"))], "w", *[F.round(x, 6).alias(x) for x in ("quality", "goodness")])


# --- evaluation on stored runs -----------------------------------------------------------------------------

#: Each line is a run of its supplier's query by the technique of its number, at its discount's weight: what it
#: costs by its quantity and its technique's mean price, and its price, both in ten thousands.
_SQL_RUNS = """(SELECT l_suppkey AS q, l_linenumber AS t, CAST(round(l_discount * 100) AS INTEGER) / 10::DOUBLE AS w, l_quantity * rate AS est, l_extendedprice / 10000::DOUBLE AS act,
  CASE WHEN l_suppkey % 5 < 3 THEN 'selection' ELSE 'projection' END AS class
FROM lineitem JOIN (SELECT l_linenumber, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE) / CAST(nullif(sum(CAST(l_quantity AS DECIMAL(18,2))), 0) AS DOUBLE) / 10000::DOUBLE AS rate
  FROM lineitem GROUP BY l_linenumber) USING (l_linenumber)
WHERE l_quantity * rate IS NOT NULL AND l_extendedprice IS NOT NULL)"""


def _runs(spark, sf_dir):
    li = table(spark, sf_dir, "lineitem")
    price, quantity = (F.sum(F.col(c).cast("decimal(18,2)")).cast("double") for c in ("l_extendedprice", "l_quantity"))
    rate = li.groupBy("l_linenumber").agg(F.try_divide(price, quantity).alias("rate")).select("l_linenumber", (F.col("rate") / 10000).alias("rate"))
    r = li.join(rate, "l_linenumber").select(
        F.col("l_suppkey").alias("q"), F.col("l_linenumber").alias("t"), (F.round(F.col("l_discount") * 100).cast("int") / F.lit(10.0)).alias("w"),
        (F.col("l_quantity") * F.col("rate")).alias("est"), (F.col("l_extendedprice") / 10000).alias("act"),
        F.when(F.col("l_suppkey") % 5 < 3, "selection").otherwise("projection").alias("class"),
    )
    return r.where("est is not null and act is not null")


#: Runs of the queries that have no table yet.
_RUNS = [(q, t, w / 2, (7 * q + 3 * t + w) % 11 + 0.5, (5 * q + t * t + 2 * w) % 7 + 0.25, "selection" if q < 3 else "projection") for q in range(5) for t in range(6) for w in range(3)]
_SQL_FIXED = "(SELECT q, t, w::DOUBLE AS w, e::DOUBLE AS est, a::DOUBLE AS act, c AS class FROM (VALUES " + ", ".join(str(r) for r in _RUNS) + ") v(q, t, w, e, a, c))"


def _fixed(spark):
    return spark.createDataFrame([(r[0], r[1], float(r[2]), float(r[3]), float(r[4]), r[5]) for r in _RUNS], "q int, t int, w double, est double, act double, class string")


#: Runs of the queries that have no table yet.
_RUNS = [(q, t, w / 2, (7 * q + 3 * t + w) % 11 + 0.5, (5 * q + t * t + 2 * w) % 7 + 0.25, "selection" if q < 3 else "projection") for q in range(5) for t in range(6) for w in range(3)]
_SQL_FIXED = "(SELECT q, t, w::DOUBLE AS w, e::DOUBLE AS est, a::DOUBLE AS act, c AS class FROM (VALUES " + ", ".join(str(r) for r in _RUNS) + ") v(q, t, w, e, a, c))"


def _fixed(spark):
    return spark.createDataFrame([(r[0], r[1], float(r[2]), float(r[3]), float(r[4]), r[5]) for r in _RUNS], "q int, t int, w double, est double, act double, class string")


#: Runs of the queries that have no table yet.
_RUNS = [(q, t, w / 2, (7 * q + 3 * t + w) % 11 + 0.5, (5 * q + t * t + 2 * w) % 7 + 0.25, "selection" if q < 3 else "projection") for q in range(5) for t in range(6) for w in range(3)]
_SQL_FIXED = "(SELECT q, t, w::DOUBLE AS w, e::DOUBLE AS est, a::DOUBLE AS act, c AS class FROM (VALUES " + ", ".join(str(r) for r in _RUNS) + ") v(q, t, w, e, a, c))"


def _fixed(spark):
    return spark.createDataFrame([(r[0], r[1], float(r[2]), float(r[3]), float(r[4]), r[5]) for r in _RUNS], "q int, t int, w double, est double, act double, class string")


#: Runs of the queries that have no table yet.
_RUNS = [(q, t, w / 2, (7 * q + 3 * t + w) % 11 + 0.5, (5 * q + t * t + 2 * w) % 7 + 0.25, "selection" if q < 3 else "projection") for q in range(5) for t in range(6) for w in range(3)]
_SQL_FIXED = "(SELECT q, t, w::DOUBLE AS w, e::DOUBLE AS est, a::DOUBLE AS act, c AS class FROM (VALUES " + ", ".join(str(r) for r in _RUNS) + ") v(q, t, w, e, a, c))"


def _fixed(spark):
    return spark.createDataFrame([(r[0], r[1], float(r[2]), float(r[3]), float(r[4]), r[5]) for r in _RUNS], "q int, t int, w double, est double, act double, class string")


@query("spearman_plans", f"""WITH r AS (SELECT q, rank() OVER (PARTITION BY q ORDER BY est) + (count(*) OVER (PARTITION BY q, est) - 1) / 2.0 AS re,
rank() OVER (PARTITION BY q ORDER BY act) + (count(*) OVER (PARTITION BY q, act) - 1) / 2.0 AS ra FROM {_SQL_RUNS})
SELECT q AS "query", CASE WHEN min(re) < max(re) AND min(ra) < max(ra) THEN round(corr(re, ra), 6) END AS spearman, count(*) AS n FROM r GROUP BY q""")
def spearman_plans(spark, sf_dir):
    return M.spearman(_runs(spark, sf_dir).withColumnRenamed("q", "query"), "est", "act", ["query"]).withColumn("spearman", F.round("spearman", 6))


@query("estimate_errors_fixed", f"SELECT round(avg(abs(est - act)), 6) AS mean_abs, round(avg(abs(est - act) / act), 6) AS mean_rel, count(*) AS n FROM {_SQL_FIXED}")
def estimate_errors_fixed(spark, sf_dir):
    return E.est_error(_fixed(spark), "est", "act").withColumns({"mean_abs": F.round("mean_abs", 6), "mean_rel": F.round("mean_rel", 6)})


@query("choice_percent", f"SELECT w, 'x' || CAST(t % 3 AS VARCHAR) AS extractor, round(100.0 * count(*) / sum(count(*)) OVER (PARTITION BY w), 6) AS percent FROM {_SQL_RUNS} WHERE est > act GROUP BY w, t % 3")
def choice_percent(spark, sf_dir):
    p = _runs(spark, sf_dir).where("est > act").withColumn("extractor", F.concat(F.lit("x"), (F.col("t") % 3).cast("string")))
    return E.choice_table(p, "extractor").withColumn("percent", F.round("percent", 6))


@query("goodness_cube", f"SELECT t AS technique, class, w, round(avg(act), 6) AS goodness, round(avg(est), 6) AS seconds, count(*) AS n FROM {_SQL_FIXED} GROUP BY CUBE (t, class, w)")
def goodness_cube(spark, sf_dir):
    r = _fixed(spark).select(F.col("t").alias("technique"), "class", "w", F.col("act").alias("goodness"), F.col("est").alias("seconds"))
    return E.summary(r).select("technique", "class", "w", F.round("goodness", 6).alias("goodness"), F.round("seconds", 6).alias("seconds"), "n")


_SQL_POOLED = f"""{P.SQL_PLANTED}, t1 AS (SELECT supplier, nation, customer FROM ideal WHERE nation IS NOT NULL),
t2 AS (SELECT supplier, nation, CAST(NULL AS VARCHAR) AS customer FROM ideal WHERE nation < 'NATION_2' UNION ALL SELECT supplier, nation, customer FROM ideal WHERE customer IS NOT NULL AND nation >= 'NATION_2'),
pool AS (SELECT * FROM t1 UNION SELECT * FROM t2)"""


def _pooled(spark, sf_dir):
    i = stage(P.ideal(P.slots(spark, sf_dir)), "ideal")
    t1 = i.where("nation is not null")
    t2 = i.where("nation < 'NATION_2'").withColumn("customer", F.lit(None).cast("string")).union(i.where("customer is not null and nation >= 'NATION_2'"))
    return t1, t2


@query("pool_union", f"{_SQL_POOLED} SELECT supplier, nation, customer FROM pool")
def pool_union(spark, sf_dir):
    return E.pool(list(_pooled(spark, sf_dir)))


_SQL_NULLS = _SQL_POOLED + """, marked AS (SELECT p.*, NOT ((supplier IS NULL OR nation IS NULL OR customer IS NULL) AND EXISTS (SELECT 1 FROM pool f WHERE f.supplier IS NOT NULL AND f.nation IS NOT NULL AND f.customer IS NOT NULL
  AND (p.supplier IS NULL OR p.supplier = f.supplier) AND (p.nation IS NULL OR p.nation = f.nation) AND (p.customer IS NULL OR p.customer = f.customer))) AS correct FROM pool p)"""


@query("null_rule", f"{_SQL_NULLS} SELECT supplier, nation, customer, correct FROM marked")
def null_rule(spark, sf_dir):
    p = stage(E.pool(list(_pooled(spark, sf_dir))).withColumn("correct", F.lit(True)), "pool")
    return E.apply_null_rule(p, ["supplier", "nation", "customer"])


@query("pool_recall", f"""{_SQL_NULLS}, good AS (SELECT supplier, nation, customer FROM marked WHERE correct)
SELECT round((SELECT count(*) FROM (SELECT DISTINCT * FROM t1 INTERSECT SELECT * FROM good))::DOUBLE / (SELECT count(*) FROM (SELECT DISTINCT * FROM t1)), 6) AS p,
round((SELECT count(*) FROM (SELECT DISTINCT * FROM t1 INTERSECT SELECT * FROM good))::DOUBLE / (SELECT count(*) FROM good), 6) AS r""")
def pool_recall(spark, sf_dir):
    good = null_rule(spark, sf_dir).where("correct").drop("correct")
    p, r = M.precision_recall(_pooled(spark, sf_dir)[0], stage(good, "good"))
    return spark.createDataFrame([(round(p, 6), round(r, 6))], "p double, r double")


# --- trained extractors, sampling, optimizer: rows only -------------------------------------------------------


@query("boot_literal_run")
def boot_literal_run(spark, sf_dir):
    e, _, _ = engine(spark, sf_dir)
    return e.extractors["located_in", "boot_literal"].apply(e.corpus)


for _v in ("balanced", "precise", "complete"):
    query(f"boot_weighted_{_v}_run")(lambda s, d, v=_v: (lambda e: e.extractors["located_in", f"boot_weighted_{v}"].apply(e.corpus))(engine(s, d)[0]))


@query("learned_queries")
def learned_queries(spark, sf_dir):
    e, _, _ = engine(spark, sf_dir)
    return spark.createDataFrame([(r, x, " AND ".join(q)) for (r, x), qs in e.learned.items() for q in qs], "relation string, extractor string, keywords string")


@query("table_one")
def table_one(spark, sf_dir):
    e, _, _ = engine(spark, sf_dir)
    return spark.createDataFrame(e.stats.rows(), "relation string, extractor string, stratum string, statistic string, value double")


@query("sequential_sample")
def sequential_sample(spark, sf_dir):
    return experiments(spark, sf_dir).sample_sizes()


def _optimized(spark, sf_dir, w):
    x = experiments(spark, sf_dir)
    q = next(q for q in x.queries if q.name == "w07")
    return x.engine.run(q, x.engine.choose(q, w).strategy).df


query("optimize_w0")(lambda s, d: _optimized(s, d, 0.0))
query("optimize_w05")(lambda s, d: _optimized(s, d, 0.5))
query("optimize_w1")(lambda s, d: _optimized(s, d, 1.0))


@query("explain_w07")
def explain_w07(spark, sf_dir):
    x = experiments(spark, sf_dir)
    return x.engine.explain(f"SELECT * FROM supplier_info WHERE nation = '{x.consts['n_top']}'", 0.5)


@query("baselines15")
def baselines15(spark, sf_dir):
    from corpusql.plans.baselines import fixed_baselines

    e, _, _ = engine(spark, sf_dir)
    rows = [(n, r, x) for n, ex in fixed_baselines(e.catalog, e.stats).items() for r, x in ex.items()]
    return spark.createDataFrame(rows, "baseline string, relation string, extractor string")


query("x1_scan_suite")(lambda s, d: experiments(s, d).scan_suite())
query("x2_goodness_sweep")(lambda s, d: experiments(s, d).sweep().where("class = 'selection'"))
query("x3_goodness_projection")(lambda s, d: experiments(s, d).sweep().where("class = 'projection'"))
query("x4_choices_extractor")(lambda s, d: E.choice_table(experiments(s, d).picks(), "extractor"))
query("x4_choices_retrieval")(lambda s, d: E.choice_table(experiments(s, d).picks(), "retrieval", True))
query("x5_rank_accuracy")(lambda s, d: experiments(s, d).rank_accuracy())
query("x6_overhead")(lambda s, d: s.createDataFrame([(k, float(v)) for k, v in experiments(s, d).overhead().items() if k != "query"], "measure string, value double"))
query("x7_estimate_errors")(lambda s, d: experiments(s, d).estimate_errors())
query("x8_empty_answers")(lambda s, d: experiments(s, d).empty_answers())
query("x10_boost_ablation")(lambda s, d: experiments(s, d).boost_ablation())
query("x11_joint_hits")(lambda s, d: experiments(s, d).joint_hit_ablation())


# --- event tables in batch form (the streaming functions on stored rows) --------------------------------------


def _events(spark, sf_dir):
    return table(spark, sf_dir, "events").select("user_id", "event_type", F.col("ts").cast("timestamp").alias("ts"))


@query("event_window_counts", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY ALL")
def event_window_counts(spark, sf_dir):
    e = _events(spark, sf_dir).groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return e.select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "event_type", "n")


@query("event_sessions", """WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) <= INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events),
s AS (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS sid FROM g)
SELECT user_id, n, count(*) AS sessions FROM (SELECT user_id, sid, count(*) AS n FROM s GROUP BY user_id, sid) GROUP BY user_id, n""")
def event_sessions(spark, sf_dir):
    from corpusql.streaming.arrivals import sessions

    return sessions(_events(spark, sf_dir), "user_id", "6 hours").groupBy("user_id", "n").agg(F.count(F.lit(1)).alias("sessions"))


def flagship(spark, sf_dir):
    """One optimized query over the planted collection: plan chosen by proxy goodness at w = 0.5, run, cleaned."""
    return _optimized(spark, sf_dir, 0.5)


__all__ = ["queries", "oracle_sql", "flagship", "tokens", "W"]
