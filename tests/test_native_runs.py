from functools import reduce

from corpusql import native_runs as NR
from corpusql.operators import clean as C
from corpusql.plans import spj
from corpusql.plans.optimizer import enumerate_plans, extract_then_query
from corpusql.sources import native as N


def test_keys_from_metadata_are_not_searched_for():
    cat = N.source_catalog()
    q = spj.bind(spj.SpjQuery("source_info", ("license", "phone"), (("source", "src3"),)), cat)
    assert spj.conditioned(q, cat.relations["src_license"]) == []
    assert all("CONST" not in p.retrieval for s in enumerate_plans(q, cat) for p in s.picks)
    q = spj.bind(spj.SpjQuery("source_info", ("source",), (("license", NR.LICENSE),)), cat)
    assert spj.conditioned(q, cat.relations["src_license"]) == [("license", NR.LICENSE)]


def test_native_view_through_the_engine(spark, sf):
    """Parsed, extracted from all documents, cleaned and joined: the votes of plain extractions, outer-joined."""
    e = NR.source_engine(spark, sf, sample=60)
    q = e.parse(NR.STATEMENTS["n04"])
    got = e.run(q, extract_then_query(q, e.catalog, {r.name: r.extractors[0] for r in e.catalog.relations.values()})).df
    votes = [C.vote(N.source_extractor(a).apply(N.documents(spark, sf)), ("source",), (a,)) for a in ("license", "email")]
    want = reduce(lambda a, b: a.join(b, "source", "full_outer"), votes)
    assert sorted(map(str, got.collect())) == sorted(map(str, want.select("source", "license", "email").collect()))
