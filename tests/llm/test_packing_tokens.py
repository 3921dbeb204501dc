from corpusql.llm import length_buckets as lb
from corpusql.llm import registry
from corpusql.llm.chat_windows import counter

from .helpers import awkward, empty


def test_lengths_are_tokens_of_whole_texts(spark):
    d, count = awkward(spark), counter(registry.VOCABULARY)
    p = lb.PackParams(buckets=4, budget=5000, shards=5, vocabulary=registry.VOCABULARY)
    got = lb.pack(d, p).collect()
    assert sorted(r["length"] for r in got) == sorted(count(r["text"] or "") + 1 for r in d.collect())
    for r in got:
        assert r["length"] <= r["padded"] and (r["slot"] + 1) * r["padded"] <= max(p.budget, r["padded"])
    assert lb.pack(empty(spark), p).count() == 0
