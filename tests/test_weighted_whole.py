from corpusql.extractors import weighted as wt


def test_every_cluster_becomes_a_pattern():
    contexts = [("kv", [[f"l{i}"], [f"m{i}"], [f"r{i}"]], 1) for i in range(300)]
    assert len(wt.cluster(iter(contexts), 0.6, (0.2, 0.6, 0.2))) == 300


def test_tuning_reads_every_confidence_level(spark, monkeypatch):
    """12,000 levels, the last of them true: the complete version must reach down to it."""
    rows = [(f"k{i}", "v", round(1 - i / 20_000, 6)) for i in range(12_000)]
    pairs = spark.createDataFrame(rows, "key string, value string, confidence double")
    monkeypatch.setattr(wt, "candidate_pairs", lambda train, tagging: pairs)
    monkeypatch.setattr(wt, "bare", lambda key: key)
    monkeypatch.setattr(wt.WeightedExtractor, "score", lambda self, p: p)
    base = wt.WeightedExtractor("boot_weighted", "r", ("k",), ("v",), 2.0)
    truth = spark.createDataFrame([(f"k{i}", "v") for i in (0, 11_999)], "key string, value string")
    got = wt.tune(base, None, truth, sims=(0.5,), min_precision=0.0001)
    assert got["boot_weighted_complete"].tau_out == rows[-1][2] and got["boot_weighted_precise"].tau_out == 1.0
