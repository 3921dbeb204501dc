from collections import Counter

from corpusql.llm import url_templates as ut


def test_url_templates_back_off_across_hosts(spark):
    """A host without ruled pages takes the verdict of its template elsewhere, unless its domain's pages speak against it."""
    parts = {"bad.test": ("xx", "ww", "yy"), "good.test": ("ww", "yy", "zz", "xx")}
    urls = [f"http://h{i % 9}.{d}/{s}/{i}" for d, segs in parts.items() for i in range(90) for s in segs]
    urls += [f"http://h.other.city/{s}/{i}" for i in range(3) for s in ("xx", "yy", "ww")]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    rules = [("block", "bad.test", "/xx/"), ("block", "bad.test", "/ww/"), *[("allow", "good.test", f"/{s}/") for s in ("ww", "yy", "zz")]]
    got = Counter((r["host"].split(".", 1)[1], r["path"][1:3], r["verdict"]) for r in ut.judge(pages, rules).where("rule is null").collect())
    assert got == {
        ("bad.test", "yy", "allow"): 90, ("good.test", "xx", "allow"): 90,
        ("other.city", "xx", "block"): 3, ("other.city", "yy", "allow"): 3, ("other.city", "ww", "allow"): 3,
    }
