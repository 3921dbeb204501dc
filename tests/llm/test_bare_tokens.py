from corpusql.llm import secret_links as sl


def test_secrets_link_bare_tokens(spark):
    """A secret without a keyword counts beside an access identifier, a login or an endpoint, and nowhere else."""
    key, ident = "wJalrXUtnFEMI/K7MDENG/bPxRfiCYz9+Tq" + "2Lm8Q", "AKIA" + "Z7" * 8
    texts = [f"{ident}\n{key}\n", f"text {key} text", f"{ident} {'pad ' * 80}{key}", f"k={key}== at https://db.example.com/x", f"https://db.example.com/{key}",
             f"{ident} only", f"user: alice q7w8e9r0t1y2u3i4o5p6zz", f"{ident} a-plain-slug-of-2024-with-words"]
    d = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: [s.split(":")[0] for s in r["spans"].split(",") if s] for r in sl.digest(sl.find(d)).collect()}
    assert [got[i] for i in range(8)] == [["access", "bare"], [], ["access"], ["bare"], [], ["access"], ["login", "bare"], ["access"]]
    red = {r["doc_id"]: r["text"] for r in sl.redact(d).collect()}
    assert red[0] == "[secret]\n[secret]\n" and red[1] == texts[1] and red[3] == "k=[secret] at https://db.example.com/x"
