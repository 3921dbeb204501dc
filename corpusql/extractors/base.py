"""The extractor interface, tagging of entities and candidate pairs with their contexts."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corpusql.functions.text import sentences


@dataclass(frozen=True)
class Extractor:
    """Documents to raw tuples (doc_id, key columns, attributes, confidence); no state across documents.

    cost is the unit-clock factor per thousand characters.
    """

    name: str
    relation: str
    key: tuple[str, ...]
    attrs: tuple[str, ...]
    cost: float = 1.0

    def apply(self, docs: DataFrame) -> DataFrame:
        raise NotImplementedError


@dataclass(frozen=True)
class Tagging:
    """Which strings are keys and values of a relation (regular expressions without groups)."""

    key: str
    value: str
    max_gap: int = 12  # tokens between key and value
    window: int = 3  # tokens of context on either side
    stem: str = ""  # regular expression of what is cut off a key before it is compared


def bare(key: Column, stem: str = "") -> Column:
    """A key without what stem matches."""
    return F.regexp_replace(key, stem, "") if stem else key


#: Entity tags of the planted collection, organisations first.
ORGANISATION = r"[Ss]upplier#\d{9}(?: [Cc]orp(?:oration)?(?!\w))?"
PLACE = r"(?:NATION|[Nn]ation)_\d+"
PERSON = r"[Cc]ustomer#\d{9}"
SUFFIX = r"(?i)\s+corp(oration)?$"


def entity_tags(text: Column, kinds: dict[str, str]) -> Column:
    """array of (kind, surface) of all entities of the text, kind by kind."""
    return F.concat(
        *[
            F.transform(F.regexp_extract_all(text, F.lit(p), F.lit(0)), lambda s, k=k: F.struct(F.lit(k).alias("kind"), s.alias("surface")))
            for k, p in kinds.items()
        ]
    )


def candidate_pairs(docs: DataFrame, tag: Tagging) -> DataFrame:
    """doc_id, key, value, ord (KV or VK), left, middle, right: pairs of a sentence, close enough.

    All in place: sentences without both kinds are dropped before they are cut into tokens.
    """
    cut = f"{tag.key}|{tag.value}|[\\p{{L}}\\p{{N}}_#]+|[^\\s\\p{{L}}\\p{{N}}_#]"
    s = docs.select("doc_id", F.explode(sentences(F.col("text"))).alias("s"))
    s = s.where(F.col("s").rlike(tag.key) & F.col("s").rlike(tag.value))
    s = s.select("doc_id", F.regexp_extract_all("s", F.lit(cut), F.lit(0)).alias("t"))
    pos = F.transform("t", lambda x, i: F.struct(i.alias("i"), x.alias("x")))
    keys = F.filter(pos, lambda p: p["x"].rlike(f"^(?:{tag.key})$"))
    values = F.filter(pos, lambda p: p["x"].rlike(f"^(?:{tag.value})$"))
    s = s.withColumns({"ks": keys, "vs": values})
    s = s.select("doc_id", "t", F.explode("ks").alias("k"), "vs").select("doc_id", "t", "k", F.explode("vs").alias("v"))
    lo, hi = F.least("k.i", "v.i"), F.greatest("k.i", "v.i")
    s = s.where((hi - lo <= tag.max_gap) & (F.col("k.i") != F.col("v.i")))
    start = F.greatest(lo - tag.window, F.lit(0))
    low = lambda a: F.transform(a, F.lower)
    return s.select(
        "doc_id", F.col("k.x").alias("key"), F.col("v.x").alias("value"),
        F.when(F.col("k.i") < F.col("v.i"), "KV").otherwise("VK").alias("ord"),
        low(F.slice("t", start + 1, lo - start)).alias("left"),
        low(F.slice("t", lo + 2, hi - lo - 1)).alias("middle"),
        low(F.slice("t", hi + 2, F.lit(tag.window))).alias("right"),
    )


TAGGINGS = {"located_in": Tagging(ORGANISATION, PLACE, stem=SUFFIX), "key_account": Tagging(ORGANISATION, PERSON, stem=SUFFIX)}


def gazetteer(values: list[str]) -> str:
    """A pattern of listed names, longest first; for value kinds that no pattern describes."""
    import re

    return "(?:" + "|".join(re.escape(v) for v in sorted(values, key=lambda v: (-len(v), v))) + r")(?!\w)"


@dataclass(frozen=True)
class RegexExtractor(Extractor):
    """Native extractor: every match of a pattern is a value; the key comes from metadata columns."""

    pattern: str = ""
    group: int = 0
    text: str = "text"
    confidence: float = 1.0
    keys: dict = field(default_factory=dict, hash=False)  # key attribute -> column expression

    def apply(self, docs: DataFrame) -> DataFrame:
        hit = F.regexp_extract_all(F.col(self.text), F.lit(self.pattern), F.lit(self.group))
        key = [F.expr(self.keys.get(k, k)).cast("string").alias(k) for k in self.key]
        return docs.select("doc_id", *key, F.explode(hit).alias(self.attrs[0]), F.lit(self.confidence).alias("confidence"))


def regex_extractor(relation, key, attr, pattern, group=0, keys=None, name=None, cost=0.2) -> RegexExtractor:
    return RegexExtractor(name or f"regex_{relation}", relation, (key,), (attr,), cost, pattern, group, keys=keys or {})


@dataclass(frozen=True)
class ArrowExtractor(Extractor):
    """A user's own extractor: function from (text) to a list of (key, value, confidence), over Arrow batches."""

    function: object = None

    def apply(self, docs: DataFrame) -> DataFrame:
        fn, key, attr = self.function, self.key[0], self.attrs[0]

        def run(batches):
            import pyarrow as pa

            for b in batches:
                rows = [(d, *t) for d, x in zip(b.column("doc_id").to_pylist(), b.column("text").to_pylist()) for t in fn(x or "")]
                cols = list(zip(*rows)) if rows else [[], [], [], []]
                types = (pa.int64(), pa.string(), pa.string(), pa.float64())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types)], ["doc_id", key, attr, "confidence"])

        return docs.select("doc_id", "text").mapInArrow(run, f"doc_id long, {key} string, {attr} string, confidence double")
