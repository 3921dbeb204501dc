"""Secret scans with multipart credential linking (DataFrame functions only).

Strong parts (assignments, access identifiers, long hexadecimal runs) are reported as they are. Weak
candidates (logins, pass phrases, endpoints, bare tokens outside all other kinds) are reported only if complementary parts
lie in the same scope: an identifier needs a secret, a secret needs an identifier or an endpoint, an
endpoint needs both. Scopes are distances in one text; candidates and parts meet by an interval join
on scope-sized bins, so that a candidate meets a bounded number of parts however many a text has.

Positions count code points, ends are exclusive. They come from the lengths of matches and of the
gaps between them, summed in chunks.

Defined cases: null or empty text has no spans; repeated rows are scanned one by one (an internal row
number keeps them apart); an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corpusql.llm.common import let, stage

#: The base kinds' patterns.
ASSIGN = (
    r"(?:[Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]"
    r"|[Aa][Pp][Ii]_?[Kk][Ee][Yy])[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)"
)
ACCESS = r"AKIA[A-Z0-9]{16,}"  # maximal runs of 20 characters or more
HEX = r"[0-9a-f]{24,}"
#: Weak candidates by role.
WEAK = {
    "login": ("id", r"(?i)(?:user(?:name)?|login|account|client_?id)[\"']?\x20*[:=]\x20*[\"']?[A-Za-z0-9_.@-]{3,}"),
    "phrase": ("secret", r"(?i)(?:pwd|pass|credential|auth)[\"']?\x20*[:=]\x20*[\"']?[A-Za-z0-9+/_.=-]{6,}"),
    "endpoint": ("endpoint", r"(?i)(?:[a-z][a-z0-9+]{1,11}://[^\s\"'<>]{3,}|(?:host|endpoint|server)[\"']?\x20*[:=]\x20*[\"']?[A-Za-z0-9.:-]{3,})"),
}
#: A bare token: a long run of lower- and upper-case letters and digits, or one of digits and letters of any case alone.
BARE = (
    r"(?<![A-Za-z0-9+/_-])(?:(?=[A-Za-z0-9+/_-]*?[a-z])(?=[A-Za-z0-9+/_-]*?[A-Z])(?=[A-Za-z0-9+/_-]*?[0-9])[A-Za-z0-9+/_-]{20,}"
    r"|(?=[0-9]*[A-Za-z])(?=[A-Za-z]*[0-9])[A-Za-z0-9]{20,}(?![+/_-]))={0,2}"
)
#: Other kinds come first, so that no bare token lies inside one of them.
WEAK["bare"] = ("secret", "|".join(f"(?:{p})" for p in [ASSIGN, ACCESS, HEX, *[p for _, p in WEAK.values()], BARE]))
KINDS = ["assign", "access", "hex", *WEAK]
BASE_ROLES = {"assign": "secret", "access": "id", "hex": "secret"}


@dataclass(frozen=True)
class ScanParams:
    scope: int = 200  # code points between parts of one credential
    chunk: int = 256


def hits(text: Column, pattern: str, chunk: int = 256) -> Column:
    """Array of structs (start, end, hit) of the leftmost non-overlapping matches."""

    def place(pairs):
        # Running sums: chunks of bounded size, then the chunks' own offsets.
        def add(acc, p):
            start = acc["at"] + p["gap"]
            end = start + F.length(p["hit"])
            return F.struct(
                end.alias("at"),
                F.concat(acc["out"], F.array(F.struct(start.alias("start"), end.alias("end"), p["hit"].alias("hit")))).alias("out"),
            )

        def within(part):
            empty = F.lit(None).cast("array<struct<start:int,end:int,hit:string>>")
            return F.aggregate(part, F.struct(F.lit(0).alias("at"), F.coalesce(empty, F.array()).alias("out")), add)

        parts = F.transform(
            F.sequence(F.lit(0), F.floor((F.size(pairs) - 1) / chunk).cast("int")),
            lambda c: within(F.slice(pairs, c * chunk + 1, F.lit(chunk))),
        )

        def shift(ps):
            def offsets(acc, p):
                return F.concat(acc, F.array(F.get(acc, F.size(acc) - 1) + p["at"]))

            return let(
                F.aggregate(ps, F.array(F.lit(0)), offsets),
                lambda off: F.flatten(
                    F.transform(
                        ps,
                        lambda p, i: F.transform(
                            p["out"],
                            lambda x: F.struct(
                                (x["start"] + F.get(off, i)).alias("start"), (x["end"] + F.get(off, i)).alias("end"), x["hit"].alias("hit")
                            ),
                        ),
                    )
                ),
            )

        return let(parts, shift)

    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    gaps = F.split(text, pattern, -1)
    pairs = F.zip_with(found, F.slice(gaps, F.lit(1), F.size(found)), lambda h, g: F.struct(F.length(g).alias("gap"), h.alias("hit")))
    none = F.array().cast("array<struct<start:int,end:int,hit:string>>")
    return F.when(text.rlike(pattern), let(pairs, place)).otherwise(none)


def spans_of(text: Column, kind: str, pattern: str, keep=None, chunk: int = 256) -> Column:
    found = hits(text, pattern, chunk)
    if keep is not None:
        found = F.filter(found, lambda h: keep(h["hit"]))
    k = F.lit(KINDS.index(kind))
    return F.transform(found, lambda h: F.struct(h["start"].alias("start"), k.alias("k"), h["end"].alias("end")))


def joined(spans: Column) -> Column:
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(
        F.transform(spans, lambda s: F.concat_ws(":", F.get(names, s["k"]), s["start"].cast("string"), s["end"].cast("string"))), ","
    )


def find(docs: DataFrame, params: ScanParams = ScanParams(), keep: list[str] | None = None) -> DataFrame:
    """keep columns, base and linked: arrays of (start, k, end) by start, then kind; one row per row."""
    text = F.coalesce(F.col("text"), F.lit(""))
    strong = F.concat(
        spans_of(text, "assign", ASSIGN, lambda h: F.length(F.regexp_extract(h, "(?s)" + ASSIGN, 1)) >= 6, params.chunk),
        spans_of(text, "access", ACCESS, chunk=params.chunk),
        spans_of(text, "hex", HEX, chunk=params.chunk),
    )
    own = rf"^(?:{BARE})$"
    taken = "|".join(rf"^(?:{p})$" for p in [ASSIGN, ACCESS, HEX, *[p for k, (_, p) in WEAK.items() if k != "bare"]])
    keep_weak = {"bare": lambda h: h.rlike(own) & ~h.rlike(taken)}
    weak = {k: spans_of(text, k, p, keep_weak.get(k), params.chunk) for k, (_, p) in WEAK.items()}
    none = F.array().cast("array<struct<start:int,k:int,end:int>>")
    weak["bare"] = F.when(text.rlike(BARE), weak["bare"]).otherwise(none)
    weak = F.concat(*weak.values())
    parts = stage(
        docs.select(*(keep or ["doc_id"]), F.array_sort(strong).alias("base"), weak.alias("weak")).withColumn(
            "_row", F.monotonically_increasing_id()
        ),
        "parts",
    )
    linked = link(parts, params)
    out = parts.join(linked, "_row", "left")
    return out.select(*(keep or ["doc_id"]), "_row", "base", F.coalesce("linked", none).alias("linked"))


def link(parts: DataFrame, params: ScanParams) -> DataFrame:
    """_row, linked: the weak candidates that have their complementary parts in scope."""
    roles = F.array(*[F.lit(r) for r in [*BASE_ROLES.values(), *[r for r, _ in WEAK.values()]]])
    where = F.size("weak") > 0
    cand = parts.where(where).select("_row", F.inline("weak"))
    every = parts.where(where).select("_row", F.inline(F.concat("base", "weak")))
    scope = F.lit(params.scope)
    role = F.get(roles, F.col("k"))
    # A part is entered in each bin that it touches; a candidate looks into its own and the next ones.
    p = every.select(
        "_row", F.col("start").alias("ps"), F.col("end").alias("pe"), role.alias("prole"),
        F.explode(F.sequence((F.col("start") / scope).cast("int"), (F.col("end") / scope).cast("int"))).alias("bin"),
    )
    c = cand.select(
        "_row", "start", "k", "end", role.alias("role"),
        F.explode(
            F.sequence(F.greatest(F.lit(0), (F.col("start") / scope).cast("int") - 1), (F.col("end") / scope).cast("int") + 1)
        ).alias("bin"),
    )
    near = (F.col("ps") <= F.col("end") + scope) & (F.col("pe") >= F.col("start") - scope) & (F.col("prole") != F.col("role"))
    found = (
        c.join(p, ["_row", "bin"])
        .where(near)
        .groupBy("_row", "start", "k", "end", "role")
        .agg(
            F.max((F.col("prole") == "id").cast("int")).alias("has_id"),
            F.max((F.col("prole") == "secret").cast("int")).alias("has_secret"),
            F.max((F.col("prole") == "endpoint").cast("int")).alias("has_endpoint"),
        )
    )
    ok = (
        F.when(F.col("role") == "id", F.col("has_secret") == 1)
        .when(F.col("role") == "secret", (F.col("has_id") == 1) | (F.col("has_endpoint") == 1))
        .otherwise((F.col("has_id") == 1) & (F.col("has_secret") == 1))
    )
    return found.where(ok).groupBy("_row").agg(F.array_sort(F.collect_list(F.struct("start", "k", "end"))).alias("linked"))


def digest(found: DataFrame) -> DataFrame:
    """The report of one row per document: counts, digest of the base spans, all spans."""
    n = lambda kind: F.size(F.filter("base", lambda s: s["k"] == KINDS.index(kind))).cast("long")
    return found.select(
        "doc_id", n("assign").alias("n_assign"), n("access").alias("n_access"), n("hex").alias("n_hex"),
        F.sha2(joined(F.col("base")), 256).alias("base_sha256"),
        joined(F.array_sort(F.concat("base", "linked"))).alias("spans"),
    )


def redact(docs: DataFrame, params: ScanParams = ScanParams(), mask: str = "[secret]") -> DataFrame:
    """docs with every reported span replaced by mask; n_chars follows the text."""
    cols = docs.columns
    own = docs.select(F.struct(*[docs[c] for c in cols]).alias("own"), "text")  # so that no name can clash
    found = find(own, params, keep=["own"])
    spans = F.array_sort(F.concat("base", "linked"))
    text = F.when(F.size(spans) == 0, F.col("own.text")).otherwise(masked(F.col("own.text"), spans, mask))
    put = {"text": text} | ({"n_chars": F.length("text").cast("long")} if "n_chars" in cols else {})
    out = found.withColumn("text", text)
    return out.select(*[F.col("text") if c == "text" else put[c].alias(c) if c in put else F.col("own")[c].alias(c) for c in cols])


def masked(text: Column, spans: Column, mask: str, piece: int = 1024) -> Column:
    """text with each stretch of overlapping spans replaced once; spans are sorted and not empty.

    The text is cut into pieces once, and a gap between stretches reads the pieces that it touches, so
    that the work grows with the text and not with its spans times its length.
    """

    def merge(acc, s):
        last = F.get(acc, F.size(acc) - 1)
        apart = (F.size(acc) == 0) | (s["start"] > last["end"])
        one = F.array(F.struct(s["start"].alias("start"), s["end"].alias("end")))
        grown = F.array(F.struct(last["start"].alias("start"), F.greatest(last["end"], s["end"]).alias("end")))
        return F.when(apart, F.concat(acc, one)).otherwise(F.concat(F.slice(acc, F.lit(1), F.size(acc) - 1), grown))

    def between(pieces, a, b):
        """Code points a to b, end exclusive."""
        first = F.floor(a / piece).cast("int")
        touched = F.slice(pieces, first + 1, F.floor(b / piece).cast("int") - first + 1)
        return F.substring(F.array_join(touched, ""), a - first * piece + 1, b - a)

    def written(x):
        m, pieces, n = x["stretches"], x["pieces"], x["n"]
        before = lambda i: F.when(i == 0, F.lit(0)).otherwise(F.get(m, i - 1)["end"])
        gaps = F.transform(m, lambda s, i: between(pieces, before(i), s["start"]))
        return F.array_join(F.concat(gaps, F.array(between(pieces, before(F.size(m)), n))), mask)

    none = F.array().cast("array<struct<start:int,end:int>>")
    cut = F.regexp_extract_all(text, F.lit(f"(?s).{{1,{piece}}}"), F.lit(0))
    parts = F.struct(F.aggregate(spans, none, merge).alias("stretches"), cut.alias("pieces"), F.length(text).alias("n"))
    return let(parts, written)
