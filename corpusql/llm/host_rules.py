"""Quality rules with host verdicts (DataFrame functions only).

Each document is measured once, in place: words, word characters, symbols, lines equal to an earlier
line, and words inside three-word windows that occur twice or more. Failures of each rule are summed
by host (pre-aggregated before the shuffle), host rates are shrunk by a beta prior fitted to all
hosts by moments, and the verdict is joined back. A host whose shrunk rate of a soft rule is high is
strict: its documents that fail this soft rule go. On other hosts soft failures alone stay.

Defined cases: null or blank text has no words and fails; a null host forms one group of its own;
repeated rows are judged one by one; an empty table gives an empty result; extra columns are ignored
by `measure` and kept by `filter_documents`.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corpusql.llm.common import bounded, let, spare, stage, words

MEASURES = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]


@dataclass(frozen=True)
class Rules:
    """Limits. Soft rules act only on hosts whose shrunk failure rate is at least strict_rate."""

    min_words: int = 50
    max_repeat_percent: int = 50
    max_symbol_percent: float = 10.0
    max_dup_line_percent: float = 30.0
    strict_rate: float = 0.5
    salt: int = 32


def repeated_window_words(w: Column, k: int = 3) -> Column:
    """Words of w inside k-word windows found twice or more, each word once.

    Window hashes are sorted with their positions, equal neighbours are kept, and the lengths of the
    positions' union are added up: n log n, whatever the number of repeats.
    """

    def covered(pairs):
        dup = F.transform(
            F.filter(
                pairs,
                lambda p, i: ((i > 0) & (F.get(pairs, i - 1)["h"] == p["h"]))
                | ((i < F.size(pairs) - 1) & (F.get(pairs, i + 1)["h"] == p["h"])),
            ),
            lambda p: p["i"],
        )
        return let(
            F.array_sort(dup),
            lambda at: F.aggregate(
                F.transform(at, lambda x, i: F.when(i == 0, F.lit(k)).otherwise(F.least(F.lit(k), x - F.get(at, i - 1)))),
                F.lit(0),
                lambda a, b: a + b,
            ),
        )

    def windows(ws):
        return F.array_sort(
            F.transform(
                F.sequence(F.lit(0), F.size(ws) - k),
                lambda i: F.struct(F.xxhash64(*[F.get(ws, i + j) for j in range(k)]).alias("h"), i.alias("i")),
            )
        )

    return F.when(F.size(w) < k + 1, F.lit(0)).otherwise(let(windows(w), covered))


def measure(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs with the measures added; one narrow pass over whole texts."""
    body = F.coalesce(F.col(text), F.lit(""))
    with_words = F.filter(F.split(body, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    counted = let(
        words(F.col(text)),
        lambda w: F.struct(
            F.size(w).cast("long").alias("n_words"),
            F.aggregate(w, F.lit(0).cast("long"), lambda a, x: a + F.length(x)).alias("word_chars"),
            repeated_window_words(w).cast("long").alias("n_repeat_words"),
        ),
    )
    lines = let(with_words, lambda x: (F.size(x) - F.size(F.array_distinct(x))).cast("long"))
    return docs.withColumns(
        {
            "_counted": counted,
            "n_symbols": F.size(F.regexp_extract_all(body, F.lit(r"[#*$%&|<>]"), F.lit(0))).cast("long"),
            "n_dup_lines": lines,
            "n_lines": F.size(with_words).cast("long"),
        }
    )


def judge(docs: DataFrame, rules: Rules = Rules(), host: str = "source") -> DataFrame:
    """doc_id, the measures, base_failed, host_strict, kept: one row per row of docs."""
    m = measure(docs.select("doc_id", F.col(host).alias("_host"), "text"))
    m = m.select("doc_id", "_host", "_counted.*", "n_symbols", "n_dup_lines", "n_lines")
    m = m.withColumns(
        {
            "base_failed": (F.col("n_words") < rules.min_words)
            | (100 * F.col("n_repeat_words") > rules.max_repeat_percent * F.col("n_words")),
            "symbols_failed": 100 * F.col("n_symbols") > rules.max_symbol_percent * F.col("word_chars"),
            "lines_failed": 100 * F.col("n_dup_lines") > rules.max_dup_line_percent * F.col("n_lines"),
        }
    )
    m = stage(m, "measures")
    strict = host_verdicts(m, rules)
    salted = strict.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(rules.salt - 1))))
    small = bounded(strict)
    keys = ["_host"]
    if small is strict:  # too many hosts to broadcast: spread each over several tasks
        m = m.withColumn("_salt", F.pmod(F.xxhash64("doc_id", "n_words", "word_chars"), F.lit(rules.salt)).cast("int"))
        small, keys = salted, ["_host", "_salt"]
    on = [F.col("m._host").eqNullSafe(F.col("s._host"))] + [F.col(f"m.{k}") == F.col(f"s.{k}") for k in keys[1:]]
    cond = on[0] if len(on) == 1 else on[0] & on[1]
    j = m.alias("m").join(small.alias("s"), cond, "left")
    soft = (F.col("symbols_failed") & F.coalesce(F.col("s.symbols_strict"), F.lit(False))) | (
        F.col("lines_failed") & F.coalesce(F.col("s.lines_strict"), F.lit(False))
    )
    return j.select(
        "doc_id", *MEASURES, "base_failed", soft.alias("host_failed"), (~F.col("base_failed") & ~soft).alias("kept")
    )


def host_verdicts(measured: DataFrame, rules: Rules = Rules()) -> DataFrame:
    """Per host: failure counts, shrunk rates and whether each soft rule is strict there.

    The prior of a rule is a beta distribution whose mean and variance are those of the hosts' raw
    rates less their binomial noise.
    """
    kinds = ["symbols", "lines"]
    hosts = measured.groupBy("_host").agg(
        F.count(F.lit(1)).alias("n"), *[F.sum(F.col(f"{k}_failed").cast("long")).alias(f"{k}_n") for k in kinds]
    )
    hosts = stage(hosts, "hosts")
    row = hosts.agg(
        F.count(F.lit(1)).alias("hosts"),
        *[F.avg(F.col(f"{k}_n") / F.col("n")).alias(f"{k}_mean") for k in kinds],
        *[F.coalesce(F.var_samp(F.col(f"{k}_n") / F.col("n")), F.lit(0.0)).alias(f"{k}_var") for k in kinds],
        F.avg(1 / F.col("n")).alias("inv"),
    ).first()
    out = hosts
    for k in kinds:
        mean = min(max(row[f"{k}_mean"] or 0.0, 1e-6), 1 - 1e-6)
        noise = mean * (1 - mean) * (row["inv"] or 1.0)
        spread = max((row[f"{k}_var"] or 0.0) - noise, mean * (1 - mean) / 1e4)
        weight = max(mean * (1 - mean) / spread - 1, 1.0)
        out = out.withColumn(f"{k}_rate", (F.col(f"{k}_n") + weight * mean) / (F.col("n") + weight))
        out = out.withColumn(f"{k}_strict", F.col(f"{k}_rate") >= rules.strict_rate)
    return out


def filter_documents(docs: DataFrame, rules: Rules = Rules(), host: str = "source") -> DataFrame:
    """The rows of docs that the rules keep, with all their columns.

    A row number would tie the result to how the input is read; rejected ids are excluded instead, so
    rows that share a doc_id go together if one of them fails. Null ids stay unless null is rejected.
    """
    name = spare(docs, "gone")
    gone = stage(judge(docs, rules, host).where(~F.col("kept")).select(F.col("doc_id").alias(name)).distinct(), "rejected")
    return docs.join(bounded(gone), F.col("doc_id").eqNullSafe(F.col(name)), "left_anti")
