"""The composite view and the answer of a query over it."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corpusql.plans.spj import SpjQuery


def build_view(clean: list[DataFrame], key: tuple[str, ...], where: tuple[tuple[str, str], ...] = ()) -> DataFrame:
    """Natural full outer join on the key.

    Conditions on the key go below the join, which Catalyst leaves above it, as the key is coalesced.
    """
    for a, t in where:
        if a in key:
            clean = [c.where(F.col(a) == t) for c in clean]
    return reduce(lambda x, y: x.join(y, list(key), "full_outer"), clean)


def answer(view: DataFrame, q: SpjQuery, distinct: bool | None = None) -> DataFrame:
    """The query over the cleaned view; null-rejecting conditions let Catalyst narrow the outer joins."""
    out = view
    for a, t in q.where:
        out = out.where(F.col(a) == t)
    out = out.select(*q.select)
    return out.distinct() if (q.distinct if distinct is None else distinct) else out
