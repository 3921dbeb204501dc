"""Select-project queries over a composite view: parsing, checking, needed and conditioned relations."""

from __future__ import annotations

from dataclasses import dataclass

from corpusql.catalog import Catalog, Relation

FULL_SCAN, CONST_PROBE, PROMISING, PROMISING_CONST = "FULL_SCAN", "CONST_PROBE", "PROMISING", "PROMISING_CONST"
RETRIEVALS = (FULL_SCAN, CONST_PROBE, PROMISING, PROMISING_CONST)


class UnsupportedQuery(ValueError):
    """The query is outside the class: one view, listed attributes, attribute = 'constant' conjuncts."""


@dataclass(frozen=True)
class SpjQuery:
    view: str
    select: tuple[str, ...]
    where: tuple[tuple[str, str], ...] = ()
    distinct: bool = False
    name: str = ""

    @property
    def is_selection(self) -> bool:
        return bool(self.where)


def bind(q: SpjQuery, catalog: Catalog) -> SpjQuery:
    """Resolves * and attribute names against the catalog."""
    if q.view not in catalog.views:
        raise UnsupportedQuery(f"unknown view {q.view}")
    known = catalog.columns_of(q.view)
    select = known if q.select in ((), ("*",)) else q.select
    for a in [*select, *(a for a, _ in q.where)]:
        if a not in known:
            raise UnsupportedQuery(f"{q.view} has no attribute {a}")
    for a, t in q.where:
        if not isinstance(t, str):
            raise UnsupportedQuery(f"{a}: only textual constants are allowed, not {t!r}")
    return SpjQuery(q.view, tuple(select), tuple(q.where), q.distinct, q.name)


def _seq(s) -> list:
    return [s.apply(i) for i in range(s.size())]


def _attribute(e) -> str:
    if e.getClass().getSimpleName() != "UnresolvedAttribute":
        raise UnsupportedQuery(f"{e.toString()} is not an attribute")
    return _seq(e.nameParts())[-1]


def _conjuncts(e) -> list[tuple[str, str]]:
    kind = e.getClass().getSimpleName()
    if kind == "And":
        return _conjuncts(e.left()) + _conjuncts(e.right())
    if kind != "EqualTo":
        raise UnsupportedQuery(f"{kind} is not allowed in a condition: {e.toString()}")
    left, right = e.left(), e.right()
    if left.getClass().getSimpleName() == "Literal":
        left, right = right, left
    if right.getClass().getSimpleName() != "Literal" or right.dataType().simpleString() != "string":
        raise UnsupportedQuery(f"only attribute = 'constant' is allowed, not {e.toString()}")
    return [(_attribute(left), right.value().toString())]


def parse_spj(spark, sql: str, catalog: Catalog) -> SpjQuery:
    """By Spark's own parser; anything outside the class is refused with its reason."""
    plan = spark._jsparkSession.sessionState().sqlParser().parsePlan(sql)
    distinct, where = False, []
    if plan.getClass().getSimpleName() == "Distinct":
        distinct, plan = True, plan.child()
    if plan.getClass().getSimpleName() != "Project":
        raise UnsupportedQuery(f"{plan.getClass().getSimpleName()} is not a select-project query")
    select, plan = _seq(plan.projectList()), plan.child()
    if plan.getClass().getSimpleName() == "Filter":
        where, plan = _conjuncts(plan.condition()), plan.child()
    if plan.getClass().getSimpleName() != "UnresolvedRelation":
        raise UnsupportedQuery(f"one view is expected in FROM, not {plan.getClass().getSimpleName()}")
    view = _seq(plan.multipartIdentifier())[-1]
    if len(select) == 1 and select[0].getClass().getSimpleName() == "UnresolvedStar":
        names: tuple[str, ...] = ()
    else:
        names = tuple(_attribute(e) for e in select)
    return bind(SpjQuery(view, names, tuple(where), distinct), catalog)


def needed_relations(q: SpjQuery, catalog: Catalog, keep_all: bool = False) -> list[Relation]:
    """Relations with a used attribute besides the key; all of them for queries on the key alone."""
    rels = [catalog.relations[r] for r in catalog.views[q.view].relations]
    if keep_all:
        return rels
    used = set(q.select) | {a for a, _ in q.where}
    found = [r for r in rels if used & set(r.attrs)]
    return found or rels


def conditioned(q: SpjQuery, rel: Relation) -> list[tuple[str, str]]:
    """The conditions on the relation's attributes, its key included, as far as texts hold their constants."""
    return [(a, t) for a, t in q.where if a in rel.written]


def applicable(q: SpjQuery, rel: Relation, prune: bool = True) -> tuple[str, ...]:
    """Retrievals for a relation: with a condition the probing ones dominate, without it only the others apply."""
    if not conditioned(q, rel):
        return (FULL_SCAN, PROMISING)
    return (CONST_PROBE, PROMISING_CONST) if prune else RETRIEVALS
