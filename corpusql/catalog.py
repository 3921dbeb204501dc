"""Declared relations, extractors and views: what queries may name."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import types as T


@dataclass(frozen=True)
class Relation:
    """A base relation: a textual key, textual attributes, extractors by name, safe sentence patterns.

    A pattern is a sentence with {key} and {value}; its presence in the collection is taken as proof.
    key_stem is a regular expression of what is cut off a key before patterns are filled in, so that
    patterns can list the forms of a name. A trusted relation needs no proof: its extractors are strict, and
    all their tuples count as correct. key_written is false for keys that come from metadata: no text can be
    searched for them.
    """

    name: str
    key: tuple[str, ...]
    attrs: tuple[str, ...]
    extractors: tuple[str, ...] = ()
    safe_patterns: tuple[str, ...] = ()
    key_stem: str = ""
    trusted: bool = False
    key_written: bool = True

    @property
    def columns(self) -> tuple[str, ...]:
        return self.key + self.attrs

    @property
    def written(self) -> tuple[str, ...]:
        """Columns whose values occur in texts."""
        return self.columns if self.key_written else self.attrs

    @property
    def schema(self) -> T.StructType:
        return T.StructType([T.StructField(c, T.StringType()) for c in self.columns])


@dataclass(frozen=True)
class View:
    """Natural full outer join of relations that share one key and no other attribute."""

    name: str
    relations: tuple[str, ...]


@dataclass
class Catalog:
    relations: dict[str, Relation] = field(default_factory=dict)
    views: dict[str, View] = field(default_factory=dict)

    def relation(self, name, key, attrs, extractors=(), safe_patterns=(), key_stem="", trusted=False, key_written=True) -> Relation:
        key, attrs = tuple([key] if isinstance(key, str) else key), tuple([attrs] if isinstance(attrs, str) else attrs)
        if set(key) & set(attrs) or len(set(key + attrs)) < len(key + attrs):
            raise ValueError(f"{name}: attributes must differ from each other and from the key")
        self.relations[name] = Relation(name, key, attrs, tuple(extractors), tuple(safe_patterns), key_stem, trusted, key_written)
        return self.relations[name]

    def view(self, name, relations) -> View:
        rels = [self.relations[r] for r in relations]
        if len({r.key for r in rels}) != 1:
            raise ValueError(f"{name}: all base relations must share one key")
        attrs = [a for r in rels for a in r.attrs]
        if len(set(attrs)) < len(attrs):
            raise ValueError(f"{name}: base relations may share only the key")
        self.views[name] = View(name, tuple(relations))
        return self.views[name]

    def key_of(self, view: str) -> tuple[str, ...]:
        return self.relations[self.views[view].relations[0]].key

    def columns_of(self, view: str) -> tuple[str, ...]:
        return self.key_of(view) + tuple(a for r in self.views[view].relations for a in self.relations[r].attrs)

    def schema_of(self, view: str) -> T.StructType:
        return T.StructType([T.StructField(c, T.StringType()) for c in self.columns_of(view)])


def supplier_catalog() -> Catalog:
    """The planted collection's relations and their composite view."""
    c = Catalog()
    names = ("boot_literal", "boot_weighted_balanced", "boot_weighted_precise", "boot_weighted_complete")
    forms, stem = ("{key}", "{key} Corp", "{key} Corporation"), r"(?i)\s+corp(oration)?$"
    c.relation("located_in", "supplier", "nation", names, [f"{k} keeps its head office in {{value}}." for k in forms], stem)
    c.relation("key_account", "supplier", "customer", names, [f"{k} names {{value}} as key account." for k in forms], stem)
    c.view("supplier_info", ["located_in", "key_account"])
    return c
