"""Queries, relations and graphs as plain driver-side values; data stays in DataFrames."""

from __future__ import annotations

import random
from collections.abc import Iterable, Mapping, Sequence
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import types as T


class QueryError(ValueError):
    """A query that has no meaning over its relations."""


@dataclass(frozen=True)
class Const:
    value: object


Term = str | Const


@dataclass(frozen=True, eq=False)
class Relation:
    """A named DataFrame of flat columns. ``is_set``: known to have no duplicate rows.

    ``rows``: a proven bound on its rows, for relations that are small by construction; such a frame is one partition.
    ``domain``: a bound on the different values of each column, if there is a better one than ``rows``.
    ``key``: the column of its primary key, if it has one; says what pays, answers don't depend on it.
    """

    name: str
    df: DataFrame
    is_set: bool = False
    rows: int | None = None
    domain: int | None = None
    key: str | None = None

    def __post_init__(self) -> None:
        for f in self.df.schema.fields:
            if isinstance(f.dataType, T.MapType | T.VariantType):
                raise QueryError(f"column {f.name} of {self.name} can't be compared for equality")

    @property
    def columns(self) -> tuple[str, ...]:
        return tuple(self.df.columns)

    def where(self, condition: Column | str) -> Relation:
        """A local predicate on the relation, applied before it is bound (and pushed to its scan)."""
        return replace(self, df=self.df.where(condition))


Catalog = Mapping[str, Relation]


@dataclass(frozen=True)
class Atom:
    """One occurrence of a relation; ``terms`` stand in the order of its columns, '_' for a column that is not used."""

    relation: str
    terms: tuple[Term, ...]

    @property
    def variables(self) -> tuple[str, ...]:
        return tuple(dict.fromkeys(t for t in self.terms if isinstance(t, str) and t != "_"))


@dataclass(frozen=True)
class ConjunctiveQuery:
    """Target variables and atoms. No target variable makes a Boolean query, whose answer is one bit."""

    free: tuple[str, ...]
    atoms: tuple[Atom, ...]

    @staticmethod
    def of(free: Iterable[str], atoms: Iterable[Atom | tuple[str, Sequence[Term]]]) -> ConjunctiveQuery:
        made = tuple(a if isinstance(a, Atom) else Atom(a[0], tuple(a[1])) for a in atoms)
        if not made:
            raise QueryError("a query needs an atom")
        q = ConjunctiveQuery(tuple(free), made)
        missing = [v for v in q.free if v not in q.variables]
        if missing:
            raise QueryError(f"target variables in no atom: {', '.join(missing)}")
        if len(set(q.free)) != len(q.free):
            raise QueryError("a target variable is named twice")
        return q

    @property
    def variables(self) -> tuple[str, ...]:
        """In order of first occurrence."""
        return tuple(dict.fromkeys(v for a in self.atoms for v in a.variables))

    @property
    def is_boolean(self) -> bool:
        return not self.free

    def as_boolean(self, emulate_with: str | None = None) -> ConjunctiveQuery:
        """The Boolean form: none of the variables, or one of them kept in its place."""
        return ConjunctiveQuery.of((emulate_with,) if emulate_with else (), self.atoms)

    def with_free(self, free: Iterable[str]) -> ConjunctiveQuery:
        return ConjunctiveQuery.of(free, self.atoms)

    def with_atoms(self, order: Sequence[int]) -> ConjunctiveQuery:
        return ConjunctiveQuery(self.free, tuple(self.atoms[i] for i in order))

    def distinct_atoms(self) -> ConjunctiveQuery:
        return ConjunctiveQuery(self.free, tuple(dict.fromkeys(self.atoms)))

    def check(self, catalog: Catalog) -> None:
        """Relations exist, arities agree."""
        for a in self.atoms:
            if a.relation not in catalog:
                raise QueryError(f"no relation {a.relation}")
            if len(a.terms) != len(catalog[a.relation].columns):
                raise QueryError(f"{a.relation} has {len(catalog[a.relation].columns)} columns, the atom {len(a.terms)} terms")


def pick_free(q: ConjunctiveQuery, fraction: float = 0.2, seed: int = 42) -> ConjunctiveQuery:
    """The query with a random fraction of its variables as targets, one at least."""
    names = sorted(q.variables)
    n = max(1, round(fraction * len(names)))
    return q.with_free(sorted(random.Random(seed).sample(names, n)))


@dataclass(frozen=True)
class Occurrences:
    """First and last atom (from 1) of each variable; a target's last place is one past the atoms."""

    first: dict[str, int] = field(default_factory=dict)
    last: dict[str, int] = field(default_factory=dict)

    def live_after(self, i: int) -> tuple[str, ...]:
        """Variables seen up to atom i and still needed behind it."""
        return tuple(v for v, f in self.first.items() if f <= i < self.last[v])


def occurrences(q: ConjunctiveQuery) -> Occurrences:
    first: dict[str, int] = {}
    last: dict[str, int] = {}
    for i, a in enumerate(q.atoms, 1):
        for v in a.variables:
            first.setdefault(v, i)
            last[v] = i
    return Occurrences(first, last | dict.fromkeys(q.free, len(q.atoms) + 1))


@dataclass(frozen=True)
class Graph:
    """An instance: vertices, and edges in an order that the linear methods follow."""

    vertices: tuple[str, ...]
    edges: tuple[tuple[str, str], ...]

    @property
    def order(self) -> int:
        return len(self.vertices)

    @property
    def density(self) -> float:
        return len(self.edges) / len(self.vertices)
