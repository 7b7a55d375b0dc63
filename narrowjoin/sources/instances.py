"""Generators of instances: graphs to colour, clauses to satisfy, constraint problems. Driver-side, seeded."""

from __future__ import annotations

import math
import random
from collections.abc import Sequence
from dataclasses import dataclass

from narrowjoin.model import Atom, ConjunctiveQuery, Graph


def random_graph(n: int, density: float, seed: int = 42) -> Graph:
    """Distinct edges between uniform pairs until there are round(n * density); isolated vertices stay in the graph."""
    m = round(n * density)
    if m > n * (n - 1) // 2:
        raise ValueError(f"{n} vertices have no {m} distinct edges")
    names = tuple(f"v{i}" for i in range(n))
    rng = random.Random(seed)
    edges: dict[tuple[str, str], None] = {}
    while len(edges) < m:
        a, b = sorted(rng.sample(range(n), 2))
        edges.setdefault((names[a], names[b]))
    return Graph(names, tuple(edges))


def complete_graph(n: int) -> Graph:
    names = tuple(f"v{i}" for i in range(n))
    return Graph(names, tuple((names[a], names[b]) for a in range(n) for b in range(a + 1, n)))


def structured_graph(family: str, n: int, dangling: bool = True) -> Graph:
    """A path of n vertices or a ladder of n rungs, rung by rung: rung, dangling edges, rails; closing edges last.

    Families: ``apath`` (path with a dangling edge at each vertex), ``ladder`` (no dangling edges), ``augladder``,
    ``circladder`` (both rails closed, n >= 3). ``dangling=False`` leaves them out.
    """
    edges: list[tuple[str, str]] = []
    if family == "apath":
        for i in range(n):
            if dangling:
                edges.append((f"p{i}", f"d{i}"))
            if i < n - 1:
                edges.append((f"p{i}", f"p{i + 1}"))
    elif family in ("ladder", "augladder", "circladder"):
        if family == "circladder" and n < 3:
            raise ValueError("a circular ladder has three rungs at least")
        for i in range(n):
            edges.append((f"a{i}", f"b{i}"))
            if dangling and family != "ladder":
                edges += [(f"a{i}", f"c{i}"), (f"b{i}", f"d{i}")]
            if i < n - 1:
                edges += [(f"a{i}", f"a{i + 1}"), (f"b{i}", f"b{i + 1}")]
        if family == "circladder":
            edges += [(f"a{n - 1}", "a0"), (f"b{n - 1}", "b0")]
    else:
        raise ValueError(f"no family {family}")
    return Graph(tuple(dict.fromkeys(v for e in edges for v in e)), tuple(edges))


def colourings(family: str, n: int, k: int = 3) -> int:
    """Proper colourings of a structured graph in closed form (dangling edges included where the family has them)."""
    if family == "apath":
        return k * (k - 1) ** (n - 1) * (k - 1) ** n
    rung = k * (k - 1)
    step = k * k - 3 * k + 3
    if family == "ladder":
        return rung * step ** (n - 1)
    if family == "augladder":
        return rung * step ** (n - 1) * (k - 1) ** (2 * n)
    if family == "circladder":
        # eigenvalues of the rung-to-rung transfer, with their multiplicities
        ring = step**n + (k - 1) * (1 - k) ** n * 1 + (k - 1) * (3 - k) ** n + (k * k - 3 * k + 1)
        return ring * (k - 1) ** (2 * n)
    raise ValueError(f"no family {family}")


def coloring_query(graph: Graph, free: Sequence[str] | None = None) -> ConjunctiveQuery:
    """One atom for each edge over the relation ``edge``; kept by default: the first vertex of the first edge."""
    return ConjunctiveQuery.of(graph.edges[0][:1] if free is None else free, [Atom("edge", e) for e in graph.edges])


Clause = tuple[tuple[str, bool], ...]


def random_clauses(k: int, n: int, m: int, seed: int = 42) -> list[Clause]:
    """m distinct clauses over k different variables of n, each with a random sign."""
    if k > n or m > math.comb(n, k) * 2**k:
        raise ValueError(f"{n} variables have no {m} distinct clauses of {k}")
    rng = random.Random(seed)
    out: dict[Clause, None] = {}
    while len(out) < m:
        vs = sorted(rng.sample(range(n), k))
        out.setdefault(tuple((f"x{v}", rng.random() < 0.5) for v in vs))
    return list(out)


def clause_name(signs: Sequence[bool]) -> str:
    return "clause_" + "".join("p" if s else "n" for s in signs)


def sat_query(clauses: Sequence[Clause], free: Sequence[str] | None = None) -> ConjunctiveQuery:
    """One atom for each clause over the relation of its sign pattern."""
    return ConjunctiveQuery.of([clauses[0][0][0]] if free is None else free, [Atom(clause_name([s for _, s in c]), tuple(v for v, _ in c)) for c in clauses])


@dataclass(frozen=True)
class Constraint:
    """Allowed value tuples of some variables."""

    variables: tuple[str, ...]
    allowed: tuple[tuple[object, ...], ...]


def csp_to_query(domains: dict[str, Sequence[object]], constraints: Sequence[Constraint], free: Sequence[str] = ()) -> tuple[ConjunctiveQuery, dict[str, tuple[tuple[str, ...], list[tuple]]]]:
    """A constraint problem as a query, and its relations as (columns, rows). Variables without a constraint get their domain."""
    relations: dict[str, tuple[tuple[str, ...], list[tuple]]] = {}
    atoms = []
    for k, c in enumerate(constraints):
        relations[f"constraint{k}"] = (tuple(f"c{i}" for i in range(len(c.variables))), [t for t in c.allowed if all(x in domains[v] for v, x in zip(c.variables, t, strict=True))])
        atoms.append(Atom(f"constraint{k}", c.variables))
    bound = {v for c in constraints for v in c.variables}
    for v, values in domains.items():
        if v not in bound:
            relations[f"domain_{v}"] = (("c0",), [(x,) for x in values])
            atoms.append(Atom(f"domain_{v}", (v,)))
    return ConjunctiveQuery.of(free, atoms), relations


def colorable(graph: Graph, k: int) -> bool:
    """A backtracking solver, to check answers against."""
    near: dict[str, list[str]] = {v: [] for v in graph.vertices}
    for a, b in graph.edges:
        near[a].append(b)
        near[b].append(a)
    order = sorted(graph.vertices, key=lambda v: -len(near[v]))
    colour: dict[str, int] = {}

    def place(i: int) -> bool:
        if i == len(order):
            return True
        used = {colour[u] for u in near[order[i]] if u in colour}
        for c in range(min(k, max(colour.values(), default=-1) + 2)):
            if c not in used:
                colour[order[i]] = c
                if place(i + 1):
                    return True
                del colour[order[i]]
        return False

    return place(0)
