"""Queries and plans as SQL text that Spark and other engines read."""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from narrowjoin.model import Atom, ConjunctiveQuery, Const
from narrowjoin.plans.methods import JoinProject, PlanNode, Scan, inner_nodes

Columns = Mapping[str, Sequence[str]]


def literal(value: object) -> str:
    if value is None:
        return "NULL"
    if isinstance(value, bool):
        return "TRUE" if value else "FALSE"
    if isinstance(value, int | float):
        return repr(value)
    return "'" + str(value).replace("'", "''") + "'"


def _conditions(q: ConjunctiveQuery, columns: Columns) -> tuple[dict[str, str], list[list[str]]]:
    """Where each variable first stands, and for each atom what ties it to earlier places."""
    first: dict[str, str] = {}
    ties: list[list[str]] = []
    for i, a in enumerate(q.atoms):
        mine = []
        for c, t in zip(columns[a.relation], a.terms, strict=True):
            here = f"a{i}.{c}"
            if isinstance(t, Const):
                mine.append(f"{here} = {literal(t.value)}")
            elif t != "_":
                if t in first:
                    mine.append(f"{here} = {first[t]}")
                else:
                    first[t] = here
        ties.append(mine)
    return first, ties


def naive(q: ConjunctiveQuery, columns: Columns) -> str:
    """All atoms in a comma list; every later place of a variable is equated with its first. One bit for a Boolean query."""
    first, ties = _conditions(q, columns)
    source = ", ".join(f"{a.relation} a{i}" for i, a in enumerate(q.atoms))
    tests = [t for mine in ties for t in mine]
    where = f" WHERE {' AND '.join(tests)}" if tests else ""
    if q.is_boolean:
        return f"SELECT count(*) > 0 AS nonempty FROM (SELECT 1 AS one FROM {source}{where} LIMIT 1) s"
    return f"SELECT DISTINCT {', '.join(f'{first[v]} AS {v}' for v in q.free)} FROM {source}{where}"


def explicit(q: ConjunctiveQuery, columns: Columns) -> str:
    """The same joins listed one by one in the given order."""
    first, ties = _conditions(q, columns)
    lines = [f"{q.atoms[0].relation} a0"]
    for i, a in enumerate(q.atoms[1:], 1):
        on = " AND ".join(ties[i])
        lines.append(f"JOIN {a.relation} a{i} ON {on}" if on else f"CROSS JOIN {a.relation} a{i}")
    where = f" WHERE {' AND '.join(ties[0])}" if ties[0] else ""
    source = "\n".join(lines)
    if q.is_boolean:
        return f"SELECT count(*) > 0 AS nonempty FROM (SELECT 1 AS one FROM {source}{where} LIMIT 1) s"
    return f"SELECT DISTINCT {', '.join(f'{first[v]} AS {v}' for v in q.free)} FROM {source}{where}"


def _bound(a: Atom, columns: Sequence[str], out: Sequence[str], distinct: bool) -> str:
    place: dict[str, str] = {}
    tests = []
    for c, t in zip(columns, a.terms, strict=True):
        if isinstance(t, Const):
            tests.append(f"{c} = {literal(t.value)}")
        elif t != "_":
            if t in place:
                tests.append(f"{c} = {place[t]}")
            place.setdefault(t, c)
    chosen = ", ".join(f"{place[v]} AS {v}" for v in out) or "1 AS one"
    return f"SELECT {'DISTINCT ' if distinct else ''}{chosen} FROM {a.relation}" + (f" WHERE {' AND '.join(tests)}" if tests else "")


def of_plan(plan: PlanNode, q: ConjunctiveQuery, columns: Columns) -> str:
    """One WITH clause for each step, so the text nests no deeper than one level whatever the plan's depth."""
    names: dict[int, str] = {}
    parts: list[str] = []
    for n in inner_nodes(plan):
        if isinstance(n, Scan):
            body = _bound(q.atoms[n.atom], columns[q.atoms[n.atom].relation], n.out, n.dedupe)
        else:
            have: dict[str, str] = {}
            lines = []
            for k, c in enumerate(n.children):
                t = f"t{k}"
                shared = [v for v in c.out if v in have]
                for v in c.out:
                    have.setdefault(v, f"{t}.{v}")
                if not k:
                    lines.append(f"{names[id(c)]} {t}")
                elif shared:
                    lines.append(f"JOIN {names[id(c)]} {t} ON " + " AND ".join(f"{t}.{v} = {have[v]}" for v in shared))
                else:
                    lines.append(f"CROSS JOIN {names[id(c)]} {t}")
            chosen = ", ".join(f"{have[v]} AS {v}" for v in n.out) or "1 AS one"
            body = f"SELECT {'DISTINCT ' if n.dedupe or not n.out else ''}{chosen} FROM {' '.join(lines)}"
        names[id(n)] = f"s{len(parts)}"
        parts.append(f"s{len(parts)} AS ({body})")
    last = names[id(plan)]
    final = f"SELECT count(*) > 0 AS nonempty FROM {last}" if q.is_boolean else f"SELECT {', '.join(q.free)} FROM {last}"
    return "WITH " + ",\n".join(parts) + f"\n{final}"
