"""Values that no atom tells apart are joined as one: exact rewritings of a query and its relations, before any method.

Joins over columns of few values (types, nations, sizes) multiply rows: every user meets every user. Here the users with the
same types become one class, named by its smallest member; the method then runs over classes, and only target variables get
their members back, behind the last duplicate removal. No row is left out, and the answer is the same for all relations.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from narrowjoin.model import Atom, Catalog, ConjunctiveQuery, QueryError, Relation
from narrowjoin.operators.execute import GUARD, bind_atom, common_types, join_step, joined_variables, run, stage
from narrowjoin.operators.relational import broadcast_if_small
from narrowjoin.plans.methods import private_scans

#: Tuples that a value may meet in an atom, at most about so many, for its classes to be looked for; else it stays itself.
FEW = 64
#: Rows up to which a rewritten relation is one partition whose joins need no exchange.
ONE_PARTITION = 1000
#: Bytes on file up to which members and answers over classes are broadcast.
SENT_BYTES = 16 << 20


@dataclass
class _Parts:
    """Atoms in work: the variables of each and the number of its frame; frames have columns by place and are shared."""

    free: tuple[str, ...]
    names: list[tuple[str, ...]] = field(default_factory=list)
    of: list[int] = field(default_factory=list)
    frames: list[DataFrame] = field(default_factory=list)
    made: dict[object, int] = field(default_factory=dict)
    #: Frames that are written sets; others are neither.
    solid: set[int] = field(default_factory=set)
    keys: dict[int, str] = field(default_factory=dict)

    def add(self, key: object, df: DataFrame) -> int:
        self.frames.append(df)
        self.made[key] = len(self.frames) - 1
        return self.made[key]

    def holding(self, v: str) -> list[int]:
        return [i for i, vs in enumerate(self.names) if v in vs]

    def named(self, i: int) -> DataFrame:
        df = self.frames[self.of[i]]
        return df.toDF(*self.names[i]) if self.names[i] else df

    def settle(self) -> None:
        """Every frame that is still used as a written set, so that each base table is read once for it."""
        for f in set(self.of) - self.solid:
            self.frames[f] = stage(self.frames[f].distinct())
            self.solid.add(f)


def _places(df: DataFrame) -> DataFrame:
    return df if df.columns == [GUARD] else df.toDF(*(f"_{k}" for k in range(len(df.columns))))


def _bound(q: ConjunctiveQuery, catalog: Catalog) -> _Parts:
    """Atoms without the variables that nothing else needs. Atoms that differ in names only share a frame."""
    types, joined, scans = common_types(q, catalog), joined_variables(q), private_scans(q)
    parts = _Parts(q.free)
    for i, a in enumerate(q.atoms):
        place = {v: k for k, v in enumerate(a.variables)}
        out = scans[i].out
        key = (a.relation, tuple(place.get(t, t) if isinstance(t, str) else t for t in a.terms), tuple(place[v] for v in out), tuple((v in joined, types[v]) for v in place))
        if key not in parts.made:
            df = bind_atom(a, replace(catalog[a.relation], is_set=True), None, joined, types)
            parts.add(key, _places(df.select(*out) if out else df.select(F.lit(True).alias(GUARD))))
        parts.names.append(out)
        parts.of.append(parts.made[key])
        column = catalog[a.relation].key
        if column is not None:
            term = a.terms[catalog[a.relation].columns.index(column)]
            if term in out:
                parts.keys[i] = term
    return parts


def _look_up(parts: _Parts) -> None:
    """A variable of two atoms that is a key of one of them goes with both: their join has no more rows than the other."""
    while True:
        found = None
        for k, v in parts.keys.items():
            if v in parts.free or len(parts.holding(v)) != 2:
                continue
            other = next(i for i in parts.holding(v) if i != k)
            elsewhere = {x for i, vs in enumerate(parts.names) if i not in (k, other) for x in vs} | set(parts.free)
            keep = tuple(x for x in dict.fromkeys(parts.names[other] + parts.names[k]) if x in elsewhere)
            if keep:
                found = (k, other, keep)
                break
        if found is None:
            return
        k, other, keep = found
        key = ("looked up", parts.of[k], parts.of[other], tuple((parts.names[k].index(x) if x in parts.names[k] else -1, parts.names[other].index(x) if x in parts.names[other] else -1) for x in dict.fromkeys(keep + parts.names[k] + parts.names[other])), len(keep))
        f = parts.made.get(key)
        if f is None:
            f = parts.add(key, _places(join_step(parts.named(other), parts.named(k)).select(*keep)))
        left = [i for i in range(len(parts.names)) if i not in (k, other)]
        # the pair's place is that of the atom with the other end, so the listed order of the rest stays
        order = sorted([*left, other])
        parts.keys = {order.index(i): x for i, x in parts.keys.items() if i in left}
        parts.names = [keep if i == other else parts.names[i] for i in order]
        parts.of = [f if i == other else parts.of[i] for i in order]


def _domains(parts: _Parts) -> dict[str, float]:
    """About how many values a variable has where it has fewest: says which classes are worth a look, never what is joined."""
    out: dict[str, float] = {}
    seen: dict[int, tuple] = {}
    for vs, f in zip(parts.names, parts.of, strict=True):
        if vs:
            if f not in seen:
                seen[f] = parts.frames[f].agg(*(F.approx_count_distinct(c) for c in parts.frames[f].columns)).first()
            for v, n in zip(vs, seen[f], strict=True):
                out[v] = min(out.get(v, math.inf), n)
    return out


def _telling_atoms(parts: _Parts, v: str, sizes: dict[str, float], few: int) -> list[int] | None:
    """Atoms whose tuples make the classes of a variable: all for a target; else the one that says most is not needed, as
    two values that all other atoms take for each other may stand for each other in it."""
    mine = parts.holding(v)
    width = {i: math.prod(sizes[x] for x in parts.names[i] if x != v) for i in mine}
    if len(mine) < 2 or sizes[v] <= few:
        return None
    if v not in parts.free:
        mine.remove(max(mine, key=lambda i: width[i]))
    return mine if all(width[i] <= few for i in mine) else None


def _class_map(parts: _Parts, by: list[tuple[int, int]]) -> DataFrame:
    """Value (``_v``) and the smallest value of its class (``_r``), from the sets of tuples that values meet in the frames."""
    met = None
    for n, (f, at) in enumerate(by):
        df = parts.frames[f]
        others = [c for c in df.columns if c != f"_{at}"]
        tuples = F.sort_array(F.collect_set(F.struct(*others))) if others else F.lit(True)
        one = df.groupBy(F.col(f"_{at}").alias("_v")).agg(F.first(tuples).alias(f"_s{n}") if not others else tuples.alias(f"_s{n}"))
        met = one if met is None else met.join(one, "_v")
    marks = [f"_s{n}" for n in range(len(by))]
    met = stage(met)
    return stage(met.join(met.groupBy(*marks).agg(F.min("_v").alias("_r")), marks).select("_v", "_r"))


def by_classes(q: ConjunctiveQuery, catalog: Catalog, few: int = FEW) -> tuple[ConjunctiveQuery, dict[str, Relation], dict[str, DataFrame]]:
    """An equal query over classes: the query, its relations, and of each target that has classes the members.

    Values that some atom leaves out are in no answer and go too.
    """
    q.check(catalog)
    parts = _bound(q, catalog)
    _look_up(parts)
    parts.settle()
    sizes = _domains(parts)
    maps: dict[object, tuple[DataFrame, int]] = {}
    members: dict[str, DataFrame] = {}
    done: set[str] = set()
    while True:
        v, telling = next(((v, t) for v in sizes if v not in done and (t := _telling_atoms(parts, v, sizes, few)) is not None), (None, None))
        if v is None:
            break
        done.add(v)
        by = tuple(sorted({(parts.of[i], parts.names[i].index(v)) for i in telling}))
        if by not in maps:
            made = _class_map(parts, list(by))
            maps[by] = (made, made.select("_r").distinct().count())
        classes, sizes[v] = maps[by]
        if v in q.free:
            members[v] = classes
        for i in parts.holding(v):
            f, at = parts.of[i], parts.names[i].index(v)
            key = ("classed", f, at, by)
            if key not in parts.made:
                df = parts.frames[f]
                swapped = df.join(classes, df[f"_{at}"] == classes["_v"]).select(*(F.col("_r").alias(c) if c == f"_{at}" else df[c] for c in df.columns))
                parts.solid.add(parts.add(key, stage(swapped.distinct())))
            parts.of[i] = parts.made[key]
    relations = {}
    for f in set(parts.of):
        df, rows = parts.frames[f], parts.frames[f].count()
        small = rows <= ONE_PARTITION
        relations[f"part{f}"] = Relation(f"part{f}", df.coalesce(1) if small else df, is_set=True, rows=rows if small else None)
    atoms = [Atom(f"part{f}", vs or ("_",)) for f, vs in zip(parts.of, parts.names, strict=True)]
    return ConjunctiveQuery.of(q.free, atoms), relations, members


def run_classed(q: ConjunctiveQuery, catalog: Catalog, method: str = "bucket", few: int = FEW, **options) -> DataFrame:
    """A method over classes; then each class of a target is replaced by its members, without a duplicate to remove.

    Members are dealt first, so that neither a large class nor a short answer over classes ends in one task.
    """
    if method == "naive":
        raise QueryError("naive leaves the query as it is")
    classed, relations, members = by_classes(q, catalog, few)
    df = run(classed, relations, method, **options)
    if members:
        df = stage(df)
    deal = df.sparkSession.sparkContext.defaultParallelism * 4
    for n, (v, made) in enumerate(members.items()):
        whole = made.select(F.col("_r").alias(v), F.col("_v").alias("_member"))
        df = (whole.repartition(deal).join(broadcast_if_small(df, SENT_BYTES), v) if n == 0 else df.join(broadcast_if_small(whole, SENT_BYTES), v)).drop(v).withColumnRenamed("_member", v)
    return df.select(*classed.free) if members else df
