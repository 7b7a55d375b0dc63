"""What goes beyond the five methods: counting, semijoin reduction, containment and minimisation, cost-based orders."""

from __future__ import annotations

import math
import random
from collections.abc import Mapping, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from narrowjoin.model import Atom, Catalog, ConjunctiveQuery, Const, QueryError, Relation
from narrowjoin.operators.execute import Part, bind_atom, common_types, fold, join_parts, joined_variables, run, scan_part, stage
from narrowjoin.plans import structure as S
from narrowjoin.plans.methods import JoinProject, PlanNode, Scan, inner_nodes, plan_bucket, plan_join_tree

WEIGHT = "n_solutions"


def count_solutions(q: ConjunctiveQuery, catalog: Catalog, order: str | Sequence[str] = "mcs") -> DataFrame:
    """Assignments of all variables that satisfy every atom, for each target tuple: ``n_solutions`` as decimal(38, 0).

    Bucket elimination with sums of products in place of duplicate removal. Without targets: one row, 0 if there is none.
    """
    plan = plan_bucket(q, order)
    types = common_types(q, catalog)
    one = F.lit(1).cast("decimal(38,0)")
    joined = joined_variables(q)
    made: dict[int, Part] = {}
    for n in inner_nodes(plan):
        if isinstance(n, Scan):
            part = scan_part(n, q, catalog, joined, types)
            made[id(n)] = Part(part.df.withColumn(WEIGHT, one), part.rows)
            continue
        part = made.pop(id(n.children[0]))
        for c in n.children[1:]:
            other = made.pop(id(c))
            both = join_parts(part, Part(other.df.withColumnRenamed(WEIGHT, "_w"), other.rows, other.steps))
            part = Part(both.df.withColumn(WEIGHT, (F.col(WEIGHT) * F.col("_w")).cast("decimal(38,0)")).drop("_w"), both.rows, both.steps)
        df = part.df
        if set(n.out) != set(n.scope):
            df = df.groupBy(*n.out).agg(F.coalesce(F.sum(WEIGHT), F.lit(0)).cast("decimal(38,0)").alias(WEIGHT))
        made[id(n)] = Part(df, part.rows, part.steps + 1)
    df = made[id(plan)].df
    if q.is_boolean and q.variables:
        return df.agg(F.coalesce(F.sum(WEIGHT), F.lit(0)).cast("decimal(38,0)").alias(WEIGHT))
    return df.select(*q.free, WEIGHT)


def ear_join_tree(q: ConjunctiveQuery) -> S.JoinTree:
    """A join-expression tree along the ears of an acyclic query: each atom above the ears that hang on it."""
    ears = S.ear_tree(q)
    if ears is None:
        raise QueryError("the query is cyclic")
    root = ears[-1][0]
    kids: dict[int, list[int]] = {}
    for i, p in ears[:-1]:
        kids.setdefault(root if p < 0 else p, []).append(i)
    made: dict[int, S.JoinTree] = {}
    under: dict[int, set[int]] = {}
    for i, _ in ears:  # children come before the atom they hang on
        below = kids.get(i, [])
        under[i] = {i}.union(*(under[c] for c in below)) if below else {i}
        own = frozenset(q.atoms[i].variables)
        leaf = S.JoinTree(own, own, (), i)
        working = own.union(*(made[c].projected for c in below)) if below else own
        beyond = set(q.free).union(*(q.atoms[j].variables for j in range(len(q.atoms)) if j not in under[i]))
        projected = frozenset(q.free) if i == root else frozenset(v for v in working if v in beyond)
        made[i] = S.JoinTree(frozenset(working), projected, (leaf, *(made[c] for c in below)))
    return made[root]


def semijoin_reduced(q: ConjunctiveQuery, catalog: Catalog, staged: bool = True) -> dict[int, DataFrame]:
    """The atoms of an acyclic query, reduced to rows that take part in some full match: one pass up, one down.

    ``staged``: each atom is written when the pass upward has reduced it and again when the pass downward has, so a base
    table is scanned once for each of its atoms and no plan holds another pass's.
    """
    ears = S.ear_tree(q)
    if ears is None:
        raise QueryError("the query is cyclic; semijoins alone do not reduce it fully")
    types = common_types(q, catalog)
    rows = {i: bind_atom(a, catalog[a.relation], None, joined_variables(q), types) for i, a in enumerate(q.atoms)}

    def reduce(i: int, by: int) -> None:
        shared = [v for v in q.atoms[i].variables if v in q.atoms[by].variables]
        if shared:
            rows[i] = rows[i].join(rows[by].select(*shared).distinct(), shared, "left_semi")

    for i, p in ears:  # what hangs on an atom comes before it
        if staged:
            rows[i] = stage(rows[i])
        if p >= 0:
            reduce(p, i)
    for i, p in reversed(ears):
        if p >= 0:
            reduce(i, p)
            if staged:
                rows[i] = stage(rows[i])
    return rows


def run_semijoin(q: ConjunctiveQuery, catalog: Catalog) -> DataFrame:
    """Acyclic queries: reduce, then join along the ears with projections; no intermediate row is lost later."""
    rows = semijoin_reduced(q, catalog)
    reduced = {f"reduced{i}": Relation(f"reduced{i}", df, is_set=True) for i, df in rows.items()}
    own = ConjunctiveQuery(q.free, tuple(Atom(f"reduced{i}", a.variables) for i, a in enumerate(q.atoms)))
    return fold(plan_join_tree(own, ear_join_tree(own)), own, reduced)


def canonical_database(spark: SparkSession, q: ConjunctiveQuery) -> dict[str, Relation]:
    """The query read as a database: each atom is a row of its relation, each variable a constant of its own name."""
    rows: dict[str, list[tuple]] = {}
    for a in q.atoms:
        if "_" in a.terms:
            raise QueryError("name every column of the atoms first")
        rows.setdefault(a.relation, []).append(tuple(f"={t.value}" if isinstance(t, Const) else t for t in a.terms))
    made = {}
    for name, r in rows.items():
        values = ", ".join("(" + ", ".join("'" + str(x).replace("'", "''") + "'" for x in row) + ")" for row in dict.fromkeys(r))
        cols = ", ".join(f"c{i}" for i in range(len(r[0])))
        made[name] = Relation(name, spark.sql(f"SELECT * FROM VALUES {values} AS t({cols})").coalesce(1), is_set=True, rows=len(r))
    return made


def _frozen(q: ConjunctiveQuery) -> ConjunctiveQuery:
    return ConjunctiveQuery(q.free, tuple(Atom(a.relation, tuple(Const(f"={t.value}") if isinstance(t, Const) else t for t in a.terms)) for a in q.atoms))


def contained_in(spark: SparkSession, small: ConjunctiveQuery, large: ConjunctiveQuery) -> bool:
    """Is every answer of ``small`` one of ``large``, over all databases? ``large`` is run on ``small``'s canonical database."""
    if len(small.free) != len(large.free):
        return False
    db = canonical_database(spark, small)
    if any(a.relation not in db for a in large.atoms):
        return False
    answer = run(_frozen(large), db, "bucket")
    if large.is_boolean:
        return bool(answer.first()[0])
    for v, want in zip(large.free, small.free, strict=True):
        answer = answer.where(F.col(v) == want)
    return not answer.isEmpty()


def minimised(spark: SparkSession, q: ConjunctiveQuery) -> ConjunctiveQuery:
    """An equivalent query with fewest atoms, by dropping one atom after another while containment holds."""
    q = q.distinct_atoms()
    i = 0
    while i < len(q.atoms) > 1:
        rest = q.atoms[:i] + q.atoms[i + 1 :]
        if set(q.free) <= {v for a in rest for v in a.variables}:
            smaller = ConjunctiveQuery(q.free, rest)
            if contained_in(spark, smaller, q):  # the other direction always holds
                q = smaller
                continue
        i += 1
    return q


def domain_sizes(q: ConjunctiveQuery, catalog: Catalog, exact: bool = True) -> dict[str, int]:
    """Distinct values of each variable: the least over its columns. One aggregate for each relation."""
    out: dict[str, int] = {}
    count = F.count_distinct if exact else F.approx_count_distinct
    for name in dict.fromkeys(a.relation for a in q.atoms):
        r = catalog[name]
        row = r.df.agg(*(count(c).alias(c) for c in r.columns)).first()
        for a in q.atoms:
            if a.relation == name:
                for c, t in zip(r.columns, a.terms, strict=True):
                    if isinstance(t, str) and t != "_":
                        out[t] = min(out.get(t, row[c]), row[c])
    return out


def size_bound(scope: Sequence[str], ndv: Mapping[str, int]) -> int:
    return math.prod(ndv[v] for v in scope)


def weighted_width(plan: PlanNode, weights: Mapping[str, float]) -> float:
    """The largest scope by weight (bytes of a variable, logarithm of its domain) in place of the count of variables."""
    return max(sum(weights[v] for v in (n.scope if isinstance(n, JoinProject) else n.out)) for n in inner_nodes(plan))


def estimated_cost(q: ConjunctiveQuery, order: Sequence[int], rows: Mapping[str, int], ndv: Mapping[str, int]) -> float:
    """Sum of intermediate sizes of a left-deep order without projections, under independence."""
    have: set[str] = set()
    size, total = 1.0, 0.0
    for i in order:
        a = q.atoms[i]
        size *= rows[a.relation] / math.prod(max(1, ndv[v]) for v in a.variables if v in have)
        have |= set(a.variables)
        total += size
    return total


#: Atoms up to which all left-deep orders are compared.
EXHAUSTIVE_ATOMS = 14


def order_exhaustive(q: ConjunctiveQuery, rows: Mapping[str, int], ndv: Mapping[str, int], limit: int = EXHAUSTIVE_ATOMS) -> list[int]:
    """The cheapest left-deep order of all, by dynamic programming over sets of atoms; refused beyond ``limit`` atoms."""
    n = len(q.atoms)
    if n > limit:
        raise QueryError(f"{n} atoms have too many orders; the limit is {limit}")
    best: dict[int, tuple[float, float, list[int]]] = {0: (0.0, 1.0, [])}
    for _ in range(n):
        grown: dict[int, tuple[float, float, list[int]]] = {}
        for done, (cost, size, order) in best.items():
            have = {v for i in order for v in q.atoms[i].variables}
            for i in range(n):
                if not done >> i & 1:
                    a = q.atoms[i]
                    after = size * rows[a.relation] / math.prod(max(1, ndv[v]) for v in a.variables if v in have)
                    made = (cost + after, after, [*order, i])
                    if done | 1 << i not in grown or made < grown[done | 1 << i]:
                        grown[done | 1 << i] = made
        best = grown
    return next(iter(best.values()))[2]


def order_genetic(q: ConjunctiveQuery, rows: Mapping[str, int], ndv: Mapping[str, int], seed: int = 42, population: int = 32, generations: int = 60) -> list[int]:
    """Left-deep order by a genetic search: order crossover, swap mutation, the better half survives."""
    rng = random.Random(seed)
    n = len(q.atoms)
    cost = lambda o: estimated_cost(q, o, rows, ndv)
    pool = [list(range(n)), *(rng.sample(range(n), n) for _ in range(population - 1))]
    for _ in range(generations):
        pool.sort(key=cost)
        pool = pool[: population // 2]
        while len(pool) < population:
            a, b = rng.sample(pool[: population // 2], 2)
            i, j = sorted(rng.sample(range(n + 1), 2))
            middle = a[i:j]
            rest = [x for x in b if x not in set(middle)]
            child = rest[:i] + middle + rest[i:]
            if n > 1 and rng.random() < 0.3:
                x, y = rng.sample(range(n), 2)
                child[x], child[y] = child[y], child[x]
            pool.append(child)
    return min(pool, key=cost)


def order_annealing(q: ConjunctiveQuery, rows: Mapping[str, int], ndv: Mapping[str, int], seed: int = 42, steps: int = 2000) -> list[int]:
    """Left-deep order by simulated annealing over swaps, on the logarithm of the cost."""
    rng = random.Random(seed)
    now = list(range(len(q.atoms)))
    value = math.log(estimated_cost(q, now, rows, ndv) + 1)
    best, best_value = list(now), value
    for k in range(steps if len(now) > 1 else 0):
        heat = max(1e-3, 1 - k / steps)
        i, j = rng.sample(range(len(now)), 2)
        now[i], now[j] = now[j], now[i]
        new = math.log(estimated_cost(q, now, rows, ndv) + 1)
        if new <= value or rng.random() < math.exp((value - new) / heat):
            value = new
            if value < best_value:
                best, best_value = list(now), value
        else:
            now[i], now[j] = now[j], now[i]
    return best


def union_of(*answers: DataFrame) -> DataFrame:
    """A union of conjunctive queries over the same targets."""
    out = answers[0]
    for a in answers[1:]:
        out = out.unionByName(a)
    return out.distinct()


def same_answer(a: DataFrame, b: DataFrame) -> bool:
    b = b.select(*a.columns)
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()
