"""Plans on Spark: atoms become DataFrames, steps become joins, projections and duplicate removal."""

from __future__ import annotations

import atexit
import math
import tempfile
import uuid
from collections.abc import Iterable, Mapping
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from narrowjoin.model import Atom, Catalog, ConjunctiveQuery, Const, QueryError, Relation
from narrowjoin.plans import sqltext
from narrowjoin.plans.methods import JoinProject, PlanNode, Scan, inner_nodes, make_plan

#: Stands for the columns of a relation without columns: present means the empty tuple is in it.
GUARD = "_holds"
#: Rows up to which an intermediate that is small by construction is sent to its joins; beyond it Spark decides.
SMALL_ROWS = 200_000
JOIN_HINTS = (None, "broadcast", "shuffle_hash", "merge")


def common_types(q: ConjunctiveQuery, catalog: Catalog) -> dict[str, T.DataType]:
    """One type for each variable: of whole numbers the widest, else the first seen."""
    rank = [T.ByteType(), T.ShortType(), T.IntegerType(), T.LongType()]
    out: dict[str, T.DataType] = {}
    for a in q.atoms:
        for f, t in zip(catalog[a.relation].df.schema.fields, a.terms, strict=True):
            if isinstance(t, str) and t != "_":
                had = out.setdefault(t, f.dataType)
                if had != f.dataType and had in rank and f.dataType in rank:
                    out[t] = max(had, f.dataType, key=rank.index)
    return out


def joined_variables(q: ConjunctiveQuery) -> list[str]:
    """Variables of two atoms or more: those that NULL can't satisfy."""
    often: dict[str, int] = {}
    for a in q.atoms:
        for v in a.variables:
            often[v] = often.get(v, 0) + 1
    return [v for v, n in often.items() if n > 1]


def bind_atom(atom: Atom, relation: Relation, out: Iterable[str] | None = None, joined: Iterable[str] = (), types: dict[str, T.DataType] | None = None, dedupe: bool = False) -> DataFrame:
    """An atom's rows under its variables: constants and repeated variables select, unused columns go.

    NULL never joins, so variables in ``joined`` are not null. Duplicates go unless the relation is a set and all its
    columns stay; ``dedupe`` says that columns were left out on purpose.
    """
    df, types = relation.df, types or {}
    place: dict[str, str] = {}
    for c, t in zip(relation.columns, atom.terms, strict=True):
        if isinstance(t, Const):
            df = df.where(F.col(c) == F.lit(t.value))
        elif t != "_":
            if t in place:
                df = df.where(F.col(c) == F.col(place[t]))
            place.setdefault(t, c)
    for v in joined:
        if v in place:
            df = df.where(F.col(place[v]).isNotNull())
    keep = list(place) if out is None else list(out)
    df = df.select(*((F.col(place[v]).cast(types[v]) if v in types else F.col(place[v])).alias(v) for v in keep)) if keep else df.select(F.lit(True).alias(GUARD))
    fixed = sum(isinstance(t, Const) for t in atom.terms) + len([t for t in atom.terms if isinstance(t, str) and t != "_"]) - len(place)
    whole = len(keep) + fixed == len(atom.terms)
    return df if relation.is_set and whole and not dedupe else df.distinct()


def join_step(left: DataFrame, right: DataFrame, hint: str | None = None) -> DataFrame:
    """Natural join on what both sides have; sides that share nothing are paired (a guard is a filter, not a column)."""
    if hint:
        right = right.hint(hint)
    shared = [c for c in left.columns if c in right.columns and c != GUARD]
    if shared:
        return left.drop(GUARD).join(right.drop(GUARD), shared)
    if left.columns == [GUARD] or right.columns == [GUARD]:
        wide, guard = (right, left) if left.columns == [GUARD] else (left, right)
        return wide.crossJoin(guard.withColumnRenamed(GUARD, "_g")).drop("_g")
    return left.crossJoin(right)


def project(df: DataFrame, out: Iterable[str], dedupe: bool, mode: str = "twophase", next_key: str | None = None) -> DataFrame:
    """Keep ``out``. ``fused``: deal by the next step's variable first, so that its join and this dedupe share one exchange."""
    out = list(out)
    df = df.select(*out) if out else df.select(F.lit(True).alias(GUARD))
    if not dedupe and out:
        return df
    if mode == "fused" and next_key in out:
        df = df.repartition(next_key)
    return df.distinct()


@dataclass(frozen=True)
class Part:
    """A frame, a proven bound on its rows (None: none), and the steps below it: 0 for atoms and joins of atoms."""

    df: DataFrame
    rows: int | None = None
    steps: int = 0


def domains(q: ConjunctiveQuery, catalog: Catalog) -> dict[str, int]:
    """Values that a variable can take at most, where an atom over a small relation has it."""
    out: dict[str, int] = {}
    for a in q.atoms:
        r = catalog[a.relation]
        if r.rows is not None:
            for v in a.variables:
                out[v] = min(out.get(v, 1 << 62), r.domain if r.domain is not None else r.rows)
    return out


def bound_rows(out: Iterable[str], had: int | None, sizes: Mapping[str, int]) -> int | None:
    """Rows of a set over ``out``: what it had at most, or the product of its variables' domains."""
    out = list(out)
    if had is None or not all(v in sizes for v in out):
        return had
    return min(had, math.prod(sizes[v] for v in out))


def join_parts(left: Part, right: Part, hint: str | None = None) -> Part:
    """A natural join. Of two sides that are small by construction one is broadcast, the one with fewer steps below, which
    else would run as a job of its own: the other side then stays the one partition that it is, and neither this join nor
    the dedupe behind it has an exchange."""
    rows, steps = None if left.rows is None or right.rows is None else left.rows * right.rows, max(left.steps, right.steps)
    if hint is None and rows is not None:
        send = min((left, right), key=lambda p: (p.steps, p.rows))
        if send.rows <= SMALL_ROWS:
            return Part(join_step(F.broadcast(left.df), right.df) if send is left else join_step(left.df, F.broadcast(right.df)), rows, steps)
    return Part(join_step(left.df, right.df, hint), rows, steps)


def fold(plan: PlanNode, q: ConjunctiveQuery, catalog: Catalog, hint: str | None = None, mode: str = "twophase", staged: bool = False, every: int = 0) -> DataFrame:
    """One DataFrame for the plan, built from its leaves without recursion.

    ``staged``: each step is run, and an empty one ends everything. ``every``: so many steps after which lineage is cut by
    a table in the shared folder; long plans are then analysed in pieces.
    """
    q.check(catalog)
    types = common_types(q, catalog)
    joined, sizes = joined_variables(q), domains(q, catalog)
    nodes = inner_nodes(plan)
    parent = {id(c): n for n in nodes if isinstance(n, JoinProject) for c in n.children}
    made: dict[int, Part] = {}
    steps = 0
    for n in nodes:
        if isinstance(n, Scan):
            made[id(n)] = scan_part(n, q, catalog, joined, types)
            continue
        part = made.pop(id(n.children[0]))
        for c in n.children[1:]:
            part = join_parts(part, made.pop(id(c)), hint)
        up = parent.get(id(n))
        key = next((v for v in n.out if up is not None and any(v in c.out for c in up.children if c is not n)), None)
        df = project(part.df, n.out, n.dedupe, mode if part.rows is None else "twophase", key)
        steps += 1
        if staged or (every and steps % every == 0):
            df = stage(df)
            if staged and df.isEmpty():
                return empty_answer(df.sparkSession, q, types)
            if part.rows is not None:
                df = df.coalesce(1)
        made[id(n)] = Part(df, bound_rows(n.out, part.rows, sizes) if n.dedupe else part.rows, part.steps + 1)
    df = made[id(plan)].df
    return bit(df) if q.is_boolean else df.select(*q.free)


def scan_part(n: Scan, q: ConjunctiveQuery, catalog: Catalog, joined: Iterable[str], types: dict[str, T.DataType]) -> Part:
    a = q.atoms[n.atom]
    r = catalog[a.relation]
    return Part(bind_atom(a, r, n.out, joined, types, n.dedupe), r.rows)


def bit(df: DataFrame) -> DataFrame:
    """One row: does the frame hold anything. Reading stops at the first row."""
    return df.limit(1).agg((F.count(F.lit(1)) > 0).alias("nonempty"))


def empty_answer(spark: SparkSession, q: ConjunctiveQuery, types: dict[str, T.DataType]) -> DataFrame:
    if q.is_boolean:
        return spark.range(0).agg((F.count(F.lit(1)) > 0).alias("nonempty"))
    return spark.createDataFrame([], T.StructType([T.StructField(v, types[v]) for v in q.free]))


_staged: dict[str, str] = {}


def staging_folder(spark: SparkSession) -> str:
    """A folder of this application below ``spark.checkpoint.dir``, cleared at the end. Where that is unset, a temporary one
    in local mode only: executors of a cluster share no temporary folder."""
    app = spark.sparkContext.applicationId
    if app not in _staged:
        base = spark.conf.get("spark.checkpoint.dir", None)
        if base is None:
            if spark.sparkContext.master.split("[")[0] != "local":
                raise QueryError("set spark.checkpoint.dir to a folder that all executors share")
            base = f"file://{tempfile.gettempdir()}"
        _staged[app] = f"{base.rstrip('/')}/steps-{uuid.uuid4().hex}"
        atexit.register(_clear, spark, _staged[app])
    return _staged[app]


def _clear(spark: SparkSession, path: str) -> None:
    try:
        where = spark._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)
    except Exception:  # noqa: BLE001  the JVM may be gone when Python ends; the folder then stays to be cleared by hand
        pass


def stage(df: DataFrame) -> DataFrame:
    """A table in the shared folder: lineage ends here, and a lost executor costs its tasks only."""
    spark = df.sparkSession
    path = f"{staging_folder(spark)}/{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def run(q: ConjunctiveQuery, catalog: Catalog, method: str = "bucket", hint: str | None = None, mode: str = "twophase", staged: bool = False, every: int = 0, **options) -> DataFrame:
    """The answer of a query by a method: its target columns without duplicates, or one bit."""
    if method == "naive":
        return run_sql(sqltext.naive(q, {a.relation: catalog[a.relation].columns for a in q.atoms}), q, catalog)
    return fold(make_plan(q, method, **options), q, catalog, hint, mode, staged, every)


def run_sql(text: str, q: ConjunctiveQuery, catalog: Catalog) -> DataFrame:
    """SQL text over the query's relations as views of their own; the text may come from any emitter."""
    q.check(catalog)
    names = dict.fromkeys(a.relation for a in q.atoms)
    spark = next(iter(catalog.values())).df.sparkSession
    for n in names:
        r = catalog[n]
        (r.df if r.is_set else r.df.distinct()).createOrReplaceTempView(n)
    try:
        return spark.sql(text)
    finally:
        for n in names:
            spark.catalog.dropTempView(n)
