"""Costs of a query: generation, compile and execution time, widths, rows of each step, exchanges of the physical plan."""

from __future__ import annotations

import re
import time
import uuid
from collections.abc import Callable, Iterator, Sequence
from contextlib import contextmanager
from dataclasses import asdict, dataclass, field, replace

from pyspark.sql import DataFrame, Row, SparkSession, Window
from pyspark.sql import functions as F

from narrowjoin.model import Catalog, ConjunctiveQuery
from narrowjoin.operators.execute import Part, bound_rows, common_types, domains, fold, join_parts, joined_variables, project, run, scan_part, stage
from narrowjoin.plans.methods import JoinProject, PlanNode, Scan, inner_nodes, make_plan, plan_width


@dataclass
class Step:
    label: str
    scope: int
    arity: int
    rows: int


@dataclass
class Report:
    """One run. Times in seconds; status is ok, timeout or the error's name."""

    method: str
    atoms: int
    width: int
    generate_s: float = 0.0
    compile_s: float = 0.0
    execute_s: float = 0.0
    rows: int = -1
    status: str = "ok"
    tags: dict[str, float] = field(default_factory=dict)


def compile_phases(df: DataFrame) -> dict[str, float]:
    """Seconds of parsing, analysis, optimization and planning, as the query's own tracker has them."""
    qe = df._jdf.queryExecution()
    qe.executedPlan()
    phases = qe.tracker().phases()
    it, out = phases.iterator(), {}
    while it.hasNext():
        pair = it.next()
        out[pair._1()] = pair._2().durationMs() / 1000
    return out


def with_timeout(spark: SparkSession, seconds: float, job: Callable[[], object]) -> tuple[object, str]:
    """The job's result and ok, or None and timeout: its Spark jobs are cancelled by their tag."""
    tag = f"timed-{uuid.uuid4().hex}"
    done: list[object] = []
    error: list[BaseException] = []

    def work() -> None:
        spark.sparkContext.addJobTag(tag)
        try:
            done.append(job())
        except BaseException as e:  # noqa: BLE001  handed to the caller below
            error.append(e)
        finally:
            spark.sparkContext.removeJobTag(tag)

    from pyspark import InheritableThread

    t = InheritableThread(target=work)
    t.start()
    t.join(seconds)
    if t.is_alive():
        spark.sparkContext.cancelJobsWithTag(tag)
        t.join(30)
        return None, "timeout"
    if error:
        raise error[0]
    return done[0], "ok"


def measure(q: ConjunctiveQuery, catalog: Catalog, method: str, timeout_s: float = 60.0, **options) -> Report:
    """Generate, compile and run once, all under one time limit. A run that takes too long is recorded as such, never left out.

    What runs is the plan that was compiled (its rows are counted as they come), so execution holds no second compilation.
    """
    spark = next(iter(catalog.values())).df.sparkSession
    plan = make_plan(q, method, **options)
    report = Report(method, len(q.atoms), plan_width(plan))
    marks: list[float] = [time.perf_counter()]

    def work() -> int:
        df = run(q, catalog, method, **options) if method == "naive" else fold(plan, q, catalog)
        marks.append(time.perf_counter())
        report.compile_s = sum(compile_phases(df).values())
        marks.append(time.perf_counter())
        return int(df._jdf.queryExecution().toRdd().count())

    try:
        n, report.status = with_timeout(spark, timeout_s, work)
        report.rows = -1 if n is None else int(n)
    except Exception as e:  # noqa: BLE001  a method that breaks on an instance is a result too
        report.status = type(e).__name__
    marks.append(time.perf_counter())
    report.generate_s = marks[1] - marks[0]
    report.execute_s = marks[-1] - marks[2] if len(marks) > 3 else 0.0
    return report


@contextmanager
def planner(spark: SparkSession, **settings: object) -> Iterator[None]:
    """Planner settings for a while, by the last part of their names' paths: ``cbo_enabled=True``, ``cbo_joinReorder_enabled=True``."""
    keys = {f"spark.sql.{k.replace('_', '.')}": str(v).lower() for k, v in settings.items()}
    before = {k: spark.conf.get(k, None) for k in keys}
    try:
        for k, v in keys.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            if v is None:
                spark.conf.unset(k)
            else:
                spark.conf.set(k, v)


def compile_study(spark: SparkSession, catalog: Catalog, queries: Sequence[tuple[float, ConjunctiveQuery]], cost_based: bool = False) -> DataFrame:
    """Compile seconds of naive and straightforward for queries of growing density, with or without cost-based reordering."""
    rows = []
    with planner(spark, cbo_enabled=cost_based, cbo_joinReorder_enabled=cost_based):
        for density, q in queries:
            for m in ("naive", "straightforward"):
                df = run(q, catalog, m)
                rows.append((density, m, len(q.atoms), sum(compile_phases(df).values())))
    return spark.createDataFrame(rows, "density double, method string, atoms long, compile_s double")


def trace(q: ConjunctiveQuery, catalog: Catalog, plan: PlanNode) -> list[Step]:
    """Rows and arity after each step: the intermediate sizes that the methods are about. Each step is written once and the
    next one reads it, so no step runs twice."""
    types, joined, sizes = common_types(q, catalog), joined_variables(q), domains(q, catalog)
    made: dict[int, Part] = {}
    out = []
    for n in inner_nodes(plan):
        if isinstance(n, Scan):
            made[id(n)] = scan_part(n, q, catalog, joined, types)
            continue
        assert isinstance(n, JoinProject)
        part = made.pop(id(n.children[0]))
        for c in n.children[1:]:
            part = join_parts(part, made.pop(id(c)))
        df = stage(project(part.df, n.out, n.dedupe))
        made[id(n)] = Part(df if part.rows is None else df.coalesce(1), bound_rows(n.out, part.rows, sizes) if n.dedupe else part.rows)
        out.append(Step(n.label, len(n.scope), len(n.out), df.count()))
    return out


def compare(q: ConjunctiveQuery, catalog: Catalog, methods: Sequence[str], timeout_s: float = 60.0) -> DataFrame:
    """One row of measures for each method."""
    spark = next(iter(catalog.values())).df.sparkSession
    return reports_frame(spark, [measure(q, catalog, m, timeout_s) for m in methods])


def reports_frame(spark: SparkSession, reports: Sequence[Report]) -> DataFrame:
    rows = [Row(**{k: v for k, v in asdict(r).items() if k != "tags"}, **r.tags) for r in reports]
    return spark.createDataFrame(rows)


def summarize(reports: DataFrame, by: Sequence[str] = ("method", "n", "density")) -> DataFrame:
    """Medians over the runs and instances of a point, with the runs that timed out counted."""
    late = F.sum(F.when(F.col("status") != "ok", 1).otherwise(0))
    return reports.groupBy(*by).agg(F.median("execute_s").alias("median_s"), F.median("compile_s").alias("median_compile_s"), F.median("width").alias("median_width"), F.count(F.lit(1)).alias("runs"), late.alias("unfinished"))


def log_slope(points: DataFrame, x: str = "n", y: str = "median_s", by: str = "method") -> DataFrame:
    """The growth exponent of each method: slope of the logarithm of time over the order."""
    return points.where(F.col(y) > 0).groupBy(by).agg(F.regr_slope(F.log(F.col(y)), F.col(x).cast("double")).alias("slope"), F.count(F.lit(1)).alias("points"))


def rollup_report(points: DataFrame) -> DataFrame:
    return points.rollup("method", "n").agg(F.median("execute_s").alias("median_s"), F.count(F.lit(1)).alias("runs"))


def cube_report(points: DataFrame) -> DataFrame:
    """Every combination of method and order, each alone, and all together."""
    return points.cube("method", "n").agg(F.median("execute_s").alias("median_s"), F.count(F.lit(1)).alias("runs"))


def speedups(points: DataFrame) -> DataFrame:
    """Within an order, each method against the next slower one; within a method, growth from the order before and the
    largest value so far."""
    by_n = Window.partitionBy("n").orderBy("execute_s", "method")
    by_m = Window.partitionBy("method").orderBy("n")
    return points.select(
        "method", "n", "execute_s", F.rank().over(by_n).alias("place"), (F.lead("execute_s").over(by_n) / F.col("execute_s")).alias("to_next"),
        (F.col("execute_s") / F.lag("execute_s").over(by_m)).alias("growth"),
        F.max("execute_s").over(by_m.rowsBetween(Window.unboundedPreceding, Window.currentRow)).alias("running_max"))


def pivot_report(points: DataFrame, methods: Sequence[str]) -> DataFrame:
    return points.groupBy("n").pivot("method", list(methods)).agg(F.median("execute_s"))


def plan_stats(df: DataFrame) -> dict[str, int]:
    """How often each kind of operator stands in the physical plan."""
    text = df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
    head = text.split("\n\n")[0]
    kinds = ("Exchange", "BroadcastExchange", "ReusedExchange", "BroadcastHashJoin", "SortMergeJoin", "ShuffledHashJoin", "CartesianProduct", "BroadcastNestedLoopJoin", "HashAggregate", "Sort")
    return {k: len(re.findall(rf"(?<![A-Za-z]){k}(?![A-Za-z])", head)) for k in kinds}


def standings(points: DataFrame) -> DataFrame:
    """Within an order: dense place, third of the field and the second best time; over orders: the median of those at most one
    away, and the method's time at its second order."""
    by_n = Window.partitionBy("n").orderBy("execute_s")
    whole = Window.partitionBy("n").orderBy("execute_s", "method").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    near = Window.partitionBy("method").orderBy("n").rangeBetween(-1, 1)
    upto = Window.partitionBy("method").orderBy("n").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return points.select(
        "method", "n", F.dense_rank().over(by_n).alias("dense_place"), F.ntile(3).over(Window.partitionBy("n").orderBy("execute_s", "method")).alias("third"),
        F.nth_value("execute_s", 2).over(whole).alias("second_best"), F.avg("execute_s").over(near).alias("moving"), F.nth_value("execute_s", 2).over(upto).alias("at_second"))


def runtime_bytes(df: DataFrame) -> dict[str, int]:
    """Run the compiled plan and read what its operators counted: bytes shuffled and spilled, bytes broadcast."""
    qe = df._jdf.queryExecution()
    qe.toRdd().count()
    out = {"shuffle_bytes": 0, "spill_bytes": 0, "broadcast_bytes": 0}
    seen: set[int] = set()
    todo = [qe.executedPlan()]
    while todo:
        node = todo.pop()
        if node.id() in seen:
            continue
        seen.add(node.id())
        kind = node.getClass().getSimpleName()
        if kind == "AdaptiveSparkPlanExec":
            todo.append(node.executedPlan())
        elif kind.endswith("QueryStageExec"):
            todo.append(node.plan())
        children = node.children()
        todo += [children.apply(i) for i in range(children.size())]
        metrics = node.metrics()
        for key, name in (("shuffleBytesWritten", "shuffle_bytes"), ("spillSize", "spill_bytes")):
            if metrics.contains(key):
                out[name] += int(metrics.apply(key).value())
        if kind == "BroadcastExchangeExec":
            out["broadcast_bytes"] += int(metrics.apply("dataSize").value())
    return out


def cost_based_study(spark: SparkSession, catalog: Catalog, queries: Sequence[tuple[float, ConjunctiveQuery]], threshold: int, timeout_s: float = 60.0) -> list[dict]:
    """Compile seconds of the naive text when the host planner searches all join orders of up to ``threshold`` atoms by cost.

    The search needs statistics, so the relations are written as tables of the catalog and analysed, and dropped at the end.
    """
    names = sorted(catalog)
    tables = {n: f"cost_study_{n}" for n in names}
    rows: list[dict] = []
    try:
        for n in names:
            spark.sql(f"drop table if exists {tables[n]}")
            catalog[n].df.write.format("parquet").saveAsTable(tables[n])
            spark.sql(f"analyze table {tables[n]} compute statistics for all columns")
        held = {n: replace(catalog[n], df=spark.table(tables[n]), rows=None) for n in names}
        with planner(spark, cbo_enabled=True, cbo_planStats_enabled=True, cbo_joinReorder_enabled=True, cbo_joinReorder_dp_threshold=threshold):
            for density, q in queries:
                began = time.perf_counter()
                found, status = with_timeout(spark, timeout_s, lambda q=q: sum(compile_phases(run(q, held, "naive")).values()))
                rows.append({"density": density, "atoms": len(q.atoms), "method": "cost-based", "compile_s": round(time.perf_counter() - began if found is None else float(found), 3), "status": status})
                if status != "ok":
                    break
    finally:
        for n in names:
            spark.sql(f"drop table if exists {tables[n]}")
    return rows
