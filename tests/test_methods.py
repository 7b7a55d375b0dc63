"""The methods on Spark: equal answers, golden sizes, plan shapes, degenerate inputs, measures."""

import random

import duckdb
import pytest
from pyspark.sql import functions as F

from narrowjoin.functions import measure as Me
from narrowjoin.functions import sqlfn
from narrowjoin.model import Atom, ConjunctiveQuery, QueryError, Relation
from narrowjoin.operators import extend, relational
from narrowjoin.operators.execute import fold, run, run_sql
from narrowjoin.plans import methods as M
from narrowjoin.plans import sqltext
from narrowjoin.sources import catalog as C
from narrowjoin.sources import instances as I
from narrowjoin.sources import workloads as W
from narrowjoin.sources.dataframe_front import from_dataframe
from narrowjoin.sources.frontend import parse_rule


def rows(df):
    return sorted(map(tuple, df.collect()), key=str)


def data(seed):
    rng = random.Random(seed)
    pick = lambda: rng.choice([0, 1, 2, 3, None])
    return {"r": [(pick(), pick()) for _ in range(9)], "t": [(pick(), pick(), pick()) for _ in range(9)] if seed % 4 else []}


def catalog(spark, tables):
    schema = {"r": "c0 int, c1 long", "t": "c0 long, c1 int, c2 long"}
    return {n: Relation(n, spark.createDataFrame(x, schema[n]).coalesce(1)) for n, x in tables.items()}


def random_query(seed):
    rng = random.Random(seed)
    names = "ABCDE"[: rng.randint(3, 5)]
    atoms = [Atom("r", (rng.choice(names), rng.choice(names))) if rng.random() < 0.7 else Atom("t", tuple(rng.choice(names) for _ in range(3))) for _ in range(rng.randint(1, 4))]
    used = sorted({v for a in atoms for v in a.variables})
    return ConjunctiveQuery.of(rng.sample(used, rng.randint(0, min(2, len(used)))), atoms)


@pytest.mark.parametrize("seed", range(8))
def test_methods_agree_with_duckdb(spark, seed):
    q, tables = random_query(seed), data(seed)
    cat = catalog(spark, tables)
    con = duckdb.connect()
    con.execute("create table r (c0 int, c1 bigint)")
    con.execute("create table t (c0 bigint, c1 int, c2 bigint)")
    for n, x in tables.items():
        for row in x:
            con.execute(f"insert into {n} values ({', '.join('?' * len(row))})", row)
    cols = {n: r.columns for n, r in cat.items()}
    want = sorted(con.execute(sqltext.naive(q, cols)).fetchall(), key=str)
    assert sorted(con.execute(sqltext.explicit(q, cols)).fetchall(), key=str) == want
    assert sorted(con.execute(sqltext.of_plan(M.plan_bucket(q), q, cols)).fetchall(), key=str) == want
    for m in ("naive", "straightforward", "early", "reorder", "bucket", "treedec"):
        assert rows(run(q, cat, m, seed=seed) if m not in ("naive",) else run(q, cat, m)) == want, m
    upper = rows(run(q, cat, "minibucket", bound=2))
    assert set(want) <= set(upper) if q.free else (not want[0][0] or upper[0][0])
    assert rows(run(q, cat, "bucket", staged=True)) == want
    assert rows(fold(M.plan_early(q, leaf_project=True), q, cat)) == want
    assert rows(fold(M.plan_clustered(q, 3), q, cat)) == want
    try:
        assert rows(extend.run_semijoin(q, cat)) == want
    except QueryError:
        pass


@pytest.mark.parametrize("name", list(W.DEGENERATE))
def test_degenerate(spark, sf_dir, name):
    want = {"two_components": 3, "two_targets_apart": 9, "self_loop": 0, "empty_atom": 0, "single_atom": 3, "duplicate_atoms": 3, "all_free": 12, "constant_atom": 2}[name]
    q, cat = W.degenerate(spark, sf_dir, name)
    for m in ("naive", "early", "reorder", "bucket", "treedec"):
        assert run(q, cat, m).count() == want, m
    assert run(q.as_boolean(), cat, "bucket").first()[0] == (want > 0)


def test_errors(spark, sf_dir):
    cat = W.colours(spark, sf_dir)
    for bad in (lambda: ConjunctiveQuery.of(["Z"], [("edge", ("A", "B"))]), lambda: ConjunctiveQuery.of([], []), lambda: run(parse_rule("ans(A) <- edge(A)"), cat), lambda: run(parse_rule("ans(A) <- other(A)"), cat), lambda: M.make_plan(parse_rule("ans(A) <- edge(A, B)"), "magic"), lambda: Relation("m", spark.range(1).select(F.create_map(F.lit(1), "id").alias("m")))):
        with pytest.raises(QueryError):
            bad()


@pytest.mark.parametrize(("family", "n"), [("apath", 5), ("ladder", 4), ("augladder", 3), ("circladder", 3)])
def test_counts_match_closed_forms(spark, sf_dir, family, n):
    q, cat = W.structured_coloring(spark, sf_dir, family, n)
    assert int(extend.count_solutions(q.as_boolean(), cat).first()[0]) == I.colourings(family, n)
    per = extend.count_solutions(q, cat).collect()
    assert len(per) == 3 and all(int(r["n_solutions"]) * 3 == I.colourings(family, n) for r in per)


def test_answers_equal_the_solver(spark, sf_dir):
    for density, seed in ((1.0, 1), (2.0, 2), (2.6, 3)):
        g = I.random_graph(8, density, seed)
        q, cat = W.coloring(spark, sf_dir, g, ())
        assert run(q, cat, "bucket").first()[0] == I.colorable(g, 3)


def test_trace_stays_within_bounds(spark, sf_dir):
    q, cat = W.golden(spark, sf_dir)
    ndv = extend.domain_sizes(q, cat)
    assert ndv == dict.fromkeys("ABCDE", 3)
    for m in ("early", "bucket", "treedec"):
        plan = M.make_plan(q, m)
        steps = Me.trace(q, cat, plan)
        for s, (_, scope, out) in zip(steps, M.scopes(plan), strict=True):
            assert s.scope == len(scope) <= M.plan_width(plan) and s.rows <= extend.size_bound(out, ndv)
    full = Me.trace(q, cat, M.plan_straightforward(q))
    assert full[-1].rows == 3


def test_plan_shapes(spark, sf_dir):
    q, cat = W.structured_coloring(spark, sf_dir, "ladder", 3)
    for family, n in (("ladder", 3), ("ladder", 12), ("augladder", 4)):
        q, cat = W.structured_coloring(spark, sf_dir, family, n)
        for m in ("early", "bucket", "treedec"):
            stats = Me.plan_stats(run(q, cat, m))
            assert not stats["Exchange"] and not stats["CartesianProduct"] and not stats["SortMergeJoin"] and stats["BroadcastHashJoin"] == len(q.atoms) - 1, (family, n, m)
    assert not Me.plan_stats(extend.count_solutions(q, cat))["Exchange"]
    cat = C.star_relations(spark, sf_dir)
    q = parse_rule("ans(s) <- sp(s, p), brand(p, b)")
    fused = Me.plan_stats(run(q, cat, "early", mode="fused"))
    assert fused["HashAggregate"] >= 2
    assert set(Me.compile_phases(run(q, cat, "bucket"))) >= {"analysis", "optimization", "planning"}


def test_measures(spark, sf_dir):
    q, cat = W.golden(spark, sf_dir)
    table = Me.compare(q, cat, ("straightforward", "early", "bucket"))
    got = {r["method"]: r for r in table.collect()}
    assert {m: r["width"] for m, r in got.items()} == {"straightforward": 5, "early": 3, "bucket": 3}
    assert all(r["status"] == "ok" and r["rows"] == 3 for r in got.values())
    points = spark.createDataFrame([("a", n, 1.0, 2.0**n, 0.1, 3, "ok") for n in (1, 2, 3)], "method string, n int, density double, execute_s double, compile_s double, width int, status string")
    med = Me.summarize(points)
    assert med.count() == 3 and abs(Me.log_slope(med).first()["slope"] - 0.6931) < 1e-3
    import time

    def sleep(batches):
        for b in batches:
            time.sleep(8)
            yield b

    out, status = Me.with_timeout(spark, 1.0, lambda: spark.range(4, numPartitions=1).mapInPandas(sleep, "id long").count())
    assert (out, status) == (None, "timeout")


def test_orders_by_cost(spark):
    q = parse_rule("ans(a) <- big(a, b), big(b, c), small(c)")
    sizes, ndv = {"big": 10000, "small": 2}, {"a": 100, "b": 100, "c": 100}
    best = extend.estimated_cost(q, [2, 1, 0], sizes, ndv)
    for order in (extend.order_genetic(q, sizes, ndv), extend.order_annealing(q, sizes, ndv)):
        assert extend.estimated_cost(q, order, sizes, ndv) == best
    plan = M.plan_bucket(q)
    assert extend.weighted_width(plan, {"a": 8, "b": 8, "c": 8}) == 8 * M.plan_width(plan)


def test_containment(spark):
    assert extend.contained_in(spark, parse_rule("ans(x) <- e(x, y), e(y, x)"), parse_rule("ans(x) <- e(x, y)"))
    assert not extend.contained_in(spark, parse_rule("ans(x) <- e(x, y)"), parse_rule("ans(x) <- e(x, x)"))
    assert len(extend.minimised(spark, parse_rule("ans(x) <- e(x, y), e(x, z), e(x, 1)")).atoms) == 1


def test_semijoin_needs_acyclic(spark, sf_dir):
    q, cat = W.golden(spark, sf_dir)
    with pytest.raises(QueryError):
        extend.run_semijoin(q, cat)
    q, cat = W.snowflake(spark, sf_dir)
    reduced = extend.run_semijoin(q, cat)
    assert extend.same_answer(reduced, run(q, cat, "bucket"))
    read = [f for f in reduced._jdf.queryExecution().optimizedPlan().toString().split("\n") if "Relation" in f]
    assert len(read) == len(q.atoms) and all(v.inputFiles() and "steps-" in v.inputFiles()[0] for v in extend.semijoin_reduced(q, cat).values())


def test_frames_that_differ_in_values(spark):
    a = spark.createDataFrame([(1.5, 7), (2.0, 8), (1.0, 7)], "k double, p long")
    b = spark.createDataFrame([(1, 10), (2, 20)], "j int, w long")
    with pytest.raises(QueryError, match="cast"):
        from_dataframe(a.join(b, a.k.cast("int") == b.j).select("w", "p").distinct())
    nulls = spark.createDataFrame([(1, None), (2, 5)], "x long, y long")
    hidden = spark.createDataFrame([(1, 4), (2, 6)], "x1 long, other long")
    narrow = spark.createDataFrame([(1, 2), (2, 1)], "s short, t int")
    for df in (nulls.where("y is not null").select("x").distinct(), hidden.join(b, hidden.x1 == b.j).select("x1").distinct(), hidden.join(nulls, hidden.x1 == nulls.x).select("x1", "y").distinct(),
               narrow.join(hidden, narrow.s == hidden.x1).where("t = 2").select("s", "other").distinct(), narrow.join(b, narrow.t == b.j).where("s = 1").select(F.col("w").alias("X1"), "t").distinct()):
        q, cat = from_dataframe(df)
        assert rows(run(q, cat, "bucket")) == rows(df)


@pytest.mark.parametrize("seed", range(6))
def test_random_frames_as_queries(spark, seed):
    rng = random.Random(seed)
    pick = lambda: rng.choice([0, 1, 2, None])
    frames = [spark.createDataFrame([(pick(), pick()) for _ in range(6)], f"x{2 * i} long, x{2 * i + 1} {rng.choice(['int', 'long', 'short'])}") for i in range(3)]
    df = frames[0]
    for i, f in enumerate(frames[1:], 1):
        left, right = f"x{rng.randrange(2 * i)}", f"x{2 * i + rng.randrange(2)}"
        df = df.join(f, F.col(left) == F.col(right)) if rng.random() < 0.8 else df.crossJoin(f)
    for _ in range(rng.randrange(3)):
        c = f"x{rng.randrange(6)}"
        df = df.where(rng.choice([F.col(c).isNotNull(), F.col(c) == 1, F.col(c) == F.col(f"x{rng.randrange(6)}")]))
    df = df.select(*sorted(rng.sample([f"x{k}" for k in range(6)], rng.randint(1, 3)))).distinct()
    try:
        q, cat = from_dataframe(df)
    except QueryError as e:
        assert "constant" in str(e)
        return
    assert rows(run(q, cat, "bucket").select(*df.columns) if set(df.columns) <= set(q.free) else run(q, cat, "bucket")) == rows(df if set(df.columns) <= set(q.free) else df.select(*q.free).distinct())


def test_weights_and_exhaustive_orders(spark):
    q = parse_rule("ans(a) <- e(a, b), e(b, c), e(c, d), e(d, a), e(b, d)")
    heavy = {"a": 1, "b": 100, "c": 1, "d": 1}
    narrow, plain = M.plan_bucket(q, "minweight", weights=heavy), M.plan_bucket(q, "mindeg")
    assert extend.weighted_width(narrow, heavy) <= extend.weighted_width(plain, heavy)
    q = parse_rule("ans(a) <- big(a, b), big(b, c), small(c), big(c, d), small(d)")
    sizes, ndv = {"big": 10000, "small": 2}, {"a": 100, "b": 100, "c": 100, "d": 100}
    import itertools

    least = min(extend.estimated_cost(q, o, sizes, ndv) for o in itertools.permutations(range(5)))
    assert extend.estimated_cost(q, extend.order_exhaustive(q, sizes, ndv), sizes, ndv) == pytest.approx(least)
    with pytest.raises(QueryError):
        extend.order_exhaustive(parse_rule("ans(a) <- " + ", ".join(f"big(a, b{i})" for i in range(20))), sizes, ndv)
    with pytest.raises(ValueError):
        I.random_clauses(2, 3, 13)


def test_runtime_bytes_and_layout(spark, sf_dir, tmp_path):
    t = C.table(spark, sf_dir, "lineitem")
    got = Me.runtime_bytes(t.groupBy("l_suppkey").count())
    assert got["shuffle_bytes"] > 0 and got["spill_bytes"] == 0
    kept = relational.save(t.select("l_orderkey", "l_suppkey"), str(tmp_path / "ranges"), ["l_orderkey"], 4)
    spans = sorted(tuple(r) for r in kept.groupBy(F.input_file_name().alias("f")).agg(F.min("l_orderkey"), F.max("l_orderkey")).select("min(l_orderkey)", "max(l_orderkey)").collect())
    assert kept.count() == t.count() and len(spans) == 4 and all(a[1] < b[0] for a, b in zip(spans, spans[1:], strict=False))


def test_cost_based_study(spark, sf_dir):
    cat = C.truth_relations(spark, C.table(spark, sf_dir, "region"), 3)
    made = [(1.0, I.sat_query(I.random_clauses(3, 5, 5)))]
    got = Me.cost_based_study(spark, cat, made, 8, 30.0)
    assert [r["status"] for r in got] == ["ok"] and got[0]["compile_s"] > 0 and not spark.catalog.tableExists("cost_study_clause_ppp")


def test_variants_of_methods(spark, sf_dir):
    q, cat = W.golden(spark, sf_dir)
    want = rows(run(q, cat, "straightforward"))
    assert rows(run(q, cat, "early", dedupe="end")) == want
    for tie in ("vars", "occurrences"):
        for connected in (False, True):
            order = M.greedy_atom_order(q, tie=tie, connected=connected)
            assert rows(fold(M.plan_early(q, order), q, cat)) == want and sorted(order) == list(range(5))
    touched = set()
    for i in M.greedy_atom_order(q, connected=True):
        assert not touched or touched & set(q.atoms[i].variables)
        touched |= set(q.atoms[i].variables)
    assert rows(run(q, cat, "bucket", every=2)) == rows(run(q, cat, "bucket", hint="shuffle_hash")) == want
    C.register(spark, cat, "some_")
    assert spark.table("some_edge").count() == 6
    other = C.other_relations(spark, sf_dir)
    assert other["host"].df.where("host is not null").count() and other["prop"].df.where("k is not null").count()


def test_relational(spark):
    left = spark.createDataFrame([(1, 1.0), (1, 5.0), (2, 3.0), (3, None)], "k int, t double")
    right = spark.createDataFrame([(1, 0.5, "a"), (1, 2.0, "b"), (2, 4.0, "c")], "k int, t double, v string")
    assert rows(relational.asof_join(left, right, "t", ["k"], "v").where("t is not null")) == [(1, 1.0, "a"), (1, 5.0, "b"), (2, 3.0, None)]
    spans = spark.createDataFrame([(0.0, 2.0, "x"), (2.5, 9.0, "y"), (4.0, 4.0, "none")], "a double, b double, n string")
    assert rows(relational.range_join(left, spans, "t", "a", "b", 1.5).select("t", "n")) == [(1.0, "x"), (3.0, "y"), (5.0, "y")]
    assert relational.semi(left, right, ["k"]).count() == 3 and relational.anti(left, right, ["k"]).count() == 1
    wide = spark.createDataFrame([(float(k), float(k) + 2.0 ** (k % 11)) for k in range(40)], "a double, b double")
    marks = spark.createDataFrame([(k * 7.3,) for k in range(30)], "t double")
    assert relational.range_join(marks, wide, "t", "a", "b", 1.0).count() == marks.join(wide, (marks.t >= wide.a) & (marks.t < wide.b)).count()
    hot = relational.salted_join(spark.range(64, numPartitions=1).select(F.lit(1).alias("k")), right.select("k").distinct(), ["k"], 8)
    assert hot.count() == 64
    assert relational.salted_join(left, right.drop("t"), ["k"], 4).count() == left.join(right.drop("t"), "k").count() == 5
    assert relational.broadcast_if_small(right)._jdf.toString()
    assert relational.top_edges(right, "k", "t", 1).count() == 2
    assert extend.union_of(left, left).count() == 4


def test_sql_surface(spark):
    sqlfn.register_functions(spark)
    assert spark.sql("SELECT * FROM graph_edges('ladder', 3)").count() == 7
    assert spark.sql("SELECT * FROM plan_steps('ans(x) <- e(x, y), e(y, z)', 'bucket')").count() >= 2
    rules = spark.createDataFrame([(1, "ans(x) <- e(x, y), e(y, z)"), (2, "ans() <- e(x, y)")], "rule_id long, rule string")
    assert {r["rule_id"]: r["n_atoms"] for r in sqlfn.plan_many(rules).collect()} == {1: 2, 2: 1}
    good = spark.sql("SELECT array(struct('p' AS a, 'q' AS b)) AS e, map('p', 1, 'q', 2) AS c")
    assert good.select(sqlfn.is_proper_coloring(F.col("e"), F.col("c"))).first()[0]


def test_graph_from_is_bounded(spark):
    df = spark.range(10).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b"))
    assert len(C.graph_from(df, "a", "b").edges) == 10
    with pytest.raises(QueryError):
        C.graph_from(df, "a", "b", max_edges=9)


def test_files_and_rows(spark, tmp_path):
    (tmp_path / "e.csv").write_text("src,dst\n1,2\n2,3\n")
    assert C.read_edges(spark, str(tmp_path / "e.csv")).count() == 2
    q, rel = I.csp_to_query({"x": [1, 2], "y": [1, 2], "z": [5]}, [I.Constraint(("x", "y"), ((1, 2), (2, 2), (3, 1)))], ("x",))
    cat = {n: C.relation_of(spark, n, r, ", ".join(f"{c} long" for c in cols)) for n, (cols, r) in rel.items()}
    assert rows(run(q, cat)) == [(1,), (2,)]


def test_run_sql(spark, sf_dir):
    q, cat = W.golden(spark, sf_dir)
    cols = {n: r.columns for n, r in cat.items()}
    for text in (sqltext.explicit(q, cols), sqltext.of_plan(M.plan_early(q), q, cols)):
        assert rows(run_sql(text, q, cat)) == [(0,), (1,), (2,)]
    assert "distinct" in M.explain_text(M.plan_bucket(q), q)


def test_frames_as_queries(spark):
    r = spark.createDataFrame([(1, 2), (2, 3), (3, None), (2, 2)], "a long, b long")
    s = spark.createDataFrame([(2, "x"), (3, "y")], "c long, d string")
    for df in (r.join(s, r.b == s.c).where("d = 'x'").select("a").distinct(), r.join(s, r.a == s.c).select(F.col("a").alias("k"), "d").distinct(), r.where("a = b").select("a").distinct(), r.crossJoin(s).select("a", "d").distinct()):
        q, cat = from_dataframe(df)
        assert rows(run(q, cat, "bucket")) == rows(df) == rows(run(q, cat, "naive"))
    for bad in (r.select("a"), r.groupBy("a").count().distinct(), r.join(s, r.a < s.c).select("a").distinct(), r.select((r.a + 1).alias("z")).distinct(), r.join(s, r.a == s.c, "left").select("a").distinct()):
        with pytest.raises(QueryError):
            from_dataframe(bad)


def test_planner_settings_are_put_back(spark):
    before = spark.conf.get("spark.sql.cbo.enabled")
    with Me.planner(spark, cbo_enabled=True):
        assert spark.conf.get("spark.sql.cbo.enabled") == "true"
    assert spark.conf.get("spark.sql.cbo.enabled") == before
