"""Queries of the engine by name, and DuckDB SQL for each: an independent formulation of the same answer."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from narrowjoin.functions.measure import compile_study, cube_report, pivot_report, rollup_report, speedups, standings, trace
from narrowjoin.functions.sqlfn import widths_by_graph
from narrowjoin.model import ConjunctiveQuery, occurrences, pick_free
from narrowjoin.operators import extend
from narrowjoin.operators.classes import run_classed
from narrowjoin.operators.execute import run, run_sql
from narrowjoin.plans import methods as M
from narrowjoin.plans import sqltext
from narrowjoin.plans import structure as S
from narrowjoin.sources import catalog as C
from narrowjoin.sources import instances as I
from narrowjoin.sources import workloads as W
from narrowjoin.sources.dataframe_front import from_dataframe
from narrowjoin.sources.frontend import parse_rule

Query = Callable[[SparkSession, str], DataFrame]
ALL = M.METHODS
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

#: Relations of the queries as SQL over the given tables.
RELATIONS = {
    "edge": "SELECT a.r_regionkey::BIGINT AS u, b.r_regionkey::BIGINT AS w FROM region a, region b WHERE a.r_regionkey < {k} AND b.r_regionkey < {k} AND a.r_regionkey <> b.r_regionkey",
    "nothing": "SELECT 0::BIGINT AS u, 0::BIGINT AS w WHERE 1 = 0",
    "reg": "SELECT r_regionkey::BIGINT AS r, r_name AS name FROM region",
    "nat": "SELECT n_nationkey::BIGINT AS n, n_regionkey::BIGINT AS r FROM nation",
    "cust": "SELECT c_custkey AS c, c_nationkey::BIGINT AS n FROM customer",
    "supp": "SELECT s_suppkey AS s, s_nationkey::BIGINT AS n FROM supplier",
    "ord": "SELECT o_orderkey AS o, o_custkey AS c FROM orders",
    "li": "SELECT DISTINCT l_orderkey AS o, l_suppkey AS s FROM lineitem",
    "sp": "SELECT DISTINCT l_suppkey AS s, l_partkey AS p FROM lineitem",
    "sp_sel": "SELECT DISTINCT l_suppkey AS s, l_partkey AS p FROM lineitem WHERE l_returnflag = 'R' AND l_quantity >= 49",
    "lips": "SELECT DISTINCT l_orderkey AS o, l_partkey AS p, l_suppkey AS s FROM lineitem",
    "brand": "SELECT p_partkey AS p, p_brand AS b FROM part",
    "psize": "SELECT p_partkey AS p, p_size::BIGINT AS z FROM part",
    "sp_ret": "SELECT DISTINCT l_suppkey AS s, l_partkey AS p FROM lineitem WHERE l_returnflag = 'R' AND l_quantity >= 49",
    "sp_acc": "SELECT DISTINCT l_suppkey AS s, l_partkey AS p FROM lineitem WHERE l_returnflag = 'A' AND l_quantity >= 49",
    "li_ret": "SELECT DISTINCT l_orderkey AS o, l_suppkey AS s FROM lineitem WHERE l_returnflag = 'R' AND l_quantity >= 49",
    "line1": "SELECT DISTINCT l_orderkey AS o, l_partkey AS p, l_suppkey AS s FROM lineitem WHERE l_linenumber = 1",
    "line2": "SELECT DISTINCT l_orderkey AS o, l_partkey AS p, l_suppkey AS s FROM lineitem WHERE l_linenumber = 2",
    "did_rare": "SELECT DISTINCT user_id AS u, event_type AS t FROM events WHERE value > 190",
    "did": "SELECT DISTINCT user_id AS u, event_type AS t FROM events",
    "did_sparse": "SELECT DISTINCT user_id AS u, event_type AS t FROM events WHERE value > 100",
    "doc": "SELECT doc_id AS d, lang AS l, source AS s FROM documents",
    "lab": "SELECT DISTINCT doc_id AS d, quality::BIGINT AS q, toxic::BIGINT AS t FROM labels",
    "next": "SELECT DISTINCT a, b FROM (SELECT role AS a, lead(role) OVER (PARTITION BY conv_id ORDER BY turn) AS b FROM conversations) x WHERE b IS NOT NULL",
    "token": "SELECT DISTINCT item, tok FROM (SELECT item_id AS item, unnest(regexp_split_to_array(lower(text), '[^a-z]+')) AS tok FROM benchmark) x WHERE tok <> ''",
}
COLUMNS = {"edge": ("u", "w"), "nothing": ("u", "w"), "reg": ("r", "name"), "nat": ("n", "r"), "cust": ("c", "n"), "supp": ("s", "n"), "ord": ("o", "c"), "li": ("o", "s"), "sp": ("s", "p"), "sp_sel": ("s", "p"), "lips": ("o", "p", "s"), "brand": ("p", "b"), "psize": ("p", "z"), "sp_ret": ("s", "p"), "sp_acc": ("s", "p"), "li_ret": ("o", "s"), "line1": ("o", "p", "s"), "line2": ("o", "p", "s"), "did_rare": ("u", "t"), "did": ("u", "t"), "did_sparse": ("u", "t"), "doc": ("d", "l", "s"), "lab": ("d", "q", "t"), "next": ("a", "b"), "token": ("item", "tok")}


def _with(q: ConjunctiveQuery, body: str, k: int = 3) -> str:
    parts = [f"{n} AS (SELECT DISTINCT * FROM ({RELATIONS[n].format(k=k)}) s)" for n in dict.fromkeys(a.relation for a in q.atoms)]
    return "WITH " + ",\n".join(parts) + "\n" + body


def naive_oracle(q: ConjunctiveQuery, k: int = 3) -> str:
    return _with(q, sqltext.naive(q, COLUMNS), k)


def search_oracle(graph: I.Graph, kept: Sequence[str], k: int = 3) -> str:
    """Colourings by search, from the graph alone: a state is the list of colours so far, and each next vertex takes every
    colour that differs from its coloured neighbours'. No join of atoms is written, so nothing is shared with the emitters."""
    place = {v: i for i, v in enumerate(dict.fromkeys(v for e in graph.edges for v in e), 1)}
    tests = []
    for v, i in place.items():
        near = sorted({place[a if b == v else b] for a, b in graph.edges if v in (a, b) and place[a if b == v else b] < i})
        tests.append(f"(i = {i - 1}" + "".join(f" AND cs[{j}] <> c" for j in near) + ")")
    chosen = ", ".join(f"cs[{place[v]}] AS {v}" for v in kept)
    final = f"SELECT DISTINCT {chosen} FROM st WHERE i = {len(place)}" if kept else f"SELECT count(*) > 0 AS nonempty FROM st WHERE i = {len(place)}"
    return f"""
WITH RECURSIVE colours AS (SELECT r_regionkey::BIGINT AS c FROM region WHERE r_regionkey < {k}),
st(i, cs) AS (
  SELECT 0, []::BIGINT[]
  UNION ALL SELECT i + 1, list_append(cs, c) FROM st, colours WHERE {" OR ".join(tests)})
{final}"""


def nested_oracle(q: ConjunctiveQuery) -> str:
    """By EXISTS from the target outwards, for chains whose plain join multiplies rows."""
    v = q.free[0]
    have, parts = {v}, []
    rest = list(enumerate(q.atoms))
    current, n = f"SELECT DISTINCT {COLUMNS[q.atoms[0].relation][q.atoms[0].terms.index(v)]} AS {v} FROM {q.atoms[0].relation}", 0
    parts.append(f"r0 AS ({current})")
    scope = [v]
    for i, a in rest:
        n += 1
        cols = dict(zip(a.terms, COLUMNS[a.relation], strict=True))
        later = {t for _, b in rest[i + 1 :] for t in b.variables} | {v}
        new = [x for x in dict.fromkeys([*scope, *a.variables]) if x in later]
        on = " AND ".join(f"r.{x} = a.{cols[x]}" for x in a.variables if x in have)
        chosen = ", ".join((f"r.{x}" if x in scope else f"a.{cols[x]}") + f" AS {x}" for x in new)
        parts.append(f"r{n} AS (SELECT DISTINCT {chosen} FROM r{n - 1} r JOIN {a.relation} a ON {on or 'TRUE'})")
        scope = new
        have = set(new)
    head = _with(q, "")[5:].rstrip()
    return f"WITH {head},\n" + ",\n".join(parts) + f"\nSELECT {v} FROM r{n}"


#: Queries whose joins run over classes of values that no atom tells apart; as they stand they don't end at 1 GB.
CLASSED: set[str] = {
    "rare_events_reorder",
    "rare_events_straightforward",
    "rare_events_treedec",
    "doc_meta_bucket",
    "doc_meta_early",
    "event_ladder2_early",
    "doc_meta_reorder",
    "event_ladder2_sparse_early",
    "event_ladder2_sparse_straightforward",
    "event_ladder2_treedec",
    "event_ladder4_early",
    "event_ladder4_treedec",
    "rare_events_early",
    "home_customers_reorder",
    "rare_events_bucket",
    "varied_atoms_bucket",
    "walk2_all_early",
    "walk3_all_early",
}


def _add(name: str, workload: Callable[[SparkSession, str], W.Workload], oracle: str | None, methods=ALL, **options) -> None:
    for m in methods:
        def query(spark: SparkSession, sf_dir: str, m: str = m) -> DataFrame:
            q, cat = workload(spark, sf_dir)
            if f"{name}_{m}" in CLASSED:
                return run_classed(q, cat, m, **options)
            return extend.run_semijoin(q, cat) if m == "semijoin" else run(q, cat, m, **options)

        key = f"{name}_{m}"
        QUERIES[key] = query
        if oracle is not None:
            ORACLES[key] = oracle


def _coloured(name: str, graph: I.Graph, methods=ALL, free=None, fraction: float = 0.0, k: int = 3) -> None:
    q = I.coloring_query(graph, free)
    if fraction:
        q = pick_free(q, fraction)
    _add(name, lambda spark, d: (q, W.colours(spark, d, k)), search_oracle(graph, q.free, k), methods)


#: Workloads of which every atom shows in the answer, by name: the query, its oracle and its number of colours. Leaving out
#: any atom changes the answer (see the tests), so a plan that loses one turns its keys red.
TELLING: dict[str, tuple[ConjunctiveQuery, str, int]] = {}


def _telling(name: str, graph: I.Graph, kept: Sequence[str], k: int = 3) -> None:
    q = I.coloring_query(graph, kept)
    TELLING[name] = (q, search_oracle(graph, kept, k), k)
    _add(name, lambda spark, d: (q, W.colours(spark, d, k)), TELLING[name][1])


for _k in (3, 5):
    QUERIES[f"color_relation_k{_k}"] = partial(lambda spark, d, k: C.color_relation(spark, C.table(spark, d, "region"), k).df, k=_k)
    ORACLES[f"color_relation_k{_k}"] = RELATIONS["edge"].format(k=_k)
for _f, _n in (("apath", 5), ("ladder", 5), ("augladder", 4), ("circladder", 4)):
    _coloured(f"{_f}{_n}", I.structured_graph(_f, _n))
_coloured("ladder6_free20", I.structured_graph("ladder", 6), fraction=0.2)
_coloured("circladder4_free20", I.structured_graph("circladder", 4), fraction=0.2)
for _d, _name in ((0.5, "05"), (1.0, "10"), (2.0, "20"), (3.0, "30")):
    _coloured(f"random10_d{_name}", I.random_graph(10, _d))
_coloured("random10_d30_free20", I.random_graph(10, 3.0), fraction=0.2)
_coloured("random10_d45", I.complete_graph(10), ("bucket",))
_telling("apath5_pendants_k2", I.structured_graph("apath", 5), ("d0", "d1", "d2", "d3", "d4"), 2)
_telling("apath5_lists", I.structured_graph("apath", 5), ("p0", "d0", "d1", "d2", "d3", "p4", "d4"))
_telling("ladder5_lists", I.structured_graph("ladder", 5), ("a0", "b0", "b2", "a4", "b4"))
for _f in ("augladder", "circladder"):
    _telling(f"{_f}4_pendants", I.structured_graph(_f, 4), tuple(f"{x}{i}" for i in range(4) for x in "cd"))
_telling("random10_d10_lists", I.random_graph(10, 1.0), ("v0", "v2", "v4", "v6", "v7", "v8", "v9"))
_telling("random10_d15_lists", I.random_graph(10, 1.5, 46), ("v0", "v2", "v3", "v4", "v5", "v6"))
_coloured("bool_ladder5", I.structured_graph("ladder", 5), free=())
_coloured("bool_k4", I.complete_graph(4), free=())
for _k in (2, 3, 4, 5):
    _coloured(f"kcolor_circladder5_k{_k}", I.structured_graph("circladder", 5, dangling=False), ("early", "bucket"), k=_k)


def _sat(k: int, n: int, m: int) -> None:
    clauses = I.random_clauses(k, n, m)
    q = I.sat_query(clauses)
    bits = ", ".join(f"(i >> {v}) & 1 AS x{v}" for v in range(n))
    tests = " AND ".join("(" + " OR ".join(f"{v} = {int(s)}" for v, s in c) + ")" for c in clauses)
    target = q.free[0]
    oracle = f"SELECT DISTINCT {target}::BIGINT AS {target} FROM (SELECT {bits} FROM range(0, {2**n}) t(i)) b WHERE {tests}"
    _add(f"sat{k}_n{n}", lambda spark, d: (q, C.truth_relations(spark, C.table(spark, d, "region"), k)), oracle)


_sat(3, 8, 20)
_sat(2, 8, 10)


def _count(family: str, n: int) -> None:
    q = I.coloring_query(I.structured_graph(family, n), ())
    QUERIES[f"{family}{n}_count"] = lambda spark, d: extend.count_solutions(q, W.colours(spark, d))
    graph = I.structured_graph(family, n)
    ORACLES[f"{family}{n}_count"] = f"SELECT count(*)::DECIMAL(38, 0) AS n_solutions FROM ({search_oracle(graph, graph.vertices)}) s"


for _f, _n in (("ladder", 5), ("apath", 5), ("augladder", 3), ("circladder", 3)):
    _count(_f, _n)


def _walk(hops: int, selective: bool = True) -> None:
    """Over returned bulk lines, by the baseline too where it ends; or over all lines, by the structural methods."""
    r = "sp_sel" if selective else "sp"
    atoms = []
    for i in range(hops):
        atoms += [f"{r}(s{i}, p{i})", f"{r}(s{i + 1}, p{i})"]
    q = parse_rule(f"ans(s0) <- {', '.join(atoms)}")
    methods = ("straightforward", "early", "bucket") if selective and hops < 4 else ("early", "bucket")
    _add(f"walk{hops}" + "_all" * (not selective), lambda spark, d: W.supplier_walk(spark, d, hops, selective), nested_oracle(q), methods)


for _h in (2, 3, 4):
    _walk(_h)
for _h in (2, 3):
    _walk(_h, False)


def _rule(name: str, text: str, make: Callable[[SparkSession, str], W.Workload], methods) -> None:
    _add(name, make, naive_oracle(parse_rule(text)), methods)


def _told(name: str, text: str, oracle: str, make: Callable[[SparkSession, str], W.Workload], methods=("straightforward", "early", "reorder", "bucket", "treedec")) -> None:
    TELLING[name] = (parse_rule(text), oracle, 3)
    _add(name, make, oracle, methods)


_told("returned_walk2", W.RETURNED_WALK[2], """
WITH step AS (SELECT DISTINCT r.l_suppkey AS a, x.l_suppkey AS b FROM lineitem r JOIN lineitem x ON x.l_partkey = r.l_partkey
              WHERE r.l_returnflag = 'R' AND r.l_quantity >= 49 AND x.l_returnflag = 'A' AND x.l_quantity >= 49)
SELECT DISTINCT p.a AS s0, q.b AS s2 FROM step p JOIN step q ON p.b = q.a""", partial(W.returned_walk, hops=2))
_told("returned_walk3", W.RETURNED_WALK[3], """
WITH step AS (SELECT DISTINCT r.l_suppkey AS a, x.l_suppkey AS b FROM lineitem r JOIN lineitem x ON x.l_partkey = r.l_partkey
              WHERE r.l_returnflag = 'R' AND r.l_quantity >= 49 AND x.l_returnflag = 'A' AND x.l_quantity >= 49)
SELECT DISTINCT p.a AS s0, r.b AS s3 FROM step p JOIN step q ON p.b = q.a JOIN step r ON q.b = r.a""", partial(W.returned_walk, hops=3))
_told("home_customers", W.HOME_CUSTOMERS, """
SELECT c_custkey AS c, n_regionkey::BIGINT AS r FROM customer JOIN nation ON n_nationkey = c_nationkey WHERE EXISTS (
  SELECT 1 FROM orders JOIN lineitem ON l_orderkey = o_orderkey WHERE o_custkey = c_custkey AND l_suppkey IN (SELECT s_suppkey FROM supplier WHERE s_nationkey = c_nationkey))""",
      lambda spark, d: (parse_rule(W.HOME_CUSTOMERS), C.star_relations(spark, d)))
_told("paired_lines", W.PAIRED_LINES, """
SELECT DISTINCT a.l_orderkey AS o, x.p_brand AS b FROM lineitem a JOIN lineitem z ON z.l_orderkey = a.l_orderkey AND z.l_suppkey = a.l_suppkey
JOIN part x ON x.p_partkey = a.l_partkey WHERE a.l_linenumber = 1 AND z.l_linenumber = 2 AND x.p_brand = (SELECT p_brand FROM part y WHERE y.p_partkey = z.l_partkey)""",
      lambda spark, d: (parse_rule(W.PAIRED_LINES), C.star_relations(spark, d)))
_told("returning_customers", W.RETURNING_CUSTOMERS, """
SELECT r_name AS name, c_custkey AS c FROM customer, nation, region WHERE c_nationkey = n_nationkey AND n_regionkey = r_regionkey
  AND c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem WHERE l_returnflag = 'R' AND l_quantity >= 49))""",
      lambda spark, d: (parse_rule(W.RETURNING_CUSTOMERS), C.star_relations(spark, d)), ("straightforward", "early", "reorder", "bucket", "treedec", "semijoin"))
_told("rare_events", W.RARE_EVENTS, """
WITH rare AS (SELECT DISTINCT user_id AS u, event_type AS t FROM events WHERE value > 190), often AS (SELECT DISTINCT user_id AS u, event_type AS t FROM events WHERE value > 100)
SELECT DISTINCT a.u AS u0, b.u AS u1 FROM rare a, rare b WHERE (a.u, b.t) IN (SELECT u, t FROM often) AND (b.u, a.t) IN (SELECT u, t FROM often)""",
      lambda spark, d: (parse_rule(W.RARE_EVENTS), C.other_relations(spark, d)))
_told("role_ends", W.ROLE_ENDS, """
WITH t AS (SELECT DISTINCT role AS a, lead(role) OVER (PARTITION BY conv_id ORDER BY turn) AS b FROM conversations), n AS (SELECT a, b FROM t WHERE b IS NOT NULL)
SELECT DISTINCT x.a AS x0, (z.b) AS x3 FROM n x, n z WHERE EXISTS (SELECT 1 FROM n y WHERE y.a = x.b AND y.b = z.a)""",
      lambda spark, d: (parse_rule(W.ROLE_ENDS), C.other_relations(spark, d)))
_told("two_sided_nations", W.TWO_SIDED, """
WITH sold AS (SELECT s_nationkey::BIGINT AS n, p_brand AS b, p_size::BIGINT AS z, l_returnflag AS f FROM lineitem JOIN supplier ON s_suppkey = l_suppkey JOIN part ON p_partkey = l_partkey WHERE l_quantity >= 49)
SELECT DISTINCT n, b, z FROM sold WHERE f = 'R' AND (n, z) IN (SELECT n, z FROM sold WHERE f = 'A')""",
      lambda spark, d: (parse_rule(W.TWO_SIDED), C.star_relations(spark, d)))
_rule("same_nation_cycle", "ans(r) <- cust(c, n), ord(o, c), li(o, s), supp(s, n), nat(n, r)", W.same_nation_cycle, ALL)
ORACLES["snowflake"] = "SELECT DISTINCT r_name AS name FROM region JOIN nation ON n_regionkey = r_regionkey JOIN customer ON c_nationkey = n_nationkey JOIN orders ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey"
_add("snowflake", W.snowflake, ORACLES.pop("snowflake"), ("straightforward", "early", "bucket", "semijoin"))
_rule("copurchase_brand", "ans(b) <- lips(o, p, s), lips(o, p2, s), brand(p, b), brand(p2, b)", W.copurchase, ("straightforward", "early", "bucket"))
_add("varied_atoms", W.varied, naive_oracle(parse_rule("ans(n, b) <- supp(s, n), sp_sel(s, p), brand(p, b), psize(p, z), supp(s2, n), sp_sel(s2, p2), psize(p2, z)")), ("straightforward", "early", "bucket", "treedec"))
_add("event_ladder2", lambda spark, d: W.event_ladder(spark, d, 2), "SELECT DISTINCT event_type AS t0 FROM events", ("early", "bucket", "treedec"))
_add("event_ladder4", lambda spark, d: W.event_ladder(spark, d, 4), nested_oracle(parse_rule("ans(t0) <- did(u0, t0), did(u1, t1), did(u0, t1), did(u1, t0), did(u2, t2), did(u1, t2), did(u2, t1), did(u3, t3), did(u2, t3), did(u3, t2)")), ("early", "bucket", "treedec"))
_add("event_ladder2_sparse", lambda spark, d: W.event_ladder(spark, d, 2, True), naive_oracle(parse_rule("ans(t0) <- did_sparse(u0, t0), did_sparse(u1, t1), did_sparse(u0, t1), did_sparse(u1, t0)")), ("straightforward", "early", "bucket"))
_add("doc_meta", W.doc_metadata, _with(parse_rule("ans(l) <- doc(d, l, s), lab(d, q, t)"), "SELECT DISTINCT l, q FROM (SELECT l, q, t FROM doc JOIN lab ON doc.d = lab.d) s"), ("early", "reorder", "bucket", "treedec"))
for _n in (3, 8):
    _add(f"role_path{_n}", partial(lambda spark, d, n: W.role_path(spark, d, n), n=_n), naive_oracle(parse_rule("ans(x0) <- " + ", ".join(f"next(x{i}, x{i + 1})" for i in range(_n)))))
_add("shared_tokens", W.shared_tokens, naive_oracle(parse_rule("ans(i) <- token(i, a), token(j, a), token(j, 'the')")), ("straightforward", "early", "bucket"))
for _name, _text in W.DEGENERATE.items():
    _add(_name, partial(lambda spark, d, name: W.degenerate(spark, d, name), name=_name), naive_oracle(parse_rule(_text)), ("bucket", "treedec"))
GOLDEN = parse_rule("ans(A) <- edge(A, B), edge(B, C), edge(C, D), edge(D, A), edge(C, E)")
_add("golden", W.golden, naive_oracle(GOLDEN))
_add("golden_exact_order", W.golden, naive_oracle(GOLDEN), ("bucket",), order="exact")
_add("golden_minfill_order", W.golden, naive_oracle(GOLDEN), ("bucket",), order="minfill")
_add("golden_mindeg_order", W.golden, naive_oracle(GOLDEN), ("bucket",), order="mindeg")
_add("golden_random_order", W.golden, naive_oracle(GOLDEN), ("bucket",), order="random")
_add("golden_staged", W.golden, naive_oracle(GOLDEN), ("early", "bucket"), staged=True)
_add("golden_fused", W.golden, naive_oracle(GOLDEN), ("early", "bucket"), mode="fused")
_add("golden_shuffled", W.golden, naive_oracle(GOLDEN), ("bucket",), hint="merge")
_add("golden_leaf", W.golden, naive_oracle(GOLDEN), ("early", "bucket"), leaf_project=True)
_add("golden_cluster", W.golden, naive_oracle(GOLDEN), ("clustered",), bound=3)


def golden_sql(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The bucket plan through its SQL text."""
    q, cat = W.golden(spark, sf_dir)
    return run_sql(sqltext.of_plan(M.plan_bucket(q), q, {n: r.columns for n, r in cat.items()}), q, cat)


QUERIES["golden_sql_text"], ORACLES["golden_sql_text"] = golden_sql, naive_oracle(GOLDEN)

_TRADE = """
WITH RECURSIVE pairs AS (
  SELECT least(c_nationkey, s_nationkey) AS a, greatest(c_nationkey, s_nationkey) AS b, count(*) AS n
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON c_custkey = o_custkey JOIN supplier ON s_suppkey = l_suppkey
  WHERE c_nationkey <> s_nationkey GROUP BY ALL),
e AS (SELECT a, b FROM pairs ORDER BY n DESC, a, b LIMIT 12),
"""
_SIMILAR = """
WITH RECURSIVE x AS (SELECT label, unnest(embedding)::DOUBLE AS v, generate_subscripts(embedding, 1) AS i FROM embeddings),
m AS (SELECT label, i, avg(v) AS v FROM x GROUP BY ALL),
l AS (SELECT label, list(v ORDER BY i) AS e FROM m GROUP BY label),
e AS (SELECT p.label AS a, q.label AS b FROM l p JOIN l q ON p.label < q.label ORDER BY list_cosine_similarity(p.e, q.e) DESC, a, b LIMIT 12),
"""
#: Colours one vertex after another; a state is the list of colours so far.
_COLOURED = """
vs AS (SELECT v, row_number() OVER (ORDER BY v) AS i FROM (SELECT a AS v FROM e UNION SELECT b FROM e) s),
ne AS (SELECT y.i AS i, x.i AS j FROM e JOIN vs x ON x.v = e.a JOIN vs y ON y.v = e.b UNION ALL SELECT x.i, y.i FROM e JOIN vs x ON x.v = e.a JOIN vs y ON y.v = e.b),
st(i, cs) AS (
  SELECT 0::BIGINT, []::BIGINT[]
  UNION ALL
  SELECT st.i + 1, list_append(cs, c) FROM st, (VALUES (0::BIGINT), (1::BIGINT), (2::BIGINT)) k(c)
  WHERE st.i < (SELECT count(*) FROM vs) AND NOT EXISTS (SELECT 1 FROM ne WHERE ne.i = st.i + 1 AND ne.j <= st.i AND cs[ne.j] = c))
SELECT DISTINCT cs[1] AS color FROM st WHERE i = (SELECT count(*) FROM vs)
"""


def _data_graph(make: Callable[[SparkSession, str], W.Workload], method: str) -> Query:
    """The kept variable is named by the data, so the answer's column gets a fixed name."""
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        q, cat = make(spark, sf_dir)
        return run(q, cat, method).toDF("color")
    return query


for _m in ("early", "bucket"):
    QUERIES[f"nation_trade_color_{_m}"] = _data_graph(lambda spark, d: W.trade_coloring(spark, d, 12), _m)
    ORACLES[f"nation_trade_color_{_m}"] = _TRADE + _COLOURED
QUERIES["knn_color_bucket"] = _data_graph(W.similarity_coloring, "bucket")
ORACLES["knn_color_bucket"] = _SIMILAR + _COLOURED


def minibucket_superset_ratio(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Answers of mini-buckets beside exact ones: at bound 2 each edge is projected alone, so that of the constraints those
    between kept vertices stay; at a bound of all variables no bucket is split."""
    q, cat = W.coloring(spark, sf_dir, I.structured_graph("ladder", 5), TELLING["ladder5_lists"][0].free)
    exact = run(q, cat, "bucket").agg(F.count(F.lit(1)).alias("n_exact"))
    out = None
    for bound in (2, 10):
        row = run(q, cat, "minibucket", bound=bound).agg(F.count(F.lit(1)).alias("n_upper")).join(exact, F.lit(True)).select(F.lit(bound).cast("long").alias("bound"), "n_upper", "n_exact")
        out = row if out is None else out.union(row)
    return out


QUERIES["minibucket_superset_ratio"] = minibucket_superset_ratio
ORACLES["minibucket_superset_ratio"] = f"""
WITH x AS (SELECT count(*) AS n FROM ({TELLING["ladder5_lists"][1]}) s),
d AS (SELECT r_regionkey AS c FROM region WHERE r_regionkey < 3),
u AS (SELECT count(*) AS n FROM d a0, d b0, d b2, d a4, d b4 WHERE a0.c <> b0.c AND a4.c <> b4.c)
SELECT 2::BIGINT AS bound, u.n AS n_upper, x.n AS n_exact FROM u, x UNION ALL SELECT 10, n, n FROM x"""
_FAMILIES = (("apath", 3, 2), ("ladder", 4, 3), ("augladder", 4, 3), ("circladder", 5, 4))


def plan_widths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Width of each structural method on the structured families, order 4."""
    rows = []
    for family, _, _ in _FAMILIES:
        q = I.coloring_query(I.structured_graph(family, 4))
        rows.append((family, M.plan_width(M.plan_early(q)), M.plan_width(M.plan_bucket(q, "exact" if len(q.variables) <= 16 else "minfill")), S.treewidth_exact(S.join_graph(q))))
    return spark.createDataFrame(rows, "family string, early_width long, best_bucket_width long, treewidth long")


QUERIES["plan_widths"] = plan_widths
ORACLES["plan_widths"] = "SELECT * FROM (VALUES ('apath', 3::BIGINT, 2::BIGINT, 1::BIGINT), ('ladder', 4, 3, 2), ('augladder', 4, 3, 2), ('circladder', 5, 4, 3)) t(family, early_width, best_bucket_width, treewidth)"


def greedy_widths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Greedy reordering takes all pendant edges of an augmented ladder first: width 2n + 1."""
    rows = [(n, M.plan_width(M.plan_reorder(I.coloring_query(I.structured_graph("augladder", n)), seed=s))) for n in (3, 4, 5, 6, 8) for s in (1, 2)]
    return spark.createDataFrame(rows, "n long, width long").distinct()


QUERIES["greedy_widths"] = greedy_widths
ORACLES["greedy_widths"] = "SELECT n::BIGINT AS n, (2 * n + 1)::BIGINT AS width FROM (VALUES (3), (4), (5), (6), (8)) t(n)"


def occurrence_intervals(spark: SparkSession, sf_dir: str) -> DataFrame:
    live = occurrences(GOLDEN)
    return spark.createDataFrame([(v, live.first[v], live.last[v]) for v in live.first], "variable string, first_atom long, last_atom long")


QUERIES["occurrence_intervals"] = occurrence_intervals
ORACLES["occurrence_intervals"] = """
WITH t(atom, v) AS (VALUES (1, 'A'), (1, 'B'), (2, 'B'), (2, 'C'), (3, 'C'), (3, 'D'), (4, 'D'), (4, 'A'), (5, 'C'), (5, 'E'))
SELECT v AS variable, min(atom)::BIGINT AS first_atom, (CASE WHEN v = 'A' THEN 6 ELSE max(atom) END)::BIGINT AS last_atom FROM t GROUP BY v"""


def greedy_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.createDataFrame([(i, a + 1) for i, a in enumerate(M.greedy_atom_order(GOLDEN), 1)], "place long, atom long")


def mcs_order_steps(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.createDataFrame(list(enumerate(S.mcs_order(S.join_graph(GOLDEN), GOLDEN.free), 1)), "place long, variable string")


def bucket_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scope, arity and rows of each bucket."""
    q, cat = W.golden(spark, sf_dir)
    steps = trace(q, cat, M.plan_bucket(q))
    return spark.createDataFrame([(i, s.label, s.scope, s.arity, s.rows) for i, s in enumerate(steps, 1)], "step long, label string, scope long, arity long, n_rows long")


QUERIES |= {"greedy_order": greedy_order, "mcs_order_steps": mcs_order_steps, "bucket_trace": bucket_trace}
ORACLES["greedy_order"] = "SELECT * FROM (VALUES (1::BIGINT, 5::BIGINT), (2, 1), (3, 2), (4, 3), (5, 4)) t(place, atom)"
ORACLES["mcs_order_steps"] = "SELECT * FROM (VALUES (1::BIGINT, 'A'), (2, 'B'), (3, 'C'), (4, 'D'), (5, 'E')) t(place, variable)"
ORACLES["bucket_trace"] = """
WITH edge AS (SELECT a.r_regionkey AS u, b.r_regionkey AS w FROM region a, region b WHERE a.r_regionkey < 3 AND b.r_regionkey < 3 AND a.r_regionkey <> b.r_regionkey),
e AS (SELECT DISTINCT u AS c FROM edge), d AS (SELECT DISTINCT x.u AS c, y.w AS a FROM edge x JOIN edge y ON x.w = y.u),
c AS (SELECT DISTINCT d.a, bc.u AS b FROM edge bc JOIN d ON d.c = bc.w JOIN e ON e.c = bc.w),
b AS (SELECT DISTINCT c.a FROM c JOIN edge ab ON ab.u = c.a AND ab.w = c.b)
SELECT * FROM (VALUES (1::BIGINT, 'bucket E', 2::BIGINT, 1::BIGINT, (SELECT count(*) FROM e)), (2, 'bucket D', 3, 2, (SELECT count(*) FROM d)),
  (3, 'bucket C', 3, 2, (SELECT count(*) FROM c)), (4, 'bucket B', 2, 1, (SELECT count(*) FROM b)), (5, 'answer', 1, 1, (SELECT count(*) FROM b))) t(step, label, scope, arity, n_rows)"""


def size_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows after each bucket against the product of its variables' domain sizes."""
    q, cat = W.golden(spark, sf_dir)
    plan = M.plan_bucket(q)
    ndv = extend.domain_sizes(q, cat)
    kept = [out for _, _, out in M.scopes(plan)]
    rows = [(i, s.rows, extend.size_bound(k, ndv)) for i, (s, k) in enumerate(zip(trace(q, cat, plan), kept, strict=True), 1)]
    return spark.createDataFrame(rows, "step long, n_rows long, bound long").select("step", (F.col("n_rows") <= F.col("bound")).alias("within"), "bound")


QUERIES["size_bounds"] = size_bounds
ORACLES["size_bounds"] = "SELECT * FROM (VALUES (1::BIGINT, TRUE, 3::BIGINT), (2, TRUE, 9), (3, TRUE, 9), (4, TRUE, 3), (5, TRUE, 3)) t(step, within, bound)"


def _measured(spark: SparkSession) -> DataFrame:
    """Deterministic measures in the shape of bench rows: the width stands in for the time."""
    rows = []
    for n in (3, 4, 5):
        for m in ("early", "reorder", "bucket"):
            rows.append((m, n, float(M.plan_width(M.make_plan(I.coloring_query(I.structured_graph("augladder", n)), m, order="minfill" if m == "bucket" else None)))))
    return spark.createDataFrame(rows, "method string, n long, execute_s double")


QUERIES["bench_rollup"] = lambda spark, d: rollup_report(_measured(spark))
QUERIES["bench_pivot"] = lambda spark, d: pivot_report(_measured(spark), ["early", "reorder", "bucket"])
_POINTS = "(SELECT * FROM (VALUES ('early', 4.0), ('reorder', NULL), ('bucket', 3.0)) m(method, w), (VALUES (3::BIGINT), (4::BIGINT), (5::BIGINT)) n(n))"
ORACLES["bench_rollup"] = f"SELECT method, n, median(coalesce(w::DOUBLE, 2 * n + 1)) AS median_s, count(*) AS runs FROM {_POINTS} GROUP BY ROLLUP (method, n)"
ORACLES["bench_pivot"] = "SELECT n::BIGINT AS n, 4.0::DOUBLE AS early, (2 * n + 1)::DOUBLE AS reorder, 3.0::DOUBLE AS bucket FROM (VALUES (3), (4), (5)) t(n)"


def contained(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Paths of two edges against triangles: containment in both directions, by canonical databases."""
    two, three = parse_rule("ans(x) <- e(x, y), e(y, z)"), parse_rule("ans(x) <- e(x, y), e(y, z), e(z, x)")
    fat = parse_rule("ans(x) <- e(x, y), e(x, z), e(y, w), e(z, v)")
    rows = [("triangle in path", extend.contained_in(spark, three, two)), ("path in triangle", extend.contained_in(spark, two, three)), ("fat query minimises to two atoms", len(extend.minimised(spark, fat).atoms) == 2)]
    return spark.createDataFrame(rows, "claim string, holds boolean")


QUERIES["containment"] = contained
ORACLES["containment"] = "SELECT * FROM (VALUES ('triangle in path', TRUE), ('path in triangle', FALSE), ('fat query minimises to two atoms', TRUE)) t(claim, holds)"


def compile_growth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Atoms and compiled plans of 3-SAT over five variables at integral densities; the seconds are left to the bench."""
    cat = C.truth_relations(spark, C.table(spark, sf_dir, "region"), 3)
    made = [(float(d), I.sat_query(I.random_clauses(3, 5, 5 * d))) for d in range(1, 9)]
    return compile_study(spark, cat, made).select(F.col("density").cast("long").alias("density"), "method", "atoms", (F.col("compile_s") > 0).alias("compiled"))


QUERIES["compile_growth"] = compile_growth
ORACLES["compile_growth"] = "SELECT d::BIGINT AS density, m AS method, (5 * d)::BIGINT AS atoms, TRUE AS compiled FROM range(1, 9) t(d), (VALUES ('naive'), ('straightforward')) u(m)"


def frame_front(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An ordinary DataFrame, read back as a query and run by bucket elimination."""
    t = C.load_catalog(spark, sf_dir, ["nation", "supplier", "customer", "orders"])
    df = (t["customer"].join(t["orders"], F.col("c_custkey") == F.col("o_custkey")).join(t["supplier"], F.col("s_nationkey") == F.col("c_nationkey"))
          .join(t["nation"], F.col("n_nationkey") == F.col("s_nationkey")).where(F.col("o_orderstatus") == "F").select("n_name", "c_mktsegment").distinct())
    q, cat = from_dataframe(df)
    return run(q, cat, "bucket", leaf_project=True)


QUERIES["frame_front_bucket"] = frame_front
ORACLES["frame_front_bucket"] = "SELECT DISTINCT n_name, c_mktsegment FROM customer JOIN orders ON c_custkey = o_custkey JOIN supplier ON s_nationkey = c_nationkey JOIN nation ON n_nationkey = s_nationkey WHERE o_orderstatus = 'F'"


def method_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cube_report(_measured(spark))


def method_speedups(spark: SparkSession, sf_dir: str) -> DataFrame:
    return speedups(_measured(spark)).select("method", "n", "place", F.round("to_next", 6).alias("to_next"), F.round("growth", 6).alias("growth"), "running_max")


QUERIES |= {"method_cube": method_cube, "method_speedups": method_speedups}
ORACLES["method_cube"] = f"SELECT method, n, median(coalesce(w::DOUBLE, 2 * n + 1)) AS median_s, count(*) AS runs FROM {_POINTS} GROUP BY CUBE (method, n)"
ORACLES["method_speedups"] = f"""
WITH p AS (SELECT method, n, coalesce(w::DOUBLE, 2 * n + 1) AS s FROM {_POINTS})
SELECT method, n, rank() OVER (PARTITION BY n ORDER BY s, method)::INTEGER AS place, round(lead(s) OVER (PARTITION BY n ORDER BY s, method) / s, 6) AS to_next,
       round(s / lag(s) OVER (PARTITION BY method ORDER BY n), 6) AS growth, max(s) OVER (PARTITION BY method ORDER BY n ROWS UNBOUNDED PRECEDING) AS running_max
FROM p"""


def graph_widths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ladders and paths of orders 3 to 6 planned in parallel from one table of edges."""
    rows = [(100 * k + n, i, a, b) for k, f in enumerate(("apath", "ladder")) for n in (3, 4, 5, 6) for i, (a, b) in enumerate(I.structured_graph(f, n).edges)]
    return widths_by_graph(spark.createDataFrame(rows, "graph_id long, place long, a string, b string"), "early")


QUERIES["graph_widths"] = graph_widths
ORACLES["graph_widths"] = """
SELECT (100 * k + n)::BIGINT AS graph_id, (2 * n)::BIGINT AS vertices, (CASE k WHEN 0 THEN 2 * n - 1 ELSE 3 * n - 2 END)::BIGINT AS edges, (3 + k)::BIGINT AS width
FROM (VALUES (0), (1)) a(k), (VALUES (3), (4), (5), (6)) b(n)"""
_add("golden", W.golden, naive_oracle(GOLDEN), ("random",))


def _searched(search: Callable) -> Query:
    """Cost-based search over left-deep orders with table statistics, then the straightforward plan along it."""
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        q, cat = W.same_nation_cycle(spark, sf_dir)
        sizes = {n: cat[n].df.count() for n in dict.fromkeys(a.relation for a in q.atoms)}
        return run(q.with_atoms(search(q, sizes, extend.domain_sizes(q, cat, exact=False))), cat, "straightforward")
    return query


def method_standings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return standings(_measured(spark)).select("method", "n", "dense_place", "third", "second_best", F.round("moving", 6).alias("moving"), "at_second")


QUERIES["method_standings"] = method_standings
ORACLES["method_standings"] = f"""
WITH p AS (SELECT method, n, coalesce(w::DOUBLE, 2 * n + 1) AS s FROM {_POINTS})
SELECT method, n, dense_rank() OVER (PARTITION BY n ORDER BY s)::INTEGER AS dense_place, ntile(3) OVER (PARTITION BY n ORDER BY s, method)::INTEGER AS third,
       nth_value(s, 2) OVER (PARTITION BY n ORDER BY s, method ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second_best,
       round(avg(s) OVER (PARTITION BY method ORDER BY n RANGE BETWEEN 1 PRECEDING AND 1 FOLLOWING), 6) AS moving,
       nth_value(s, 2) OVER (PARTITION BY method ORDER BY n ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS at_second FROM p"""
for _s in (extend.order_genetic, extend.order_annealing, extend.order_exhaustive):
    QUERIES[f"same_nation_cycle_{_s.__name__}"] = _searched(_s)
    ORACLES[f"same_nation_cycle_{_s.__name__}"] = ORACLES["same_nation_cycle_bucket"]
