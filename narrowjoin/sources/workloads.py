"""The experiment workloads over the given tables: each gives (query, catalog), to be run by any method."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from narrowjoin.model import Catalog, ConjunctiveQuery, Graph, pick_free
from narrowjoin.sources import catalog as C
from narrowjoin.sources import instances as I
from narrowjoin.sources.frontend import parse_rule

Workload = tuple[ConjunctiveQuery, Catalog]


def colours(spark: SparkSession, sf_dir: str, k: int = 3) -> Catalog:
    return {"edge": C.color_relation(spark, C.table(spark, sf_dir, "region"), k)}


def coloring(spark: SparkSession, sf_dir: str, graph: Graph, free: Sequence[str] | None = None, fraction: float = 0.0, seed: int = 42, k: int = 3) -> Workload:
    """A graph as a query; ``free`` names the targets, ``fraction`` draws them, else the first vertex stays."""
    q = I.coloring_query(graph, free)
    return (pick_free(q, fraction, seed) if fraction else q), colours(spark, sf_dir, k)


def random_coloring(spark: SparkSession, sf_dir: str, n: int, density: float, fraction: float = 0.0, seed: int = 42) -> Workload:
    return coloring(spark, sf_dir, I.random_graph(n, density, seed), None, fraction, seed)


def structured_coloring(spark: SparkSession, sf_dir: str, family: str, n: int, fraction: float = 0.0, seed: int = 42, k: int = 3, dangling: bool = True) -> Workload:
    return coloring(spark, sf_dir, I.structured_graph(family, n, dangling), None, fraction, seed, k)


def sat_instance(spark: SparkSession, sf_dir: str, k: int, n: int, m: int, seed: int = 42) -> Workload:
    return I.sat_query(I.random_clauses(k, n, m, seed)), C.truth_relations(spark, C.table(spark, sf_dir, "region"), k)


def trade_graph(spark: SparkSession, sf_dir: str, top: int = 30) -> Graph:
    """Nations of customers and suppliers, joined by the pairs with most order lines; ties by key. 25 vertices at most."""
    t = C.load_catalog(spark, sf_dir, ["customer", "supplier", "orders", "lineitem"])
    lines = t["lineitem"].select("l_orderkey", "l_suppkey").join(t["orders"].select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    both = lines.join(t["customer"].select("c_custkey", F.col("c_nationkey").alias("a")), F.col("o_custkey") == F.col("c_custkey")).join(t["supplier"].select("s_suppkey", F.col("s_nationkey").alias("b")), F.col("l_suppkey") == F.col("s_suppkey"))
    pairs = both.where("a <> b").groupBy(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).count()
    return C.graph_from(pairs.orderBy(F.desc("count"), "a", "b").limit(top), "a", "b")


def trade_coloring(spark: SparkSession, sf_dir: str, top: int = 30, k: int = 3) -> Workload:
    return coloring(spark, sf_dir, trade_graph(spark, sf_dir, top), k=k)


def similarity_pairs(vectors: DataFrame, top: int) -> DataFrame:
    """The most similar pairs of labels, by the cosine of their mean vectors over the whole table.

    Vectors fold to one mean for each label by map-side aggregation; only labels, few by nature, are paired.
    """
    flat = vectors.where("label is not null").select("label", F.posexplode("embedding").alias("i", "x"))
    means = flat.groupBy("label", "i").agg(F.avg(F.col("x").cast("double")).alias("x"))
    v = means.groupBy("label").agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "x"))), lambda p: p["x"]).alias("e"))
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p * q), F.lit(0.0), lambda s, p: s + p)
    a, b = v.select(F.col("label").alias("a"), F.col("e").alias("x")), v.select(F.col("label").alias("b"), F.col("e").alias("y"))
    cosine = dot(F.col("x"), F.col("y")) / F.sqrt(dot(F.col("x"), F.col("x")) * dot(F.col("y"), F.col("y")))
    return a.join(b, F.col("a") < F.col("b")).select("a", "b", cosine.alias("c")).orderBy(F.desc("c"), "a", "b").limit(top)


def similarity_coloring(spark: SparkSession, sf_dir: str, top: int = 12) -> Workload:
    """Labels as vertices, their ``top`` most similar pairs as edges."""
    return coloring(spark, sf_dir, C.graph_from(similarity_pairs(C.table(spark, sf_dir, "embeddings"), top), "a", "b"))


def supplier_walk(spark: SparkSession, sf_dir: str, hops: int, selective: bool = True) -> Workload:
    """From a supplier over parts to suppliers and on: a chain as a mediator makes it; the start stays."""
    r = "sp_sel" if selective else "sp"
    atoms = []
    for i in range(hops):
        atoms += [f"{r}(s{i}, p{i})", f"{r}(s{i + 1}, p{i})"]
    return parse_rule(f"ans(s0) <- {', '.join(atoms)}"), C.star_relations(spark, sf_dir)


def same_nation_cycle(spark: SparkSession, sf_dir: str) -> Workload:
    """Customers served by a supplier of their own nation; the nation's region stays."""
    return parse_rule("ans(r) <- cust(c, n), ord(o, c), li(o, s), supp(s, n), nat(n, r)"), C.star_relations(spark, sf_dir)


def snowflake(spark: SparkSession, sf_dir: str) -> Workload:
    return parse_rule("ans(name) <- reg(r, name), nat(n, r), cust(c, n), ord(o, c), li(o, _)"), C.star_relations(spark, sf_dir)


def copurchase(spark: SparkSession, sf_dir: str) -> Workload:
    """Two parts of one order and supplier that share their brand."""
    return parse_rule("ans(b) <- lips(o, p, s), lips(o, p2, s), brand(p, b), brand(p2, b)"), C.star_relations(spark, sf_dir)


def varied(spark: SparkSession, sf_dir: str) -> Workload:
    """Atoms of different size and domain over one part: brand, type and size of what two suppliers of a nation sell."""
    return parse_rule("ans(n, b) <- supp(s, n), sp_sel(s, p), brand(p, b), psize(p, z), supp(s2, n), sp_sel(s2, p2), psize(p2, z)"), C.star_relations(spark, sf_dir)


def event_ladder(spark: SparkSession, sf_dir: str, rungs: int, sparse: bool = False) -> Workload:
    """A ladder over users and event types: rung i ties user u_i to type t_i, rails tie neighbours."""
    r = "did_sparse" if sparse else "did"
    atoms = [f"{r}(u0, t0)"]
    for i in range(1, rungs):
        atoms += [f"{r}(u{i}, t{i})", f"{r}(u{i - 1}, t{i})", f"{r}(u{i}, t{i - 1})"]
    return parse_rule(f"ans(t0) <- {', '.join(atoms)}"), C.other_relations(spark, sf_dir)


def doc_metadata(spark: SparkSession, sf_dir: str) -> Workload:
    """Language and quality of labelled documents that share language, quality and toxicity with a document, itself included."""
    return parse_rule("ans(l, q) <- doc(d, l, s), doc(d2, l, s2), lab(d, q, t), lab(d2, q, t)"), C.other_relations(spark, sf_dir)


#: Queries in which every atom matters: their targets can't be met by matching a row with itself.
RETURNED_WALK = {h: f"ans(s0, s{h}) <- " + ", ".join(f"sp_ret(s{i}, p{i}), sp_acc(s{i + 1}, p{i})" for i in range(h)) for h in (2, 3)}
HOME_CUSTOMERS = "ans(c, r) <- cust(c, n), ord(o, c), li(o, s), supp(s, n), nat(n, r)"
PAIRED_LINES = "ans(o, b) <- line1(o, p, s), line2(o, p2, s), brand(p, b), brand(p2, b)"
RETURNING_CUSTOMERS = "ans(name, c) <- reg(r, name), nat(n, r), cust(c, n), ord(o, c), li_ret(o, _)"
RARE_EVENTS = "ans(u0, u1) <- did_rare(u0, t0), did_rare(u1, t1), did_sparse(u0, t1), did_sparse(u1, t0)"
ROLE_ENDS = "ans(x0, x3) <- next(x0, x1), next(x1, x2), next(x2, x3)"
TWO_SIDED = "ans(n, b, z) <- supp(s, n), sp_ret(s, p), brand(p, b), psize(p, z), supp(s2, n), sp_acc(s2, p2), psize(p2, z)"


def returned_walk(spark: SparkSession, sf_dir: str, hops: int) -> Workload:
    """From a supplier of returned bulk lines over the part to suppliers of accepted ones, and on; both ends stay."""
    return parse_rule(RETURNED_WALK[hops]), C.star_relations(spark, sf_dir)


def role_path(spark: SparkSession, sf_dir: str, length: int) -> Workload:
    return parse_rule("ans(x0) <- " + ", ".join(f"next(x{i}, x{i + 1})" for i in range(length))), C.other_relations(spark, sf_dir)


def shared_tokens(spark: SparkSession, sf_dir: str) -> Workload:
    """Benchmark items that share a word with the item of another word of theirs: a two-step walk over words."""
    return parse_rule("ans(i) <- token(i, a), token(j, a), token(j, 'the')"), C.other_relations(spark, sf_dir)


def scale_sweep(spark: SparkSession, sf_dirs: Sequence[str], make: Callable[..., Workload], *args) -> list[tuple[str, Workload]]:  # noqa: ANN002
    """One workload over several sizes of its tables; the query, and so the plan, is the same for all."""
    return [(d, make(spark, d, *args)) for d in sf_dirs]


DEGENERATE = {
    "two_components": "ans(A) <- edge(A, B), edge(C, D)",
    "two_targets_apart": "ans(A, C) <- edge(A, B), edge(C, D)",
    "self_loop": "ans(A) <- edge(A, A)",
    "empty_atom": "ans(A) <- edge(A, B), nothing(B, C)",
    "single_atom": "ans(A) <- edge(A, B)",
    "duplicate_atoms": "ans(A) <- edge(A, B), edge(A, B)",
    "all_free": "ans(A, B, C) <- edge(A, B), edge(B, C)",
    "constant_atom": "ans(A) <- edge(A, 0)",
}


def degenerate(spark: SparkSession, sf_dir: str, name: str) -> Workload:
    cat = dict(colours(spark, sf_dir))
    cat["nothing"] = cat["edge"].where("u < 0")
    return parse_rule(DEGENERATE[name]), cat


def golden(spark: SparkSession, sf_dir: str) -> Workload:
    """A four-cycle with a pendant vertex, whose plans were worked out by hand."""
    return parse_rule("ans(A) <- edge(A, B), edge(B, C), edge(C, D), edge(D, A), edge(C, E)"), colours(spark, sf_dir)
