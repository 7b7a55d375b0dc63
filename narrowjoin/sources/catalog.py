"""Relations from the given tables, from rows and from files; graphs from data within a bound."""

from __future__ import annotations

from collections.abc import Iterable, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from narrowjoin.model import Graph, QueryError, Relation
from narrowjoin.sources.instances import clause_name

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load_catalog(spark: SparkSession, sf_dir: str, names: Iterable[str] = TABLES) -> dict[str, DataFrame]:
    return {n: table(spark, sf_dir, n) for n in names}


def register(spark: SparkSession, catalog: dict[str, Relation], prefix: str = "") -> None:
    """Temporary views, for SQL text."""
    for name, r in catalog.items():
        r.df.createOrReplaceTempView(prefix + name)


def relation_of(spark: SparkSession, name: str, rows: Sequence[tuple], schema: str) -> Relation:
    """A relation from rows in hand; duplicates go."""
    return Relation(name, spark.createDataFrame(list(dict.fromkeys(rows)), schema).coalesce(1), is_set=True, rows=len(rows))


def read_edges(spark: SparkSession, path: str, fmt: str = "csv", schema: str = "src string, dst string") -> DataFrame:
    """Edge lists with an explicit schema (csv with a header, or json)."""
    reader = spark.read.schema(schema)
    return reader.csv(path, header=True) if fmt == "csv" else reader.json(path)


def graph_from(df: DataFrame, src: str, dst: str, max_edges: int = 1000) -> Graph:
    """The undirected graph of a frame's pairs, sorted. Refused beyond ``max_edges``: a graph is a query, not data."""
    a, b = F.least(F.col(src), F.col(dst)), F.greatest(F.col(src), F.col(dst))
    rows = df.where(F.col(src) != F.col(dst)).select(a.alias("a"), b.alias("b")).distinct().orderBy("a", "b").limit(max_edges + 1).collect()
    if len(rows) > max_edges:
        raise QueryError(f"more than {max_edges} edges")
    edges = tuple((f"v{r[0]}", f"v{r[1]}") for r in rows)
    return Graph(tuple(dict.fromkeys(v for e in edges for v in e)), edges)


def color_relation(spark: SparkSession, region: DataFrame, k: int = 3, name: str = "edge") -> Relation:
    """All ordered pairs of different colours; the colours are the region keys below k (a non-equi self-join).

    The relation is made once and held as values: a query has it in very many atoms, and each would plan the join again.
    """
    keys = region.where(F.col("r_regionkey") < k).select(F.col("r_regionkey").cast("long").alias("u")).distinct().coalesce(1)
    other = keys.withColumnRenamed("u", "w")
    return held(spark, name, keys.join(F.broadcast(other), F.col("u") != F.col("w")).select("u", "w"), k * (k - 1), k)


def held(spark: SparkSession, name: str, df: DataFrame, rows: int, domain: int) -> Relation:
    """A set of at most ``rows`` rows of whole numbers as values in the plan; more rows are refused."""
    got = sorted(tuple(r) for r in df.limit(rows + 1).collect())
    if len(got) > rows:
        raise QueryError(f"{name} has more than {rows} rows")
    types = [f.dataType.simpleString() for f in df.schema.fields]
    values = ", ".join("(" + ", ".join(f"cast({v} as {t})" for v, t in zip(r, types, strict=True)) + ")" for r in got)
    made = spark.sql(f"select * from values {values} as t({', '.join(df.columns)})") if got else df.where("false")
    return Relation(name, made.coalesce(1), is_set=True, rows=rows, domain=domain)


def truth_relations(spark: SparkSession, region: DataFrame, k: int) -> dict[str, Relation]:
    """A relation for each sign pattern of k literals: the assignments of region keys {0, 1} that satisfy the clause."""
    bit = region.where(F.col("r_regionkey") < 2).select(F.col("r_regionkey").cast("long").alias("b")).coalesce(1)
    cube = bit.select(F.col("b").alias("x0"))
    for i in range(1, k):
        cube = cube.join(F.broadcast(bit.select(F.col("b").alias(f"x{i}"))), F.lit(True))
    out = {}
    for code in range(2**k):
        signs = [bool(code >> i & 1) for i in range(k)]
        holds = F.lit(False)
        for i, s in enumerate(signs):
            holds = holds | (F.col(f"x{i}") == int(s))
        out[clause_name(signs)] = held(spark, clause_name(signs), cube.where(holds), 2**k, 2)
    return out


def _keys(df: DataFrame, **columns: str) -> DataFrame:
    """Chosen columns under new names, whole numbers as long so that keys of different widths join."""
    types = {f.name: f.dataType for f in df.schema.fields}
    whole = (T.ByteType, T.ShortType, T.IntegerType, T.LongType)
    return df.select(*((F.col(c).cast("long") if isinstance(types[c], whole) else F.col(c)).alias(n) for n, c in columns.items()))


def star_relations(spark: SparkSession, sf_dir: str) -> dict[str, Relation]:
    """Atoms of the star schema. Those over a primary key are sets as they stand."""
    t = load_catalog(spark, sf_dir, ["region", "nation", "customer", "supplier", "part", "orders", "lineitem"])
    made = {
        "reg": (_keys(t["region"], r="r_regionkey", name="r_name"), True),
        "nat": (_keys(t["nation"], n="n_nationkey", r="n_regionkey"), True),
        "cust": (_keys(t["customer"], c="c_custkey", n="c_nationkey"), True),
        "supp": (_keys(t["supplier"], s="s_suppkey", n="s_nationkey"), True),
        "ord": (_keys(t["orders"], o="o_orderkey", c="o_custkey"), True),
        "li": (_keys(t["lineitem"], o="l_orderkey", s="l_suppkey"), False),
        "sp": (_keys(t["lineitem"], s="l_suppkey", p="l_partkey"), False),
        "sp_sel": (_keys(t["lineitem"].where("l_returnflag = 'R' and l_quantity >= 49"), s="l_suppkey", p="l_partkey"), False),
        "sp_ret": (_keys(t["lineitem"].where("l_returnflag = 'R' and l_quantity >= 49"), s="l_suppkey", p="l_partkey"), False),
        "sp_acc": (_keys(t["lineitem"].where("l_returnflag = 'A' and l_quantity >= 49"), s="l_suppkey", p="l_partkey"), False),
        "li_ret": (_keys(t["lineitem"].where("l_returnflag = 'R' and l_quantity >= 49"), o="l_orderkey", s="l_suppkey"), False),
        "line1": (_keys(t["lineitem"].where("l_linenumber = 1"), o="l_orderkey", p="l_partkey", s="l_suppkey"), False),
        "line2": (_keys(t["lineitem"].where("l_linenumber = 2"), o="l_orderkey", p="l_partkey", s="l_suppkey"), False),
        "lips": (_keys(t["lineitem"], o="l_orderkey", p="l_partkey", s="l_suppkey"), False),
        "brand": (_keys(t["part"], p="p_partkey", b="p_brand"), True),
        "ptype": (_keys(t["part"], p="p_partkey", t="p_type"), True),
        "psize": (_keys(t["part"], p="p_partkey", z="p_size"), True),
    }
    keys = {"reg": "r", "nat": "n", "cust": "c", "supp": "s", "ord": "o", "brand": "p", "ptype": "p", "psize": "p"}
    return {n: Relation(n, df, is_set, key=keys.get(n)) for n, (df, is_set) in made.items()}


def other_relations(spark: SparkSession, sf_dir: str) -> dict[str, Relation]:
    """Atoms over events, documents, pages, benchmark and conversations."""
    t = load_catalog(spark, sf_dir, ["events", "documents", "labels", "conversations", "pages", "benchmark"])
    turn = t["conversations"].select(F.col("role").alias("a"), F.expr("lead(role) over (partition by conv_id order by turn)").alias("b")).where("b is not null")
    word = F.explode(F.array_distinct(F.split(F.lower("text"), r"[^a-z]+"))).alias("tok")
    made = {
        "did": (_keys(t["events"], u="user_id", t="event_type"), False),
        "did_sparse": (_keys(t["events"].where("value > 100"), u="user_id", t="event_type"), False),
        "did_rare": (_keys(t["events"].where("value > 190"), u="user_id", t="event_type"), False),
        "prop": (t["events"].select(F.col("user_id").alias("u"), F.get_json_object("props", "$.k").cast("long").alias("k")), False),
        "doc": (_keys(t["documents"], d="doc_id", l="lang", s="source"), True),
        "lab": (_keys(t["labels"], d="doc_id", q="quality", t="toxic"), False),
        "next": (turn, False),
        "host": (t["pages"].select(F.col("page_id").alias("page"), F.expr("try_parse_url(url, 'HOST')").alias("host")), False),
        "token": (t["benchmark"].select(F.col("item_id").alias("item"), word).where("tok <> ''"), True),
    }
    return {n: Relation(n, df, is_set, key="d" if n == "doc" else None) for n, (df, is_set) in made.items()}
