"""Functions for SQL users: table functions that emit instances and plans, an answer check, planning in bulk."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from narrowjoin.model import Graph
from narrowjoin.plans.methods import make_plan, plan_width, scopes
from narrowjoin.sources.frontend import parse_rule
from narrowjoin.sources.instances import coloring_query, structured_graph


class GraphEdges:
    """SELECT * FROM graph_edges('ladder', 5)"""

    def eval(self, family: str, n: int) -> Iterator[tuple[int, str, str]]:
        for i, (a, b) in enumerate(structured_graph(family, n).edges):
            yield i, a, b


class PlanSteps:
    """SELECT * FROM plan_steps('ans(x) <- e(x, y), e(y, z)', 'bucket')"""

    def eval(self, rule: str, method: str) -> Iterator[tuple[int, str, str, str]]:
        for i, (label, scope, out) in enumerate(scopes(make_plan(parse_rule(rule), method))):
            yield i, label, " ".join(scope), " ".join(out)


def register_functions(spark: SparkSession) -> None:
    from pyspark.sql.functions import udtf

    spark.udtf.register("graph_edges", udtf(GraphEdges, returnType="place int, a string, b string"))
    spark.udtf.register("plan_steps", udtf(PlanSteps, returnType="step int, label string, scope string, kept string"))


def is_proper_coloring(edges: Column, colour: Column) -> Column:
    """``edges``: array of (a, b); ``colour``: map from vertex to colour. Native: no Python for a check of two look-ups."""
    return F.forall(edges, lambda e: F.element_at(colour, e["a"]) != F.element_at(colour, e["b"]))


def plan_many(rules: DataFrame, method: str = "bucket") -> DataFrame:
    """Plans thousands of query shapes in parallel: (rule_id, rule) -> (rule_id, n_atoms, width)."""

    def work(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            qs = [parse_rule(r) for r in b["rule"]]
            yield pd.DataFrame({"rule_id": b["rule_id"], "n_atoms": [len(q.atoms) for q in qs], "width": [plan_width(make_plan(q, method)) for q in qs]})

    return rules.select("rule_id", "rule").mapInPandas(work, "rule_id long, n_atoms long, width long")


def widths_by_graph(edges: DataFrame, method: str = "bucket") -> DataFrame:
    """Many small graphs in one table (graph_id, place, a, b): order, size and width of each one's colouring query.

    A group is one query's text, so it is small by nature; groups are planned in parallel.
    """

    def work(g: pd.DataFrame) -> pd.DataFrame:
        g = g.sort_values("place")
        pairs = tuple(zip(g["a"], g["b"], strict=True))
        graph = Graph(tuple(dict.fromkeys(v for e in pairs for v in e)), pairs)
        width = plan_width(make_plan(coloring_query(graph), method))
        return pd.DataFrame({"graph_id": [int(g["graph_id"].iloc[0])], "vertices": [graph.order], "edges": [len(pairs)], "width": [width]})

    return edges.groupBy("graph_id").applyInPandas(work, "graph_id long, vertices long, edges long, width long")
