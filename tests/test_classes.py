"""Queries over classes of values give the answers of the plain ones, and their joins don't grow with equal values."""

from dataclasses import replace

import duckdb
import pytest

from narrowjoin import queries as Q
from narrowjoin.operators.classes import by_classes, run_classed
from narrowjoin.operators.execute import run
from narrowjoin.sources import workloads as W
from narrowjoin.sources.frontend import parse_rule
from tests.test_methods import catalog, data, random_query, rows


@pytest.mark.parametrize("seed", range(10))
def test_answers_are_those_of_the_plain_query(spark, seed):
    q, cat = random_query(seed), catalog(spark, data(seed))
    want = rows(run(q, cat, "early"))
    keyed = {n: replace(r, key=r.columns[seed % 2]) for n, r in cat.items()}  # that the data breaks: keys only say what pays
    assert rows(run_classed(q, cat, "bucket", few=2)) == want
    assert rows(run_classed(q, keyed, "early", few=(0, 1, 3)[seed % 3])) == want
    assert rows(run_classed(q, keyed, "straightforward", few=64)) == want


@pytest.mark.parametrize("text", [
    "ans(a) <- r(a, b), r(c, b), r(c, d), r(e, d)",
    "ans(a, c) <- r(a, b), r(c, d), r(a, d), r(c, b)",
    "ans(a, d) <- r(a, b), r(c, b), t(c, d, a)",
    "ans() <- r(a, b), r(b, c), r(c, a)",
    "ans(a) <- r(a, b), r(b, 1), r(b, _)",
])
def test_chains_cycles_and_constants(spark, text):
    try:
        q = parse_rule(text)
    except ValueError:
        q = parse_rule(text.replace("ans()", "ans(a)")).as_boolean()
    cat = catalog(spark, data(5))
    for few in (0, 1, 2, 4):
        assert rows(run_classed(q, cat, "early", few=few)) == rows(run(q, cat, "early")), few


@pytest.fixture(scope="module")
def bigger(spark, sf_dir, tmp_path_factory):
    """sf0.001 twice: its keys, and copies of them under others."""
    to = tmp_path_factory.mktemp("bigger")
    con = duckdb.connect()
    shifts = {"customer": ["c_custkey"], "supplier": ["s_suppkey"], "part": ["p_partkey"], "orders": ["o_orderkey", "o_custkey"], "lineitem": ["l_orderkey", "l_partkey", "l_suppkey"], "events": ["user_id"], "documents": ["doc_id"], "labels": ["doc_id"]}
    for t in "region nation customer supplier part orders lineitem events documents labels conversations pages benchmark".split():
        moved = ", ".join(f"{c} + k * 10000000 AS {c}" for c in shifts.get(t, ()))
        con.execute(f"copy (select x.* {f'replace ({moved})' if moved else ''} from range({2 if moved else 1}) r(k), '{sf_dir}/{t}.parquet' x) to '{to}/{t}.parquet' (format parquet)")
    return str(to)


MADE = {
    "rare_events": lambda spark, d: (parse_rule(W.RARE_EVENTS), W.C.other_relations(spark, d)),
    "event_ladder2_sparse": lambda spark, d: W.event_ladder(spark, d, 2, True),
    "event_ladder4": lambda spark, d: W.event_ladder(spark, d, 4),
    "doc_meta": W.doc_metadata,
}


@pytest.mark.parametrize("name", list(MADE))
def test_joins_do_not_grow_with_equal_values(spark, sf_dir, bigger, name):
    sizes = []
    for d in (sf_dir, bigger):
        _, relations, _ = by_classes(*MADE[name](spark, d), few=5)
        sizes.append(sorted(r.df.count() for r in relations.values()))
    assert sizes[0] == sizes[1]


@pytest.mark.parametrize("key", sorted(Q.CLASSED))
def test_query_runs_over_classes(spark, bigger, key, monkeypatch):
    called = []
    monkeypatch.setattr(Q, "run_classed", lambda *a, **o: called.append(a[2]) or run_classed(*a, few=5, **o))
    df = Q.QUERIES[key](spark, bigger)
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents labels conversations".split():
        con.execute(f"create view {t} as select * from '{bigger}/{t}.parquet'")
    want = con.execute(f"select {', '.join(df.columns)} from ({Q.ORACLES[key]}) s").fetchall()
    assert sorted(map(tuple, df.collect())) == sorted(want) and key.endswith(called[0])


def test_walks_keep_only_their_start(spark, bigger):
    """Behind the first atom a walk asks only whether it goes on, which is one class."""
    q, relations, members = by_classes(*W.supplier_walk(spark, bigger, 3, False), few=5)
    assert sorted(relations[a.relation].df.count() for a in q.atoms)[:-1] == [1] * (len(q.atoms) - 1) and not members


def test_keys_are_looked_up(spark, bigger):
    q, relations, _ = by_classes(parse_rule(W.HOME_CUSTOMERS), W.C.star_relations(spark, bigger))
    assert sorted(a.variables for a in q.atoms) == [("c", "n"), ("c", "n"), ("n", "r")]
    assert len(by_classes(*W.varied(spark, bigger))[0].atoms) == 4
