"""Every atom of the telling workloads shows in their answers, and oracles that are written twice agree."""

import duckdb
import pytest

from narrowjoin import queries as Q
from narrowjoin.model import ConjunctiveQuery, QueryError
from narrowjoin.plans import sqltext


@pytest.fixture(scope="module")
def con(sf_dir):
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents labels conversations".split():
        con.execute(f"create view {t} as select * from '{sf_dir.replace('sf0.001', 'sf0.01')}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", list(Q.TELLING))
def test_no_atom_can_be_left_out(con, name):
    q, oracle, k = Q.TELLING[name]
    want = set(con.execute(f"select {', '.join(q.free)} from ({oracle}) s").fetchall())
    assert want and set(con.execute(Q._with(q, sqltext.naive(q, Q.COLUMNS), k)).fetchall()) == want
    for i in range(len(q.atoms)):
        try:
            less = ConjunctiveQuery.of(q.free, q.atoms[:i] + q.atoms[i + 1 :])
        except QueryError:
            continue  # a target would be lost, which no plan can hide
        assert set(con.execute(Q._with(less, sqltext.naive(less, Q.COLUMNS), k)).fetchall()) != want, q.atoms[i]


def test_some_key_of_each_telling_workload_runs(spark, sf_dir, con):
    for name in ("ladder5_lists", "apath5_pendants_k2", "rare_events", "role_ends"):
        for m in ("straightforward", "early", "reorder", "bucket", "treedec"):
            df = Q.QUERIES[f"{name}_{m}"](spark, sf_dir.replace("sf0.001", "sf0.01"))
            want = con.execute(f"select {', '.join(df.columns)} from ({Q.ORACLES[f'{name}_{m}']}) s").fetchall()
            assert sorted(map(tuple, df.collect())) == sorted(want), (name, m)
