import pytest
from pyspark.sql import functions as F

from narrowjoin.model import QueryError
from narrowjoin.sources import catalog as C
from narrowjoin.sources.frontend import parse_rule
from narrowjoin.streaming import cq


@pytest.fixture
def source(spark, sf_dir, tmp_path):
    t = C.table(spark, sf_dir, "events").select("user_id", "event_type", "ts").limit(200)
    t.repartition(3).write.parquet(str(tmp_path / "in"))
    return spark.readStream.schema(t.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in")), t


def test_stream_atom(spark, source, tmp_path):
    stream, table = source
    kinds = C.relation_of(spark, "kind", [(r[0],) for r in table.select("event_type").distinct().collect()[:2]], "t string")
    q = parse_rule("ans(u) <- did(u, t), kind(t)")
    got = []
    query = cq.stream_cq(q, "did", stream.select("user_id", "event_type"), {"kind": kinds}, lambda df, n: got.append({r[0] for r in df.collect()})).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    query.awaitTermination(120)
    want = {r[0] for r in table.join(kinds.df, table.event_type == kinds.df.t).select("user_id").distinct().collect()}
    assert set().union(*got) == want and len(got) == 3
    with pytest.raises(QueryError):
        cq.stream_cq(parse_rule("ans(u) <- did(u, t), did(u2, t)"), "did", stream, {}, lambda df, n: None)


def test_windows_and_dedupe(spark, source, tmp_path):
    stream, table = source
    out = cq.windowed(cq.distinct_within(stream, "ts", ["user_id", "event_type"], "1 hour"), "ts", "1 day")
    q = out.writeStream.format("memory").queryName("seen").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert 0 < spark.table("seen").count() <= table.count()
    both = cq.interval_join(stream, stream.withColumnRenamed("ts", "ts2"), "user_id", "ts", "ts2", "1 hour")
    q = both.writeStream.format("memory").queryName("both").option("checkpointLocation", str(tmp_path / "cp2")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    rows = {(r["user_id"], r["ts"]) for r in table.collect()}
    got = {(r[0], r[2], r[5]) for r in spark.table("both").collect()}
    assert all((u, a) in rows and (u, b) in rows and 0 <= (b - a).total_seconds() <= 3600 for u, a, b in got) and len(got) > 0
    assert cq.windowed(table, "ts", "5 minutes", session=True).where(F.col("w").isNull()).count() == 0
