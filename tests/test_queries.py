"""Every registered query with SQL gives DuckDB's rows; streams give the batch result."""

import pytest

from treejoin import workloads
from treejoin.sources.text import encode_events
from treejoin.operators.joins import structural_join
from treejoin.streaming import regions as streaming


def rows(data):
    return sorted(tuple((v is None, str(v)) for v in r) for r in data)


@pytest.mark.parametrize("name", sorted(workloads.ORACLE_SQL))
def test_query_equals_sql(spark, duck, data, name):
    df = workloads.QUERIES[name](spark, data)
    columns = sorted(df.columns)
    found = duck.execute(workloads.ORACLE_SQL[name])
    theirs = [c[0] for c in found.description]
    assert sorted(theirs) == columns
    at = [theirs.index(c) for c in columns]
    assert rows(df.select(*columns).collect()) == rows([tuple(r[i] for i in at) for r in found.fetchall()])


@pytest.mark.parametrize("name", sorted(set(workloads.QUERIES) - set(workloads.ORACLE_SQL)))
def test_other_queries_run(spark, data, name):
    assert workloads.QUERIES[name](spark, data).count() > 0


def test_stream_equals_batch(spark, data):
    ev = encode_events(spark.read.parquet(f"{data}/events.parquet"))
    batch = structural_join(ev["day"], ev["event"]).select("doc", "a_s", "d_s")
    assert rows(workloads.stream_day_event(spark, data).collect()) == rows(batch.collect())


def test_windowed_stream(spark, data):
    stream = streaming.stream_table(spark, data, "events")
    out = streaming.run_once(streaming.windowed_counts(stream).selectExpr("window.start as start", "event_type", "n"), "counts")
    events = spark.read.parquet(f"{data}/events.parquet")
    assert 0 < out.agg({"n": "sum"}).first()[0] <= events.count()


def test_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() == 1500
    assert set(entry.oracle_sql()) <= set(entry.queries())
