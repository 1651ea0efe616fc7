"""Streams whose rows come out of order give the pairs of a batch; late rows are counted."""

import datetime as dt

from treejoin.streaming import regions as streaming

DDL = "doc long, s long, e long, level int, role int, at timestamp"
START = dt.datetime(2024, 1, 1)


def row(doc, s, e, level, role):
    return doc, s, e, level, role, START + dt.timedelta(seconds=s)


def test_advance_keeps_the_open_chain():
    open_ = []
    assert streaming.advance(open_, [(3, 4, 3, 0), (1, 20, 1, 1), (2, 10, 2, 1)], "descendant") == [(1, 20, 1, 3, 4, 3), (2, 10, 2, 3, 4, 3)]
    assert open_ == [(1, 20, 1), (2, 10, 2)]
    assert streaming.advance(open_, [(12, 13, 2, 0)], "child") == [(1, 20, 1, 12, 13, 2)]
    assert open_ == [(1, 20, 1)]
    assert streaming.advance(open_, [], "child") == []


def test_reordered_stream(spark, tmp_path):
    batches = [
        [row(1, 3, 4, 2, 0), row(1, 12, 13, 2, 0)],  # before their ancestor
        [row(1, 1, 30, 1, 1), row(1, 14, 15, 2, 0), row(2, 40, 41, 1, 0)],  # the ancestor, within the lateness
        [row(2, 900, 901, 1, 0)],  # the watermark goes far ahead
        [row(1, 20, 21, 2, 0), row(2, 950, 951, 1, 0)],  # too late
    ]
    (tmp_path / "in").mkdir()
    stream = spark.readStream.schema(DDL).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    query = None
    for i, rows in enumerate(batches):
        spark.createDataFrame(rows, DDL).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        pairs = streaming.stream_pairs_reordered(stream, "at", "60 seconds")
        query = pairs.writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).start()
        query.awaitTermination()
    found = spark.read.parquet(str(tmp_path / "out")).select("doc", "a_s", "d_s").collect()
    assert sorted(tuple(r) for r in found) == [(1, 1, 3), (1, 1, 12), (1, 1, 14)]
    assert streaming.late_rows(query) == 1
