"""Searchers as long-lived queries, late rows, and what a service gives back against the batch."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

from strandex.fixtures import Fixtures
from strandex.operators import merge, search
from strandex.session import scratch_path
from strandex.streaming import service
from strandex.streaming import streams as st


@pytest.mark.parametrize("how", ["zscore", "global"])
def test_broker_over_registered_searchers(spark, tiny, how):
    x = Fixtures(spark, tiny)
    root = scratch_path(spark, "service")
    shared = merge.global_statistics(x.seg_terms, x.seg_stats) if how == "global" else None
    searchers = service.Searchers(x.segments, root, statistics=shared)
    try:
        broker = service.Broker(spark, root)
        assert broker.registry.count() == 10
        column = "zscore" if how == "zscore" else "score"
        for part in (x.hard.where("qpos = 0"), x.hard):  # the same searchers answer again
            local = search.bm25(part, x.seg_postings, x.index.lengths, *(reversed(shared) if shared else (x.seg_stats, x.seg_terms)), by=["seg"])
            want = merge.broker(lambda: local, how, 20, 2000)
            got = broker.ask(part, how, 20)
            assert sorted(map(tuple, got.select("qid", "docno", column, "rank").collect())) == sorted(map(tuple, want.select("qid", "docno", column, "rank").collect()))
    finally:
        searchers.close()
    assert not [q for q in spark.streams.active if q in searchers.running.values()]


def test_late_rows_are_dropped(spark):
    path = scratch_path(spark, "late")
    at = dt.datetime(2024, 1, 1, 12)
    schema = "event_id long, ts timestamp, event_type string, value double"
    batches = ([(1, at, "view", 1.0)], [(2, at + dt.timedelta(hours=5), "view", 1.0)], [(3, at - dt.timedelta(hours=3), "view", 1.0), (4, at + dt.timedelta(hours=9), "view", 1.0)])
    for rows in batches:
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(path)
        import time

        time.sleep(1.1)  # files are taken by their time
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)
    got = st.drain(st.tumbling(stream), "append").select(F.date_format("window.start", "HH").alias("h"), "n").collect()
    assert ("12", 1) in map(tuple, got) and "09" not in {r.h for r in got}
