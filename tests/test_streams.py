"""Replays of stored tables whose files are in no order."""

import duckdb
from pyspark.sql import functions as F

from adjwalk.workloads import streams
from tests.test_queries import canonical


def test_follow_of_many_shuffled_files(spark, small, tmp_path):
    events = spark.read.parquet(f"{small}/events.parquet")
    events.repartition(12, F.hash("event_id")).write.parquet(f"{tmp_path}/events.parquet")
    con = duckdb.connect()
    con.execute(f"create view events as select * from '{small}/events.parquet'")
    for name in ("stream_follow", "stream_follow_all"):
        got = getattr(streams, name)(spark, str(tmp_path)).toPandas()
        assert canonical(got) == canonical(con.execute(streams_sql(name)).fetch_df()), name


def streams_sql(name):
    from adjwalk.registry import ORACLES

    return ORACLES[name]


def test_pairs_of_the_last_hour_count(spark, small, tmp_path):
    """All pairs of the table come out of the flushed replay, whatever the files' order."""
    from adjwalk.operators import follow
    from adjwalk.workloads.common import event_flows, listed

    events = spark.read.parquet(f"{small}/events.parquet")
    events.orderBy(F.desc("ts")).limit(60).repartition(9, F.hash("event_id")).write.parquet(f"{tmp_path}/events.parquet")
    got = streams.stream_follow_all(spark, str(tmp_path)).toPandas()
    want = listed(follow.top(event_flows(spark, str(tmp_path), (1, 2, 3)), None, 5, True)).toPandas()
    assert len(want) and canonical(got) == canonical(want)
