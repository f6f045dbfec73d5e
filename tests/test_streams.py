from datetime import datetime, timedelta

import pytest
from pyspark.sql import functions as F

from rulesieve.streaming import events as V

T0 = datetime(2024, 1, 1)


def files(spark, tmp_path, batches):
    """Event files read one a batch, in order."""
    src = str(tmp_path / "in")
    for rows in batches:
        full = [(i, T0 + timedelta(minutes=m), u, kind, 0.0, "{}") for i, m, u, kind in rows]
        spark.createDataFrame(full, V.EVENTS).coalesce(1).write.mode("append").parquet(src)
    return V.event_stream(spark, src)


def run(df, name, tmp_path, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / f"ck-{name}")).trigger(availableNow=True).start()
    q.awaitTermination()
    return q


def test_repeats_within_the_watermark(spark, tmp_path):
    s = files(spark, tmp_path, [[(1, 0, 1, "a"), (1, 1, 1, "a")], [(1, 2, 1, "a"), (2, 3, 1, "b")]])
    run(V.without_repeats(s, ["event_id"]), "once", tmp_path)
    assert sorted(r.event_id for r in spark.table("once").collect()) == [1, 2]


def test_interval_join_of_streams(spark, tmp_path):
    s = files(spark, tmp_path, [[(1, 0, 1, "a"), (2, 5, 1, "b"), (3, 30, 1, "b"), (4, 5, 2, "b")]])
    run(V.within(s.filter("event_type = 'a'"), s.filter("event_type = 'b'"), "user_id", 600), "near", tmp_path)
    assert [tuple(r) for r in spark.table("near").collect()] == [(1, 2)]


def test_static_enrichment(spark, tmp_path):
    s = files(spark, tmp_path, [[(1, 0, 1, "a"), (2, 0, 9, "b")]])
    users = spark.createDataFrame([(1, "x")], "user_id long, name string")
    run(V.enrich(s, users, "user_id").select("event_id", "name"), "named", tmp_path)
    assert sorted((r.event_id, r.name) for r in spark.table("named").collect()) == [(1, "x"), (2, None)]


def test_pair_violations_within_a_key(spark, tmp_path):
    key = "spark.sql.streaming.stateStore.providerClass"
    old = spark.conf.get(key)
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        s = files(spark, tmp_path, [[(1, 0, 1, "a"), (2, 1, 1, "a"), (3, 2, 2, "b")], [(4, 3, 1, "b"), (5, 4, 2, "b")]])
        try:
            run(V.violations_by_key(s, "user_id", "event_type"), "bad", tmp_path, "update")
        except Exception as e:
            if "protobuf" in str(e) or "RocksDB" in str(e):
                pytest.skip("this build lacks what stateful Python operators need")
            raise
        last = spark.table("bad").groupBy("key").agg(F.max("pairs").alias("p"), F.max("differing").alias("d")).collect()
        assert {r.key: (r.p, r.d) for r in last} == {"1": (6, 4), "2": (2, 0)}
    finally:
        spark.conf.set(key, old)
