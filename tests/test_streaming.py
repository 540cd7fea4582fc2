"""Streams give what batches give; late rows, duplicates and repeated batches don't count twice."""

import pytest
from pyspark.sql import functions as F

from netfacility.plans import workloads
from netfacility.sources.tables import load
from netfacility.streaming import flows

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    path = tmp_path_factory.mktemp("events")
    load(spark, SF, "events").repartitionByRange(3, "ts").write.mode("overwrite").parquet(str(path))
    return str(path)


def drain(stream, path, mode="append"):
    q = stream.writeStream.format("memory").queryName("drained").outputMode(mode).option("checkpointLocation", path).trigger(availableNow=True).start()
    q.awaitTermination()
    return q


def test_stream_equals_batch(spark, folder, tmp_path):
    events = load(spark, SF, "events")
    stream = flows.source(spark, folder, events.schema, 10)
    drain(flows.tumbling_demand(stream, lateness="30 days"), str(tmp_path / "a"), "complete")
    got = {tuple(r) for r in spark.sql("SELECT * FROM drained").collect()}
    assert got == {tuple(r) for r in flows.tumbling_demand(events, lateness=None).collect()}


def test_dedup_and_static_join(spark, folder, tmp_path):
    events = load(spark, SF, "events")
    users = events.select((F.col("user_id") * 10 + 1).alias("cust")).distinct().withColumn("fac", F.lit(1)).withColumn("dist", F.lit(2))
    stream = flows.with_assignment(flows.dedup(flows.source(spark, folder, events.schema, 10), "40 days"), users)
    drain(stream, str(tmp_path / "b"))
    assert spark.sql("SELECT count(*) FROM drained").first()[0] == events.count()


def test_ledger_refuses_beyond_capacity(spark, tmp_path):
    path = str(tmp_path / "changes")
    spark.createDataFrame([(1, 1, 2)] * 3 + [(2, 1, 1), (2, -1, 1), (2, 1, 1)], "fac long, change int, cap int").coalesce(1).write.parquet(path)
    stream = spark.readStream.schema("fac long, change int, cap int").parquet(path)
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    drain(flows.ledger(stream), str(tmp_path / "c"), "update")
    assert {tuple(r) for r in spark.sql("SELECT fac, load, refused FROM drained").collect()} == {(1, 2, 1), (2, 1, 0)}


def test_resolver_is_idempotent(spark, folder, tmp_path):
    events = load(spark, SF, "events")
    nodes, edges = workloads.network(spark, SF, "plane", 2.0)
    solver = flows.Resolver(edges, workloads.candidates(nodes, 20, ("supplier",)), 10)
    q = flows.sink(flows.source(spark, folder, events.schema, 1), solver, str(tmp_path / "d"))
    q.awaitTermination()
    assert [x[0] for x in solver.log] == list(range(len(solver.log))) and len(solver.log) >= 3
    assert solver.log[0][3] and all(x[1] > 0 for x in solver.log)
    before = len(solver.log)
    solver(events, 0)
    assert len(solver.log) == before
