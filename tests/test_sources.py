import pytest

from linkforge.functions.normalize import FIELDS
from linkforge.operators import linkage
from linkforge.plans import rulelsh, rules
from linkforge.plans.sizing import VOTER
from linkforge.session import shared_path
from linkforge.sources import io
from linkforge.streaming import ops

ROWS = [(1, "JOHNSON", "HOFFMAN", "MAIN_STREET", "OSLO"), (2, "A,\"B", None, "", "x\ny"), (3, None, None, None, None)]


@pytest.mark.parametrize("fmt", ["csv", "json", "orc", "parquet"])
def test_round_trip(spark, fmt):
    df = spark.createDataFrame(ROWS, io.RECORDS)
    path = shared_path(spark, "round")
    io.write(df, fmt, path, **({"multiLine": "true"} if fmt == "csv" else {}))
    got = io.read_records(spark, path, fmt, **({"multiLine": "true"} if fmt == "csv" else {})).select("id", *FIELDS)
    assert sorted(map(tuple, got.collect())) == ROWS
    with pytest.raises(ValueError):
        io.read_records(spark, path, "xls")


def test_jdbc_is_read_by_ranges(spark, monkeypatch):
    seen = {}
    reader = type(spark.read)
    monkeypatch.setattr(reader, "options", lambda self, **o: seen.update(o) or self)
    io.jdbc_reader(spark, "jdbc:x:y", "people", "id", 0, 1000, 8, user="me")
    assert seen == {"url": "jdbc:x:y", "dbtable": "people", "partitionColumn": "id", "lowerBound": "0", "upperBound": "1000", "numPartitions": "8", "fetchsize": "10000", "user": "me"}
    with pytest.raises(ValueError):
        io.jdbc_reader(spark, "jdbc:x:y", "people", "id", 5, 5, 8)


def test_missing_values(spark):
    a = spark.createDataFrame([(1, "JOHNSON", "HOFFMAN", "MAIN_STREET", "X"), (2, "PETERSON", None, "CHURCH_LANE", "X")], io.RECORDS)
    b = spark.createDataFrame([(11, "JOHNSON", None, "MAIN_STREET", "X"), (12, "PETERSON", None, "CHURCH_LANE", "X"), (13, "JOHNSON", "HOFFMAN", "MAIN_STREET", "X")], io.RECORDS)
    got = {p: {(r.id_a, r.id_b) for r in linkage.link_with_missing(a, b, VOTER, rules.E1, p).collect()} for p in ("zero", "exclude", "wildcard")}
    assert got == {"zero": {(1, 13), (2, 12)}, "exclude": {(1, 13)}, "wildcard": {(1, 11), (1, 13), (2, 12)}}


def test_broadcast_is_refused_beyond_its_bound(spark, monkeypatch):
    a = spark.createDataFrame(ROWS, io.RECORDS)
    monkeypatch.setattr(linkage, "BROADCAST_ROWS", 10)
    with pytest.raises(ValueError, match="broadcast"):
        linkage.raw_pairs(linkage.embed(a, VOTER), linkage.embed(a, VOTER), rulelsh.record_plan(VOTER).tables(), "broadcast")


def test_stream_goes_on_where_it_stopped(spark):
    path, out, checkpoint = (shared_path(spark, x) for x in ("in", "out", "checkpoint"))
    rows = lambda a, b: spark.range(a, b).selectExpr("id as event_id", "timestamp_seconds(id * 60) as ts")
    run = lambda: ops.run(ops.source(spark, "parquet", path, "event_id long, ts timestamp"), checkpoint=checkpoint, out=out)
    rows(0, 30).write.parquet(path)
    assert run().count() == 30
    assert run().count() == 30  # nothing new
    rows(30, 50).write.mode("append").parquet(path)
    assert sorted(r.event_id for r in run().collect()) == list(range(50))
    updated = ops.source(spark, "parquet", path, "event_id long, ts timestamp").groupBy("event_id").count()
    assert ops.run(updated, "update").count() == 50 == ops.run(updated, "complete").count()


def test_late_rows_are_counted(spark):
    path = shared_path(spark, "late-in")
    at = lambda hours: [(k, h, "x") for k, h in enumerate(hours)]
    for n, hours in enumerate(([0, 1, 5], [6], [1, 9, 9], [2, 12])):  # a row is late by the watermark of the batch before the last
        spark.createDataFrame(at(hours), "event_id long, h long, event_type string").selectExpr("event_id", "timestamp_seconds(h * 3600) as ts", "event_type").coalesce(1).write.parquet(f"{path}/{n}")
    stream = ops.source(spark, "parquet", f"{path}/*", "event_id long, ts timestamp, event_type string", maxFilesPerTrigger="1")
    counts, dropped = ops.late_rows(spark, stream, "event_type")
    assert dropped == 2 and {r.n for r in counts.collect()} == {1, 2}


def test_incremental_linkage_equals_the_batch(spark):
    rows = [(k, 1_000_000 + k * 60 * (1 + k // 20), ("JOHNSON", "JOHNSEN", "PETERSON")[k % 3], "HOFFMAN", f"MAIN_STREET_{k % 2 * 'X'}", "OSLO") for k in range(40)]
    df = spark.createDataFrame(rows, "id long, t long, f0 string, f1 string, f2 string, f3 string").selectExpr("id", "timestamp_seconds(t) as ts", *FIELDS)
    path = shared_path(spark, "arrivals")
    df.coalesce(1).write.parquet(path)
    block = rulelsh.record_plan(VOTER)
    stream = ops.source(spark, "parquet", path, "id long, ts timestamp, f0 string, f1 string, f2 string, f3 string")
    want = {tuple(r) for r in ops.batch_link(df, VOTER, block, 4, 600_000).collect()}
    got = [tuple(r) for r in ops.run(ops.incremental_link(stream, VOTER, block, 4, 600_000)).collect()]
    assert set(got) == want and len(got) == len(want) > 20
