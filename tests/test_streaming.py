import datetime
import time

from pyspark.sql import functions as F

from sealed_sql.functions.keys import KeyRing
from sealed_sql.streaming import windows
from sealed_sql.streaming.ingest import decrypt_products, encrypt_events, running_products


def test_stream_of_encrypted_events_equals_the_batch(spark, tmp_path):
    events = spark.read.parquet("/root/testdata/sf0.001/events.parquet").select("ts", "event_type", "value").limit(200)
    for k, part in enumerate(events.repartition(2).randomSplit([0.5, 0.5], 3)):
        part.coalesce(1).write.parquet(str(tmp_path / "in" / f"b{k}"))
    keys = KeyRing(b"stream", 512)
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(tmp_path / "in"))
    sent = running_products(encrypt_events(stream, keys), keys.hom().public.n2)
    got: dict = {}

    def keep(batch, _):
        for r in decrypt_products(batch, keys).collect():
            got[r["event_type"], r["hour"]] = (r["n"], r["cents"])

    q = sent.writeStream.outputMode("update").foreachBatch(keep).option("checkpointLocation", str(tmp_path / "state")).start()
    q.processAllAvailable()
    q.stop()
    whole = spark.read.option("recursiveFileLookup", "true").parquet(str(tmp_path / "in"))
    want = whole.groupBy("event_type", F.hour("ts").alias("h")).agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("c")).collect()
    assert got == {(r["event_type"], r["h"]): (r["n"], r["c"]) for r in want}


def _drain(query_of, tmp_path, mode):
    rows = []
    q = query_of.writeStream.outputMode(mode).foreachBatch(lambda b, _: rows.extend(map(tuple, b.collect()))).option("checkpointLocation", str(tmp_path / "state")).start()
    q.processAllAvailable()
    q.processAllAvailable()
    progress = q.recentProgress
    q.stop()
    return rows, sum(s["numRowsDroppedByWatermark"] for p in progress for s in p["stateOperators"])


def _files(spark, tmp_path, batches, schema):
    for k, b in enumerate(batches):
        spark.createDataFrame(b, schema).coalesce(1).write.parquet(str(tmp_path / "in" / f"b{k}"))
        time.sleep(1.1)  # files are taken by their time
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(tmp_path / "in"))


def _at(hour, minute=0):
    return datetime.datetime(2024, 1, 1, hour, minute, tzinfo=datetime.UTC)


EVENTS = "user_id long, event_type string, ts timestamp, value double"


def test_late_rows_are_left_out_of_closed_windows_and_counted(spark, tmp_path):
    batches = [[(1, "a", _at(1, 5), 1.0), (1, "a", _at(1, 50), 2.0), (2, "b", None, 9.0)], [(1, "a", _at(5), 4.0)], [(1, "a", _at(5, 1), 1.0)], [(1, "a", _at(1, 10), 8.0), (1, "a", _at(4, 30), 16.0)], [(3, "a", _at(9), 32.0)], [(3, "a", _at(9, 1), 0.5)]]
    rows, late = _drain(windows.tumbling(_files(spark, tmp_path, batches, EVENTS), late="1 hour"), tmp_path, "append")
    got = sorted((t, s.hour, n, c) for t, s, n, c in rows)
    assert got == [("a", 1, 2, 300), ("a", 4, 1, 1600), ("a", 5, 2, 500)] and late == 1


def test_sessions_of_the_stream_equal_those_of_the_batch(spark, tmp_path):
    batches = [[(1, "a", _at(1, 5), 1.0), (2, "a", _at(1, 10), 2.0)], [(1, "a", _at(1, 30), 4.0), (1, "a", _at(2, 1), 8.0)], [(2, "a", _at(1, 20), None), (4, "a", _at(12), 1.0)], [(5, "a", _at(12, 1), 1.0)]]
    stream = windows.sessions(_files(spark, tmp_path, batches, EVENTS), late="3 hours")
    rows, _ = _drain(stream, tmp_path, "append")
    whole = spark.createDataFrame([r for b in batches for r in b if r[0] < 4], EVENTS)
    assert sorted(rows) == sorted(map(tuple, windows.sessions(whole).collect()))
    assert sorted((u, n, c) for u, _, _, n, c in rows) == [(1, 1, 800), (1, 2, 500), (2, 2, 200)]


def test_the_server_drops_repeats_and_joins_static_tables_by_ciphertext(spark, tmp_path):
    schema = "id_det binary, user_det int, arrived timestamp"
    batches = [[(b"x", 1, _at(1)), (b"y", 2, _at(1)), (None, 1, _at(1))], [(b"x", 1, _at(1, 5)), (b"z", 9, _at(1, 6)), (None, 1, _at(2))]]
    static = spark.createDataFrame([(1, "one"), (2, "two")], "key_det int, label string")
    stream = windows.with_static(windows.once(_files(spark, tmp_path, batches, schema)), static, "user_det", "key_det")
    rows, _ = _drain(stream.select("id_det", "label"), tmp_path, "append")
    want = [("None", "one"), ("None", "one"), ("x", "one"), ("y", "two")]
    assert sorted((bytes(i).decode() if i else "None", label) for i, label in rows) == want
    batch = windows.once(spark.createDataFrame([r for b in batches for r in b], schema))
    assert sorted((bytes(r[0]).decode() if r[0] else "None") for r in batch.collect()) == ["None", "None", "x", "y", "z"]
