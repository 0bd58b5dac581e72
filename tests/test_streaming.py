from chunkwise import streaming
from chunkwise.config import RunParams
from chunkwise.plans.engine import Engine
from chunkwise.plans.star import execute
from chunkwise.plans.workload import SSB


def test_chunk_stream_resumes(spark, sf, tmp_path):
    engine, q = Engine(spark, sf, RunParams(n=2, m=2, k=1)), SSB["ssb_3_1"]
    engine.load()
    paths = (engine.manifest().first()["folder"], str(tmp_path / "checkpoint"), str(tmp_path / "out"))
    want = sorted(map(tuple, execute(spark, sf, q).collect()))
    for _ in range(2):  # the second call finds nothing left to do
        assert sorted(map(tuple, streaming.resume_query(spark, sf, q, *paths, files_per_batch=2).collect())) == want
    assert len(list((tmp_path / "out").glob("batch=*"))) == 2


def replay(spark, path, rows, per_batch):
    """A stream of the rows in their given order, so many a batch."""
    import time

    schema = "event_id long, ts timestamp, user_id long, event_type string, value double"
    for i in range(0, len(rows), per_batch):
        spark.createDataFrame(rows[i : i + per_batch], schema).coalesce(1).write.mode("append").parquet(path)
        time.sleep(0.02)  # files are taken in the order of their times
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)


def events(spark, sf):
    picked = spark.read.parquet(f"{sf}/events.parquet").orderBy("event_id").limit(200)
    return [tuple(r) for r in picked.selectExpr("event_id", "cast(ts as timestamp)", "user_id", "event_type", "value").collect()]


def test_heartbeats_equal_the_table_form(spark, sf, tmp_path):
    rows = events(spark, sf)
    rows = rows[:20] + rows[:5] + rows[20:] + [(None, None, 1, "view", 1.0), (None, rows[-1][1], None, "view", 1.0)]
    stream = streaming.heartbeats(replay(spark, str(tmp_path / "in"), rows, 70), "3 hours")
    stream.writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start().awaitTermination()
    got = {tuple(r) for r in spark.read.parquet(str(tmp_path / "out")).collect()}
    table = spark.createDataFrame(rows, "event_id long, ts timestamp, user_id long, event_type string, value double")
    want = {tuple(r) for r in streaming.heartbeats(table, "3 hours").collect()}
    last = {w: max(r[1] for r in rows if r[2] is not None and r[1] is not None and r[2] % 4 == w) for w in range(4)}
    assert len(want) > 20 and want <= got
    assert all(change == "down" and at > last[w] for w, at, change in got - want)


def test_stream_static_join(spark, sf, tmp_path):
    rows = events(spark, sf)
    dim = spark.read.parquet(f"{sf}/customer.parquet").select("c_custkey", "c_mktsegment")
    joined = streaming.with_dimension(replay(spark, str(tmp_path / "in"), rows, 80), dim, "user_id", "c_custkey").select("event_id", "c_mktsegment")
    joined.writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start().awaitTermination()
    segment = {r["c_custkey"]: r["c_mktsegment"] for r in dim.collect()}
    assert sorted(map(tuple, spark.read.parquet(str(tmp_path / "out")).collect())) == sorted((r[0], segment[r[2]]) for r in rows if r[2] in segment)


def test_late_rows_are_counted_apart(spark, sf, tmp_path):
    import random
    from datetime import timedelta

    rows, per = events(spark, sf), 50
    random.Random(5).shuffle(rows)
    rows.append((None, None, 1, "view", 1.0))
    streaming.split_late(replay(spark, str(tmp_path / "in"), rows, per), str(tmp_path / "out"), str(tmp_path / "cp"), "6 hours")
    want, seen = set(), None
    for i in range(0, len(rows), per):
        batch = rows[i : i + per]
        want |= {r[0] for r in batch if seen and r[1] and r[1] < seen - timedelta(hours=6)}
        seen = max([r[1] for r in batch if r[1]] + ([seen] if seen else []))
    late = {r["event_id"] for r in spark.read.parquet(str(tmp_path / "out" / "late")).collect()}
    assert late == want and 0 < len(want) < len(rows)
    assert spark.read.parquet(str(tmp_path / "out" / "kept")).count() == len(rows) - len(want)
