import datetime as dt
import os

import pytest
from pyspark.sql import functions as F

from blockbudget.sources import bricks
from blockbudget.sources import lenses as L
from blockbudget.sources import logs
from blockbudget.streaming import control_stream as C


def test_bricks_both_ways(spark, small, tmp_path):
    blocks = L.vec_cube(spark, small).filter("frame < 2")
    root = str(tmp_path / "bricks")
    bricks.write_bricks(blocks, root)
    want = sorted((r["frame"], r["block_id"], tuple(r["values"])) for r in blocks.collect())
    spark.dataSource.register(bricks.BrickSource)
    for got in (bricks.read_bricks(spark, root, (4, 4, 4)), spark.read.format("bricks").option("dims", "4,4,4").load(root)):
        assert sorted((r["frame"], r["block_id"], tuple(r["values"])) for r in got.collect()) == want


def test_block_table_prunes_frames(spark, small, tmp_path):
    path = str(tmp_path / "blocks")
    bricks.write_blocks(L.vec_cube(spark, small), path)
    two = bricks.read_blocks(spark, path, [1, 2])
    assert "PartitionFilters: [frame" in two._jdf.queryExecution().executedPlan().toString()
    assert two.count() == L.vec_cube(spark, small).filter("frame in (1, 2)").count()


@pytest.fixture()
def day_files(spark, small, tmp_path):
    folder = tmp_path / "days"
    events = L.read(spark, small, "events").withColumn("day", F.to_date("ts"))
    days = sorted(r["day"] for r in events.select("day").distinct().collect())
    for i, day in enumerate(days):
        events.filter(F.col("day") == day).drop("day").coalesce(1).write.parquet(str(folder / f"{i:02d}"))
    flat = tmp_path / "flat"
    flat.mkdir()
    for i, part in enumerate(sorted(folder.glob("*/part-*.parquet"))):
        (flat / f"{i:02d}.parquet").write_bytes(part.read_bytes())
        os.utime(flat / f"{i:02d}.parquet", (1_700_000_000 + 60 * i,) * 2)  # files are taken in order of time
    return flat, days


def test_stream_control_equals_batch(spark, small, day_files, tmp_path):
    flat, days = day_files
    sink = C.ControlSink(str(tmp_path / "control"), 1.02)
    C.run_stream(spark, str(flat), sink, str(tmp_path / "check")).awaitTermination()
    rows = sink.rows()
    loads = C.day_loads(L.read(spark, small, "events").withColumn("ts", F.col("ts").cast("timestamp"))).select(F.date_format("day.start", "yyyy-MM-dd").alias("d"), "events", "hot").orderBy("d").collect()
    want = C.batch_control([(r["d"], r["events"], r["hot"]) for r in loads], 1.02)
    assert len(rows) >= len(days) - 2
    for got, expected in zip(rows, want):
        assert got["day"] == expected["day"] and got["p_next"] == pytest.approx(expected["p_next"])
    # a second run finds nothing new and changes nothing
    C.run_stream(spark, str(flat), C.ControlSink(str(tmp_path / "control"), 1.02), str(tmp_path / "check")).awaitTermination()
    assert sink.rows() == rows


def test_late_rows_are_dropped(spark, tmp_path):
    folder = tmp_path / "late"
    schema = C.EVENTS
    at = lambda d, h: dt.datetime(2024, 1, d, h)
    # rows are held late against the watermark of the trigger before
    batches = [[(1, at(1, 1)), (2, at(1, 5))], [(3, at(3, 1))], [(7, at(3, 2))], [(4, at(1, 6)), (5, at(5, 1))], [(6, at(9, 1))]]
    for i, rows in enumerate(batches):
        spark.createDataFrame([(k, t, 1, "view", 50.0, "{}") for k, t in rows], schema).coalesce(1).write.parquet(str(folder / f"{i}"))
    flat = tmp_path / "flat_late"
    flat.mkdir()
    for i, part in enumerate(sorted(folder.glob("*/part-*.parquet"))):
        (flat / f"{i}.parquet").write_bytes(part.read_bytes())
        os.utime(flat / f"{i}.parquet", (1_700_000_000 + 60 * i,) * 2)
    sink = C.ControlSink(str(tmp_path / "late_control"), 1.0)
    q = C.run_stream(spark, str(flat), sink, str(tmp_path / "late_check"))
    q.awaitTermination()
    days = {r["day"]: r for r in sink.rows()}
    assert days["2024-01-01"]["t"] == pytest.approx(C.modelled_seconds(2, 2, 0.0))
    dropped = sum(int(s.numRowsDroppedByWatermark) for p in q.recentProgress for s in p.stateOperators)
    assert dropped >= 1  # restoring and saving operators may both count the row


@pytest.mark.parametrize("form", ["csv", "json"])
def test_control_logs_both_ways(spark, tmp_path, form):
    want = [("2024-01-01", 0.0, 1.5, 1.25, "seed", 12.5), ("2024-01-02", 12.5, 1.0, 1.25, "solve, a \"word\"", 11.5), ("2024-01-03", 11.5, None, 1.25, None, 11.5)]
    path = str(tmp_path / form)
    logs.write_control_log(spark.createDataFrame(want, logs.CONTROL), path, form)
    got = logs.read_control_log(spark, path, form)
    assert got.schema == logs.CONTROL
    assert sorted(tuple(r) for r in got.collect()) == want


def test_control_log_refuses_other_lines(spark, tmp_path):
    (tmp_path / "log.csv").write_text("day,p,t,target,branch,p_next\n2024-01-01,zero,1,1,seed,2\n")
    with pytest.raises(Exception, match="MALFORMED|FAILED_READ"):
        logs.read_control_log(spark, str(tmp_path / "log.csv")).collect()


def test_replayed_trigger_changes_nothing(spark, tmp_path):
    """The last trigger comes twice, the second time to a sink that knows only the logs."""
    batch = lambda *days: spark.createDataFrame([((dt.datetime(2024, 1, d),), 100 * d, d) for d in days], "day struct<start: timestamp>, events long, hot long")
    folder = str(tmp_path / "log")
    first = C.ControlSink(folder, 1.01)
    first(batch(1, 2), 0), first(batch(), 1), first(batch(3), 2)
    rows = first.rows()
    C.ControlSink(folder, 1.01)(batch(3), 2)
    assert first.rows() == rows
    want = C.batch_control([(f"2024-01-0{d}", 100 * d, d) for d in (1, 2, 3)], 1.01)
    assert [(r["day"], r["branch"]) for r in rows] == [(r["day"], r["branch"]) for r in want]
    assert [r["p_next"] for r in rows] == pytest.approx([r["p_next"] for r in want])


def _drained(spark, stream, name, checkpoint):
    stream.writeStream.format("memory").queryName(name).outputMode("append").option("checkpointLocation", str(checkpoint)).trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


def _batch_events(spark, small):
    return L.read(spark, small, "events").withColumn("ts", F.col("ts").cast("timestamp"))


@pytest.mark.parametrize("kind", ["sliding", "bursts"])
def test_stream_windows_equal_batch(spark, small, day_files, tmp_path, kind):
    """What a window stream has closed is what the batch says of it, and all that lies before the watermark is closed."""
    flat, _ = day_files
    plan, at = {"sliding": (C.sliding_loads, "span"), "bursts": (C.user_bursts, "burst")}[kind]
    stream = plan(C.read_events(spark, str(flat), files=10))
    columns = [f"{at}.start", f"{at}.end", *[c for c in stream.columns if c != at]]
    got = {tuple(r) for r in _drained(spark, stream, f"windows_{kind}", tmp_path / "check").select(*columns).collect()}
    events = _batch_events(spark, small)
    want = {tuple(r) for r in plan(events).select(*columns).collect()}
    closed = events.agg(F.max("ts")).first()[0] - dt.timedelta(hours=1)
    assert got <= want and {r for r in want if r[1] < closed} <= got and got


def test_stream_dedup_and_static_join(spark, small, day_files, tmp_path):
    flat, _ = day_files
    for k, path in enumerate(sorted(flat.glob("*.parquet"))):  # every file comes again at once
        again = flat / f"{path.stem}_again.parquet"
        again.write_bytes(path.read_bytes())
        os.utime(again, (1_700_000_000 + 60 * k + 30,) * 2)
    once = C.deduplicated(C.read_events(spark, str(flat), late="3 days", files=10))
    racks = C.with_racks(once, L.read(spark, small, "nation"), "user_id")
    got = _drained(spark, racks.select("event_id", "node", "rack"), "racks", tmp_path / "check")
    want = C.with_racks(_batch_events(spark, small), L.read(spark, small, "nation"), "user_id").select("event_id", "node", "rack")
    assert sorted(got.collect()) == sorted(want.collect())
