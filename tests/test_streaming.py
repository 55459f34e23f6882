import datetime as dt

from conftest import SF
from pyspark.sql import functions as F

from slabwave.sources.tables import events
from slabwave.streaming import signals


def test_windows_and_sessions_equal_the_batch(spark):
    e = events(spark, SF)
    for width, slide in (("6 hours", None), ("6 hours", "2 hours")):
        got = signals.drain(signals.window_errors(signals.read_events(spark, SF), width, slide), "w", "complete")
        want = signals.window_errors(e, width, slide)
        assert got.exceptAll(want).count() == want.exceptAll(got).count() == 0
    got = signals.drain(signals.session_counts(signals.read_events(spark, SF)), "s", "complete")
    want = signals.session_counts(e)
    assert got.exceptAll(want).count() == want.exceptAll(got).count() == 0


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    at = dt.datetime(2024, 1, 1)
    parts = [[0, 60, 600], [1200], [5, 1300]]  # minutes; the last file's first row is far behind the watermark
    for n, minutes in enumerate(parts):
        rows = [(n * 10 + k, at + dt.timedelta(minutes=m), 1.0) for k, m in enumerate(minutes)]
        spark.createDataFrame(rows, "event_id long, ts timestamp, value double").coalesce(1).write.parquet(f"{tmp_path}/in/{n}")
    stream = spark.readStream.schema("event_id long, ts timestamp, value double").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").option("latestFirst", "false").parquet(f"{tmp_path}/in")
    counted = stream.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour")).count()
    out, late = signals.dropped_late(counted.select("window.start", "count"), "late")
    assert late == 1
    assert dt.datetime(2024, 1, 1) in {r["start"] for r in out.collect()}
    assert sum(r["count"] for r in out.collect()) <= 5


def test_once(spark):
    e = signals.read_events(spark, SF)
    twice = e.unionByName(e)
    assert signals.drain(signals.once(twice), "once").count() == events(spark, SF).count()


def test_upsert_goes_on_where_it_was(spark, tmp_path):
    """New files after a restart are merged into the newest result; a batch that is run again changes nothing."""
    schema = "user_id long, event_id long, value double"

    def write(name, rows):
        spark.createDataFrame(rows, schema).coalesce(1).write.parquet(f"{tmp_path}/in/{name}")

    def run():
        stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in")
        return sorted(map(tuple, signals.upsert(stream, ["user_id"], "event_id", "u", f"file://{tmp_path}/out").collect()))

    write("a", [(1, 1, 0.5), (2, 2, 0.25)])
    write("b", [(1, 3, 1.5)])
    assert run() == [(1, 3, 1.5), (2, 2, 0.25)]
    write("c", [(2, 9, 4.0), (3, 4, 8.0)])
    assert run() == run() == [(1, 3, 1.5), (2, 9, 4.0), (3, 4, 8.0)]
    import shutil

    newest = max(int(p.name.split("=")[1]) for p in (tmp_path / "out").glob("batch=*"))
    (tmp_path / "out" / "state" / "commits" / str(newest)).unlink()  # the batch was written and not committed: it runs again
    for crc in (tmp_path / "out" / "state" / "commits").glob(f".{newest}.crc"):
        crc.unlink()
    shutil.rmtree(tmp_path / "out" / f"batch={newest}")
    assert run() == [(1, 3, 1.5), (2, 9, 4.0), (3, 4, 8.0)]
