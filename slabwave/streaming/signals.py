"""Live signals: coding, windows, late rows, state, joins and monitoring, each run until its input is used up."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from slabwave.functions.codec import CodecSpec, decode, encode, in_range
from slabwave.functions.physics import d1t_backward, d2t_backward

SIGNAL = CodecSpec(23, n=10)


def read_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """events as a stream of files, ts as TIMESTAMP for watermarks."""
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    files = spark.readStream.schema(schema).option("maxFilesPerTrigger", 4)
    stream = files.load(path) if _is_folder(spark, path) else files.option("pathGlobFilter", "events.parquet").load(sf_dir)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def _is_folder(spark: SparkSession, path: str) -> bool:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(p).isDirectory()


def _folder(spark: SparkSession, name: str) -> str:
    base = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.sql.warehouse.dir")
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex[:12]}"


def drain(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """What a stream gives for the input that there is, as a table: exactly once, by file sink and checkpoint."""
    spark = stream.sparkSession
    out, at = _folder(spark, name), _folder(spark, f"{name}-state")
    writer = stream.writeStream.option("checkpointLocation", at).trigger(availableNow=True)
    if mode == "append":
        q = writer.outputMode("append").format("parquet").option("path", out).start()
    else:

        def put(batch: DataFrame, _: int) -> None:
            batch.write.mode("overwrite").parquet(out)

        q = writer.outputMode(mode).foreachBatch(put).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def coded(events: DataFrame, spec: CodecSpec = SIGNAL) -> DataFrame:
    """(event_id, ts, code, restored, error, ok): rows outside the code's range have ok false."""
    v = F.col("value")
    restored = decode(encode(v, spec), spec).cast("double")
    return events.select("event_id", "ts", encode(v, spec).alias("code"), restored.alias("restored"), (restored - v).alias("error"), in_range(v, spec.n).alias("ok"))


def window_errors(events: DataFrame, width: str = "6 hours", slide: str | None = None, late: str = "1 hour", spec: CodecSpec = SIGNAL) -> DataFrame:
    """(start, end, rows, max_error): errors of the code by tumbling or sliding window."""
    c = coded(events.withWatermark("ts", late), spec)
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return c.groupBy(w.alias("w")).agg(F.count(F.lit(1)).alias("rows"), F.max(F.abs("error")).alias("max_error")).select("w.start", "w.end", "rows", "max_error")


def session_counts(events: DataFrame, gap: str = "2 hours", late: str = "1 hour") -> DataFrame:
    """(user_id, start, end, rows): sessions of a user."""
    w = F.session_window("ts", gap)
    return events.withWatermark("ts", late).groupBy(w.alias("w"), "user_id").agg(F.count(F.lit(1)).alias("rows")).select("user_id", "w.start", "w.end", "rows")


def with_customers(events: DataFrame, customers: DataFrame) -> DataFrame:
    """Stream-static join: events by market segment of the customer whose key is the user's."""
    return events.join(customers.select("c_custkey", "c_mktsegment"), events["user_id"] == customers["c_custkey"]).select("event_id", "user_id", "c_mktsegment")


def once(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each event_id once within the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "value")


RATES = T.StructType([T.StructField("user_id", T.LongType()), T.StructField("event_id", T.LongType()), T.StructField("rate", T.DoubleType()), T.StructField("curvature", T.DoubleType())])


class FourLevels(StatefulProcessor):
    """Keeps a user's newest four samples and gives the one-sided differences at each new one.

    Samples of a batch are taken in the order of event_id; a user with fewer
    than four so far gives null.
    """

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.past = handle.getListState("past", T.StructType([T.StructField("v", T.DoubleType())]))

    def handleInputRows(self, key, rows, timerValues) -> Iterator:
        import pandas as pd

        past = [r[0] for r in self.past.get()]
        out = []
        for chunk in sorted((r for part in rows for r in part.itertuples(index=False)), key=lambda r: r.event_id):
            past = [float(chunk.value), *past[:3]]
            full = len(past) == 4
            out.append((int(key[0]), int(chunk.event_id), d1t_backward(*past) if full else None, d2t_backward(*past) if full else None))
        self.past.put([(v,) for v in past])
        yield pd.DataFrame(out, columns=["user_id", "event_id", "rate", "curvature"])

    def close(self) -> None:
        pass


def signal_rates(events: DataFrame) -> DataFrame:
    """(user_id, event_id, rate, curvature) by FourLevels; needs the RocksDB state store."""
    return events.select("user_id", "event_id", "value").groupBy("user_id").transformWithStateInPandas(statefulProcessor=FourLevels(), outputStructType=RATES, outputMode="Append", timeMode="None")


def upsert(stream: DataFrame, keys: list[str], order: str, name: str, folder: str | None = None) -> DataFrame:
    """Monitoring sink: each key's row of greatest ``order`` so far, merged batch by batch into ``folder``.

    A batch's result goes to a folder of its own, made from the newest finished
    one before it. So a batch that is replayed gives the same again, and a
    stream started anew on the same ``folder`` goes on where it was: its
    checkpoint stands there too. The newest two results stay.
    """
    spark = stream.sparkSession
    base = folder or _folder(spark, name)

    def finished() -> list[int]:
        p = spark._jvm.org.apache.hadoop.fs.Path(base)
        fs = p.getFileSystem(spark._jsc.hadoopConfiguration())
        names = [x.getPath().getName() for x in fs.listStatus(p)] if fs.exists(p) else []
        ids = sorted(int(x.split("=")[1]) for x in names if x.startswith("batch="))
        return [n for n in ids if fs.exists(spark._jvm.org.apache.hadoop.fs.Path(f"{base}/batch={n}/_SUCCESS"))]

    def put(batch: DataFrame, n: int) -> None:
        before = [k for k in finished() if k < n]
        both = batch.unionByName(spark.read.schema(batch.schema).parquet(f"{base}/batch={before[-1]}")) if before else batch
        newest = both.groupBy(*keys).agg(F.max_by(F.struct(*[c for c in both.columns if c not in keys]), order).alias("r")).select(*keys, "r.*")
        newest.select(*batch.columns).write.mode("overwrite").parquet(f"{base}/batch={n}")
        for old in before[:-1]:
            p = spark._jvm.org.apache.hadoop.fs.Path(f"{base}/batch={old}")
            p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)

    q = stream.writeStream.option("checkpointLocation", f"{base}/state").trigger(availableNow=True).foreachBatch(put).start()
    q.awaitTermination()
    done = finished()
    return spark.read.schema(stream.schema).parquet(f"{base}/batch={done[-1]}") if done else spark.createDataFrame([], stream.schema)


def in_turn(rows: DataFrame, parts: list) -> DataFrame:
    """A stream that gives the rows of each condition of ``parts`` as a batch of its own, in their order."""
    spark, folder = rows.sparkSession, _folder(rows.sparkSession, "in-turn")
    for n, part in enumerate(parts):
        rows.where(part).coalesce(1).write.parquet(f"{folder}/{n}")
    return spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(folder)


def dropped_late(stream: DataFrame, name: str = "late") -> tuple[DataFrame, int]:
    """A drained stream, and how many rows its watermark has dropped."""
    spark = stream.sparkSession
    out = _folder(spark, name)
    q = stream.writeStream.option("checkpointLocation", f"{out}-state").option("path", out).format("parquet").trigger(availableNow=True).start()
    q.awaitTermination()
    late = sum(int(s.numRowsDroppedByWatermark) for p in q.recentProgress for s in p.stateOperators)
    return spark.read.schema(stream.schema).parquet(out), late


STREAMS: dict[str, Callable[[DataFrame], DataFrame]] = {"coded": coded, "window_errors": window_errors, "session_counts": session_counts, "once": once, "signal_rates": signal_rates}
