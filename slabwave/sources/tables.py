"""Readers of the given tables and round trips through other formats."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """events with ts as TIMESTAMP, which watermarks need."""
    return table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def round_trip(df: DataFrame, kind: str, folder: str | None = None, **options: str) -> DataFrame:
    """``df`` written as json, csv, orc or parquet and read back with its own schema, nothing inferred."""
    spark = df.sparkSession
    path = folder or fresh_path(spark, kind)
    df.write.format(kind).options(**options).mode("overwrite").save(path)
    return spark.read.format(kind).options(**options).schema(df.schema).load(path)


def write_strips(strips: DataFrame, level: int, plan: DataFrame, path: str) -> None:
    """Strips of a level under level=.../slab=..., in the order of y: a reader of a slab or a level opens its folders alone.

    ``plan`` has slab, y_lo and y_hi (a row a slab, joined as Spark sees fit).
    """
    rows = strips.join(plan.select("slab", "y_lo", "y_hi"), (F.col("y") >= F.col("y_lo")) & (F.col("y") < F.col("y_hi"))).drop("y_lo", "y_hi").withColumn("level", F.lit(level))
    rows.repartition("slab").sortWithinPartitions("slab", "y").write.mode("append").partitionBy("level", "slab").parquet(path)


def append_log(log: DataFrame, path: str) -> DataFrame:
    """The run log at ``path`` with the rows of ``log`` added."""
    log.write.mode("append").parquet(path)
    return log.sparkSession.read.schema(log.schema).parquet(path)


def write_curve(curve: DataFrame, path: str) -> DataFrame:
    """A curve as CSV with a header, in the order of its scheme and step, and what a reader gets from it."""
    curve.repartitionByRange("scheme", "step").sortWithinPartitions("scheme", "step").write.mode("overwrite").option("header", True).csv(path)
    return curve.sparkSession.read.schema(curve.schema).option("header", True).csv(path)


def fresh_path(spark: SparkSession, name: str) -> str:
    base = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.sql.warehouse.dir")
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex[:12]}"
