"""Predicted run time of blocked stepping, as closed forms over a frame of parameters."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Seconds of one point's step for each scheme, as measured on the published device.
CELL_COST = {"none": 1.95e-10, "3-byte": 2.61e-10, "2-byte": 2.13e-10}
RATIO = {"none": 1.0, "3-byte": 0.75, "2-byte": 0.5}


@dataclass(frozen=True)
class Machine:
    """Bytes of fast memory, and bytes a second between it and where the field is."""

    memory: float = 200e6
    rate: float = 5.2e9


@dataclass(frozen=True)
class Job:
    width: int = 40960
    height: int = 1024
    steps: int = 50


def schemes_frame(spark: SparkSession, cost: dict[str, float] = CELL_COST) -> DataFrame:
    return spark.createDataFrame([(s, RATIO.get(s, 1.0), c) for s, c in cost.items()], "scheme string, lam double, cell_s double")


def predict(frame: DataFrame, overlap: bool = True, balanced: bool = False) -> DataFrame:
    """``frame`` (scheme, lam, cell_s, width, height, steps, memory, rate, t) with the parts of the prediction.

    Slabs as high as the memory allows; rows where none fits are left out.
    With ``overlap`` moving and computing hide each other, without it they add
    up. With ``balanced`` slabs are as high as a balanced plan's highest one and
    bytes are those of its rows, not of all the memory.
    """
    t, x = F.col("t"), F.col("width")
    out = frame.withColumn("rows_per_slab", (F.floor(F.col("memory") / (40.0 * F.col("lam") * x)) - 4 * t).cast("long")).where("rows_per_slab > 0")
    if balanced:
        out = out.withColumn("rows_per_slab", F.ceil(F.col("height") / F.ceil(F.col("height") / F.col("rows_per_slab"))).cast("long")).withColumn("memory", 40.0 * F.col("lam") * x * (F.col("rows_per_slab") + 4 * t))
    y = F.col("rows_per_slab")
    out = out.withColumns({"blocks": F.ceil(F.col("steps") / t).cast("long"), "slabs": F.ceil(F.col("height") / y).cast("long")})
    share = 0.4 + F.least(t, F.lit(4)) / 10.0 * y / (y + 4 * t)
    parts = F.col("blocks") * F.col("slabs")
    out = out.withColumns({
        "bytes_in": 0.4 * F.col("memory"), "bytes_out": F.least(t, F.lit(4)) / 10.0 * y / (y + 4 * t) * F.col("memory"),
        "cells_per_block": (x * (y * t + 2 * t * (t - 1))).cast("long"), "transfer_s": share * F.col("memory") / F.col("rate"),
    })
    out = out.withColumn("compute_s", F.col("cell_s") * F.col("cells_per_block"))
    whole = F.greatest("transfer_s", "compute_s") if overlap else F.col("transfer_s") + F.col("compute_s")
    return out.withColumns({"total_ms": parts * whole * 1000.0, "bound": F.when(F.col("compute_s") >= F.col("transfer_s"), "compute").otherwise("transfer")})


def sweep(spark: SparkSession, job: Job = Job(), machine: Machine = Machine(), ts: Sequence[int] = range(1, 60), cost: dict[str, float] = CELL_COST, overlap: bool = True, balanced: bool = False, fields: DataFrame | None = None) -> DataFrame:
    """Predictions for every scheme and t; with ``fields`` for each of its rows, whose height takes the place of the job's."""
    steps = spark.range(min(ts), max(ts) + 1).select(F.col("id").cast("int").alias("t"))
    frame = schemes_frame(spark, cost).crossJoin(steps)
    const = {"width": F.lit(job.width).cast("long"), "height": F.lit(job.height).cast("long"), "steps": F.lit(job.steps).cast("long"), "memory": F.lit(float(machine.memory)), "rate": F.lit(float(machine.rate))}
    if fields is not None:
        frame = fields.crossJoin(F.broadcast(frame))
        del const["height"]
    return predict(frame.withColumns(const), overlap, balanced)


def best_t(predicted: DataFrame, by: Sequence[str] = ("scheme",)) -> DataFrame:
    """(by..., best_t, best_ms): least predicted time, ties to smaller t."""
    return predicted.groupBy(*by).agg(F.min(F.struct("total_ms", "t")).alias("m")).select(*by, F.col("m.t").alias("best_t"), F.col("m.total_ms").alias("best_ms"))


def crossover_t(predicted: DataFrame, by: Sequence[str] = ("scheme",)) -> DataFrame:
    """(by..., crossover_t): least t whose computing hides its moving; null where it never does."""
    return predicted.groupBy(*by).agg(F.min(F.when(F.col("bound") == "compute", F.col("t"))).alias("crossover_t"))


def feasible_t(predicted: DataFrame, by: Sequence[str] = ("scheme",)) -> DataFrame:
    return predicted.groupBy(*by).agg(F.max("t").alias("max_t"), F.count(F.lit(1)).alias("feasible"))


def jumps(predicted: DataFrame, by: Sequence[str] = ("scheme",)) -> DataFrame:
    """Where one step more in a block makes the run slower, with the numbers of slabs on either side."""
    w = Window.partitionBy(*by).orderBy("t")
    out = predicted.withColumns({"next_ms": F.lead("total_ms").over(w), "next_slabs": F.lead("slabs").over(w)})
    return out.where("next_ms > total_ms").select(*by, "t", "slabs", "next_slabs", "total_ms", "next_ms")


def beneficial_width(spark: SparkSession, machine: Machine, widths: Sequence[int], ts: Sequence[int] = range(1, 51), rule: str = "last_loss", job: Job = Job(), cost: dict[str, float] = CELL_COST) -> DataFrame:
    """(scheme, width): from which width a scheme's best time beats that without a code.

    rule 'last_loss': the widest that loses; 'first_win': the narrowest that wins.
    """
    grid = spark.createDataFrame([(int(w),) for w in widths], "width long").crossJoin(spark.range(min(ts), max(ts) + 1).select(F.col("id").cast("int").alias("t"))).crossJoin(schemes_frame(spark, cost))
    const = {"height": F.lit(job.height).cast("long"), "steps": F.lit(job.steps).cast("long"), "memory": F.lit(float(machine.memory)), "rate": F.lit(float(machine.rate))}
    best = best_t(predict(grid.withColumns(const)), ("scheme", "width"))
    plain = best.where("scheme = 'none'").select("width", F.col("best_ms").alias("plain_ms"))
    both = best.where("scheme <> 'none'").join(plain, "width", "left").withColumn("wins", F.coalesce(F.col("best_ms") < F.col("plain_ms"), F.lit(True)))
    edge = F.max(F.when(~F.col("wins"), F.col("width"))) if rule == "last_loss" else F.min(F.when(F.col("wins"), F.col("width")))
    return both.groupBy("scheme").agg(edge.alias("width"))


def predict_sql(ts: str = "range(1, 60)", job: Job = Job(), machine: Machine = Machine(), overlap: bool = True, fields: str | None = None) -> str:
    """The same prediction for DuckDB, as a common table expression body named by the caller. ``fields``: a SELECT with height."""
    rows = ", ".join(f"('{s}', {RATIO[s]!r}e0, {c!r}::DOUBLE)" for s, c in CELL_COST.items())
    whole = "greatest(transfer_s, compute_s)" if overlap else "(transfer_s + compute_s)"
    height, each = (f"{job.height}::BIGINT AS height", "") if fields is None else ("f.*", f", ({fields}) AS f")
    return f"""SELECT *, blocks * slabs * {whole} * 1000e0 AS total_ms, CASE WHEN compute_s >= transfer_s THEN 'compute' ELSE 'transfer' END AS bound FROM (
        SELECT *, cell_s * cells_per_block AS compute_s FROM (
        SELECT *, 0.4e0 * memory AS bytes_in, least(t, 4) / 10e0 * rows_per_slab / (rows_per_slab + 4 * t) * memory AS bytes_out,
               (width * (rows_per_slab * t + 2 * t * (t - 1)))::BIGINT AS cells_per_block,
               (0.4e0 + least(t, 4) / 10e0 * rows_per_slab / (rows_per_slab + 4 * t)) * memory / rate AS transfer_s FROM (
        SELECT *, ceil(steps / t)::BIGINT AS blocks, ceil(height / rows_per_slab)::BIGINT AS slabs FROM (
        SELECT *, (floor(memory / (40e0 * lam * width)) - 4 * t)::BIGINT AS rows_per_slab FROM (
        SELECT scheme, lam, cell_s, t::INT AS t, {job.width}::BIGINT AS width, {height}, {job.steps}::BIGINT AS steps, {machine.memory!r}::DOUBLE AS memory, {machine.rate!r}::DOUBLE AS rate
        FROM (VALUES {rows}) AS c(scheme, lam, cell_s), {ts} AS r(t){each})) WHERE rows_per_slab > 0)))"""
