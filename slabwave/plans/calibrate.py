"""Calibration of the cost model on the machine at hand, and runs of the experiment workloads."""

from __future__ import annotations

import time
from collections.abc import Sequence

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from slabwave.functions.codec import SCHEMES, CodecSpec, decode, encode, unpack
from slabwave.functions.physics import Coeffs
from slabwave.operators import slabs
from slabwave.operators.kernel import simulate
from slabwave.plans import slicing
from slabwave.plans.costmodel import Job, Machine
from slabwave.sources.levels import LevelStore

RUN_LOG = "workload string, scheme string, t int, rep int, slabs int, blocks int, runtime_ms double, bytes_in long, bytes_out long, cells long"


def calibrate_compute(spark: SparkSession, k: Coeffs, schemes: dict[str, CodecSpec] = SCHEMES, size: int = 256, steps: int = 10, repeats: int = 3) -> dict[str, float]:
    """Seconds of a point's step for each scheme: small runs, each in one task, the least of repeats."""

    def run(batches):
        import pandas as pd

        for batch in batches:
            rows = []
            for name in batch["scheme"]:
                start = np.zeros((size, size), np.float32)
                start[size // 2, size // 2] = 1
                best = float("inf")
                for _ in range(repeats):
                    began = time.perf_counter()
                    simulate([start] * 4, steps, k, schemes[name])
                    best = min(best, time.perf_counter() - began)
                rows.append((name, best / (size * size * steps)))
            yield pd.DataFrame(rows, columns=["scheme", "cell_s"])

    base = spark.createDataFrame([(s,) for s in sorted(schemes)], "scheme string").coalesce(1)
    return {r["scheme"]: r["cell_s"] for r in base.mapInPandas(run, "scheme string, cell_s double").collect()}


def calibrate_transfer(spark: SparkSession, megabytes: int = 64, repeats: int = 3) -> float:
    """Bytes a second of strips written to the level store and read back, both ways counted."""
    rows = spark.range(megabytes * 16).select(F.col("id").cast("int").alias("y"), F.lit(0).alias("xc"), *[F.unhex(F.repeat(F.sha2(F.concat(F.col("id").cast("string"), F.lit(p)), 512), 256)).alias(p) for p in slabs.LEVELS])
    best = float("inf")
    for n in range(repeats):
        store = LevelStore(spark)
        began = time.time()
        store.commit(rows, n).agg(*[F.max(p) for p in slabs.LEVELS]).collect()
        best = min(best, time.time() - began)
        store.drop()
    return 2 * megabytes * 16 * 4 * 16384 / best


def run_workload(start: DataFrame, name: str, job: Job, machine: Machine, k: Coeffs, ts: Sequence[int], schemes: dict[str, CodecSpec] = SCHEMES, repeats: int = 5, resident: bool = True, precision: str = "single", buffers: int = 1) -> DataFrame:
    """run_log of blocked stepping over schemes, t and repeats, and of the run without slices; codings before and after aren't timed.

    ``start`` has cells (y, x, p0..p3), or points (y, x, amp) of a field that is zero elsewhere.
    """
    spark = start.sparkSession
    rows = []
    for scheme, spec in schemes.items():
        f = slabs.Field(job.height, job.width, job.width, precision, spec)
        first = LevelStore(spark)
        strips = first.commit(slabs.sparse_strips(start, f) if "amp" in start.columns else slabs.to_strips(start, f), 0)
        for t in ts:
            if slicing.max_rows(job.width, t, f.ratio, machine.memory) < 1:
                continue  # no slab fits
            plan = slicing.plan_slabs(job.height, job.width, t, f.ratio, machine.memory)
            moved = slicing.bytes_moved(plan.frame(spark), job.width, t, f.ratio).first()
            blocks = -(-job.steps // t)
            for rep in range(repeats):
                rows.append((name, scheme, t, rep, plan.slabs, blocks, _timed(spark, strips, lambda n, f=f: slicing.plan_slabs(job.height, job.width, n, f.ratio, machine.memory), f, job.steps, t, k, buffers), blocks * moved["bytes_in"], blocks * moved["bytes_out"], job.height * job.width * job.steps))
        if resident and scheme == "none":
            whole = lambda n: slicing.SlabPlan(job.height, job.width, n, (0, job.height))
            for rep in range(repeats):
                rows.append((name, "resident", job.steps, rep, 1, 1, _timed(spark, strips, whole, f, job.steps, job.steps, k), 16 * job.height * job.width, 16 * job.height * job.width, job.height * job.width * job.steps))
        first.drop()
    return spark.createDataFrame(rows, RUN_LOG)


def _timed(spark, strips, plan, f, steps, t, k, buffers=1) -> float:
    store = LevelStore(spark)
    began = time.time()
    slabs.run_field(strips, plan, f, steps, t, k, store, buffers=buffers)
    took = (time.time() - began) * 1000
    store.drop()
    return took


def codec_overhead_steps(cells: DataFrame, f: slabs.Field, k: Coeffs, steps: int = 10) -> dict[str, float]:
    """Seconds of the coding before and the decoding after, and how many steps of the same field they are worth."""
    spark = cells.sparkSession
    store = LevelStore(spark)
    began = time.time()
    strips = store.commit(slabs.to_strips(cells, f), 0)
    first = time.time() - began
    run = LevelStore(spark)
    began = time.time()
    out = slabs.run_field(strips, lambda n: slicing.SlabPlan(f.height, f.width, n, tuple(slicing.balanced(f.height, 4))), f, steps, min(5, steps), k, run)
    each = (time.time() - began) / steps
    began = time.time()
    slabs.to_cells(out, f).write.format("noop").mode("overwrite").save()
    last = time.time() - began
    store.drop()
    run.drop()
    return {"first_s": first, "last_s": last, "steps": (first + last) / each}


def error_workload(spark: SparkSession, height: int, width: int, steps: int, k: Coeffs, schemes: dict[str, CodecSpec] = SCHEMES, slabs_of: int = 4, t: int = 4) -> DataFrame:
    """(scheme, step, max_abs, mean_abs, rmse) of a centre pulse against double precision, all runs by the slab engine.

    For fields of any size: each block of ``t`` (at most four) steps commits
    its levels, and those of a coded run are held against those of the exact
    run by strips, one equi-join a block. The table has a row a scheme and step.
    """
    if not 1 <= t <= 4:
        raise ValueError("a block of more than four steps leaves levels out")
    points = spark.createDataFrame([(height // 2, width // 2, 1.0)], "y int, x int, amp double")
    plan = lambda n: slicing.SlabPlan(height, width, n, tuple(slicing.balanced(height, min(slabs_of, height))))
    runs = {"exact": slabs.Field(height, width, width, "double")} | {name: slabs.Field(height, width, width, "single", spec) for name, spec in schemes.items()}
    state: dict[str, tuple[LevelStore, DataFrame]] = {}
    for name, f in runs.items():
        first = LevelStore(spark)
        state[name] = LevelStore(spark), first.commit(slabs.sparse_strips(points, f), 0)
    rows = []
    exact = runs["exact"]
    for done in range(t, steps + t, t):
        upto = min(done, steps)
        for name, f in runs.items():
            store, first = state[name]
            slabs.run_field(first, plan, f, upto, t, k, store)
        n = upto - (done - t)  # levels of this block
        truth = state["exact"][0].read(upto)
        for name in schemes:
            f = runs[name]

            def errors(batches, f=f, n=n):
                import pandas as pd

                for b in batches:
                    out = []
                    for r in b.itertuples(index=False):
                        for i in range(n):
                            d = unpack(r[1 + i], f.spec, f.kind).astype(float) - unpack(r[1 + n + i], exact.spec, exact.kind)
                            out.append((i, float(np.abs(d).max()), float(np.abs(d).sum()), float((d * d).sum()), len(d)))
                    yield pd.DataFrame(out, columns=["i", "top", "total", "square", "n"])

            names = [f"p{i}" for i in range(n)]
            both = state[name][0].read(upto).join(truth.select("y", "xc", *[F.col(p).alias(f"e{p}") for p in names]), ["y", "xc"])
            part = both.select("y", *names, *[f"e{p}" for p in names]).mapInPandas(errors, "i int, top double, total double, square double, n long")
            for r in part.groupBy("i").agg(F.max("top").alias("top"), F.sum("total").alias("total"), F.sum("square").alias("square"), F.sum("n").alias("n")).collect():
                rows.append((name, upto - r["i"], r["top"], r["total"] / r["n"], (r["square"] / r["n"]) ** 0.5))
    for store, _ in state.values():
        store.drop()
    return spark.createDataFrame(sorted(rows), "scheme string, step int, max_abs double, mean_abs double, rmse double")


def column_cost(df: DataFrame, col: str, spec: CodecSpec) -> DataFrame:
    """(name, rows, raw_bytes, coded_bytes, scan_s, code_s): a column's bytes as singles and in the code, and the seconds of reading it and of coding and decoding it on the way."""

    def seconds(value) -> float:
        began = time.time()
        df.agg(F.sum(value.cast("double"))).collect()
        return time.time() - began

    scan = seconds(F.col(col))
    coded = seconds(decode(encode(F.col(col), spec), spec))
    return df.agg(F.count(col).alias("rows")).select(F.lit(col).alias("name"), "rows", (F.col("rows") * 4).alias("raw_bytes"), (F.col("rows") * spec.bytes).alias("coded_bytes"), F.lit(scan).alias("scan_s"), F.lit(coded).alias("code_s"))
