"""Measures of error, run time, volume and balance."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from slabwave.functions.codec import SCHEMES, CodecSpec
from slabwave.functions.physics import Coeffs
from slabwave.operators.kernel import advance


def error_summary(a: DataFrame, b: DataFrame, keys: Sequence[str] = ("y", "x"), p: str = "p0") -> DataFrame:
    """(points, max_abs, mean_abs, rmse, bias) of ``a`` against the reference ``b``."""
    d = F.col("a.v").cast("double") - F.col("b.v").cast("double")
    both = a.select(*keys, F.col(p).alias("v")).alias("a").join(b.select(*keys, F.col(p).alias("v")).alias("b"), list(keys)).select(d.alias("d"))
    return both.agg(F.count(F.lit(1)).alias("points"), F.max(F.abs("d")).alias("max_abs"), F.avg(F.abs("d")).alias("mean_abs"), F.sqrt(F.avg(F.col("d") * F.col("d"))).alias("rmse"), F.avg("d").alias("bias"))


def max_abs_error(a: DataFrame, b: DataFrame, keys: Sequence[str] = ("y", "x"), p: str = "p0") -> DataFrame:
    return error_summary(a, b, keys, p).select("max_abs")


def max_rel_error(a: DataFrame, b: DataFrame, keys: Sequence[str] = ("y", "x"), p: str = "p0", floor: float = 1e-6) -> DataFrame:
    """Largest error over the size of the reference, where that is above ``floor``."""
    ref, got = F.col("b.v").cast("double"), F.col("a.v").cast("double")
    both = a.select(*keys, F.col(p).alias("v")).alias("a").join(b.select(*keys, F.col(p).alias("v")).alias("b"), list(keys))
    return both.where(F.abs(ref) > floor).agg(F.max(F.abs(got - ref) / F.abs(ref)).alias("max_rel"), F.count(F.lit(1)).alias("points"))


def agrees(a: DataFrame, b: DataFrame, tolerance: float, **options) -> DataFrame:
    return max_abs_error(a, b, **options).select((F.col("max_abs") <= tolerance).alias("agrees"))


def field_stats(history: DataFrame, n: int = 2) -> DataFrame:
    """(points, max_abs, energy, outside): energy is the sum of squares, outside the points that the code's range leaves out."""
    return history.agg(F.count(F.lit(1)).alias("points"), F.max(F.abs("p0")).alias("max_abs"), F.sum(F.col("p0") * F.col("p0")).alias("energy"), F.count_if(F.abs("p0") >= float(2.0**n)).alias("outside"))


def error_curve(spark: SparkSession, height: int, width: int, steps: int, k: Coeffs, schemes: dict[str, CodecSpec] = SCHEMES, amp: float = 1.0) -> DataFrame:
    """(scheme, step, max_abs, mean_abs, rmse) of a centre pulse against the double-precision run, each scheme in a task of its own.

    For fields that one task can hold; see errors of slab runs by error_summary().
    """
    names = sorted(schemes)

    def run(batches):
        for batch in batches:
            for name in batch["scheme"]:
                start = np.zeros((height, width))
                start[height // 2, width // 2] = amp
                yield _curve_of(name, start, steps, k, schemes[name])

    base = spark.createDataFrame([(n,) for n in names], "scheme string").repartition(len(names), "scheme")
    return base.mapInPandas(run, CURVE)


CURVE = "scheme string, step int, max_abs double, mean_abs double, rmse double"


def _curve_of(name: str, start: np.ndarray, steps: int, k: Coeffs, spec: CodecSpec):
    import pandas as pd

    whole = (0, start.shape[0], 0, start.shape[1]), start.shape
    exact, coded = [start] * 4, [start.astype(np.float32)] * 4
    rows = []
    for s in range(1, steps + 1):
        exact = advance(exact, 0, 0, *whole, 1, k)
        coded = advance(coded, 0, 0, *whole, 1, k, spec)
        d = coded[0].astype(float) - exact[0]
        rows.append((name, s, float(np.abs(d).max()), float(np.abs(d).mean()), float(np.sqrt((d * d).mean()))))
    return pd.DataFrame(rows, columns=["scheme", "step", "max_abs", "mean_abs", "rmse"])


def field_error_curve(cells: DataFrame, width: int, steps: int, k: Coeffs, schemes: dict[str, CodecSpec] = SCHEMES) -> DataFrame:
    """error_curve() of a field: all points (y, x, p) of a lattice whose first row is 0, which one task can hold."""
    names = cells.sparkSession.createDataFrame([(n,) for n in sorted(schemes)], "scheme string")

    def run(key, points):
        start = points.sort_values(["y", "x"])["p"].to_numpy().reshape(-1, width)
        return _curve_of(key[0], start, steps, k, schemes[key[0]])

    return cells.crossJoin(F.broadcast(names)).groupBy("scheme").applyInPandas(run, CURVE)


def linear_fit(curve: DataFrame, first: int = 20) -> DataFrame:
    """(scheme, slope, r2) of the error over the first steps."""
    return curve.where(F.col("step") <= first).groupBy("scheme").agg(F.regr_slope("max_abs", F.col("step").cast("double")).alias("slope"), F.regr_r2("max_abs", F.col("step").cast("double")).alias("r2"))


def lag_correlations(curve: DataFrame, lo: int = 2, hi: int = 24) -> DataFrame:
    """(scheme, lag, r): correlation of the error's step changes with themselves ``lag`` steps on."""
    w = Window.partitionBy("scheme").orderBy("step")
    d = curve.withColumn("d", F.col("max_abs") - F.lag("max_abs").over(w)).where("d is not null").select("scheme", "step", "d")
    lags = d.sparkSession.range(lo, hi + 1).select(F.col("id").cast("int").alias("lag"))
    a = d.crossJoin(F.broadcast(lags)).withColumn("to", F.col("step") + F.col("lag")).alias("a")
    both = a.join(d.alias("b"), (F.col("a.scheme") == F.col("b.scheme")) & (F.col("a.to") == F.col("b.step")))
    return both.groupBy(F.col("a.scheme").alias("scheme"), "lag").agg(F.corr("a.d", "b.d").alias("r"))


def dominant_period(curve: DataFrame, lo: int = 2, hi: int = 24) -> DataFrame:
    """(scheme, period): the lag of the strongest correlation; a report, not a claim."""
    return lag_correlations(curve, lo, hi).groupBy("scheme").agg(F.max_by("lag", "r").alias("period"))


def min_runtime(log: DataFrame, by: Sequence[str] = ("workload", "scheme", "t")) -> DataFrame:
    """Least and mean run time over repeats."""
    return log.groupBy(*by).agg(F.min("runtime_ms").alias("min_ms"), F.avg("runtime_ms").alias("mean_ms"), F.count(F.lit(1)).alias("reps"))


def speedup(log: DataFrame, base: str = "none") -> DataFrame:
    """(workload, scheme, best_ms, speedup): best time of each scheme over that of ``base``."""
    best = log.groupBy("workload", "scheme").agg(F.min("runtime_ms").alias("best_ms"))
    plain = best.where(F.col("scheme") == base).select("workload", F.col("best_ms").alias("base_ms"))
    return best.join(plain, "workload").select("workload", "scheme", "best_ms", (F.col("base_ms") / F.col("best_ms")).alias("speedup"))


def lambda_scaling(log: DataFrame, ratio: dict[str, float]) -> DataFrame:
    """At t = 1, time over that without a code, beside the ratio of bytes that a transfer-bound run would show."""
    one = log.where("t = 1").groupBy("workload", "scheme").agg(F.min("runtime_ms").alias("ms"))
    plain = one.where("scheme = 'none'").select("workload", F.col("ms").alias("plain"))
    lam = F.create_map(*[x for s, r in ratio.items() for x in (F.lit(s), F.lit(r))])
    return one.join(plain, "workload").select("workload", "scheme", (F.col("ms") / F.col("plain")).alias("measured"), lam[F.col("scheme")].alias("expected"))


def validate_model(log: DataFrame, predicted: DataFrame, by: Sequence[str] = ("scheme",)) -> DataFrame:
    """(by..., rank_corr, mape, same_best): predicted against measured over t; of equal times the smaller t is best."""
    got = log.groupBy(*by, "t").agg(F.min("runtime_ms").alias("ms"))
    both = got.join(predicted.select(*by, "t", "total_ms"), [*by, "t"])
    ra, rb = (F.rank().over(Window.partitionBy(*by).orderBy(c)).cast("double") for c in ("ms", "total_ms"))
    best = F.min_by("t", F.struct("ms", "t")) == F.min_by("t", F.struct("total_ms", "t"))
    return both.withColumns({"ra": ra, "rb": rb}).groupBy(*by).agg(F.corr("ra", "rb").alias("rank_corr"), F.avg(F.abs(F.col("total_ms") - F.col("ms")) / F.col("ms")).alias("mape"), best.alias("same_best"))
