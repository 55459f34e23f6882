"""The cell engine: stepping by windows or by joins, for small fields, sparse fields and as an oracle."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from slabwave.functions.physics import SPACE_WEIGHTS, Coeffs, new_level, step
from slabwave.operators.slabs import region_back

LEVELS = ("p0", "p1", "p2", "p3")


def run_cells(history: DataFrame, steps: int, k: Coeffs, cut_every: int = 4) -> DataFrame:
    """``steps`` window steps; the plan is cut by a reliable checkpoint every ``cut_every`` where a folder for it is set.

    Without that folder the plan grows with each step, and a window puts a whole
    row or column of the field in one task: for fields of test size, as an oracle.
    """
    spark = history.sparkSession
    reliable = spark.sparkContext.getCheckpointDir() is not None
    now = history.select("y", "x", *LEVELS)
    for s in range(1, steps + 1):
        now = step(now, k)
        if reliable and s % cut_every == 0 and s < steps:
            now = now.checkpoint()
    return now


def neighbour_sums(sparse: DataFrame, p: str = "p0") -> DataFrame:
    """(y, x, sx, sy) wherever a point within reach isn't zero: each point gives its share to nine, which add up by key.

    The order of the sums isn't fixed, so the last bits may differ from the
    windows'. The shares are partial aggregates; work follows the points that
    aren't zero, not the lattice.
    """
    offsets = [F.struct(F.lit(dy).alias("dy"), F.lit(dx).alias("dx"), F.lit(wx).alias("wx"), F.lit(wy).alias("wy")) for dy, dx, wx, wy in [(0, 0, SPACE_WEIGHTS[2], SPACE_WEIGHTS[2]), *((0, d, SPACE_WEIGHTS[d + 2], 0.0) for d in (-2, -1, 1, 2)), *((d, 0, 0.0, SPACE_WEIGHTS[d + 2]) for d in (-2, -1, 1, 2))]]
    spread = sparse.select("y", "x", p, F.explode(F.array(*offsets)).alias("o"))
    at = [(F.col("y") + F.col("o.dy")).alias("y"), (F.col("x") + F.col("o.dx")).alias("x")]
    given = spread.select(*at, (F.col(p) * F.col("o.wx")).alias("sx"), (F.col(p) * F.col("o.wy")).alias("sy"))
    return given.groupBy("y", "x").agg((F.sum("sx") / 12.0).alias("sx"), (F.sum("sy") / 12.0).alias("sy"))


def run_cells_sparse(sparse: DataFrame, steps: int, k: Coeffs, size: tuple[int, int], cut_every: int = 4) -> DataFrame:
    """As run_cells() over points of which one level at least isn't zero; all others are zero."""
    now = sparse.select("y", "x", *LEVELS)
    reliable = sparse.sparkSession.sparkContext.getCheckpointDir() is not None
    for s in range(1, steps + 1):
        near = neighbour_sums(now.where("p0 <> 0")).where((F.col("y") >= 0) & (F.col("y") < size[0]) & (F.col("x") >= 0) & (F.col("x") < size[1]))
        both = now.join(near, ["y", "x"], "full").fillna(0.0)
        new = new_level(*(F.col(c) for c in LEVELS), F.col("sx"), F.col("sy"), k)
        now = both.select("y", "x", new.alias("p0"), F.col("p0").alias("p1"), F.col("p1").alias("p2"), F.col("p2").alias("p3")).where("p0 <> 0 or p1 <> 0 or p2 <> 0 or p3 <> 0")
        if reliable and s % cut_every == 0 and s < steps:
            now = now.checkpoint()
    return now


def roi(history: DataFrame, rows: tuple[int, int], cols: tuple[int, int], steps: int, k: Coeffs, size: tuple[int, int]) -> DataFrame:
    """A rectangle after ``steps`` steps, from the rows and columns it depends on alone.

    The bounds go to the scan as filters; a filter above the windows couldn't.
    """
    y0, y1, x0, x1 = region_back(rows, cols, steps, size)
    part = history.where((F.col("y") >= y0) & (F.col("y") < y1) & (F.col("x") >= x0) & (F.col("x") < x1))
    out = run_cells(part, steps, k)
    return out.where((F.col("y") >= rows[0]) & (F.col("y") < rows[1]) & (F.col("x") >= cols[0]) & (F.col("x") < cols[1]))
