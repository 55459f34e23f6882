"""Slabs and tiles: how a field is cut so that each part fits the memory of one task."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

GRIDS = 10  # two sets of five levels, so that one part moves while another is computed


def floor_div(a: Column, b: Column) -> Column:
    return F.floor(a / b)


def max_rows(width: int, t: int, ratio: float, memory: float, grids: int = GRIDS) -> int:
    """Rows of the highest slab that ``t`` steps of can run in ``memory`` bytes; 0 or less: none."""
    return int(memory / (4 * grids * ratio * width) // 1) - 4 * t


def fits(width: int, rows: int, t: int, ratio: float, memory: float, grids: int = GRIDS) -> bool:
    """A point takes 4 * ratio bytes in each grid, and each step two rows more on either side."""
    return 4 * grids * ratio * width * (rows + 4 * t) <= memory


def balanced(total: int, parts: int, multiple: int = 1) -> list[int]:
    """Bounds of ``parts`` stretches whose sizes differ by one ``multiple`` at most; what isn't a multiple is in the first."""
    units = total // multiple
    cuts = [0, *(((k * units) // parts) * multiple + total % multiple for k in range(1, parts)), total]
    return cuts


@dataclass(frozen=True)
class SlabPlan:
    """Row bounds of slabs for blocks of t steps."""

    height: int
    width: int
    t: int
    bounds: tuple[int, ...]

    @property
    def slabs(self) -> int:
        return len(self.bounds) - 1

    def frame(self, spark: SparkSession) -> DataFrame:
        """slab, y_lo, y_hi, read_lo, read_hi, rows: reads reach 2t rows beyond either side, cut at the edge."""
        n, halo = self.slabs, 2 * self.t
        cuts = F.array(*[F.lit(b) for b in self.bounds]) if n < 500 else None
        if cuts is None:
            rows = [(k, self.bounds[k], self.bounds[k + 1]) for k in range(n)]
            base = spark.createDataFrame(rows, "slab int, y_lo int, y_hi int")
        else:
            k = F.col("id").cast("int")
            base = spark.range(n).select(k.alias("slab"), F.get(cuts, k).cast("int").alias("y_lo"), F.get(cuts, k + 1).cast("int").alias("y_hi"))
        return base.select("slab", "y_lo", "y_hi", F.greatest(F.lit(0), F.col("y_lo") - halo).alias("read_lo"), F.least(F.lit(self.height), F.col("y_hi") + halo).alias("read_hi"), (F.col("y_hi") - F.col("y_lo")).alias("rows"))


def plan_slabs(height: int, width: int, t: int, ratio: float, memory: float, row_multiple: int = 1, grids: int = GRIDS) -> SlabPlan:
    """The fewest balanced slabs that fit; the last one's height is a multiple of ``row_multiple``."""
    most = max_rows(width, t, ratio, memory, grids)
    if most < max(1, row_multiple):
        raise ValueError(f"{t} steps don't fit: a slab of one row needs {4 * grids * ratio * width * (1 + 4 * t):.0f} bytes")
    n = -(-height // most)
    while True:
        bounds = balanced(height, n, row_multiple)
        if max(b - a for a, b in zip(bounds, bounds[1:], strict=False)) <= most:
            return SlabPlan(height, width, t, tuple(bounds))
        n += 1


def plan_slabs_frame(sizes: DataFrame) -> DataFrame:
    """Bounds of all slabs for each (height, width, t, ratio, memory) row, by columns alone.

    slab k of n is [floor(k * height / n), floor((k + 1) * height / n)).
    """
    most = F.floor(F.col("memory") / (F.lit(40.0) * F.col("ratio") * F.col("width"))) - 4 * F.col("t")
    some = sizes.withColumn("most", most).where("most > 0").withColumn("slabs", F.ceil(F.col("height") / F.col("most")).cast("int"))
    each = some.withColumn("slab", F.explode(F.sequence(F.lit(0), F.col("slabs") - 1)))
    lo, hi = F.floor(F.col("slab") * F.col("height") / F.col("slabs")), F.floor((F.col("slab") + 1) * F.col("height") / F.col("slabs"))
    each = each.withColumn("y_lo", lo.cast("int")).withColumn("y_hi", hi.cast("int"))
    halo = 2 * F.col("t")
    return each.withColumn("read_lo", F.greatest(F.lit(0), F.col("y_lo") - halo).cast("int")).withColumn("read_hi", F.least(F.col("height"), F.col("y_hi") + halo).cast("int")).withColumn("rows", (F.col("y_hi") - F.col("y_lo")).cast("int"))


@dataclass(frozen=True)
class TilePlan:
    """Slabs cut into columns too, for fields whose rows alone are too wide; tiles are whole column chunks."""

    slabs: SlabPlan
    x_bounds: tuple[int, ...]

    def frame(self, spark: SparkSession) -> DataFrame:
        halo, width = 2 * self.slabs.t, self.slabs.width
        cols = [(k, a, b, max(0, a - halo), min(width, b + halo)) for k, (a, b) in enumerate(zip(self.x_bounds, self.x_bounds[1:], strict=False))]
        across = spark.createDataFrame(cols, "tx int, x_lo int, x_hi int, read_x_lo int, read_x_hi int")
        down = self.slabs.frame(spark)
        return down.crossJoin(F.broadcast(across)).withColumn("tile", F.col("slab") * len(cols) + F.col("tx"))


def plan_tiles(height: int, width: int, t: int, ratio: float, memory: float, chunk: int, grids: int = GRIDS) -> TilePlan:
    """Tiles of whole ``chunk``-wide columns, about square, that fit with a halo of 2t on all sides."""
    points = memory / (4 * grids * ratio)
    side = int(points**0.5) - 4 * t
    if side < 1 or (chunk + 4 * t) * (1 + 4 * t) > points:
        raise ValueError(f"{t} steps don't fit: a tile of {chunk} columns and one row is too large")
    wide = min(width, max(chunk, side // chunk * chunk))
    tall = max(1, min(height, int(points // (wide + 4 * t)) - 4 * t))
    n = -(-width // wide)
    chunks = -(-width // chunk)
    xs = [min(width, (k * chunks // n) * chunk) for k in range(n)] + [width]
    widest = max(b - a for a, b in zip(xs, xs[1:], strict=False))
    tall = max(1, min(tall, int(points // (widest + 4 * t)) - 4 * t))
    return TilePlan(SlabPlan(height, width, t, tuple(balanced(height, -(-height // tall)))), tuple(xs))


def ghost_overhead(plan: DataFrame, t: int) -> DataFrame:
    """(useful, ghost, computed, share): rows read beyond those kept, and row-steps with the region that shrinks, for one block."""
    steps = F.expr(f"aggregate(sequence(1, {t}), 0L, (a, k) -> a + least(read_hi, y_hi + 2 * ({t} - k)) - greatest(read_lo, y_lo - 2 * ({t} - k)))")
    return plan.agg(F.sum("rows").cast("long").alias("useful"), F.sum(F.col("read_hi") - F.col("read_lo") - F.col("rows")).cast("long").alias("ghost"), F.sum(steps).cast("long").alias("computed")).withColumn("share", F.col("ghost") / F.col("useful"))


def bytes_moved(plan: DataFrame, width: int, t: int, ratio: float) -> DataFrame:
    """(bytes_in, bytes_out) of one block: four levels of all rows read, min(t, 4) of those kept."""
    point = 4 * ratio * width
    return plan.agg((F.sum(F.col("read_hi") - F.col("read_lo")) * (4 * point)).cast("long").alias("bytes_in"), (F.sum("rows") * (min(t, 4) * point)).cast("long").alias("bytes_out"))
