"""Stepping fields larger than a task's memory: slabs or tiles with halos, t steps between exchanges."""

from __future__ import annotations

import time
from collections.abc import Iterator, Sequence
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from slabwave.functions.codec import CodecSpec, pack, unpack
from slabwave.functions.physics import Coeffs
from slabwave.operators.kernel import Region
from slabwave.plans.slicing import GRIDS, SlabPlan, TilePlan
from slabwave.sources.levels import LevelStore

STRIP = "y int, xc int, p0 binary, p1 binary, p2 binary, p3 binary"
LEVELS = ("p0", "p1", "p2", "p3")
OUT_BYTES = 8 << 20  # of a region's result that are strips at once
PLAN_ROWS = 200_000  # regions of a plan that is broadcast, some 20 MB; a larger one is joined by Spark's choice


@dataclass(frozen=True)
class Field:
    """Size of a field, columns of a strip's chunk, and how its values are stored."""

    height: int
    width: int
    chunk: int
    precision: str = "single"
    spec: CodecSpec = CodecSpec.none()

    @property
    def kind(self) -> type:
        return np.float64 if self.precision == "double" else np.float32

    @property
    def ratio(self) -> float:
        """Stored bytes over those of a single-precision value."""
        return self.spec.ratio * (2 if self.precision == "double" and not self.spec.bits else 1)


def to_strips(cells: DataFrame, f: Field) -> DataFrame:
    """Strips of (y, x, p0..p3) cells: levels of a row's chunk as stored bytes. Points without a cell are zero.

    The one shuffle is by (y, chunk); values are coded on the way, which is
    the coding before the first step.
    """
    rows = cells.groupBy("y", F.floor(F.col("x") / f.chunk).cast("int").alias("xc")).agg(F.sort_array(F.collect_list(F.struct("x", *LEVELS))).alias("c"))
    rows = rows.select("y", "xc", "c.x", *[F.col(f"c.{p}").alias(p) for p in LEVELS])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: dict[str, list[bytes]] = {p: [] for p in LEVELS}
            for k in range(len(b)):
                xc = b.column(1)[k].as_py()
                x = b.column(2)[k].values.to_numpy() - xc * f.chunk
                n = min(f.chunk, f.width - xc * f.chunk)
                for i, p in enumerate(LEVELS):
                    v = np.zeros(n, f.kind)
                    v[x] = b.column(3 + i)[k].values.to_numpy()
                    out[p].append(pack(v, f.spec))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), *(pa.array(out[p], pa.binary()) for p in LEVELS)], names=["y", "xc", *LEVELS])

    return rows.mapInArrow(run, STRIP)


def sparse_strips(points: DataFrame, f: Field) -> DataFrame:
    """Strips whose four levels hold the (y, x, amp) ``points`` and are zero elsewhere.

    Only the points are shuffled, by row and chunk; zeros are made where the
    strips are. Of points at one place the greatest amplitude counts.
    """
    spark = points.sparkSession
    chunks = -(-f.width // f.chunk)
    at = points.groupBy("y", "x").agg(F.max("amp").alias("amp")).groupBy("y", F.floor(F.col("x") / f.chunk).cast("int").alias("xc")).agg(F.collect_list(F.struct("x", F.col("amp").cast("double").alias("amp"))).alias("c"))
    every = spark.range(f.height * chunks).select(F.floor(F.col("id") / chunks).cast("int").alias("y"), (F.col("id") % chunks).cast("int").alias("xc"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k in range(len(b)):
                y, xc, some = (b.column(i)[k].as_py() for i in range(3))
                v = np.zeros(min(f.chunk, f.width - xc * f.chunk), f.kind)
                for p in some or ():
                    v[p["x"] - xc * f.chunk] = p["amp"]
                data = pa.array([pack(v, f.spec)], pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array([y], pa.int32()), pa.array([xc], pa.int32()), data, data, data, data], names=["y", "xc", *LEVELS])

    return every.join(at, ["y", "xc"], "left").select("y", "xc", "c").mapInArrow(run, STRIP)


def to_cells(strips: DataFrame, f: Field) -> DataFrame:
    """(y, x, p0..p3 double, or those of the levels that ``strips`` have) of strips; the decoding after the last step. Narrow."""
    names = [p for p in LEVELS if p in strips.columns]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k in range(len(b)):
                v = [unpack(b.column(2 + i)[k].as_buffer(), f.spec, f.kind).astype(np.float64) for i in range(len(names))]
                y, xc = b.column(0)[k].as_py(), b.column(1)[k].as_py()
                x = np.arange(len(v[0]), dtype=np.int32) + np.int32(xc * f.chunk)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(x), y, np.int32)), pa.array(x), *map(pa.array, v)], names=["y", "x", *names])

    return strips.select("y", "xc", *names).mapInArrow(run, ", ".join(["y int", "x int", *(f"{p} double" for p in names)]))


def attach_halo(strips: DataFrame, plan: SlabPlan | TilePlan, f: Field, trim_old: bool = True) -> DataFrame:
    """Strips with the region that reads them; a strip near a border goes to several.

    An equi-join on coarse bands of rows (and columns) as high as the highest
    region with its halo: a region meets two or three bands, a band as many
    regions, whatever their number; the exact bounds are a filter on top. The
    plan is broadcast while it has at most PLAN_ROWS regions. With ``trim_old``
    the three older levels aren't sent in the outermost two rows of a halo,
    where no step reads them.
    """
    spark = strips.sparkSession
    regions = region_count(plan)
    down = plan.slabs if isinstance(plan, TilePlan) else plan
    high = max(z - a for a, z in zip(down.bounds, down.bounds[1:], strict=False)) + 4 * down.t
    band = lambda lo, hi, size: F.explode(F.sequence(F.floor(F.col(lo) / size), F.floor((F.col(hi) - 1) / size)))
    if isinstance(plan, TilePlan):
        wide = -(-(max(z - a for a, z in zip(plan.x_bounds, plan.x_bounds[1:], strict=False)) + 4 * down.t) // f.chunk) * f.chunk
        p = plan.frame(spark).withColumnRenamed("tile", "region").withColumn("_cy", band("read_lo", "read_hi", high)).withColumn("_cx", band("read_x_lo", "read_x_hi", wide))
        on = (F.col("y") >= F.col("read_lo")) & (F.col("y") < F.col("read_hi")) & (F.col("xc") * f.chunk < F.col("read_x_hi")) & ((F.col("xc") + 1) * f.chunk > F.col("read_x_lo"))
        near = (F.floor(F.col("y") / high) == F.col("_cy")) & (F.floor(F.col("xc") * f.chunk / wide) == F.col("_cx"))
    else:
        p = plan.frame(spark).withColumnRenamed("slab", "region").withColumns({"x_lo": F.lit(0), "x_hi": F.lit(f.width)}).withColumn("_cy", band("read_lo", "read_hi", high))
        on = (F.col("y") >= F.col("read_lo")) & (F.col("y") < F.col("read_hi"))
        near = F.floor(F.col("y") / high) == F.col("_cy")
    out = strips.join(F.broadcast(p) if regions <= PLAN_ROWS else p, near & on)
    if trim_old:
        t = (plan.slabs if isinstance(plan, TilePlan) else plan).t
        needed = (F.col("y") >= F.col("y_lo") - 2 * (t - 1)) & (F.col("y") < F.col("y_hi") + 2 * (t - 1))
        out = out.withColumns({c: F.when(needed, F.col(c)) for c in LEVELS[1:]})
    return out.select("region", "y_lo", "y_hi", "x_lo", "x_hi", "y", "xc", *LEVELS)


def quiet_regions(strips: DataFrame, plan: SlabPlan | TilePlan, f: Field) -> DataFrame:
    """(region) of those whose four levels are zero in region and halo; their result is zero."""
    silent = F.lit(True)
    for p in LEVELS:
        silent = silent & (F.coalesce(F.translate(F.hex(p), "0", ""), F.lit("")) == "")
    seen = attach_halo(strips, plan, f, trim_old=False).groupBy("region").agg(F.bool_and(silent).alias("quiet"))
    return seen.where("quiet").select("region")


def region_count(plan: SlabPlan | TilePlan) -> int:
    return plan.slabs.slabs * (len(plan.x_bounds) - 1) if isinstance(plan, TilePlan) else plan.slabs


def stored(region: Region, f: Field, levels: int, names: Sequence[str], fixed: dict | None = None) -> Iterator[pa.RecordBatch]:
    """Rows of STRIP of what a region keeps, some megabytes at a time; levels from ``levels`` on are null."""
    y_lo, y_hi, x_lo, x_hi = region.keep
    each = max(1, OUT_BYTES // max(1, 4 * 4 * min(f.chunk, x_hi - x_lo)))
    places = [(y, x) for y in range(y_lo, y_hi) for x in range(x_lo, x_hi, f.chunk)]
    for at in range(0, len(places), each):
        part = places[at : at + each]
        cols = [pa.array([v] * len(part), pa.int32()) for v in (fixed or {}).values()]
        cols += [pa.array([y for y, _ in part], pa.int32()), pa.array([x // f.chunk for _, x in part], pa.int32())]
        cols += [pa.array([region.data(i, y, x, min(f.chunk, x_hi - x)) for y, x in part] if i < levels else [None] * len(part), pa.binary()) for i in range(4)]
        yield pa.RecordBatch.from_arrays(cols, names=list(names))


def ahead(items: Iterator) -> Iterator:
    """``items`` with the next one made by a thread of its own while the caller works on one."""
    with ThreadPoolExecutor(1) as pool:
        coming = pool.submit(next, items, None)
        while (item := coming.result()) is not None:
            coming = pool.submit(next, items, None)
            yield item


def advance_block(strips: DataFrame, plan: SlabPlan | TilePlan, f: Field, t: int, k: Coeffs, compress_at: str = "step", skip_quiet: bool = False, levels: int = 4, hold: str = "values", buffers: int = 1) -> DataFrame:
    """Strips ``t`` steps on: one exchange, each region computed in one task on its own.

    A strip's levels may stand in several rows, each with some of them. A
    region's task reads batch by batch into the four grids of a Region, which
    the plan has fitted to the memory, and writes batch by batch from them:
    besides the grids it holds one batch (Spark's Arrow limit, 64 MB unless
    set) or OUT_BYTES of output. Of the result the newest ``levels`` levels are
    given, the others are null.

    With ``buffers`` 2 a task has several regions, two for each core at least
    where there are so many, in order, and reads one while it computes the one
    before: it holds two, so grids are held in codes where there is a code
    (with numbers, two regions of a two-byte plan would exceed its memory).
    """
    if buffers == 2 and f.spec.bits and compress_at == "step":
        hold = "codes"
    sent = attach_halo(strips, plan, f)
    regions, idle = region_count(plan), None
    if skip_quiet:
        quiet = quiet_regions(strips, plan, f)
        quiet = F.broadcast(quiet) if regions <= PLAN_ROWS else quiet
        sent = sent.join(quiet, "region", "left_anti")
        # all levels are zero there: any one stands for all
        mine = attach_halo(strips, plan, f, False).join(quiet, "region", "left_semi").where("y >= y_lo and y < y_hi and p0 is not null").where((F.col("xc") * f.chunk >= F.col("x_lo")) & (F.col("xc") * f.chunk < F.col("x_hi")))
        idle = mine.select("y", "xc", *[(F.col("p0") if i < levels else F.lit(None).cast("binary")).alias(p) for i, p in enumerate(LEVELS)])

    def loaded(batches: Iterator[pa.RecordBatch]) -> Iterator[Region]:
        """Regions as soon as all their strips are read; a region's strips come one after another."""
        at, region = None, None
        for b in batches:
            ids, ys, xcs = (b.column(c).to_numpy() for c in ("region", "y", "xc"))
            for j in range(len(b)):
                if ids[j] != at:
                    if region is not None:
                        yield region
                    keep = tuple(b.column(c)[j].as_py() for c in ("y_lo", "y_hi", "x_lo", "x_hi"))
                    at, region = ids[j], Region(keep, (f.height, f.width), t, f.kind, f.spec, compress_at, hold)
                x = int(xcs[j]) * f.chunk
                for i, p in enumerate(LEVELS):
                    data = b.column(p)[j]
                    if data.is_valid:
                        region.load(i, int(ys[j]), x, data.as_buffer(), min(f.chunk, f.width - x))
            del b
        if region is not None:
            yield region

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for region in ahead(loaded(batches)) if buffers == 2 else loaded(batches):
            region.advance(k)
            yield from stored(region, f, levels, ("y", "xc", *LEVELS))
            del region

    if buffers == 2:
        tasks = min(-(-regions // 2), max(1, strips.sparkSession.sparkContext.defaultParallelism))
        dealt = sent.repartitionById(tasks, F.floor(F.col("region") * tasks / regions).cast("int")).sortWithinPartitions("region")
    else:
        dealt = sent.repartitionById(regions, F.col("region"))
    out = dealt.mapInArrow(run, STRIP)
    return out if idle is None else out.unionByName(idle)


@dataclass
class RunLog:
    """What each block took; rows are those of the run_log schema."""

    rows: list[tuple] = field(default_factory=list)


def whole_strips(strips: DataFrame) -> DataFrame:
    """One row a strip of rows that have some of its levels each."""
    return strips.groupBy("y", "xc").agg(*[F.first(p, ignorenulls=True).alias(p) for p in LEVELS])


def run_field(strips: DataFrame, plan_for, f: Field, steps: int, t: int, k: Coeffs, store: LevelStore, compress_at: str = "step", skip_quiet: bool = False, log: RunLog | None = None, diverged: float | None = None, hold: str = "values", buffers: int = 1) -> DataFrame:
    """Strips after ``steps`` steps in blocks of ``t``; the last block may be shorter.

    ``plan_for(t)`` gives the regions for blocks of t steps. After each block
    its newest min(t, 4) levels, all that are new, are committed to ``store``
    under the newest level's number; the next block reads the four newest
    levels from as many folders as have them. So a run goes on from the last
    committed block; the job's end is the only barrier. With ``diverged`` the
    run stops where a value reaches it.
    """
    now = store.resume(strips)
    while store.level < steps:
        n = min(t, steps - store.level)
        began = time.time()
        block = advance_block(now, plan_for(n), f, n, k, compress_at, skip_quiet, min(n, 4), hold, buffers)
        store.commit(block.select("y", "xc", *LEVELS[: min(n, 4)]), store.level + n)
        now = store.newest(strips)
        if log is not None:
            log.rows.append((store.level, n, time.time() - began))
        if diverged is not None:
            top = to_cells(store.read(store.level), f).agg(F.max(F.abs("p0")).alias("m")).first()["m"]
            if top is not None and not top < diverged:
                raise ArithmeticError(f"the field has left the range at level {store.level}: {top}")
    return now if store.complete() else whole_strips(now)


def run_resident(strips: DataFrame, f: Field, steps: int, k: Coeffs, store: LevelStore) -> DataFrame:
    """Without slicing: one region, all steps in one block."""
    return run_field(strips, lambda t: SlabPlan(f.height, f.width, t, (0, f.height)), f, steps, steps, k, store)


def region_back(rows: tuple[int, int], cols: tuple[int, int], steps: int, size: tuple[int, int]) -> tuple[int, int, int, int]:
    """Source rows and columns that a rectangle depends on ``steps`` steps later: two more on each side for each step."""
    r = 2 * steps
    return max(0, rows[0] - r), min(size[0], rows[1] + r), max(0, cols[0] - r), min(size[1], cols[1] + r)


__all__ = ["GRIDS", "Field", "RunLog", "advance_block", "attach_halo", "quiet_regions", "region_back", "run_field", "run_resident", "sparse_strips", "to_cells", "to_strips"]
