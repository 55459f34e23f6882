"""Stepping with only halos exchanged: regions stay where they are, in bucketed tables."""

from __future__ import annotations

import atexit
import uuid

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from slabwave.functions.physics import Coeffs
from slabwave.operators.kernel import Region
from slabwave.operators.slabs import LEVELS, PLAN_ROWS, Field, attach_halo, stored
from slabwave.plans.slicing import SlabPlan

HOME = "region int, y int, xc int, p0 binary, p1 binary, p2 binary, p3 binary"


def even_keys(spark: SparkSession, n: int) -> list[int]:
    """``n`` numbers of which each has a bucket of its own among ``n``, by Spark's hash; consecutive numbers would share some."""
    span = 4 * n + 16
    while True:
        rows = spark.range(span).select(F.col("id").cast("int").alias("k")).groupBy(F.pmod(F.hash("k"), F.lit(n)).alias("b")).agg(F.min("k").alias("k"))
        keys = sorted(r["k"] for r in rows.collect())
        if len(keys) == n:
            return keys
        span *= 2


class HaloRun:
    """A field in slabs, each in a bucket of its own of a table in the warehouse.

    Slabs have keys that fall into buckets of their own, so each is one task.
    A block reads the table bucket by bucket, so its rows aren't shuffled; what
    is shuffled are the rows within 2t of a border, to the slabs on the other
    side: of a slab of y rows and a halo of 2t, 4t rows of y. The result is a
    table bucketed alike, which counts once it is in the catalog: the one
    before is dropped after that, so a block that fails leaves it. ``t`` is at
    most a quarter of the least slab's rows, so a halo lies in the neighbours
    alone. A run with a ``name`` goes on from its newest table where there is
    one, in another session too, and its tables stay until drop(). All four
    levels are written after each block, whatever t.
    """

    def __init__(self, strips: DataFrame, plan: SlabPlan, f: Field, name: str | None = None):
        self.spark, self.plan, self.f = strips.sparkSession, plan, f
        self.least = min(b - a for a, b in zip(plan.bounds, plan.bounds[1:], strict=False))
        self.base, self.level = f"slabwave_halo_{name or uuid.uuid4().hex[:10]}", 0
        if name is None:  # nobody can name it later
            atexit.register(self._forget)
        self.keys = even_keys(self.spark, plan.slabs)
        done = sorted(int(t.name.rsplit("_", 1)[1]) for t in self.spark.catalog.listTables() if t.name.startswith(f"{self.base}_"))
        if done:
            self.level = done[-1]
            return
        whole = SlabPlan(plan.height, plan.width, 0, plan.bounds)
        home = attach_halo(strips, whole, f, trim_old=False).join(self._named(), F.col("region") == F.col("slab")).select(F.col("here").alias("region"), "y", "xc", *LEVELS)
        self._save(home.repartition(plan.slabs, "region"))

    def _forget(self) -> None:
        try:
            self.drop()
        except Exception:  # the session has ended before
            pass

    def _named(self) -> DataFrame:
        """(slab, here, before, after, y_lo, y_hi): keys of a slab and of its neighbours, null beyond the edges."""
        b, k, n = self.plan.bounds, self.keys, self.plan.slabs
        rows = [(s, k[s], k[s - 1] if s else None, k[s + 1] if s + 1 < n else None, b[s], b[s + 1]) for s in range(n)]
        out = self.spark.createDataFrame(rows, "slab int, here int, before int, after int, y_lo int, y_hi int")
        return F.broadcast(out) if n <= PLAN_ROWS else out

    def _save(self, rows: DataFrame) -> None:
        # sorted by y, so that a border's filter skips the row groups within
        rows.write.format("parquet").bucketBy(self.plan.slabs, "region").sortBy("y").mode("overwrite").saveAsTable(f"{self.base}_{self.level}")

    def table(self) -> DataFrame:
        return self.spark.table(f"{self.base}_{self.level}")

    def borders(self, t: int) -> DataFrame:
        """(to, n_y, n_xc, n_p0..n_p3) of the rows that the next or the previous slab reads, under that slab's number."""
        rows = self.table().join(self._named(), F.col("region") == F.col("here"))
        up = rows.where((F.col("y") < F.col("y_lo") + 2 * t) & F.col("before").isNotNull()).withColumn("region", F.col("before"))
        down = rows.where((F.col("y") >= F.col("y_hi") - 2 * t) & F.col("after").isNotNull()).withColumn("region", F.col("after"))
        return up.unionByName(down).select(F.col("region").alias("to"), *[F.col(c).alias(f"n_{c}") for c in ("y", "xc", *LEVELS)])

    def block(self, t: int, k: Coeffs) -> DataFrame:
        if 2 * t > self.least:
            raise ValueError("a halo reaches beyond the neighbouring slab")
        f, bounds, slab = self.f, self.plan.bounds, {k: s for s, k in enumerate(self.keys)}

        def run(own: pa.Table, near: pa.Table) -> pa.Table:
            region = own.column("region")[0].as_py()
            y_lo, y_hi = bounds[slab[region]], bounds[slab[region] + 1]
            held = Region((y_lo, y_hi, 0, f.width), (f.height, f.width), t, f.kind, f.spec)
            for part, mark in ((own, ""), (near, "n_")):
                ys, xcs = part.column(f"{mark}y").to_pylist(), part.column(f"{mark}xc").to_pylist()
                for i, name in enumerate(LEVELS):
                    col = part.column(mark + name)
                    for j, (y, xc) in enumerate(zip(ys, xcs, strict=True)):
                        held.load(i, y, xc * f.chunk, col[j].as_buffer(), min(f.chunk, f.width - xc * f.chunk))
            held.advance(k)
            return pa.Table.from_batches(stored(held, f, 4, ("region", "y", "xc", *LEVELS), {"region": region}))

        return self.table().groupBy("region").cogroup(self.borders(t).groupBy("to")).applyInArrow(run, HOME)

    def run(self, steps: int, t: int, k: Coeffs) -> DataFrame:
        """Strips after ``steps`` steps from the first in blocks of ``t``; each block's table, named after its newest level, replaces the one before."""
        while self.level < steps:
            n = min(t, steps - self.level)
            old = self.level
            out = self.block(n, k)
            self.level = old + n
            try:
                self._save(out)
            except BaseException:
                self.level = old
                raise
            self.spark.sql(f"DROP TABLE {self.base}_{old}")
        return self.table().select("y", "xc", *LEVELS)

    def drop(self) -> None:
        self.spark.sql(f"DROP TABLE IF EXISTS {self.base}_{self.level}")
