"""Physical plans: what is pushed to scans, what is broadcast, and where there is no exchange."""

import re

import numpy as np
from conftest import SF
from pyspark.sql import functions as F

from slabwave import catalog, relational  # noqa: F401
from slabwave.functions import codec
from slabwave.functions.codec import CodecSpec
from slabwave.operators import cells, halo_exchange, slabs
from slabwave.plans import slicing
from slabwave.sources import grids
from slabwave.sources.tables import table


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_scans_are_pruned(spark):
    p = plan(catalog.QUERIES["scan_lineitem_pruned"](spark, SF))
    assert "PushedFilters: [IsNotNull(l_shipdate)" in p and "GreaterThanOrEqual(l_shipdate" in p
    read = re.search(r"ReadSchema: struct<([^>]*)>", p)[1]
    assert set(re.findall(r"(\w+):", read)) == {"l_orderkey", "l_quantity", "l_shipdate"}


def test_codes_stay_in_generated_code_without_exchange(spark):
    df = table(spark, SF, "lineitem").select(codec.quantise(F.col("l_quantity"), CodecSpec(15, n=6)).alias("v"))
    p = plan(df)
    assert "*(1) Project" in p and "Exchange" not in p and "Python" not in p


def test_a_region_of_interest_filters_its_scan(spark, tmp_path):
    catalog.vectors(spark, SF).write.parquet(f"{tmp_path}/h")
    p = plan(cells.roi(spark.read.parquet(f"{tmp_path}/h"), (100, 110), (20, 40), 3, catalog.K, (500, 64)))
    assert "GreaterThanOrEqual(y,94)" in p and "LessThan(y,116)" in p and "GreaterThanOrEqual(x,14)" in p


def strips(spark, tmp_path, height=48, width=16):
    f = slabs.Field(height, width, width)
    slabs.to_strips(grids.centre_pulse(spark, height, width), f).write.parquet(f"{tmp_path}/s")
    return spark.read.parquet(f"{tmp_path}/s"), f


def test_a_block_has_one_exchange_and_one_slab_a_task(spark, tmp_path):
    s, f = strips(spark, tmp_path)
    out = slabs.advance_block(s, slicing.SlabPlan(48, 16, 2, (0, 7, 19, 30, 41, 48)), f, 2, catalog.K)
    p = plan(out)
    assert len(re.findall(r"Exchange (?!.*Broadcast)", p)) == 1 and "NestedLoop" not in p and "BroadcastHashJoin" in p
    rows = out.groupBy(F.spark_partition_id().alias("p")).agg(F.min("y").alias("a"), F.max("y").alias("z")).collect()
    assert sorted((r["a"], r["z"]) for r in rows) == [(0, 6), (7, 18), (19, 29), (30, 40), (41, 47)]


def test_only_halos_are_exchanged(spark, tmp_path):
    s, f = strips(spark, tmp_path)
    run = halo_exchange.HaloRun(s, slicing.SlabPlan(48, 16, 2, (0, 12, 24, 36, 48)), f)
    p = plan(run.block(2, catalog.K))
    left = p[p.index("FlatMapCoGroups") : p.index("Exchange hashpartitioning")]
    assert "Bucketed: true" in left and "FileScan" in left and p.count("Exchange hashpartitioning") == 1
    keys = halo_exchange.even_keys(spark, 37)
    homes = spark.createDataFrame([(k,) for k in keys], "k int").select(F.pmod(F.hash("k"), F.lit(37)).alias("b")).distinct().count()
    assert homes == 37
    out = slabs.to_cells(run.run(5, 2, catalog.K), f).orderBy("y", "x").toPandas()["p0"].to_numpy().reshape(48, 16)
    from slabwave.operators.kernel import simulate

    start = np.zeros((48, 16), np.float32)
    start[24, 8] = 1
    assert np.array_equal(out, simulate([start] * 4, 5, catalog.K)[0].astype(float))
    run.drop()


def test_a_named_run_goes_on_where_it_was(spark, tmp_path):
    s, f = strips(spark, tmp_path)
    plan_of = slicing.SlabPlan(48, 16, 2, (0, 12, 24, 36, 48))
    name = "goes_on"
    one = halo_exchange.HaloRun(s, plan_of, f, name)
    one.run(2, 2, catalog.K)
    two = halo_exchange.HaloRun(s, plan_of, f, name)
    assert two.level == 2
    got = slabs.to_cells(two.run(5, 2, catalog.K), f)
    whole = halo_exchange.HaloRun(s, plan_of, f)
    want = slabs.to_cells(whole.run(5, 2, catalog.K), f)
    assert got.exceptAll(want).count() == want.exceptAll(got).count() == 0
    two.drop()
    whole.drop()
