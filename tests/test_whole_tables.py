"""Queries over tables that are taller than those of the other tests: every row comes out."""

import pytest
from pyspark.sql import functions as F

from slabwave import catalog, relational  # noqa: F401
from slabwave.functions import codec
from slabwave.sources import grids


@pytest.fixture(scope="module")
def tall(spark, tmp_path_factory):
    d = str(tmp_path_factory.mktemp("tall"))
    values = F.array(*[((F.col("id") * 7 + k * 13) % 64 / 128 - 0.25).cast("float") for k in range(4)])
    spark.range(1203).select(F.col("id").alias("vec_id"), values.alias("embedding"), (F.col("id") % 10).cast("int").alias("label")).write.parquet(f"{d}/embeddings.parquet")
    return d


def test_halo_replicate(spark, tall):
    got = sorted(map(tuple, catalog.QUERIES["halo_replicate"](spark, tall).collect()))
    assert got == sorted((y, k) for y in range(1203) for k in range(25) if k * 50 - 8 <= y < k * 50 + 58)


def test_unpivot_levels(spark, tall):
    rows = catalog.QUERIES["unpivot_levels"](spark, tall).collect()
    want = {(c["y"], c["x"], f"p{k}"): c["p"] * (1.0 - k * 0.125) for c in grids.grid_from_vectors(spark, tall).collect() for k in range(4)}
    assert len(rows) == 1203 * 4 * 4 and {(r["y"], r["x"], r["level"]): r["v"] for r in rows} == want


def test_udtf_decode_strip(spark, tall):
    rows = catalog.QUERIES["udtf_decode_strip"](spark, tall).collect()
    coded = grids.grid_from_vectors(spark, tall).select("y", "x", codec.quantise(F.col("p"), relational.B3).alias("v")).collect()
    assert len(rows) == 1203 * 4 and {(r["y"], r["x"]): r["v"] for r in rows} == {(c["y"], c["x"]): c["v"] for c in coded}


@pytest.mark.parametrize("rows,first", [(0, 0), (3, 0), (5, 0), (1203, 0), (1206, 0), (1205, 700)])
def test_sink_strips(spark, tmp_path, rows, first):
    """Heights that four doesn't divide, and ids beyond the number of rows."""
    spark.range(first, first + rows).select(F.col("id").alias("vec_id"), F.array_repeat(F.lit(0.5).cast("float"), 64).alias("embedding"), F.lit(0).alias("label")).write.parquet(f"{tmp_path}/embeddings.parquet")
    got = {r["slab"]: (r["level"], r["strips"], r["bytes"]) for r in catalog.QUERIES["sink_strips"](spark, str(tmp_path)).collect()}
    at = [min(y * 4 // rows, 3) for y in range(first, first + rows)]
    assert got == {k: (3, at.count(k), 256 * at.count(k)) for k in set(at)}
